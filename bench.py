"""Headline queries and the experiment sweep; prints one JSON line.

BENCH_SF_DIR: tables (default sf0.1); BENCH_CPUS: cores of local mode;
BENCH_REPS: runs of each point of the sweep, whose mean counts (default 3);
BENCH_SECONDS: after so many seconds points run once, and after twice as many
none starts; what was cut is listed under ``skipped`` and ``runs``.
"""

from __future__ import annotations

import json
import os
import sys
import tempfile
import time
from pathlib import Path

sys.path.insert(0, str(Path(__file__).resolve().parent))
os.environ["PYTHONPATH"] = f"{Path(__file__).resolve().parent}:{os.environ.get('PYTHONPATH', '')}"

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
LIMIT = float(os.environ.get("BENCH_SECONDS", "240"))
REPS = int(os.environ.get("BENCH_REPS", "3"))

#: (encoding, thresholds in percent or as counts, groups): supports fall to where the patterns explode.
SWEEPS = (
    ("doc_word", ("40%", "25%", "18%"), 8),
    ("conv_word", ("60%", "32%"), 8),
    ("order_part", ("60", "40"), 8),
)


def session():
    from pyspark.sql import SparkSession

    made = (
        SparkSession.builder.master(f"local[{CPUS}]")
        .config("spark.sql.shuffle.partitions", CPUS)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .config("spark.checkpoint.dir", f"file://{tempfile.mkdtemp(prefix='bench-')}")
        .getOrCreate()
    )
    made.sparkContext.setLogLevel("ERROR")
    return made


def main() -> None:
    from patterngrow.config import MinSup
    from patterngrow.plans.mine import mine
    from patterngrow.plans.workloads import lowest_delta, timed_runs
    from patterngrow.sources.encodings import ENCODINGS
    from patterngrow.sources.tables import shared_path, stored

    spark, began = session(), time.perf_counter()
    seconds: dict[str, float] = {}
    extra: dict[str, object] = {}
    skipped: list[str] = []
    held = {}

    def timed(name: str, run):
        at = time.perf_counter()
        out = run()
        seconds[name] = round(time.perf_counter() - at, 3)
        return out

    def transactions(enc: str):
        if enc not in held:
            held[enc] = stored(ENCODINGS[enc](spark, SF_DIR), shared_path(spark, enc))
        return held[enc]

    def support(shown: str) -> MinSup:
        return MinSup.ratio(int(shown[:-1]), 100) if shown.endswith("%") else MinSup.count(int(shown))

    timed("warm_up", lambda: [mine(ENCODINGS["toy"](spark, SF_DIR), MinSup.count(3), m, q=2, k=3, delta=2).count() for m in ("sharded", "recursive")])
    timed("encode_order_brand", lambda: transactions("order_brand").count())
    timed("topk_order_brand", lambda: mine(transactions("order_brand"), MinSup.count(300), "recursive", k=50, q=16).count())
    timed("builtin_order_brand", lambda: mine(transactions("order_brand"), MinSup.count(300), "builtin").count())
    timed("sequential_order_brand", lambda: mine(transactions("order_brand"), MinSup.count(300), "sequential").count())

    # both methods at falling support on the long sets, and on a short one; delta is the median kept depth at the lowest
    # support of a set and held for all, as in the experiment; both results are the best 50 per item and must be equal
    for enc, thresholds, q in SWEEPS:
        long = transactions(enc)
        delta = lowest_delta(long, support(thresholds[-1]), q, "contiguous")
        for shown in thresholds:
            name = f"{enc}_{shown.rstrip('%')}"
            spent = time.perf_counter() - began
            if spent > 2 * LIMIT:
                skipped.append(name)
                continue
            found = timed_runs(long, support(shown), delta, REPS if spent < LIMIT else 1, max(5.0, LIMIT / 8), q=q, k=50, groups="contiguous")
            for method, run in found.items():
                seconds[f"{method}_{name}"] = round(run["mean"], 3)
                extra[f"runs_{method}_{name}"] = [round(x, 3) for x in run["runs"]]
            if found["sharded"]["rows"] != found["recursive"]["rows"]:
                raise RuntimeError(f"the two methods disagree at {name}")
            extra[f"rows_{name}"] = len(found["sharded"]["rows"])
            log = found["recursive"]["log"]
            extra[f"generations_{name}"] = len(log)
            extra[f"child_rows_{name}"] = sum(g["child_rows"] for g in log)
            extra[f"straggler_share_{name}"] = round(found["sharded"]["longest"] / max(found["sharded"]["total"], 1e-9), 3)
            extra[f"ratio_{name}"] = round(found["recursive"]["mean"] / found["sharded"]["mean"], 3)

    total = round(sum(v for k, v in seconds.items() if k != "warm_up"), 3)
    print(json.dumps({"metric": "total_seconds_of_headline_queries", "value": total, "unit": "sec", "queries": seconds, "sf": Path(SF_DIR).name.removeprefix("sf"), "skipped": skipped, "measures": extra}))
    spark.stop()


if __name__ == "__main__":
    main()
