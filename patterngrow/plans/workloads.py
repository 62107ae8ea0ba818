"""The experiments on the given tables: each returns a DataFrame of its figures.

``timed_runs`` times both methods at one threshold and is what bench.py runs;
``w_sweep`` makes a table of such runs. The others have results that do not
depend on the clock.
"""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patterngrow.config import MineConfig, MinSup
from patterngrow.operators import load, metrics
from patterngrow.operators.encode import encode_paths, weighted_paths
from patterngrow.operators.freq import assign_groups, build_frequency_index, count_transactions
from patterngrow.operators.recursive import RecursiveMiner
from patterngrow.operators.sharded import Prepared, ShardedMiner
from patterngrow.operators.shards import build_shards
from patterngrow.sources.encodings import BITSETS, ENCODINGS
from patterngrow.sources.tables import shared_path, stored

LONG, SHORT = ("doc_word", "conv_word"), ("order_part", "page_link")

#: Ten thresholds from high to low, as in the sweep of the experiments.
SWEEP_LONG = tuple(MinSup.ratio(n, 100) for n in range(70, 24, -5))
SWEEP_ORDERS = tuple(MinSup.count(n) for n in range(11, 1, -1))
SWEEP_PAGES = tuple(MinSup.count(n) for n in range(12, 2, -1))


def encoded(spark: SparkSession, sf_dir: str, enc: str) -> DataFrame:
    return ENCODINGS[enc](spark, sf_dir)


def prepared(spark: SparkSession, sf_dir: str, enc: str):
    """The transactions of one encoding, stored; as bits where it has such a form."""
    return BITSETS[enc](spark, sf_dir) if enc in BITSETS else stored(encoded(spark, sf_dir, enc), shared_path(spark, "transactions"))


def top_trees(spark: SparkSession, sf_dir: str, enc: str, minsup: MinSup, q: int | None, policy: str = "round_robin"):
    """(index, shards) of one encoding; ``q`` None makes one shard per item."""
    long = encoded(spark, sf_dir, enc)
    index = build_frequency_index(long, minsup)
    index = assign_groups(index, q or max(index.n_items, 1), policy)
    shards = build_shards(weighted_paths(encode_paths(long, index)), index)
    return index, stored(shards, shared_path(spark, "top-trees"))


def w_depth_summary(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = None
    for enc, minsup, q in (("doc_word", MinSup.ratio(5, 100), 50), ("order_part", MinSup.count(15), 50), ("page_link", MinSup.count(3), 50)):
        index, shards = top_trees(spark, sf_dir, enc, minsup, q)
        one = load.depth_summary(load.tree_stats(shards, index.min_count, nodes=False)).withColumn("enc", F.lit(enc))
        out = one if out is None else out.unionByName(one)
    return out


def shard_costs(spark: SparkSession, sf_dir: str, enc: str, minsup: MinSup, q: int | None) -> DataFrame:
    """Statistics of the top trees with the patterns that each owns as cost."""
    index, shards = top_trees(spark, sf_dir, enc, minsup, q)
    stats = load.tree_stats(shards, index.min_count)
    miner = ShardedMiner(MineConfig(minsup, q=index.q))
    miner.raw(encoded(spark, sf_dir, enc))
    costs = miner.tasklog.select("gid", F.col("patterns").alias("cost"), "seconds", "calls")
    return stored(stats.join(costs, "gid", "left").fillna(0, ["cost", "calls"]).fillna(0.0, ["seconds"]), shared_path(spark, "costs"))


PREDICTORS = ("depth", "header_size", "depth_kept", "header_kept", "path_depth", "nodes", "cells")


def w_gain_curve(spark: SparkSession, sf_dir: str, enc: str = "doc_word", minsup: MinSup = MinSup.ratio(30, 100), cost: str = "cost") -> DataFrame:
    """(predictor, decile, n_trees, share); the predictor 'ideal' sorts by the cost itself."""
    costs = shard_costs(spark, sf_dir, enc, minsup, None)
    out = load.gain_curve(costs, cost, cost).withColumn("predictor", F.lit("ideal"))
    for p in PREDICTORS:
        out = out.unionByName(load.gain_curve(costs, p, cost).withColumn("predictor", F.lit(p)))
    return out


def _run(method: str, long: DataFrame, minsup: MinSup, delta: int | None, **options) -> tuple[float, int, object]:
    cfg = MineConfig(minsup, delta=delta, **options)
    miner = RecursiveMiner(cfg) if method == "recursive" else ShardedMiner(cfg)
    began = time.perf_counter()
    n = (miner.topk(long) if cfg.k else miner.raw(long)).count()
    return time.perf_counter() - began, n, miner


def lowest_delta(long: DataFrame, minsup: MinSup, q: int, policy: str = "round_robin") -> int:
    """Median kept depth of the top trees at the lowest threshold, held for the sweep."""
    index = assign_groups(build_frequency_index(long, minsup), q, policy)
    shards = build_shards(weighted_paths(encode_paths(long, index)), index)
    return load.choose_delta(load.tree_stats(shards, index.min_count, nodes=False))


def timed_runs(long: DataFrame, minsup: MinSup, delta: int | None, reps: int, enough: float, k: int, **options) -> dict[str, dict]:
    """Both methods to their best ``k`` per item: mean and single wall times, the rows, the run log, growth seconds.

    A method whose runs take ``enough`` seconds together is not run again.
    """
    out = {}
    for method, make in (("sharded", ShardedMiner), ("recursive", RecursiveMiner)):

        def run(make=make):
            miner = make(MineConfig(minsup, delta=delta, k=k, **options))
            return miner, miner.topk(long).collect()  # at most k rows an item

        done = metrics.bench(run, reps, warm_up=False, enough=enough)
        miner, rows = done.pop("value")
        spent = miner.tasklog.agg(F.max("seconds").alias("longest"), F.sum("seconds").alias("total")).first()
        out[method] = {**done, "rows": sorted(map(tuple, rows)), "log": getattr(miner, "genlog", []), "longest": spent["longest"] or 0.0, "total": spent["total"] or 0.0}
    return out


def w_sweep(spark: SparkSession, sf_dir: str, enc: str, thresholds, q: int = 50, delta: int | None = None, per_support: bool = False, reps: int = 1, k: int = 50, **options) -> DataFrame:
    """Rows (enc, minsup, method, seconds, patterns) of both methods at every threshold.

    ``per_support`` chooses delta anew at each threshold instead of holding that of the lowest one.
    """
    long = stored(encoded(spark, sf_dir, enc), shared_path(spark, "transactions"))
    policy = options.get("groups", "round_robin")
    fixed = delta if delta is not None or per_support else lowest_delta(long, min(thresholds, key=lambda m: m.resolve(10**6)), q, policy)
    rows = []
    n_txn = count_transactions(long)
    for minsup in thresholds:
        for method, run in timed_runs(long, minsup, fixed, reps, float("inf"), q=q, k=k, **options).items():
            rows.append((enc, minsup.resolve(n_txn), method, run["mean"], len(run["rows"])))
    return metrics.times_table(spark, rows)


def w_sweep_rows(spark: SparkSession, sf_dir: str, enc: str, thresholds, per_support: bool = False, **options) -> DataFrame:
    """What of ``w_sweep`` does not depend on the clock: (enc, minsup, rows) where both methods agree."""
    times = w_sweep(spark, sf_dir, enc, thresholds, per_support=per_support, **options)
    return times.groupBy("enc", "minsup").agg(F.min("patterns").alias("rows"), F.countDistinct("patterns").alias("results"))


def w_sweep_counts(spark: SparkSession, sf_dir: str, enc: str, thresholds, method: str = "sharded", q: int = 16) -> DataFrame:
    """(min_count, patterns, longest) per threshold: how the output explodes as support falls.

    The patterns of the lowest threshold hold those of all others with their supports.
    """
    long = encoded(spark, sf_dir, enc)
    lowest = min(thresholds, key=lambda m: m.resolve(10**9))
    miner = ShardedMiner(MineConfig(lowest, q=q)) if method == "sharded" else RecursiveMiner(MineConfig(lowest, q=q))
    found = miner.raw(stored(long, shared_path(spark, "transactions")))
    counts = [m.resolve(miner.index.n_txn) for m in thresholds]
    if min(counts) < miner.index.min_count:
        raise ValueError("counts and fractions are not swept together")
    sums = found.groupBy("support").agg(F.count("*").alias("n"), F.max(F.size("pattern")).alias("size"))
    figures = [F.struct(F.lit(c).alias("min_count"), F.coalesce(F.sum(F.when(F.col("support") >= c, F.col("n"))), F.lit(0)).alias("patterns"), F.coalesce(F.max(F.when(F.col("support") >= c, F.col("size"))), F.lit(0)).alias("longest")) for c in counts]
    return sums.agg(F.array(*figures).alias("all")).select(F.explode("all").alias("one")).select("one.*")


def w_generations(spark: SparkSession, sf_dir: str, enc: str, thresholds, q: int = 16, delta: int | None = None) -> DataFrame:
    """(min_count, gen, tasks, heavy, light, child_rows, child_jobs) at a fixed threshold delta."""
    long = prepared(spark, sf_dir, enc)
    fixed = delta or lowest_delta(long if isinstance(long, DataFrame) else encoded(spark, sf_dir, enc), min(thresholds, key=lambda m: m.resolve(10**6)), q)
    out = None
    for minsup in thresholds:
        miner = RecursiveMiner(MineConfig(minsup, q=q, delta=fixed, log="tasks"))
        miner.count(long)
        one = miner.generations().withColumn("min_count", F.lit(miner.index.min_count))
        out = one if out is None else out.unionByName(one)
    return out


def w_delta_sweep(spark: SparkSession, sf_dir: str, enc: str = "doc_word", minsup: MinSup = MinSup.ratio(35, 100), deltas=(3, 5, 8, 12, 20, 10**6), q: int = 16) -> DataFrame:
    """(delta, generations, child_rows, tasks, heavy, patterns): the balance of many and few tasks."""
    long = prepared(spark, sf_dir, enc)
    made, rows = Prepared(long, MineConfig(minsup, q=q)), []  # the same shards for all
    for d in deltas:
        miner = RecursiveMiner(MineConfig(minsup, q=q, delta=d, log="tasks"))
        n, log = miner.count(long, made), miner.genlog
        rows.append((d, len(log), sum(g["child_rows"] for g in log), sum(g["tasks"] for g in log), sum(g["heavy"] for g in log), n))
    return spark.createDataFrame(rows, "delta long, generations long, child_rows long, tasks long, heavy long, patterns long")


def w_group_sweep(spark: SparkSession, sf_dir: str, enc: str = "doc_word", minsup: MinSup = MinSup.ratio(30, 100), groups=(1, 10, 50, 200)) -> DataFrame:
    """(q, shards, longest, median, straggler_ratio) in growth calls: more groups do not cure the straggler."""
    long = stored(encoded(spark, sf_dir, enc), shared_path(spark, "transactions"))
    out = None
    for q in groups:
        miner = ShardedMiner(MineConfig(minsup, q=q))
        miner.raw(long)
        one = metrics.straggler(miner.tasklog, "calls").withColumn("q", F.lit(q))
        out = one if out is None else out.unionByName(one)
    return out


def w_shape_vs_size(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Patterns per 1,000 transactions of the long and of the short set."""
    out = None
    for enc, minsup in (("doc_word", MinSup.ratio(30, 100)), ("order_part", MinSup.count(2))):
        miner = ShardedMiner(MineConfig(minsup, q=16))
        long = encoded(spark, sf_dir, enc)
        found = miner.raw(long).agg(F.count("*").alias("patterns"))
        one = found.select(F.lit(enc).alias("enc"), F.lit(miner.index.n_txn).alias("records"), "patterns", F.round(F.col("patterns") * 1000 / miner.index.n_txn, 6).alias("per_1000"))
        out = one if out is None else out.unionByName(one)
    return out


def w_box(spark: SparkSession, sf_dir: str, enc: str, minsup: MinSup, q: int = 16, delta: int = 5, value: str = "seconds") -> DataFrame:
    """Box plot numbers of the child tasks by generation."""
    miner = RecursiveMiner(MineConfig(minsup, q=q, delta=delta))
    miner.raw(encoded(spark, sf_dir, enc)).count()
    return metrics.box_stats(miner.tasklog, value, ["gen"])


def published(spark: SparkSession, sf_dir: str, enc: str, minsup: MinSup, method: str = "sharded", **options) -> tuple[DataFrame, object]:
    cfg = MineConfig(minsup, **options)
    miner = RecursiveMiner(cfg) if method == "recursive" else ShardedMiner(cfg)
    return miner.patterns(encoded(spark, sf_dir, enc)), miner
