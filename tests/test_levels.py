"""What level-wise counting writes."""

import random

from patterngrow.config import MinSup
from patterngrow.operators import baselines
from patterngrow.plans.mine import mine


def test_level_wise_writes_only_what_is_frequent(spark, monkeypatch):
    """300 items, each frequent, no pair is: 44,850 candidates, and no occurrence is written."""
    written = {}
    stored = baselines.stored

    def count(df, path):
        out = stored(df, path)
        written[path.rsplit("/", 1)[1].rsplit("-", 1)[0]] = out.count()
        return out

    monkeypatch.setattr(baselines, "stored", count)
    rows = [(t, f"i{(t + step) % 300:03d}") for t in range(1500) for step in (0, 1 + t // 300)]
    long = spark.createDataFrame(sorted(set(rows)), "tid long, item string")
    found = baselines.apriori(long, MinSup.count(8)).collect()
    assert sorted((r["pattern"], r["support"]) for r in found) == sorted((r["pattern"], r["support"]) for r in mine(long, MinSup.count(8), "sequential").collect())
    assert "occurrences" not in written and max(written.values()) < 5_000


def test_bitmaps_of_single_items_alone_are_written(spark, monkeypatch):
    """Longer patterns have counts for each part of the buckets, no bitmaps."""
    draw, written = random.Random(1), []
    path = baselines.shared_path
    monkeypatch.setattr(baselines, "shared_path", lambda s, name: written.append(name) or path(s, name))
    rows = [(tid * 5_000, item) for tid in range(200) for item in "abcdefg" if draw.random() < 0.6]  # 31 buckets
    long = spark.createDataFrame(rows, "tid long, item string")
    for part in (1, 10**9):  # many parts, few parts
        monkeypatch.setattr(baselines, "PART_BYTES", part)
        written.clear()
        got = {(r["pattern"], r["support"]) for r in baselines.eclat_bitmaps(long, MinSup.count(12)).collect()}
        assert written.count("bitmaps") == 1 and written.count("level") > 2
        assert got == {(r["pattern"], r["support"]) for r in baselines.eclat(long, MinSup.count(12)).collect()}
