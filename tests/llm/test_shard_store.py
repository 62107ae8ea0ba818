import pytest
from pyspark.sql import functions as F

from patterngrow.llm.shard_store import ConcurrentCommit, Shard, ShardStore, Tiering
from patterngrow.llm.shared import scratch


def rows(df):
    return sorted((tuple(r) for r in df.collect()), key=str)


def make(spark, n, start=0):
    return spark.range(start, start + n).select(F.col("id").alias("doc_id"), F.repeat(F.lit("text "), 20).alias("text"), F.lit(None).cast("string").alias("path"), F.col("id").alias("rows"))


def test_tiers_and_groups():
    t = Tiering(target_bytes=1000, least_bytes=10, spread=4, fanout=4)
    small = [Shard(f"s{i}", 1, 12) for i in range(5)]
    assert t.groups(small[:3]) == [] and len(t.groups(small)) == 1
    assert len(t.groups(small[:3], finish=True)) == 1
    assert t.tier(Shard("x", 1, 10)) == 0 and t.tier(Shard("x", 1, 160)) == 2
    assert t.groups([Shard(f"d{i}", 1, 600) for i in range(9)], finish=True) == []
    merged = t.groups([Shard(f"m{i}", 1, 300) for i in range(20)])
    assert sorted(s.path for g in merged for s in g) == sorted(f"m{i}" for i in range(20))
    assert all(600 <= sum(s.bytes for s in g) <= 1500 for g in merged)


def test_append_compact_read(spark):
    store = ShardStore(spark, scratch(spark, "store"))
    a, b = make(spark, 300), make(spark, 50, 1000)
    store.append(a, rows_per_shard=20)
    store.append(b, rows_per_shard=20)
    both = a.unionByName(b)
    assert rows(store.read()) == rows(both) and len(store.shards()) >= 17
    old = store.versions()[-1]
    assert rows(store.read(1)) == rows(a)
    # few files of the target size, every row once, the old version readable until vacuum
    store.compact(Tiering(target_bytes=1 << 20, least_bytes=100))
    assert rows(store.read()) == rows(both) and len(store.shards()) == 1
    assert store.versions()[-1] > old and len(store.versions()) == 1
    assert store.compact(Tiering(target_bytes=1 << 20)) == store.versions()[-1]
    store.append(make(spark, 5, 5000))
    assert store.read().count() == 355


def test_lost_race(spark):
    store = ShardStore(spark, scratch(spark, "store"))
    store.append(make(spark, 5))
    base = store.manifest()
    store.append(make(spark, 5, 10))
    with pytest.raises(ConcurrentCommit):
        store.commit(base, [], base["schema"])
    assert store.read().count() == 10


def test_empty(spark):
    store = ShardStore(spark, scratch(spark, "store"))
    store.append(make(spark, 0))
    assert store.shards() == [] and store.read().count() == 0 and store.read().columns == ["doc_id", "text", "path", "rows"]
    store.compact()


def test_columns_of_later_appends(spark):
    """A later column survives compaction; a changed type is refused before anything is committed."""
    store = ShardStore(spark, scratch(spark, "store"))
    store.append(make(spark, 10))
    store.append(make(spark, 10, 10).withColumn("extra", F.lit("kept")))
    store.append(make(spark, 2, 20).select("doc_id", F.lit(None).cast("string").alias("text")))
    store.compact(Tiering(target_bytes=1 << 20, least_bytes=100))
    got = {r["doc_id"]: r for r in store.read().collect()}
    assert len(got) == 22 and {i for i, r in got.items() if r["extra"] == "kept"} == set(range(10, 20)) and got[21]["text"] is None
    before = store.versions()
    with pytest.raises(ValueError, match="doc_id"):
        store.append(make(spark, 1).withColumn("doc_id", F.col("doc_id").cast("string")))
    assert store.versions() == before


def test_texts_of_all_lengths_and_kept_versions(spark):
    store = ShardStore(spark, scratch(spark, "store"))
    rows_in = [(1, None), (2, ""), (3, "x" * 2_000_000), (3, "x" * 2_000_000), (None, "y")]
    df = spark.createDataFrame(rows_in, "doc_id long, text string")
    for _ in range(3):
        store.append(df, rows_per_shard=1)
    reader = store.read()
    store.compact(Tiering(target_bytes=1 << 22, least_bytes=100), keep_versions=10)
    assert rows(store.read()) == rows(reader) == sorted(rows_in * 3, key=str)
    store.vacuum()
    assert rows(store.read()) == sorted(rows_in * 3, key=str)
