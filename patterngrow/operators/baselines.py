"""The methods that the miners are compared with, all over TXN_LONG."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patterngrow.config import MineConfig, MinSup
from patterngrow.sources.tables import shared_path, stored

from .encode import encode_paths, transactions, weighted_paths
from .freq import FrequencyIndex, build_frequency_index
from .kernel import MINED, mine_groups
from .sharded import patterns_of, worker_of
from .tables import extended
from .topk import publish


def _text(patterns: DataFrame, n_txn: int) -> DataFrame:
    """Published columns from (items in label order, support)."""
    from patterngrow.functions.paths import escaped

    return patterns.select(
        F.array_join(F.transform("items", escaped), "|").alias("pattern"),
        F.size("items").alias("n_items"),
        "support",
        F.round(F.col("support") / max(n_txn, 1), 6).alias("support_frac"),
        "items",
    )


def sequential(long: DataFrame, cfg: MineConfig, max_rows: int = 5_000_000) -> tuple[DataFrame, FrequencyIndex]:
    """Prefix-tree growth over the whole database in one task; refused beyond ``max_rows`` paths."""
    index = build_frequency_index(long, cfg.minsup, broadcast_items=cfg.broadcast_items)
    paths = stored(weighted_paths(encode_paths(long, index)), shared_path(long.sparkSession, "paths"))
    n = paths.count()
    if n > max_rows:
        raise ValueError(f"{n} paths are more than one task may hold ({max_rows}); use a sharded method")
    base = paths.select(F.lit(0).alias("gid"), F.lit(None).cast("int").alias("owner"), F.array().cast("array<int>").alias("key"), "path", "w")
    mined = base.coalesce(1).mapInArrow(mine_groups(worker_of(cfg, index)), MINED)
    return publish(patterns_of(mined, cfg, index), index), index


def _longer(held: DataFrame) -> DataFrame:
    """(items, rest, w): each pattern with one of the items after it, and what is after that one."""
    each = held.select("items", "rest", "w", F.posexplode("rest").alias("at", "item"))
    return each.select(F.concat("items", F.array("item")).alias("items"), F.slice("rest", F.col("at") + 2, F.size("rest")).alias("rest"), "w")


def apriori(long: DataFrame, minsup: MinSup, max_len: int | None = None) -> DataFrame:
    """Level-wise candidates.

    Candidates of k+1 items join two frequent patterns of k items that share the
    first k-1; an anti-join drops those with an infrequent part. A transaction
    adds the items after the last one of each frequent pattern that it holds, so
    only sets that occur meet the candidates, and only occurrences of frequent
    patterns are written. Equal transactions are one row with a weight.
    """
    spark = long.sparkSession
    index = build_frequency_index(long, minsup)
    least = index.min_count
    whole = transactions(long.join(index.hinted().select("item"), "item")).groupBy("items").agg(F.count("*").alias("w"))
    # occurrences: a pattern, the items after it in the transaction, and the weight
    held = stored(_longer(whole.select(F.array().cast("array<string>").alias("items"), F.col("items").alias("rest"), "w")), shared_path(spark, "frequent-items"))
    level = held.groupBy("items").agg(F.sum("w").alias("support"))
    found, k = [stored(level, shared_path(spark, "level"))], 1
    while max_len is None or k < max_len:
        last = found[-1]
        head, tail = F.slice("items", 1, k - 1) if k > 1 else F.array().cast("array<string>"), F.element_at("items", -1)
        a = last.select(head.alias("head"), tail.alias("x"))
        b = last.select(head.alias("head"), tail.alias("y"))
        pairs = a.join(b, "head").where("x < y").select(F.concat("head", F.array("x", "y")).alias("items"))
        parts = pairs.select("items", F.explode(F.transform(F.sequence(F.lit(1), F.lit(k + 1)), lambda i: F.filter("items", lambda v, j: j != i - 1))).alias("part"))
        broken = parts.join(last.select(F.col("items").alias("part")), "part", "left_anti").select("items").distinct()
        candidates = pairs.join(broken, "items", "left_anti")
        longer = _longer(held)
        counted = longer.groupBy("items").agg(F.sum("w").alias("support")).where(F.col("support") >= least)
        level = stored(counted.join(candidates, "items", "left_semi"), shared_path(spark, "level"))
        if not level.limit(1).count():
            break
        held = stored(longer.join(level.select("items"), "items", "left_semi"), shared_path(spark, "occurrences"))
        found.append(level)
        k += 1
    out = found[0]
    for df in found[1:]:
        out = out.unionByName(df)
    return _text(out, index.n_txn)


def eclat(long: DataFrame, minsup: MinSup, max_len: int | None = None) -> DataFrame:
    """Vertical transaction lists: patterns of one prefix join, lists intersect."""
    spark = long.sparkSession
    index = build_frequency_index(long, minsup)
    least = index.min_count
    lists = long.join(index.hinted().select("item"), "item").groupBy("item").agg(F.array_sort(F.collect_list("tid")).alias("tids"))
    level = stored(lists.select(F.array("item").alias("items"), "tids"), shared_path(spark, "lists"))
    found, k = [], 1
    while True:
        found.append(level.select("items", F.size("tids").cast("long").alias("support")))
        if max_len is not None and k >= max_len:
            break
        head = F.slice("items", 1, k - 1) if k > 1 else F.array().cast("array<string>")
        a = level.select(head.alias("head"), F.element_at("items", -1).alias("x"), F.col("tids").alias("ta"))
        b = level.select(head.alias("head"), F.element_at("items", -1).alias("y"), F.col("tids").alias("tb"))
        joined = a.join(b, "head").where("x < y").select(F.concat("head", F.array("x", "y")).alias("items"), F.array_intersect("ta", "tb").alias("tids"))
        level = stored(joined.where(F.size("tids") >= least), shared_path(spark, "lists"))
        if not level.limit(1).count():
            break
        k += 1
    out = found[0]
    for df in found[1:]:
        out = out.unionByName(df)
    return _text(out, index.n_txn)


#: Most bytes of bitmaps that a worker holds.
PART_BYTES = 64_000_000
COUNTED = "pattern array<int>, n bigint"


class _Bitmaps:
    """The bitmaps of one part: a row per item, bucket after bucket. Heads come in order and keep what they share."""

    def __init__(self, rows: list[tuple[int, int, bytes]]):
        buckets = {b: k for k, b in enumerate(sorted({b for _, b, _ in rows}))}
        self.at = {r: k for k, r in enumerate(sorted({r for r, _, _ in rows}))}
        words = max((len(bits) for _, _, bits in rows), default=0) // 8
        self.bits = np.zeros((len(self.at) + 1, len(buckets) * words), np.uint64)  # the last row is of all absent items
        for rank, bucket, bits in rows:
            k = buckets[bucket] * words
            self.bits[self.at[rank], k : k + words] = np.frombuffer(bits, np.uint64)
        self.held: list[tuple[int, np.ndarray, np.ndarray]] = []  # item, words that are not 0, their bits

    def counts(self, head: list[int], tails: list[int]) -> np.ndarray:
        """Support of ``head`` with each of ``tails``."""
        same = next((k for k, (x, (y, *_)) in enumerate(zip(head, self.held)) if x != y), min(len(head), len(self.held)))
        del self.held[same:]
        for item in head[same:]:
            row = self.bits[self.at.get(item, -1)]
            bits = row if not self.held else row[self.held[-1][1]] & self.held[-1][2]
            some = np.flatnonzero(bits)
            self.held.append((item, some if not self.held else self.held[-1][1][some], bits[some]))
        _, words, bits = self.held[-1]
        if not len(words):
            return np.zeros(len(tails), np.int64)
        rows = np.array([self.at.get(t, -1) for t in tails])
        return np.bitwise_count(self.bits[rows[:, None], words] & bits).sum(axis=1, dtype=np.int64)


def _count_bitmaps(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows (part, rank, bucket, bits), then (part, head, tails) in order: counts of what occurs in the part."""
    part, rows, held = None, [], None
    for batch in batches:
        found = []
        for at, rank, bucket, bits, head, tails in zip(*(batch.column(c).to_pylist() for c in ("part", "rank", "bucket", "bits", "head", "tails"))):
            if at != part:
                part, rows, held = at, [], None
            if head is None:
                rows.append((rank, bucket, bits))
                continue
            held = held or _Bitmaps(rows)
            n = held.counts(head, tails)
            some = n > 0
            if some.any():
                found.append(extended(tuple(head), np.array(tails, np.int32)[some], n[some]))
        if found:
            values, lengths, n = (np.concatenate(x) for x in zip(*found))
            ends = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([pa.ListArray.from_arrays(pa.array(ends), pa.array(values)), pa.array(n)], names=["pattern", "n"])


def eclat_bitmaps(long: DataFrame, minsup: MinSup, max_len: int | None = None) -> DataFrame:
    """Vertical lists as bitmaps of transactions, bucket by bucket: patterns of one prefix join, bitmaps meet by AND.

    ``tid`` is a number of at least 0; a bucket holds 32,768 of them. Only the
    bitmaps of single items are written. The candidates of a level go to every
    part of the buckets, whose worker holds its bitmaps, and their counts are
    added up; so a longer pattern costs a number for each part, not a bitmap
    for each bucket.
    """
    spark = long.sparkSession
    index = build_frequency_index(long, minsup)
    numbered = long.join(index.hinted().select("item", "rank"), "item")
    single = numbered.groupBy("rank", F.bitmap_bucket_number("tid").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("tid")).alias("bits"))
    single = stored(single, shared_path(spark, "bitmaps"))
    size = single.agg(F.countDistinct("bucket").alias("buckets"), F.coalesce(F.sum(F.octet_length("bits").cast("long")), F.lit(0)).alias("bytes")).first()
    parts = max(1, min(size["buckets"], max(spark.sparkContext.defaultParallelism, -(-size["bytes"] // PART_BYTES))))
    ints = F.lit(None).cast("array<int>")
    held = single.select(F.pmod("bucket", F.lit(parts)).cast("int").alias("part"), "rank", "bucket", "bits", ints.alias("head"), ints.alias("tails"))
    found, k = [index.df.select(F.array("rank").alias("pattern"), "support")], 1
    while found[-1].limit(1).count() and (max_len is None or k < max_len):
        head = F.slice("pattern", 1, k - 1) if k > 1 else F.array().cast("array<int>")
        joined = found[-1].groupBy(head.alias("first")).agg(F.array_sort(F.collect_list(F.element_at("pattern", -1))).alias("all"))
        each = joined.select("first", "all", F.posexplode("all").alias("at", "item")).where(F.col("at") + 1 < F.size("all"))
        tasks = each.select(
            F.explode(F.sequence(F.lit(0), F.lit(parts - 1))).alias("part"),
            *(F.lit(None).cast(t).alias(c) for c, t in (("rank", "int"), ("bucket", "long"), ("bits", "binary"))),
            F.concat("first", F.array("item")).alias("head"),
            F.slice("all", F.col("at") + 2, F.size("all")).alias("tails"),
        )
        dealt = held.unionByName(tasks).repartitionById(parts, F.col("part")).sortWithinPartitions("part", F.asc_nulls_first("head"))
        counted = dealt.mapInArrow(_count_bitmaps, COUNTED).groupBy("pattern").agg(F.sum("n").alias("support")).where(F.col("support") >= index.min_count)
        found.append(stored(counted, shared_path(spark, "level")))
        k += 1
    out = found[0]
    for df in found[1:]:
        out = out.unionByName(df)
    return publish(out, index)


def enumerate_all(long: DataFrame, minsup: MinSup, most_items: int = 20) -> DataFrame:
    """Brute force: every subset of every transaction, counted. Up to ``most_items`` per transaction."""
    txn = transactions(long)
    sizes = txn.agg(F.count("*").alias("n"), F.max(F.size("items")).alias("longest")).first()
    if (sizes["longest"] or 0) > most_items:
        raise ValueError(f"a transaction has more than {most_items} items")
    masks = F.sequence(F.lit(1), (F.pow(F.lit(2), F.size("items")) - 1).cast("int"))
    subset = F.filter("items", lambda _, i: F.getbit(F.col("mask"), i) == 1)
    subsets = txn.select("items", F.explode(masks).alias("mask")).select(subset.alias("items"))
    counted = subsets.groupBy("items").agg(F.count("*").alias("support")).where(F.col("support") >= minsup.resolve(sizes["n"]))
    return _text(counted, sizes["n"])


def ml_fpgrowth(long: DataFrame, minsup: MinSup) -> DataFrame:
    """Spark's own miner."""
    from pyspark.ml.fpm import FPGrowth

    txn = transactions(long)
    n = txn.count()
    least = minsup.resolve(n)
    # just below the count, so that rounding cannot lose patterns at the threshold
    found = FPGrowth(itemsCol="items", minSupport=max(least - 0.5, 0.0) / max(n, 1)).fit(txn).freqItemsets
    return _text(found.select(F.array_sort("items").alias("items"), F.col("freq").alias("support")).where(F.col("support") >= least), n)
