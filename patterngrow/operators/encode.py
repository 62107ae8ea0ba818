"""From tables to transactions and paths.

A transaction database is kept in long form: one row per distinct (tid, item).
Labels are trimmed; null and empty ones are dropped; a transaction without items
is none, and N counts the others.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .freq import MASK_ITEMS, FrequencyIndex


def clean_items(item: Column) -> Column:
    """Trimmed label, null if nothing is left."""
    trimmed = F.trim(item.cast("string"))
    return F.when(F.length(trimmed) > 0, trimmed)


def to_transactions(df: DataFrame, tid, item) -> DataFrame:
    """TXN_LONG (tid bigint, item string) of a table with one row per item."""
    tid, item = (F.col(c) if isinstance(c, str) else c for c in (tid, item))
    return df.select(tid.cast("long").alias("tid"), clean_items(item).alias("item")).where("item is not null and tid is not null").distinct()


def from_array(df: DataFrame, tid, items) -> DataFrame:
    """The same of a table with one row per transaction; tids must be unique.

    Duplicates are dropped inside the row, so nothing is shuffled.
    """
    tid, items = (F.col(c) if isinstance(c, str) else c for c in (tid, items))
    cleaned = F.array_distinct(F.filter(F.transform(items, clean_items), lambda x: x.isNotNull()))
    return df.where(tid.isNotNull()).select(tid.cast("long").alias("tid"), F.explode(cleaned).alias("item"))


def transactions(long: DataFrame) -> DataFrame:
    """TXN (tid, items array<string>) in label order."""
    return long.groupBy("tid").agg(F.array_sort(F.collect_list("item")).alias("items"))


def limit_lengths(long: DataFrame, least: int = 1, most: int | None = None) -> DataFrame:
    """Only the transactions with so many items."""
    sizes = long.groupBy("tid").agg(F.count("*").alias("n")).where(F.col("n") >= least)
    if most is not None:
        sizes = sizes.where(F.col("n") <= most)
    return long.join(sizes.select("tid"), "tid", "left_semi")


def encode_paths(long: DataFrame, index: FrequencyIndex) -> DataFrame:
    """ENC (tid, path): the frequent items of a transaction as ascending ranks.

    The index is broadcast where its checked size allows; infrequent items are
    gone before the one shuffle, which is on tid.
    """
    ranked = long.join(index.hinted(), "item").select("tid", "rank")
    return ranked.groupBy("tid").agg(F.array_sort(F.collect_list("rank")).alias("path"))


def weighted_paths(encoded: DataFrame) -> DataFrame:
    """(path, w): equal paths merged, which a prefix tree would do."""
    return encoded.groupBy("path").agg(F.count("*").alias("w"))


def counted_paths(long: DataFrame, index: FrequencyIndex) -> DataFrame:
    """``weighted_paths`` of the encoded transactions; of few items a transaction is a number with a bit per rank.

    Such numbers grow before the shuffle on tid, and only the different ones become arrays.
    """
    if index.labels is None or not 0 < index.n_items <= MASK_ITEMS:
        return weighted_paths(encode_paths(long, index))
    ranked = long.join(index.hinted(), "item").select("tid", F.call_function("shiftleft", F.lit(1).cast("long"), F.col("rank")).alias("bit"))
    counted = ranked.groupBy("tid").agg(F.bit_or("bit").alias("bits")).groupBy("bits").agg(F.count("*").alias("w"))
    ranks = F.filter(F.sequence(F.lit(0), F.lit(index.n_items - 1)), lambda r: F.getbit("bits", r) == 1)
    return counted.select(ranks.alias("path"), "w")


@dataclass
class Bitsets:
    """Transactions over few labels, equal ones counted: ``df`` (bits, w), a bit for each of ``labels``."""

    df: DataFrame
    labels: list[str]

    def paths(self, index: FrequencyIndex) -> DataFrame:
        """``counted_paths`` of the same transactions."""
        at = [self.labels.index(label) for label in index.labels]
        if not at:
            return self.df.select(F.array().cast("array<int>").alias("path"), "w").limit(0)
        kept = self.df.select(F.col("bits").bitwiseAND(sum(1 << b for b in at)).alias("bits"), "w").where("bits <> 0").groupBy("bits").agg(F.sum("w").alias("w"))
        ranks = F.filter(F.sequence(F.lit(0), F.lit(len(at) - 1)), lambda r: F.getbit("bits", F.element_at(F.lit(at), r + 1)) == 1)
        return kept.select(ranks.alias("path"), "w")


def few_labels(df: DataFrame, item: Column) -> list[str] | None:
    """The cleaned labels in order, or None if a number has not a bit for each."""
    found = df.select(clean_items(item).alias("item")).where("item is not null").distinct().limit(MASK_ITEMS + 1).collect()
    return sorted((r["item"] for r in found), key=str.encode) if len(found) <= MASK_ITEMS else None


def label_bit(item: Column, labels: list[str]) -> Column:
    """The bit of a label; null if there is nothing left of it."""
    place = F.array_position(F.lit(labels), clean_items(item)) if labels else F.lit(None).cast("long")
    return F.when(place > 0, F.call_function("shiftleft", F.lit(1).cast("long"), (place - 1).cast("int")))


def dataset_stats(long: DataFrame) -> DataFrame:
    """One row: records, unique items, mean and largest length, density."""
    sizes = long.groupBy("tid").agg(F.count("*").alias("n"))
    items = long.agg(F.countDistinct("item").alias("unique_items"))
    totals = sizes.agg(F.count("*").alias("records"), F.sum("n").alias("cells"), F.max("n").alias("max_length"))
    both = totals.crossJoin(items)  # one row each
    return both.select(
        "records",
        "unique_items",
        "cells",
        F.round(F.col("cells") / F.col("records"), 6).alias("avg_length"),
        "max_length",
        F.round(F.col("cells") / (F.col("records") * F.col("unique_items")), 6).alias("density"),
    )
