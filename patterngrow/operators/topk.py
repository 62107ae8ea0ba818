"""Step 3: the best patterns of every item over all shards."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from patterngrow.functions.paths import escaped

from .freq import FrequencyIndex


def publish(patterns: DataFrame, index: FrequencyIndex, rarest: bool = False) -> DataFrame:
    """(pattern text, n_items, support, support_frac, items) from (pattern ranks, support).

    Labels come as one broadcast row while the index is within its bound, else
    by a join on rank. With ``rarest`` also the label of the largest rank.
    Patterns in bits get the texts of runs of labels, looked up by their bits.
    """
    spark = patterns.sparkSession
    if "bits" in patterns.columns:
        return _from_bits(patterns, sorted(index.labels, key=str.encode), index.n_txn)
    if index.labels is not None:
        held = spark.createDataFrame([(index.labels,)], "labels array<string>")
        named = patterns.crossJoin(F.broadcast(held))  # one row
        items = F.array_sort(F.transform("pattern", lambda r: F.element_at(F.col("labels"), r + 1)))
        named = named.select(items.alias("items"), "support", F.element_at("labels", F.array_max("pattern") + 1).alias("rarest"))
    else:
        numbered = patterns.select("pattern", "support", F.explode("pattern").alias("rank"))
        named = numbered.join(index.df.select("rank", "item"), "rank").groupBy("pattern", "support").agg(F.array_sort(F.collect_list("item")).alias("items"), F.max_by("item", "rank").alias("rarest")).drop("pattern")
    plain = index.labels is not None and not any(c in label for label in index.labels for c in "|\\")
    return named.select(
        F.array_join("items" if plain else F.transform("items", escaped), "|").alias("pattern"),
        F.size("items").alias("n_items"),
        "support",
        F.round(F.col("support") / max(index.n_txn, 1), 6).alias("support_frac"),
        "items",
        *(["rarest"] if rarest else []),
    )


#: Labels whose joined texts are in one array, of 2**RUN texts.
RUN = 9


def _from_bits(patterns: DataFrame, labels: list[str], n_txn: int) -> DataFrame:
    """``publish`` of (bits, support): a bit for each of ``labels``, which are in order."""
    gap = next(c for c in map(chr, range(1, 0x110000)) if not any(c in label for label in labels) and not c.isprintable())
    bits, parts = F.col("bits"), []
    for low in range(0, len(labels), RUN):
        texts = [""]
        for label in labels[low : low + RUN]:
            text = label.replace("\\", "\\\\").replace("|", "\\|")
            texts += [f"{t}|{text}" if t else text for t in texts]
        held = F.split(F.lit(gap.join(texts)), re.escape(gap), -1)  # constant: made once
        at = F.shiftrightunsigned(bits, low).bitwiseAND((1 << RUN) - 1).cast("int")
        parts.append(F.when(at > 0, F.element_at(held, at + 1)))
    return patterns.select(
        F.concat_ws("|", *parts).alias("pattern"),
        F.bit_count(bits).alias("n_items"),
        "support",
        F.round(F.col("support") / max(n_txn, 1), 6).alias("support_frac"),
        F.filter(F.array(*map(F.lit, labels)).cast("array<string>"), lambda _, i: F.getbit(bits, i) == 1).alias("items"),
    )


def aggregate_topk(published: DataFrame, k: int, scope: str = "containing", rarest: DataFrame | None = None) -> DataFrame:
    """TOPK (item, rnk, pattern, n_items, support).

    Order: support, then fewer items, then text. With 'rarest' only a pattern's
    rarest item counts it: the column that ``publish`` gives, or by a join with
    ``rarest`` (item, rank). The row_number limit is pushed below the shuffle by
    Spark.
    """
    if scope == "rarest" and "rarest" in published.columns:
        rows = published.select("pattern", "n_items", "support", F.col("rarest").alias("item"))
    else:
        rows = published.select("pattern", "n_items", "support", F.explode("items").alias("item"))
    if scope == "rarest" and "rarest" not in published.columns:
        ranked = rows.join(rarest.select("item", "rank"), "item")
        rows = ranked.groupBy("pattern", "n_items", "support").agg(F.max_by("item", "rank").alias("item"))
    best = Window.partitionBy("item").orderBy(F.col("support").desc(), "n_items", "pattern")
    return rows.withColumn("rnk", F.row_number().over(best)).where(F.col("rnk") <= k).select("item", "rnk", "pattern", "n_items", "support")
