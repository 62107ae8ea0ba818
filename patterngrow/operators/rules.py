"""Rules and condensed forms of published patterns (items, support)."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from patterngrow.functions.paths import pattern_text


def _without_one(patterns: DataFrame) -> DataFrame:
    """(items, support, dropped, rest) for each item of each pattern of two or more."""
    more = patterns.where(F.size("items") > 1).select("items", "support", F.explode("items").alias("dropped"))
    return more.withColumn("rest", F.array_except("items", F.array("dropped")))


def association_rules(patterns: DataFrame, n_txn: int, min_conf: float = 0.0) -> DataFrame:
    """Rules with one consequent: antecedent, consequent, support, confidence, lift."""
    parts = _without_one(patterns)
    left = patterns.select(F.col("items").alias("rest"), F.col("support").alias("left_support"))
    right = patterns.where(F.size("items") == 1).select(F.col("items")[0].alias("dropped"), F.col("support").alias("right_support"))
    joined = parts.join(left, "rest").join(right, "dropped")
    confidence = F.col("support") / F.col("left_support")
    rules = joined.select(
        pattern_text(F.col("rest")).alias("antecedent"),
        F.col("dropped").alias("consequent"),
        "support",
        F.round(confidence, 6).alias("confidence"),
        F.round(confidence * n_txn / F.col("right_support"), 6).alias("lift"),
    )
    return rules.where(F.col("confidence") >= min_conf)


def maximal(patterns: DataFrame) -> DataFrame:
    """Patterns without a frequent superset; one more item is enough to look at."""
    covered = _without_one(patterns).select(F.col("rest").alias("items")).distinct()
    return patterns.join(covered, "items", "left_anti")


def closed(patterns: DataFrame) -> DataFrame:
    """Patterns without a superset of equal support."""
    covered = _without_one(patterns).select(F.col("rest").alias("items"), "support").distinct()
    return patterns.join(covered, ["items", "support"], "left_anti")


def constrained(patterns: DataFrame, must: list[str] = (), must_not: list[str] = (), least: int = 1, most: int | None = None) -> DataFrame:
    """Patterns with all of ``must``, none of ``must_not``, and so many items."""
    out = patterns.where(F.size("items") >= least)
    for item in must:
        out = out.where(F.array_contains("items", item))
    if must_not:
        banned = F.array(*[F.lit(x) for x in must_not])
        out = out.where(~F.arrays_overlap("items", banned))
    return out if most is None else out.where(F.size("items") <= most)
