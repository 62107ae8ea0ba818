"""Column functions over paths (arrays of ranks) and patterns, and their SQL names."""

from __future__ import annotations

from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F


def contains_all(path, key) -> Column:
    """Every item of ``key`` is in ``path``."""
    return F.size(F.array_except(key, path)) == 0


def is_subset(a, b) -> Column:
    return contains_all(b, a)


def cut_before(path, item) -> Column:
    """The part of the path before ``item``; the whole path if it is absent."""
    at = F.array_position(path, item)
    return F.when(at > 0, F.slice(path, 1, (at - 1).cast("int"))).otherwise(path)


def path_prefixes(path) -> Column:
    """All non-empty prefixes of a path; empty for an empty path."""
    lengths = F.when(F.size(path) > 0, F.sequence(F.lit(1), F.size(path))).otherwise(F.array().cast("array<int>"))
    return F.transform(lengths, lambda n: F.slice(path, 1, n))


def escaped(item) -> Column:
    """Labels inside a pattern text: a backslash before each bar and backslash."""
    return F.regexp_replace(item, r"([|\\])", r"\\$1")


def pattern_text(items) -> Column:
    """Labels in code point order, joined by bars."""
    return F.array_join(F.transform(F.array_sort(items), escaped), "|")


def support_frac(n, total) -> Column:
    return F.round(n / F.greatest(total, F.lit(1)), 6)


def pattern_bound(x) -> Column:
    """Largest number of patterns of an item set of length x."""
    return F.pow(F.lit(2.0), x) - 1


def register(spark: SparkSession) -> None:
    """SQL names for the functions that SQL can call, and the table function."""
    from patterngrow.functions.udtf import GrowPaths

    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION contains_all(path ARRAY<INT>, key ARRAY<INT>) RETURNS BOOLEAN RETURN size(array_except(key, path)) = 0")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pattern_text(items ARRAY<STRING>) RETURNS STRING RETURN array_join(transform(array_sort(items), x -> regexp_replace(x, '([|\\\\\\\\])', '\\\\\\\\$1')), '|')")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION pattern_bound(x INT) RETURNS DOUBLE RETURN pow(2.0D, x) - 1")
    spark.udtf.register("grow_paths", GrowPaths)
