"""Cost and accuracy measures over run logs and results."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def bench(run: Callable[[], object], reps: int = 5, warm_up: bool = True, enough: float = float("inf")) -> dict:
    """Mean and standard deviation of the wall time of ``run`` over ``reps`` runs, and its last value.

    Runs that take ``enough`` seconds together are not repeated.
    """
    if warm_up:
        run()
    seconds: list[float] = []
    while len(seconds) < reps and (not seconds or sum(seconds) < enough):
        began = time.perf_counter()
        value = run()
        seconds.append(time.perf_counter() - began)
    mean = sum(seconds) / len(seconds)
    return {"mean": mean, "stdev": (sum((s - mean) ** 2 for s in seconds) / len(seconds)) ** 0.5, "runs": seconds, "value": value}


def speedup(times: DataFrame, base: str = "sharded", new: str = "recursive") -> DataFrame:
    """(enc, minsup, reduction, ratio) of rows (enc, minsup, method, seconds)."""
    a = times.where(F.col("method") == base).select("enc", "minsup", F.col("seconds").alias("base"))
    b = times.where(F.col("method") == new).select("enc", "minsup", F.col("seconds").alias("new"))
    both = a.join(b, ["enc", "minsup"])
    return both.select("enc", "minsup", F.round(1 - F.col("new") / F.col("base"), 6).alias("reduction"), F.round(F.col("base") / F.col("new"), 6).alias("ratio"))


def child_jobs(genlog: DataFrame) -> DataFrame:
    """Child jobs of a system in which tasks start jobs, by the generation they run in."""
    return genlog.where("child_jobs > 0").select((F.col("gen") + 1).alias("gen"), "child_jobs", "child_rows")


def box_stats(tasklog: DataFrame, value: str = "seconds", by: list[str] | None = None) -> DataFrame:
    """Five numbers, whiskers at 1.5 interquartile ranges, and outliers, per group."""
    by = by or []
    quarters = tasklog.groupBy(*by).agg(F.percentile(value, F.array(F.lit(0.25), F.lit(0.5), F.lit(0.75))).alias("q"))
    quarters = quarters.select(*by, F.col("q")[0].alias("q1"), F.col("q")[1].alias("median"), F.col("q")[2].alias("q3"))
    joined = tasklog.join(quarters, by) if by else tasklog.crossJoin(quarters)  # one row
    spread = 1.5 * (F.col("q3") - F.col("q1"))
    inside = (F.col(value) >= F.col("q1") - spread) & (F.col(value) <= F.col("q3") + spread)
    return joined.groupBy(*by, "q1", "median", "q3").agg(
        F.min(value).alias("min"),
        F.max(value).alias("max"),
        F.min(F.when(inside, F.col(value))).alias("whisker_low"),
        F.max(F.when(inside, F.col(value))).alias("whisker_high"),
        F.count(F.when(~inside, 1)).alias("outliers"),
        F.count("*").alias("n"),
    )


def straggler(tasklog: DataFrame, value: str = "seconds", by: list[str] | None = None) -> DataFrame:
    """Largest over median: what one more machine cannot shorten."""
    out = tasklog.groupBy(*(by or [])).agg(F.max(value).alias("longest"), F.percentile(value, F.lit(0.5)).alias("median"), F.sum(value).alias("total"), F.count("*").alias("tasks"))
    return out.withColumn("straggler_ratio", F.round(F.col("longest") / F.col("median"), 6))


def compare(a: DataFrame, b: DataFrame) -> DataFrame:
    """One row: patterns that are missing in b, extra in b, or have another support."""
    x, y = a.select("pattern", F.col("support").alias("sa")), b.select("pattern", F.col("support").alias("sb"))
    both = x.join(y, "pattern", "full")
    return both.agg(
        F.count(F.when(F.col("sb").isNull(), 1)).alias("missing"),
        F.count(F.when(F.col("sa").isNull(), 1)).alias("extra"),
        F.count(F.when(F.col("sa") != F.col("sb"), 1)).alias("wrong_support"),
        F.count(F.when(F.col("sa") == F.col("sb"), 1)).alias("equal"),
    )


def times_table(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    """(enc, minsup, method, seconds, patterns) of measured runs."""
    return spark.createDataFrame(rows, "enc string, minsup int, method string, seconds double, patterns long")
