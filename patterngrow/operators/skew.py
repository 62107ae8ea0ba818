"""Joins and counts whose keys are uneven."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def hot_keys(df: DataFrame, key: str, most: int) -> DataFrame:
    """Keys of more than ``most`` rows, counted before the shuffle by task; a key per row."""
    return df.groupBy(key).agg(F.count("*").alias("rows")).where(F.col("rows") > most).select(key, "rows")


def salted_join(large: DataFrame, small: DataFrame, key: str, most: int = 1_000_000) -> DataFrame:
    """Inner join on ``key`` in which no task gets more than about ``most`` rows of one key of ``large``.

    Rows of a hot key are dealt to as many salts as they need, and the rows of
    ``small`` with that key are repeated once for each salt; all other rows have
    one salt. Nothing is dropped or capped.
    """
    hot = hot_keys(large, key, most).select(F.col(key).alias("hot_key"), F.ceil(F.col("rows") / most).cast("int").alias("salts"))
    # few keys can have more than ``most`` rows each: the list is bounded by rows / most
    dealt = large.join(hot, F.col(key) == F.col("hot_key"), "left").withColumn("salt", F.when(F.col("salts").isNull(), F.lit(0)).otherwise(F.pmod(F.monotonically_increasing_id(), F.col("salts")).cast("int"))).drop("hot_key", "salts")
    copies = small.join(hot, F.col(key) == F.col("hot_key"), "left").withColumn("salt", F.explode(F.sequence(F.lit(0), F.coalesce("salts", F.lit(1)) - 1))).drop("hot_key", "salts")
    return dealt.join(copies, [key, "salt"]).drop("salt")


def salted_count(df: DataFrame, keys: list[str], salts: int = 32, alias: str = "n") -> DataFrame:
    """Rows of each key in two steps: by key and salt, then by key."""
    salt = F.pmod(F.monotonically_increasing_id(), F.lit(salts)).alias("salt")
    return df.groupBy(*keys, salt).agg(F.count("*").alias("part")).groupBy(*keys).agg(F.sum("part").alias(alias))
