"""Step 2, map side: group-dependent shards as weighted, truncated paths."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .freq import FrequencyIndex

SHARD = "gid int, path array<int>, w bigint"


def build_shards(encoded: DataFrame, index: FrequencyIndex) -> DataFrame:
    """SHARD: for each group of a path, the path up to the group's last item.

    What follows the last owned item cannot be in a pattern that the group
    counts. Equal paths of a group merge before they are shuffled.
    """
    gids = F.transform("path", index.gid_of)
    weight = F.col("w") if "w" in encoded.columns else F.lit(1).cast("long")
    dealt = encoded.select("path", gids.alias("gids"), weight.alias("w")).select("path", "gids", "w", F.explode(F.array_distinct("gids")).alias("gid"))
    last = F.size("gids") - F.array_position(F.reverse("gids"), F.col("gid")) + 1
    cut = dealt.select("gid", F.slice("path", 1, last.cast("int")).alias("path"), "w")
    return cut.groupBy("gid", "path").agg(F.sum("w").alias("w"))


def filter_local(base: DataFrame, min_count: int, keys: tuple[str, ...] = ("gid",)) -> DataFrame:
    """Paths without the items that are infrequent within their own tree."""
    kept = header(base, keys).where(F.col("support") >= min_count).groupBy(*keys).agg(F.collect_set("rank").alias("kept"))
    short = base.join(kept, list(keys)).select(*keys, F.array_intersect("path", "kept").alias("path"), "w").where(F.size("path") > 0)
    return short.groupBy(*keys, "path").agg(F.sum("w").alias("w"))


def header(base: DataFrame, keys: tuple[str, ...] = ("gid",)) -> DataFrame:
    """(keys, rank, support): the header tables of all trees at once."""
    return base.select(*keys, F.explode("path").alias("rank"), "w").groupBy(*keys, "rank").agg(F.sum("w").alias("support"))


def replication(encoded: DataFrame, index: FrequencyIndex) -> DataFrame:
    """One row: cells before and after routing to the groups of ``index``."""
    before = encoded.agg(F.sum(F.size("path")).alias("cells_in"))
    after = build_shards(encoded, index).agg(F.sum(F.size("path") * F.col("w")).alias("cells_out"), F.countDistinct("gid").alias("shards"))
    return before.crossJoin(after)  # one row each


def choose_groups(encoded: DataFrame, n_items: int, most_replication: float = 8.0, most: int = 1000) -> int:
    """The largest number of groups whose estimated replication stays below the limit."""
    lengths = encoded.groupBy(F.size("path").alias("length")).agg(F.count("*").alias("n"))
    rows = [(r["length"], r["n"]) for r in lengths.collect()]  # a row per length
    cells = sum(length * n for length, n in rows) or 1
    q = 1
    while 2 * q <= min(most, max(n_items, 1)) and sum(n * length * min(length, 2 * q) / 2 for length, n in rows) / cells <= most_replication:
        q *= 2
    return q
