"""Load prediction: tree statistics, the heavy test, its threshold, gain curves."""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from patterngrow.functions.paths import path_prefixes

from .shards import header

Keys = tuple[str, ...]


def tree_stats(base: DataFrame, min_count: int, keys: Keys = ("gid",), nodes: bool = True) -> DataFrame:
    """Per tree: depth, header_size, the same over its frequent items
    (depth_kept, header_kept), cells, weight and, with ``nodes``, the number of
    distinct prefixes and the longest prefix that reaches ``min_count``.

    The kept statistics predict load at the top, where the unfiltered ones only
    tell which rank a shard has; the loop skips the costlier two.
    """
    keys = list(keys)
    head = header(base, tuple(keys))
    frequent = F.col("support") >= min_count
    heads = head.groupBy(*keys).agg(F.count("*").cast("int").alias("header_size"), F.count(F.when(frequent, 1)).cast("int").alias("header_kept"), F.coalesce(F.collect_set(F.when(frequent, F.col("rank"))), F.array().cast("array<int>")).alias("kept"))
    sized = base.join(heads.select(*keys, "kept"), keys)
    lengths = sized.groupBy(*keys).agg(
        F.max(F.size("path")).alias("depth"),
        F.max(F.size(F.array_intersect("path", "kept"))).alias("depth_kept"),
        F.sum(F.size("path")).cast("long").alias("cells"),
        F.sum("w").alias("weight"),
    )
    stats = lengths.join(heads.drop("kept"), keys)
    if nodes:
        prefixes = base.select(*keys, F.explode(path_prefixes(F.col("path"))).alias("prefix"), "w").groupBy(*keys, "prefix").agg(F.sum("w").alias("count"))
        counted = prefixes.groupBy(*keys).agg(F.count("*").alias("nodes"), F.coalesce(F.max(F.when(F.col("count") >= min_count, F.size("prefix"))), F.lit(0)).alias("path_depth"))
        stats = stats.join(counted, keys)
    return stats


def is_heavy(rule: str, delta: int, top: bool, max_cells: int | None = None) -> Column:
    """Heavy test on statistics. 'depth_then_either': depth at the top, depth or header below."""
    depth, head = F.col("depth_kept") >= delta, F.col("header_kept") >= delta
    if rule == "depth" or (rule == "depth_then_either" and top):
        test = depth
    elif rule == "header":
        test = head
    elif rule == "estimate":
        # expected growth calls rise with depth and with the mean length of a path
        test = F.col("depth_kept") * F.log2(F.col("cells") + 1) >= delta * F.log2(F.lit(2.0) + delta)
    else:
        test = depth | head
    return test if max_cells is None else test | (F.col("cells") >= max_cells)


def heavy_test(rule: str, delta: int, max_cells: int | None = None):
    """The heavy test as a function of (is top, depth, header size, cells), for kernels; the last three may be arrays.

    ``by_header``: below the top only header size and cells matter, as a tree is no deeper than its header is long.
    """

    def test(top: bool, depth, header, cells):
        large = False if max_cells is None else cells >= max_cells
        if rule == "depth" or (rule == "depth_then_either" and top):
            return large | (depth >= delta)
        if rule == "header":
            return large | (header >= delta)
        if rule == "estimate":
            return large | (depth * np.log2(cells + 1) >= delta * math.log2(2.0 + delta))
        return large | (depth >= delta) | (header >= delta)

    test.by_header = rule not in ("depth", "estimate")
    return test


def choose_delta(stats: DataFrame, how: str = "median", p: float = 0.5, column: str = "depth_kept", fixed: int | None = None) -> int:
    """Depth threshold: exact median or quantile of the top trees, or a fixed number."""
    if how == "fixed":
        return int(fixed)
    got = stats.agg(F.percentile(column, F.lit(0.5 if how == "median" else p)).alias("d")).first()["d"]
    return max(1, int(got or 1))


def depth_summary(stats: DataFrame, column: str = "depth") -> DataFrame:
    return stats.agg(
        F.min(column).alias("min_depth"),
        F.round(F.avg(column), 6).alias("mean_depth"),
        F.percentile(column, F.lit(0.5)).alias("median_depth"),
        F.max(column).alias("max_depth"),
        F.count("*").alias("trees"),
    )


def gain_curve(costs: DataFrame, score: str, cost: str = "cost", tie: str = "gid", points: int = 10) -> DataFrame:
    """(decile, n_trees, share): part of the total cost in the best-scored trees.

    One row per tree, so the ordered window sees trees, not data.
    """
    everything = Window.partitionBy(F.lit(0))
    order = everything.orderBy(F.col(score).desc(), F.col(tie))
    run = costs.select(
        F.row_number().over(order).alias("k"),
        F.sum(cost).over(order.rowsBetween(Window.unboundedPreceding, 0)).alias("upto"),
        F.sum(cost).over(everything).alias("total"),
        F.count("*").over(everything).alias("n"),
    )
    deciles = run.select("*", F.explode(F.sequence(F.lit(1), F.lit(points))).alias("decile"))
    hit = deciles.where(F.col("k") == F.ceil(F.col("n") * F.col("decile") / points))
    return hit.select("decile", F.col("k").alias("n_trees"), F.round(F.col("upto") / F.col("total"), 6).alias("share"))


def gain_gaps(curves: DataFrame) -> DataFrame:
    """(predictor, gap): mean distance of each gain curve (predictor, decile, share) below the one named 'ideal'."""
    best = curves.where("predictor = 'ideal'").select("decile", F.col("share").alias("best"))
    return curves.join(best, "decile").groupBy("predictor").agg(F.avg(F.col("best") - F.col("share")).alias("gap"))


def rank_correlations(costs: DataFrame, cost: str, predictors) -> DataFrame:
    """(predictor, correlation) of the ranks of each predictor with those of the cost; one row per tree is ranked."""
    place = lambda c: F.rank().over(Window.partitionBy(F.lit(0)).orderBy(c))
    ranked = costs.select(place(cost).alias("cost_rank"), *[place(p).alias(p) for p in predictors])
    one = ranked.agg(*[F.round(F.corr("cost_rank", p), 4).alias(p) for p in predictors])
    return one.select(F.explode(F.array(*[F.struct(F.lit(p).alias("predictor"), F.col(p).alias("correlation")) for p in predictors])).alias("r")).select("r.*")
