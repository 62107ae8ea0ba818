"""The facade: one call for every method."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from patterngrow.config import METHODS, MineConfig, MinSup
from patterngrow.operators import baselines
from patterngrow.operators.encode import to_transactions
from patterngrow.operators.recursive import RecursiveMiner
from patterngrow.operators.sharded import ShardedMiner
from patterngrow.operators.topk import aggregate_topk


def miner(method: str, cfg: MineConfig):
    """The object behind a method that keeps a run log."""
    if method == "sharded":
        return ShardedMiner(cfg)
    if method == "recursive":
        return RecursiveMiner(cfg)
    raise ValueError(f"{method} keeps no run log")


def mine(long: DataFrame, minsup: MinSup, method: str = "recursive", **options) -> DataFrame:
    """All frequent patterns of a TXN_LONG table (pattern, n_items, support,
    support_frac, items), or with ``k`` the best k per item (item, rnk, pattern,
    n_items, support). Options are those of MineConfig.
    """
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    cfg = MineConfig(minsup, **({"log": "none"} | options))  # only the patterns are seen
    if method in ("sharded", "recursive"):
        run = miner(method, cfg)
        return run.topk(long) if cfg.k is not None else run.patterns(long)
    if method == "sequential":
        found, index = baselines.sequential(long, cfg)
        return aggregate_topk(found, cfg.k, cfg.scope, index.df) if cfg.k is not None else found
    found = {
        "apriori": lambda: baselines.apriori(long, minsup, cfg.max_len),
        "eclat": lambda: baselines.eclat(long, minsup, cfg.max_len),
        "enumerate": lambda: baselines.enumerate_all(long, minsup),
        "builtin": lambda: baselines.ml_fpgrowth(long, minsup),
    }[method]()
    if cfg.k is None:
        return found
    from patterngrow.operators.freq import build_frequency_index

    return aggregate_topk(found, cfg.k, cfg.scope, build_frequency_index(long, minsup).df)


def mine_sql(spark: SparkSession, sql: str, minsup: MinSup, view: str | None = None, method: str = "recursive", **options) -> DataFrame:
    """Mine the (tid, item) rows of a SQL text; publish the patterns as ``view``."""
    rows = spark.sql(sql)
    out = mine(to_transactions(rows, rows.columns[0], rows.columns[1]), minsup, method, **options)
    if view:
        out.createOrReplaceTempView(view)
    return out
