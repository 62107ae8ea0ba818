"""Sharded growth, the compared system: one serial growth per shard."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from patterngrow.config import MineConfig
from patterngrow.sources.tables import shared_path, stored

from .encode import Bitsets, counted_paths
from .freq import FrequencyIndex, assign_groups, build_frequency_index, index_of_bits
from .kernel import MINED, TreeWorker, mine_groups, unheld
from .shards import build_shards, choose_groups
from .topk import aggregate_topk, publish

TASKLOG = "gen int, gid int, key array<int>, patterns bigint, calls bigint, seconds double, rows bigint"


def places_of(cfg: MineConfig, index: FrequencyIndex) -> np.ndarray | None:
    places = index.places() if cfg.k is None else None
    return None if places is None else np.array(places, np.int64)


def worker_of(cfg: MineConfig, index: FrequencyIndex, budget: int | None = None, heavy=None, names: bool = False, count_only: bool = False) -> TreeWorker:
    places = places_of(cfg, index)
    options = {"places": places, "packed": "bytes" if places is not None else False, "count_only": count_only, "log": cfg.log}
    return TreeWorker(index.min_count, index.owner(), cfg.k, cfg.scope, cfg.max_len, index.labels, cfg.heap_prune, budget, cfg.prune, cfg.local_filter, heavy, names, cfg.keying == "pair", **options)


def task_count(spark) -> int:
    """Growth is work for the processor on little data, so the number of tasks follows the processors."""
    return max(4 * spark.sparkContext.defaultParallelism, int(spark.conf.get("spark.sql.shuffle.partitions")))


def mine_groups_of(base: DataFrame, index: FrequencyIndex, worker: TreeWorker, top: bool = False) -> DataFrame:
    """Tagged rows (MINED) of all trees of ``base`` (gid, owner, key, path, w); each tree in one task.

    Shards (``top``) are dealt out by number, the last ones, which have the
    longest paths, first; later trees by name.
    """
    tasks = task_count(base.sparkSession)
    rows = base.select("gid", "owner", "key", "path", "w")
    if top:
        dealt = rows.repartitionById(min(tasks, index.q), F.pmod(F.lit(index.q - 1) - F.col("gid"), F.lit(min(tasks, index.q))))
    else:
        dealt = rows.repartition(tasks, "gid", "owner", "key")
    return dealt.sortWithinPartitions("gid", "owner", "key").mapInArrow(mine_groups(worker), MINED)


def patterns_of(mined: DataFrame, cfg: MineConfig, index: FrequencyIndex) -> DataFrame:
    """(pattern or bits, support)."""
    named = mined.where("kind = 'p'")
    if places_of(cfg, index) is None:
        return named.select("pattern", "support")
    return named.select("held").mapInArrow(unheld, "bits bigint, support bigint")


def spelled_out(patterns: DataFrame, index: FrequencyIndex) -> DataFrame:
    """(pattern ranks, support) of patterns in either form."""
    if "bits" not in patterns.columns:
        return patterns
    if not (places := index.places()):  # no items
        return patterns.select(F.array().cast("array<int>").alias("pattern"), "support")
    held = F.filter(F.sequence(F.lit(0), F.lit(index.n_items - 1)), lambda r: F.getbit("bits", F.element_at(F.lit(places), r + 1)) == 1)
    return patterns.select(held.alias("pattern"), "support")


def task_log(mined: DataFrame, gen: int = 0) -> DataFrame:
    return mined.where("kind = 'l'").select(F.lit(gen).alias("gen"), "gid", "key", F.col("support").alias("patterns"), "calls", "seconds", "rows")


class Prepared:
    """Steps 1 and 2 up to the shards, which are written once."""

    def __init__(self, long: DataFrame | Bitsets, cfg: MineConfig):
        self.cfg = cfg
        if isinstance(long, Bitsets):
            self.spark = long.df.sparkSession
            index = index_of_bits(long.df, long.labels, cfg.minsup)
            encoded = long.paths(index)
        else:
            self.spark = long.sparkSession
            index = build_frequency_index(long, cfg.minsup, broadcast_items=cfg.broadcast_items)
            encoded = counted_paths(long, index)
        q = cfg.q or choose_groups(encoded, index.n_items)
        self.index = assign_groups(index, q, cfg.groups)
        seen = Observation()
        made = build_shards(encoded, self.index).observe(seen, F.coalesce(F.sum(F.size("path").cast("long")), F.lit(0)).alias("cells"))
        self.shards = stored(made, shared_path(self.spark, "shards"))
        self.cells: int = seen.get["cells"] if self.index.n_items else 0

    def base(self) -> DataFrame:
        return self.shards.select("gid", F.lit(None).cast("int").alias("owner"), F.array().cast("array<int>").alias("key"), "path", "w")


class ShardedMiner:
    """``patterns`` and ``topk`` of a long transaction table; ``tasklog`` afterwards."""

    def __init__(self, cfg: MineConfig):
        self.cfg = cfg
        self.index: FrequencyIndex | None = None
        self.tasklog: DataFrame | None = None

    def raw(self, long: DataFrame) -> DataFrame:
        return spelled_out(self.found(long), self.index)

    def found(self, long: DataFrame) -> DataFrame:
        made = Prepared(long, self.cfg)
        self.index = made.index
        mined = stored(mine_groups_of(made.base(), made.index, worker_of(self.cfg, made.index), top=True), shared_path(made.spark, "mined"))
        self.tasklog = task_log(mined)
        return patterns_of(mined, self.cfg, made.index)

    def patterns(self, long: DataFrame) -> DataFrame:
        return publish(self.found(long), self.index)

    def topk(self, long: DataFrame) -> DataFrame:
        # the local heaps of all shards together hold every item's global best
        return aggregate_topk(publish(self.found(long), self.index, self.cfg.scope == "rarest"), self.cfg.k, self.cfg.scope)
