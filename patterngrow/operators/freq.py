"""Step 1: support of items, their order, and their groups."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from patterngrow.config import MinSup

FREQ = "item string, rank int, support bigint, gid int"

#: Most items of which a set is kept as bits of a number.
MASK_ITEMS = 63


@dataclass
class FrequencyIndex:
    """Frequent items in order: more support first, then label.

    ``labels`` has the labels by rank, or is None if there are more than the
    broadcast bound; then joins shuffle and texts are made by a join.
    """

    df: DataFrame
    n_txn: int
    min_count: int
    n_items: int
    labels: list[str] | None
    q: int = 1
    policy: str = "round_robin"
    gids: list[int] | None = None

    def hinted(self) -> DataFrame:
        return F.broadcast(self.df) if self.labels is not None else self.df

    def gid_of(self, rank: Column) -> Column:
        """Group of a rank as an expression."""
        if self.policy == "round_robin":
            return (rank % self.q).cast("int")
        if self.policy == "contiguous":
            return F.floor(rank * self.q / max(self.n_items, 1)).cast("int")
        return F.element_at(F.array(*[F.lit(g) for g in self.gids]), rank + 1)

    def places(self) -> list[int] | None:
        """Rank -> place in the order of labels, if a set of items is one number with a bit for each."""
        if self.labels is None or self.n_items > MASK_ITEMS:
            return None
        at = {r: place for place, r in enumerate(sorted(range(self.n_items), key=lambda r: self.labels[r].encode()))}
        return [at[r] for r in range(self.n_items)]

    def owner(self):
        """The same as a function of an int, for kernels."""
        q, n, policy, gids = self.q, max(self.n_items, 1), self.policy, self.gids
        if policy == "round_robin":
            return lambda r: r % q
        if policy == "contiguous":
            return lambda r: r * q // n
        return lambda r: gids[r]


def count_transactions(long: DataFrame) -> int:
    return long.agg(F.countDistinct("tid")).first()[0]


def build_frequency_index(long: DataFrame, minsup: MinSup, n_txn: int | None = None, broadcast_items: int = 100_000) -> FrequencyIndex:
    """Count items in parallel, keep the frequent ones, rank them.

    Up to ``broadcast_items`` are ranked on the driver, which has to broadcast
    them anyway. More are range-sorted and numbered by the offset of their part.
    """
    spark = long.sparkSession
    n_txn = count_transactions(long) if n_txn is None else n_txn
    least = minsup.resolve(n_txn)
    counted = long.groupBy("item").agg(F.count("*").alias("support")).where(F.col("support") >= least)
    rows = counted.limit(broadcast_items + 1).collect()
    if len(rows) <= broadcast_items:
        rows = sorted(((r["item"], r["support"]) for r in rows), key=lambda r: (-r[1], r[0].encode()))
        df = spark.createDataFrame([(i, k, s, 0) for k, (i, s) in enumerate(rows)], FREQ)
        return FrequencyIndex(df, n_txn, least, len(rows), [i for i, _ in rows])
    from patterngrow.sources.tables import shared_path, stored

    ordered = counted.repartitionByRange(F.col("support").desc(), F.col("item")).sortWithinPartitions(F.col("support").desc(), F.col("item"))
    placed = stored(ordered.withColumn("at", F.monotonically_increasing_id()), shared_path(spark, "frequency"))
    part = F.shiftright("at", 33)
    sizes = placed.groupBy(part.alias("part")).count().orderBy("part").collect()  # a row per part
    offsets, total = {}, 0
    for r in sizes:
        offsets[r["part"]] = total
        total += r["count"]
    starts = F.broadcast(spark.createDataFrame(list(offsets.items()), "part long, start long"))
    ranked = placed.withColumn("part", part).join(starts, "part").select("item", (F.col("start") + F.col("at").bitwiseAND((1 << 33) - 1)).cast("int").alias("rank"), "support", F.lit(0).alias("gid"))
    return FrequencyIndex(ranked, n_txn, least, total, None)


def index_of_bits(df: DataFrame, labels: list[str], minsup: MinSup) -> FrequencyIndex:
    """``build_frequency_index`` of transactions (bits, w) over few labels, in one pass."""
    w = lambda test: F.coalesce(F.sum(F.when(test, F.col("w"))), F.lit(0))
    n_txn, *counts = df.agg(w(F.col("bits") != 0), *[w(F.getbit("bits", F.lit(i)) == 1) for i in range(len(labels))]).first()
    least = minsup.resolve(n_txn)
    rows = sorted(((i, s) for i, s in zip(labels, counts) if s >= least), key=lambda r: (-r[1], r[0].encode()))
    held = [F.struct(F.lit(i).alias("item"), F.lit(k).alias("rank"), F.lit(s).cast("long").alias("support"), F.lit(0).alias("gid")) for k, (i, s) in enumerate(rows)]
    made = df.sparkSession.range(1).select(F.inline(F.array(*held))) if rows else df.sparkSession.createDataFrame([], FREQ)
    return FrequencyIndex(made, n_txn, least, len(rows), [i for i, _ in rows])


def assign_groups(index: FrequencyIndex, q: int, policy: str = "round_robin") -> FrequencyIndex:
    """Divide the items into ``q`` groups.

    'round_robin' deals ranks out, 'contiguous' cuts them into runs, 'balanced'
    gives each rank, rarest first, to the group with the least estimated load
    (support times the number of more frequent items).
    """
    if q < 1:
        raise ValueError("q is at least 1")
    if policy not in ("round_robin", "contiguous", "balanced"):
        raise ValueError("unknown grouping policy")
    gids = None
    if policy == "balanced":
        if index.labels is None:
            raise ValueError("balanced groups need an index within the broadcast bound")
        import heapq

        supports = [r["support"] for r in index.df.orderBy("rank").collect()]
        heap, gids = [(0, g) for g in range(q)], [0] * len(supports)
        for r in reversed(range(len(supports))):
            load, g = heapq.heappop(heap)
            gids[r] = g
            heapq.heappush(heap, (load + supports[r] * (r + 1), g))
    made = FrequencyIndex(index.df, index.n_txn, index.min_count, index.n_items, index.labels, q, policy, gids)
    made.df = index.df.withColumn("gid", made.gid_of(F.col("rank")) if index.n_items else F.lit(0))
    return made


def sketch_candidates(long: DataFrame, min_count: int, cells: int = 1 << 16, rows: int = 3) -> DataFrame:
    """Items that may be frequent, by a count-min table of fixed size.

    Each item adds to one cell per row of the table; its smallest cell never
    counts too little, so no frequent item is lost, and the exact count then
    sees the candidates only. The table is a DataFrame of cells * rows rows.
    """
    cell = lambda r: F.pmod(F.xxhash64(F.lit(r), F.col("item")), F.lit(cells))
    places = F.explode(F.array(*[F.struct(F.lit(r).alias("row"), cell(r).alias("cell")) for r in range(rows)]))
    table = long.select(places.alias("p")).groupBy("p.row", "p.cell").agg(F.count("*").alias("n")).where(F.col("n") >= min_count)
    items = long.select("item").distinct().select("item", places.alias("p")).select("item", "p.row", "p.cell")
    return items.join(F.broadcast(table), ["row", "cell"]).groupBy("item").agg(F.count("*").alias("rows")).where(F.col("rows") == rows).select("item")
