"""Mixing sources to target weights by Pareto order sampling, in DataFrame code.

Each source gets a target number of words by weight; no target exceeds
``most_copies`` times the source. A document of a source whose target is r times
its size first gets floor(r) whole copies for certain. The fraction p of r that
is left is the inclusion probability of one more copy: documents are ranked by
the odds of a random number over the odds of p, and the lowest ranks are taken
until the words of the source come nearest to its target. The random number is a
hash of the seed and the id, so reruns agree.

Documents may have inclusion weights of their own: then p is in proportion to
the weight, below 1, and documents of more weight are drawn more often.

Ranks are never sorted as one group: they are counted in ``bins`` per source,
whole bins are taken below the cut, and only the rows of the bin at the cut are
sorted, which gives the last place that is taken. With it every row is decided
on its own, so the texts are read twice and never shuffled. A source with a
third of all rows costs one window over a 1/bins share.

Odd input: null texts have size 0 and are never taken; a null source is a source
of its own, last in order; rows without an id draw by their text; the order is
rank, id, size, hash of the text, so only rows that are equal in all of them
share a place, and these are taken or left together; an empty table gives an
empty result; other columns are carried by ``mixed_documents``.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import scratch, stored

# The weights that repeat over the sources in order.
WEIGHTS = (5, 2, 1)
WORD = r"[^\x20\x09-\x0D]+"


def size_of(text: Column) -> Column:
    """Number of words; a word is a run of bytes that are no ASCII white space."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("long")


def targets(sizes: DataFrame, weights=WEIGHTS, share: float = 1.5, most_copies: int = 2) -> DataFrame:
    """source, source_size, target: one row per source.

    A source is full at ``most_copies`` times its size. In order of the level at
    which they fill up, the sources before the level hold their caps and the
    others share the rest by weight; the first source that is not full at that
    level fixes it.
    """
    by_name = Window.orderBy(F.col("source").asc_nulls_last())
    cycle = F.array(*[F.lit(float(w)) for w in weights])
    placed = sizes.withColumn("weight", F.element_at(cycle, ((F.row_number().over(by_name) - 1) % len(weights) + 1).cast("int")))
    everything = Window.partitionBy(F.lit(0))
    order = Window.partitionBy(F.lit(0)).orderBy(F.col("cap") / F.col("weight"), F.col("source").asc_nulls_last())
    before = order.rowsBetween(Window.unboundedPreceding, -1)
    level = (
        placed.withColumn("cap", F.lit(float(most_copies)) * F.col("source_size"))
        .withColumn("total", F.sum("source_size").over(everything) * F.lit(float(share)))
        .withColumn("level", (F.col("total") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))) / (F.sum("weight").over(everything) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))))
        .withColumn("met", F.min(F.when(F.col("cap") / F.col("weight") >= F.col("level"), F.struct(F.col("cap") / F.col("weight"), F.col("level")))).over(everything))
    )
    return level.select("source", "source_size", F.least("cap", F.coalesce(F.col("met.level") * F.col("weight"), F.col("cap"))).alias("target"))


def chance(doc_id: Column, text: Column, seed: int) -> Column:
    """A number in (0, 1) from 52 bits of the MD5 of seed and id, or text where there is no id."""
    named = F.coalesce(doc_id.cast("string"), F.concat(F.lit("null:"), F.md5(F.coalesce(text, F.lit("")))))
    return (F.conv(F.substring(F.md5(F.concat(F.lit(f"{seed}:"), named)), 1, 13), 16, 10).cast("long").cast("double") + F.lit(0.5)) / F.lit(4503599627370496.0)


class Draw:
    """The goals and the last places taken of all sources, from one pass over ``docs``.

    ``inclusion``: a positive weight of each document (a column of ``docs``);
    without it all documents of a source have the same chance.
    """

    def __init__(self, docs: DataFrame, seed: int = 17, bins: int = 4096, inclusion: Column | None = None, broadcast_sources: int = 100_000, **share):
        self.spark, self.seed, self.bins, self.inclusion = docs.sparkSession, seed, bins, inclusion
        self.path = scratch(self.spark, "mix-sizes")
        self.sizes = stored(docs.select(*self.measures(docs)), self.path)
        by_source = self.sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.sum(F.col("factor") * F.col("size")).alias("weighted"))
        few = by_source.limit(broadcast_sources + 1).count() <= broadcast_sources
        self.sent = F.broadcast if few else lambda df: df  # of more sources the goals are joined by shuffle
        goal = targets(by_source.select("source", "source_size"), **share).join(by_source.select(F.col("source").alias("same"), "weighted"), F.col("source").eqNullSafe(F.col("same"))).drop("same")
        goal = goal.withColumn("ratio", F.when(F.col("source_size") > 0, F.col("target") / F.col("source_size")).otherwise(F.lit(0.0)))
        goal = (
            goal.withColumn("whole", F.floor("ratio").cast("long"))
            .withColumn("part", F.col("ratio") - F.col("whole"))
            .withColumn("wanted", F.col("target") - F.col("whole") * F.col("source_size"))
            .withColumnRenamed("source", "goal_source")
        )
        self.goal_path = scratch(self.spark, "mix-goals")
        self.goal = stored(goal, self.goal_path)
        self.cut_path = scratch(self.spark, "mix-cuts")
        self.cut = stored(self._cuts(), self.cut_path)

    def measures(self, docs: DataFrame) -> list[Column]:
        """What decides about a document: id, source, size, hash of the text, random number, weight."""
        text, factor = docs["text"], F.lit(1.0) if self.inclusion is None else self.inclusion
        return [docs["doc_id"], docs["source"], size_of(text).alias("size"), F.xxhash64(F.coalesce(text, F.lit(""))).alias("tie"), chance(docs["doc_id"], text, self.seed).alias("u"), factor.cast("double").alias("factor")]

    def ranked(self, rows: DataFrame) -> DataFrame:
        """``rows`` (measures and more) with the goal of the source, the place in the order and its bin."""
        u, p = F.col("u"), F.col("part")
        if self.inclusion is not None:
            p = F.least(F.lit(1 - 1e-9), F.col("wanted") * F.col("factor") / F.col("weighted"))
        odds = (u / (1 - u)) / (p / (1 - p))
        # with equal chances the random number orders as the ranks do and fills the bins evenly
        spread = u if self.inclusion is None else odds / (1 + odds)
        joined = rows.join(self.sent(self.goal), F.col("source").eqNullSafe(F.col("goal_source"))).drop("goal_source")
        drawn = (F.col("part") > 0) & (F.col("wanted") > 0)
        place = F.struct(odds.alias("rank"), F.col("doc_id").alias("id"), F.col("size").alias("words"), F.col("tie").alias("hash"))
        return joined.withColumn("place", F.when(drawn, place)).withColumn("bin", F.when(drawn, F.floor(spread * F.lit(float(self.bins))).cast("long")))

    def _cuts(self) -> DataFrame:
        """cut_source, cut_bin, last: the bin in which the wanted words are reached and the last place taken in it."""
        ranked = self.ranked(self.sizes).where("bin is not null")
        per_bin = ranked.groupBy("source", "bin", "wanted").agg(F.sum("size").alias("bin_size"))
        up_to = Window.partitionBy("source").orderBy("bin")
        upto = per_bin.withColumn("upto", F.sum("bin_size").over(up_to)).withColumn("before", F.col("upto") - F.col("bin_size"))
        at_cut = upto.where("upto >= wanted").groupBy("source").agg(F.min("bin").alias("cut_bin"), F.min("before").alias("cut_before"))
        at_cut = at_cut.withColumnRenamed("source", "cut_source")
        inside = Window.partitionBy("source", "bin").orderBy("place").rowsBetween(Window.unboundedPreceding, Window.currentRow)
        rows = ranked.join(self.sent(at_cut), F.col("source").eqNullSafe(F.col("cut_source")) & (F.col("bin") == F.col("cut_bin")))
        taken = rows.withColumn("reached", F.col("cut_before") + F.sum("size").over(inside))
        # taken when the source ends nearer to its target with this document than without it
        nearer = F.col("reached") - F.col("size") / F.lit(2.0) <= F.col("wanted")
        return taken.groupBy("cut_source", "cut_bin").agg(F.max(F.when(nearer, F.col("place"))).alias("last"))

    def decided(self, rows: DataFrame) -> DataFrame:
        """``rows`` with source_size, target, copies and taken; each row on its own."""
        placed = self.ranked(rows).join(self.sent(self.cut), F.col("source").eqNullSafe(F.col("cut_source")), "left").drop("cut_source")
        here = F.col("bin") == F.col("cut_bin")
        more = F.when(F.col("bin").isNull(), F.lit(0)).when(F.col("cut_bin").isNull() | (F.col("bin") < F.col("cut_bin")), F.lit(1)).when(here & (F.col("place") <= F.col("last")), F.lit(1)).otherwise(F.lit(0))
        copies = F.when(F.col("size") > 0, F.col("whole") + more).otherwise(F.lit(0)).cast("long")
        return placed.withColumn("copies", copies).withColumn("taken", F.col("copies") * F.col("size")).drop("place", "bin", "cut_bin", "last", "whole", "part", "wanted", "ratio", "weighted", "tie", "u", "factor")


def mix(docs: DataFrame, seed: int = 17, bins: int = 4096, inclusion: Column | None = None, **share) -> DataFrame:
    """doc_id, source, size, source_size, target, copies, taken for every row of ``docs``."""
    drawn = Draw(docs, seed, bins, inclusion, **share)
    return drawn.decided(drawn.sizes)


def mixed_documents(docs: DataFrame, seed: int = 17, bins: int = 4096, inclusion: Column | None = None, **share) -> DataFrame:
    """The mix itself: every document repeated as often as it is taken, all columns kept."""
    drawn = Draw(docs, seed, bins, inclusion, **share)
    rows = docs.select(F.struct(*[docs[c] for c in docs.columns]).alias("whole_row"), *drawn.measures(docs))
    taken = drawn.decided(rows).where("copies > 0")
    return taken.withColumn("copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("copies")))).select("whole_row.*")
