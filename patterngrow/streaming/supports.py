"""Supports and transactions over an event stream, each with its batch twin.

The functions take a DataFrame of events (event_id, ts, user_id, event_type) and
work on a stream and on a table alike; ``run_available`` drives a stream over all
files that are there and returns what it wrote.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patterngrow.config import MinSup
from patterngrow.sources.tables import shared_path

LATE = "10 minutes"


def _timed(events: DataFrame) -> DataFrame:
    """With a zoned event time, as watermarks need one."""
    return events.withColumn("ts", F.col("ts").cast("timestamp"))


def tumbling_support(events: DataFrame, width: str = "1 day", late: str = LATE) -> DataFrame:
    """Events of each type per window."""
    counted = _timed(events).withWatermark("ts", late).groupBy(F.window("ts", width), "event_type").agg(F.count("*").alias("support"))
    return counted.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "support")


def sliding_support(events: DataFrame, width: str = "6 hours", slide: str = "1 hour", late: str = LATE) -> DataFrame:
    counted = _timed(events).withWatermark("ts", late).groupBy(F.window("ts", width, slide), "event_type").agg(F.count("*").alias("support"))
    return counted.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "support")


def session_transactions(events: DataFrame, gap: str = "30 minutes", late: str = LATE) -> DataFrame:
    """One transaction per user session: the event types between gaps."""
    grouped = _timed(events).withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.array_join(F.array_sort(F.collect_set("event_type")), "|").alias("pattern"), F.count("*").alias("n_events"))
    return grouped.select(F.col("session_window.start").cast("timestamp_ntz").alias("start"), "user_id", "pattern", "n_events")


def deduplicated(events: DataFrame, late: str = LATE) -> DataFrame:
    """Each event id once within the watermark."""
    timed = _timed(events).withWatermark("ts", late)
    return timed.dropDuplicatesWithinWatermark(["event_id"]) if events.isStreaming else timed.dropDuplicates(["event_id"])


def with_dimension(events: DataFrame, users: DataFrame) -> DataFrame:
    """Stream-static join with a table of user_id and attributes."""
    return events.join(users, "user_id")


def threshold_crossings(events: DataFrame, least: int) -> DataFrame:
    """(event_type, support): one row when an item's running support reaches ``least``, which is its support then.

    The row does not depend on how the stream is cut into batches.
    """
    out, state = "event_type string, support long", "support long"

    def count(key: tuple, batches: Iterator[pd.DataFrame], held) -> Iterator[pd.DataFrame]:
        before = held.get[0] if held.exists else 0
        now = before + sum(len(b) for b in batches)
        held.update((now,))
        if before < least <= now:
            yield pd.DataFrame({"event_type": [key[0]], "support": [least]})

    return events.select("event_type").groupBy("event_type").applyInPandasWithState(count, out, state, "append", "NoTimeout")


class LateRows(RuntimeError):
    """A stream dropped rows that came after the watermark."""


def late_rows(query) -> int:
    """Rows that the stateful operators of a query dropped as late, over the batches it still reports."""
    return sum(op.numRowsDroppedByWatermark for p in query.recentProgress for op in p.stateOperators)


def run_available(stream: DataFrame, mode: str = "append", allow_late: bool = False) -> DataFrame:
    """Run a stream over what is there into Parquet and read it back.

    Rows dropped as late are an error unless ``allow_late``: the watermark has
    to span the disorder of the source.
    """
    spark = stream.sparkSession
    path = shared_path(spark, "stream")
    if mode == "append":
        query = stream.writeStream.format("parquet").option("path", f"{path}/out").option("checkpointLocation", f"{path}/state").trigger(availableNow=True).outputMode("append").start()
        out = f"{path}/out"
    else:

        def keep(batch: DataFrame, number: int) -> None:
            batch.write.mode("overwrite").parquet(f"{path}/out/latest")

        query = stream.writeStream.foreachBatch(keep).option("checkpointLocation", f"{path}/state").trigger(availableNow=True).outputMode("complete").start()
        out = f"{path}/out/latest"
    query.awaitTermination()
    late = late_rows(query)
    if late and not allow_late:
        raise LateRows(f"{late} rows came after the watermark")
    return spark.read.schema(stream.schema).parquet(out)


def complete_support(events: DataFrame) -> DataFrame:
    """Running support of each item; as a stream in complete mode."""
    return events.groupBy("event_type").agg(F.count("*").alias("support"))


def mine_closed_windows(events: DataFrame, minsup: MinSup, sink: Callable[[DataFrame, int], None], gap: str = "30 minutes", method: str = "sharded"):
    """Mine the sessions that each micro-batch closes; ``sink`` gets patterns and batch number."""
    sessions = session_transactions(events, gap)

    def each(batch: DataFrame, number: int) -> None:
        from patterngrow.operators.encode import from_array
        from patterngrow.plans.mine import mine

        # user and start name a session, so a repeated batch numbers it alike
        rows = batch.select(F.xxhash64("user_id", "start").alias("tid"), F.split("pattern", r"\|").alias("items"))
        if batch.limit(1).count():
            sink(mine(from_array(rows, "tid", "items"), minsup, method, q=4), number)

    path = shared_path(events.sparkSession, "mined-stream")
    return sessions.writeStream.foreachBatch(each).option("checkpointLocation", path).trigger(availableNow=True).outputMode("append").start()


def closed_session_supports(events: DataFrame) -> DataFrame:
    """(pattern, n_items, support) over all sessions that a stream has closed, mined batch by batch.

    Supports of batches add up as each batch mines with a minimum of one.
    """
    spark = events.sparkSession
    path = shared_path(spark, "closed-patterns")

    def keep(patterns: DataFrame, number: int) -> None:
        patterns.select("pattern", "n_items", "support").write.mode("overwrite").parquet(f"{path}/batch={number}")

    query = mine_closed_windows(events, MinSup.count(1), keep)
    query.awaitTermination()
    if late_rows(query):
        raise LateRows("rows came after the watermark")
    found = spark.read.schema("pattern string, n_items int, support long, batch int").parquet(path)
    return found.groupBy("pattern", "n_items").agg(F.sum("support").alias("support"))


def copy_as_files(spark: SparkSession, events: DataFrame, files: int) -> str:
    """The events as ``files`` Parquet files for a file stream, in time order.

    A file stream reads files in the order in which they were written, so the
    parts of the time are written one after the other.
    """
    path = shared_path(spark, "event-files")
    micros = F.unix_micros(F.col("ts").cast("timestamp"))
    cuts = events.agg(F.percentile_approx(micros, [i / files for i in range(1, files)] or [0.5], 10_000).alias("c")).first()["c"] or []
    edges = [None, *sorted(set(cuts))[: files - 1], None]
    for low, high in zip(edges, edges[1:]):
        part = events
        if low is not None:
            part = part.where(micros >= low)
        if high is not None:
            part = part.where(micros < high)
        part.coalesce(1).sortWithinPartitions("ts").write.mode("append").parquet(path)
    return path
