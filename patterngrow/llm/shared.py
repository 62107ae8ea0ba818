"""Shared scratch space and small plan helpers of the training-data operators.

Everything an operator materialises goes under the folder that the session
names in ``spark.checkpoint.dir``; all executors share it, so a lost executor
loses nothing that was written.
"""

from __future__ import annotations

import ctypes
import re
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def checkpoint_root(spark: SparkSession) -> str:
    """The shared folder; only in local mode, where the session names none (tests), one of this machine."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        root = held.get() if held.isDefined() else None
    if not root:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = f"file://{tempfile.mkdtemp(prefix='patterngrow-')}"
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def scratch(spark: SparkSession, name: str) -> str:
    """A new path under the shared folder; nothing is created yet."""
    return f"{checkpoint_root(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def stored(df: DataFrame, path: str, compression: str = "snappy") -> DataFrame:
    """Write ``df`` as Parquet and read it back: the lineage ends at the files."""
    df.write.option("compression", compression).parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def modest_batches(spark: SparkSession) -> None:
    """Arrow batches that hold a few MB of whole texts, not ten thousand texts.

    Both are settings of a session at run time. Batches of many long texts take
    the off-heap memory of an executor several times over.
    """
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "1000")
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(8 << 20))


def release_memory() -> None:
    """Give freed memory of this Python worker back to the machine.

    Workers wait between tasks, beside the JVM of their executor; without this
    they keep the largest size that a batch ever needed.
    """
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library: nothing to give back
        pass


def releasing(run):
    """The batch mapper ``run``, with freed memory given back after each task."""

    def wrapped(batches):
        try:
            yield from run(batches)
        finally:
            release_memory()

    return wrapped


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shuffle_width(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def range_bounds(df: DataFrame, column: str, parts: int) -> list[int]:
    """At most ``parts - 1`` ascending cut points of an integer column.

    Reads that column alone. The cuts only balance work, so the approximate
    quantiles of Spark are enough; results never depend on them.
    """
    if parts < 2:
        return []
    wanted = [i / parts for i in range(1, parts)]
    row = df.agg(F.percentile_approx(F.col(column), wanted, 20000).alias("cut")).first()
    return sorted(set(row["cut"] or []))


def bounded_broadcast(df: DataFrame, most_rows: int = 1_000_000) -> DataFrame:
    """``df`` marked for broadcast if it has at most ``most_rows`` rows (of a few short columns); else as it is, for a shuffled join."""
    return F.broadcast(df) if df.limit(most_rows + 1).count() <= most_rows else df
