"""Reading and writing: tables, basket files, patterns, shared scratch space."""

from __future__ import annotations

import re
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from patterngrow.functions.paths import pattern_text

EVENT_SCHEMA = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """A Parquet table; ``columns`` must exist and are all that is read."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    if columns:
        missing = set(columns) - set(df.columns)
        if missing:
            raise ValueError(f"{name} lacks {sorted(missing)}")
        df = df.select(*columns)
    return df


def checkpoint_root(spark: SparkSession) -> str:
    """The folder that the session names for checkpoints; only in local mode one of this machine is made."""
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


def shared_path(spark: SparkSession, name: str) -> str:
    return f"{checkpoint_root(spark)}/{name}-{uuid.uuid4().hex[:12]}"


def stored(df: DataFrame, path: str) -> DataFrame:
    """Written as Parquet and read again: the lineage ends here."""
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def read_basket_text(spark: SparkSession, path: str) -> DataFrame:
    """(tid, items) of a file with one transaction per line, items between blanks."""
    lines = spark.read.text(path).withColumn("tid", F.monotonically_increasing_id())
    items = F.filter(F.split(F.trim("value"), r"\s+"), lambda x: x != "")
    return lines.select("tid", items.alias("items")).where(F.size("items") > 0)


def write_basket_text(txn: DataFrame, path: str) -> None:
    """Items must not hold blanks."""
    txn.select(F.concat_ws(" ", "items").alias("value")).write.text(path)


def write_patterns(patterns: DataFrame, path: str, fmt: str = "parquet", partition: str | None = None) -> None:
    """Patterns as Parquet, ORC or JSON with arrays, or as CSV with the pattern text."""
    if fmt == "csv":
        flat = patterns.withColumn("items", pattern_text(F.col("items"))) if "items" in patterns.columns else patterns
        flat.write.option("header", True).option("escape", '"').csv(path)
        return
    writer = patterns.write.format(fmt)
    (writer.partitionBy(partition) if partition else writer).save(path)


def read_patterns(spark: SparkSession, path: str, fmt: str, schema) -> DataFrame:
    reader = spark.read.schema(schema).format(fmt)
    return (reader.option("header", True).option("escape", '"') if fmt == "csv" else reader).load(path)


def events_stream(spark: SparkSession, folder: str) -> DataFrame:
    """The events of a folder of Parquet files as a stream, one file per trigger."""
    return spark.readStream.schema(EVENT_SCHEMA).option("maxFilesPerTrigger", 1).parquet(folder)
