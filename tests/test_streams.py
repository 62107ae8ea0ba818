"""Streams against disorder: late rows are an error, files come in time order."""

import datetime as dt

import pytest
from pyspark.sql import functions as F

from patterngrow.operators import skew
from patterngrow.plans.generations import recursive_range_counts
from patterngrow.sources.encodings import ENCODINGS
from patterngrow.sources.tables import events_stream, load, shared_path
from patterngrow.streaming import supports

SMALL = "/root/testdata/sf0.001"


def stream(spark, path):
    return events_stream(spark, path).select("event_id", "ts", "user_id", "event_type")


def test_files_are_written_in_time_order(spark):
    events = load(spark, SMALL, "events")
    path = supports.copy_as_files(spark, events, 5)
    assert spark.read.parquet(path).count() == events.count()
    for _ in range(3):
        assert supports.run_available(supports.deduplicated(stream(spark, path))).count() == events.select("event_id").distinct().count()


def test_late_rows_are_an_error(spark):
    """Files in the wrong order: the latest days come first, the earliest are after the watermark, which lags a batch."""
    path = shared_path(spark, "disorder")
    events = load(spark, SMALL, "events")
    day = F.dayofmonth("ts")
    for part in (day >= 20, (day >= 10) & (day < 20), day < 10):
        events.where(part).coalesce(1).write.mode("append").parquet(path)
    with pytest.raises(supports.LateRows):
        supports.run_available(supports.deduplicated(stream(spark, path)))
    kept = supports.run_available(supports.deduplicated(stream(spark, path)), allow_late=True).count()
    assert kept < events.count()
    # a watermark that spans the disorder keeps everything
    assert supports.run_available(supports.deduplicated(stream(spark, path), "40 days")).count() == events.count()


def test_days_of_two_months_are_two_transactions(spark, tmp_path):
    rows = [(1, dt.datetime(2024, 1, 5, 3), 7, "a", 0.0, ""), (2, dt.datetime(2024, 2, 5, 3), 7, "b", 0.0, "")]
    spark.createDataFrame(rows, "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string").write.parquet(f"{tmp_path}/events.parquet")
    assert ENCODINGS["user_day"](spark, str(tmp_path)).select("tid").distinct().count() == 2


@pytest.mark.parametrize("most", [1, 7, 10**6])
def test_salted_join(spark, most):
    large = spark.range(0, 300).select(F.when(F.col("id") < 200, 1).otherwise(F.col("id") % 9).alias("k"), "id")
    small = spark.createDataFrame([(1, "a"), (1, "b"), (3, "c"), (None, "n")], "k long, v string")
    got = sorted(map(tuple, skew.salted_join(large, small, "k", most).select("k", "id", "v").collect()))
    assert got == sorted(map(tuple, large.join(small, "k").select("k", "id", "v").collect()))
    counts = {r["k"]: r["n"] for r in skew.salted_count(large, ["k"], 4).collect()}
    assert counts == {r["k"]: r["count"] for r in large.groupBy("k").count().collect()}


def test_ranges_outside_are_an_error(spark):
    df = spark.createDataFrame([(x,) for x in (0.0, 1.0, 1.0, 1.0, 7.5, None)], "x double")
    parts, _ = recursive_range_counts(df, "x", 2, 0.0, 8.0)
    assert sorted(map(tuple, parts.collect())) == [(0.0, 1.0, 1), (1.0, 2.0, 3), (4.0, 8.0, 1)]
    with pytest.raises(ValueError, match="outside"):
        recursive_range_counts(df, "x", 2, 0.0, 7.5)
