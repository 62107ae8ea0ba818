"""Transactions as counted numbers against the same in long form."""

import pytest
from pyspark.sql import functions as F
from support import SF

from patterngrow import MinSup
from patterngrow.config import MineConfig
from patterngrow.operators.encode import Bitsets, counted_paths, few_labels, label_bit, to_transactions
from patterngrow.operators.freq import build_frequency_index, index_of_bits
from patterngrow.operators.recursive import RecursiveMiner
from patterngrow.sources.encodings import cust_brand, cust_brand_bits


def listed(df):
    return sorted((r["path"], r["w"]) for r in df.select("path", "w").collect())


@pytest.mark.parametrize("least", [1, 3, 100])
def test_bits_of_odd_labels(spark, least):
    rows = [(t, f" i{i % 7} ") for t in range(30) for i in range(t % 9)] + [(50, None), (51, "  "), (None, "i1"), (52, "rare")]
    df = spark.createDataFrame(rows, "tid long, item string")
    labels = few_labels(df, F.col("item"))
    assert labels == [*(f"i{i}" for i in range(7)), "rare"]
    long = to_transactions(df, "tid", "item")
    bits = df.select("tid", label_bit(F.col("item"), labels).alias("bit")).where("tid is not null").groupBy("tid").agg(F.coalesce(F.bit_or("bit"), F.lit(0)).alias("bits"))
    sets = Bitsets(bits.groupBy("bits").agg(F.count("*").alias("w")), labels)
    plain, made = build_frequency_index(long, MinSup.count(least)), index_of_bits(sets.df, labels, MinSup.count(least))
    assert (made.n_txn, made.n_items, made.labels, made.min_count) == (plain.n_txn, plain.n_items, plain.labels, plain.min_count)
    assert made.df.collect() == plain.df.collect() and made.df.columns == plain.df.columns
    assert listed(sets.paths(made)) == (listed(counted_paths(long, plain)) if plain.n_items else [])


def test_too_many_labels(spark):
    many = spark.range(64).select(F.concat(F.lit("i"), "id").alias("item"))
    assert few_labels(many, F.col("item")) is None
    assert len(few_labels(many.limit(63), F.col("item"))) == 63


@pytest.mark.parametrize("options", [{}, {"groups": "balanced"}, {"decide": "plan"}, {"q": None}])
def test_customers_mined_from_bits(spark, options):
    sets, cfg = cust_brand_bits(spark, SF), MineConfig(MinSup.count(1100), delta=4, **({"q": 6} | options))
    assert isinstance(sets, Bitsets) and sets.df.agg(F.sum("w")).first()[0] == cust_brand(spark, SF).select("tid").distinct().count()
    flat = lambda long: sorted(map(tuple, RecursiveMiner(cfg).patterns(long).select("pattern", "n_items", "support").collect()))
    assert flat(sets) == flat(cust_brand(spark, SF)) != []
