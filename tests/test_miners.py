"""Miners against each other and at the edges."""

import pytest
from pyspark.sql import functions as F

from patterngrow.config import MineConfig, MinSup
from patterngrow.operators import baselines
from patterngrow.operators.encode import from_array, to_transactions
from patterngrow.operators.recursive import RecursiveMiner
from patterngrow.plans.generations import GenerationDriver, Step
from patterngrow.plans.mine import mine, mine_sql
from patterngrow.sources.encodings import ENCODINGS
from patterngrow.sources.tables import shared_path, stored

SF = "/root/testdata/sf0.001"


def rows(df):
    return sorted((r["pattern"], r["support"]) for r in df.collect())


@pytest.fixture(scope="module")
def brands(spark):
    return stored(ENCODINGS["order_brand"](spark, SF), shared_path(spark, "brands"))


@pytest.fixture(scope="module")
def expected(brands):
    return rows(mine(brands, MinSup.count(8), "builtin"))


@pytest.mark.parametrize("method", ["sequential", "sharded", "apriori", "eclat", "enumerate"])
def test_methods_agree(brands, expected, method):
    assert rows(mine(brands, MinSup.count(8), method)) == expected


@pytest.mark.parametrize(
    "options",
    [{"q": 1, "delta": 0}, {"q": 7, "delta": 2}, {"q": 1000, "delta": 3}, {"q": 3, "delta": 10**6}, {"q": 2, "delta": 1, "rebuild": "replay"}, {"q": 2, "delta": 5, "kernel_budget": 1}, {"q": 4, "delta": 2, "groups": "contiguous"}, {"q": 4, "max_cells": 1}],
)
def test_recursive_does_not_depend_on_options(brands, expected, options):
    assert rows(mine(brands, MinSup.count(8), "recursive", **options)) == expected


def test_toy_generations(spark):
    toy = ENCODINGS["toy"](spark, SF)
    for delta, heavy in ((3, [1, 1, 0]), (2, [1, 2, 1, 0])):
        miner = RecursiveMiner(MineConfig(MinSup.count(3), q=1, delta=delta))
        found = miner.raw(toy)
        assert found.count() == 18
        assert [g["heavy"] for g in miner.genlog] == heavy
        # every pattern once
        assert found.groupBy(F.array_sort("pattern")).count().where("count > 1").count() == 0


def test_restart_and_barrier(spark, brands):
    path = shared_path(spark, "restart")
    cfg = MineConfig(MinSup.count(8), q=2, delta=2, checkpoint_dir=path)
    first = rows(RecursiveMiner(cfg).patterns(brands))
    broken, driver = [], GenerationDriver.run

    class Stop(Exception):
        pass

    def failing(step):
        def run(gen, tasks):
            broken.append(gen)
            raise Stop

        return run

    # a finished run is only read again: no generation runs, the result is the same
    try:
        GenerationDriver.run = lambda self, tasks, first=0: driver(GenerationDriver(self.spark, failing(self.step), self.path, self.max_generations), tasks, first)
        assert rows(RecursiveMiner(cfg).patterns(brands)) == first and not broken
    finally:
        GenerationDriver.run = driver


def test_driver_resumes_after_a_failure(spark):
    path, calls, fail = shared_path(spark, "resume"), [], [True]

    def step(gen, tasks):
        calls.append(gen)
        if gen == 1 and fail[0]:
            raise RuntimeError("lost")
        made = tasks.withColumn("x", F.col("x") + 1)
        return Step(tasks, made if gen < 2 else None, {"n": gen})

    start = spark.createDataFrame([(1,)], "x int")
    with pytest.raises(RuntimeError):
        GenerationDriver(spark, step, path).run(start)
    fail[0] = False
    out, logs = GenerationDriver(spark, step, path).run(start)
    assert sorted(r["x"] for r in out.collect()) == [1, 2, 3] and calls == [0, 1, 1, 2] and [g["n"] for g in logs] == [0, 1, 2]


def test_dirty_input(spark):
    raw = spark.createDataFrame([(1, [" a ", "a", "", None, "b|c"]), (2, ["a", "b|c"]), (3, []), (4, None), (5, ["", " "])], "tid long, items array<string>")
    long = from_array(raw, "tid", "items")
    got = {r["pattern"]: (r["support"], r["support_frac"]) for r in mine(long, MinSup.ratio(1, 1), "sharded", q=3).collect()}
    assert got == {"a": (2, 1.0), "b\\|c": (2, 1.0), "a|b\\|c": (2, 1.0)}
    flat = raw.select("tid", F.explode("items").alias("item"))
    assert rows(mine(to_transactions(flat, "tid", "item"), MinSup.count(2), "recursive", q=2)) == sorted((p, s) for p, (s, _) in got.items())


@pytest.mark.parametrize("method", ["sequential", "sharded", "recursive", "apriori", "eclat"])
def test_empty_and_infrequent(spark, method):
    none = spark.createDataFrame([], "tid long, item string")
    assert mine(none, MinSup.count(1), method).count() == 0
    one = spark.createDataFrame([(1, "a"), (1, "b")], "tid long, item string")
    assert mine(one, MinSup.count(2), method).count() == 0
    assert rows(mine(one, MinSup.count(1), method)) == [("a", 1), ("a|b", 1), ("b", 1)]


def test_topk_beyond_patterns(brands):
    few = mine(brands, MinSup.count(8), "sharded", q=3, k=10**4)
    all_rows = mine(brands, MinSup.count(8), "sharded", q=3)
    assert few.count() == all_rows.agg(F.sum("n_items")).first()[0]


def test_sql_surface(spark, brands, expected):
    brands.createOrReplaceTempView("brand_rows")
    mine_sql(spark, "SELECT tid, item FROM brand_rows", MinSup.count(8), "brand_patterns", "sharded", q=3)
    assert spark.table("brand_patterns").count() == len(expected)


def test_guards(spark, brands):
    with pytest.raises(ValueError):
        baselines.sequential(brands, MineConfig(MinSup.count(8)), max_rows=3)
    with pytest.raises(ValueError):
        baselines.enumerate_all(ENCODINGS["doc_word"](spark, SF), MinSup.count(8))


def test_plans(spark, brands):
    from patterngrow.operators.encode import encode_paths
    from patterngrow.operators.freq import build_frequency_index

    index = build_frequency_index(brands, MinSup.count(8))
    plan = encode_paths(brands, index)._jdf.queryExecution().toString()
    assert "BroadcastHashJoin" in plan and "NestedLoop" not in plan and "CartesianProduct" not in plan
    source = ENCODINGS["order_brand"](spark, SF)._jdf.queryExecution().toString()
    assert "ReadSchema: struct<l_orderkey:bigint,l_partkey:bigint>" in source
