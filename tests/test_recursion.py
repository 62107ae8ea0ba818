"""Generations decided by workers, by plans, replayed and paired; resuming; pruning."""

import pytest
from pyspark.sql import functions as F

from patterngrow.config import MineConfig, MinSup
from patterngrow.operators.kernel import TreeWorker, mine_groups
from patterngrow.operators.recursive import RecursiveMiner
from patterngrow.operators.sharded import ShardedMiner
from patterngrow.operators.tree import PrefixTree, pruned
from patterngrow.plans.mine import mine
from patterngrow.sources.encodings import ENCODINGS
from patterngrow.sources.tables import shared_path, stored

SMALL = "/root/testdata/sf0.001"
COUNT = MinSup.count(8)


@pytest.fixture(scope="module")
def brands(spark):
    return stored(ENCODINGS["order_brand"](spark, SMALL), shared_path(spark, "brands"))


def rows(df):
    return sorted((r["pattern"], r["support"]) for r in df.select("pattern", "support").collect())


def run(long, **options):
    miner = RecursiveMiner(MineConfig(COUNT, **options))
    return rows(miner.patterns(long)), miner


@pytest.fixture(scope="module")
def expected(brands):
    return rows(mine(brands, COUNT, "sequential"))


def test_workers_and_plans_make_the_same_generations(brands, expected):
    for rule in ("depth_then_either", "header", "estimate"):
        logs = []
        for decide in ("worker", "plan"):
            found, miner = run(brands, q=3, delta=3, heavy_rule=rule, decide=decide)
            assert found == expected
            logs.append([(g["tasks"], g["heavy"], g["child_rows"], g["cells"], g["child_cells"]) for g in miner.genlog])
        assert logs[0] == logs[1] and len(logs[0]) > 1


def test_replay_writes_names_instead_of_paths(brands, expected):
    written = {}
    for way in ("replay", "materialise"):
        found, miner = run(brands, q=3, delta=2, rebuild=way)
        assert found == expected
        written[way] = [(r["gen"], r["child_rows"], r["child_cells"]) for r in miner.written().orderBy("gen").collect()]
    a, b = written["replay"], written["materialise"]
    assert [x[:2] for x in a] == [x[:2] for x in b] and 0 < sum(x[2] for x in a) < sum(x[2] for x in b)


def test_paired_records_find_the_same_patterns_more_than_once(brands, expected):
    found, miner = run(brands, q=2, delta=2, keying="pair")
    assert found == expected
    twice = miner.duplicates().first()
    assert twice["patterns"] == len(expected) < twice["emitted"]
    _, single = run(brands, q=2, delta=2)
    assert sum(g["child_rows"] for g in miner.genlog) > sum(g["child_rows"] for g in single.genlog)
    once = single.duplicates().first()
    assert once["patterns"] == once["emitted"]


def test_a_folder_belongs_to_one_run(spark, brands, expected):
    path = shared_path(spark, "resumed")
    found, _ = run(brands, q=2, delta=2, checkpoint_dir=path)
    assert found == expected == run(brands, q=2, delta=2, checkpoint_dir=path)[0]
    with pytest.raises(ValueError, match="another run"):
        RecursiveMiner(MineConfig(MinSup.count(20), q=2, delta=2, checkpoint_dir=path)).patterns(brands)
    with pytest.raises(ValueError, match="another run"):
        run(brands, q=2, delta=3, checkpoint_dir=path)
    with pytest.raises(ValueError, match="another run"):
        run(brands.where("tid % 2 = 0"), q=2, delta=2, checkpoint_dir=path)


def test_last_generation_that_leaves_tasks_is_an_error(brands):
    with pytest.raises(RuntimeError, match="max_generations"):
        run(brands, q=2, delta=1, max_generations=1)


def test_fixpoint_pruning_shrinks_trees():
    """Items whose pairs are all infrequent keep their own support and lose their nodes."""
    paths = [((0, 1, 2, 9), 3), ((0, 1, 9), 2), ((3, 9), 4), ((4, 0, 9), 1), ((4, 5, 9), 3), ((5, 9), 1)]
    paths = [(tuple(sorted(p)), w) for p, w in paths]
    tree = PrefixTree.from_paths(paths)
    plain, settled = tree.condition(9, 3), tree.condition(9, 3, "fixpoint")
    assert {i: plain.support(i) for i in plain.items()} == {i: settled.support(i) for i in settled.items()}
    assert settled.n_nodes() < plain.n_nodes()
    again = PrefixTree.from_paths(settled.to_paths())
    assert again.total == settled.total


def test_patterns_leave_the_worker_as_they_are_found():
    """All patterns of one tree do not wait in the task: batches are bounded."""
    import pyarrow as pa

    n = 14
    batch = pa.RecordBatch.from_pylist([{"gid": 0, "owner": None, "key": [], "path": [i for i in range(n) if i != k], "w": 1} for k in range(n)])
    batches = list(mine_groups(TreeWorker(1, lambda r: 0, most_rows=500))([batch]))
    assert sum(sum(1 for k in b.column("kind").to_pylist() if k == "p") for b in batches) == 2**n - 2
    assert max(b.num_rows for b in batches) < 5000


def test_heavy_skew_of_one_shard(spark):
    """A group with nearly all paths: tasks follow from the replayed parts, results stay whole."""
    long = spark.range(0, 30_000).select(F.col("id").alias("tid"), F.explode(F.array(*[F.when((F.col("id") * (k + 3)) % 7 < 4, F.lit(f"i{k:02d}")) for k in range(9)])).alias("item")).where("item is not null")
    sharded = ShardedMiner(MineConfig(MinSup.count(2000), q=1))
    expected = rows(sharded.patterns(long))
    for options in ({"rebuild": "replay", "delta": 2}, {"delta": 2}, {"max_cells": 50, "delta": 2}, {"kernel_budget": 3, "delta": 50}):
        assert rows(RecursiveMiner(MineConfig(MinSup.count(2000), q=1, **options)).patterns(long)) == expected


@pytest.mark.parametrize("method", ["sharded", "recursive"])
def test_rarest_scope_beyond_the_broadcast_bound(brands, method):
    options = {"k": 3, "q": 3, "scope": "rarest"}
    small = [tuple(r) for r in mine(brands, COUNT, method, **options).orderBy("item", "rnk").collect()]
    large = [tuple(r) for r in mine(brands, COUNT, method, broadcast_items=1, **options).orderBy("item", "rnk").collect()]
    assert small == large and small


def test_pruned_once():
    assert pruned([((0, 1), 2), ((1,), 1), ((2,), 1)], 2) == [((0, 1), 2), ((1,), 1)]
