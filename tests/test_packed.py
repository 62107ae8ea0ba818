"""Packed patterns, counts without patterns, and logs without cells, against the plain ways."""

import pyarrow as pa
import pytest
from test_tables import brute, sets

from patterngrow import MinSup
from patterngrow.config import MineConfig
from patterngrow.operators.kernel import TreeWorker, mine_groups
from patterngrow.operators.load import heavy_test
from patterngrow.operators.recursive import RecursiveMiner
from patterngrow.operators.tables import Matrix, Table


def rows_of(paths, **options):
    """Rows of all kinds, of all generations."""
    import numpy as np

    schema = pa.schema([("gid", pa.int32()), ("owner", pa.int32()), ("key", pa.list_(pa.int32())), ("path", pa.list_(pa.int32())), ("w", pa.int64())])
    made, rows = [{"gid": 0, "owner": None, "key": [], "path": list(p), "w": w} for p, w in paths], []
    while made:
        made.sort(key=lambda r: (r["owner"] or -1, r["key"]))
        worker = TreeWorker(places=np.arange(13), **options)
        one = [r for b in mine_groups(worker)([pa.RecordBatch.from_pylist(made, schema)]) for r in b.to_pylist()]
        rows, made = rows + one, [r for r in one if r["kind"] == "t"]
    return rows


@pytest.mark.parametrize("pairs", [False, True])
@pytest.mark.parametrize("cells", [0, 20_000])
def test_packed_and_counted(pairs, cells):
    paths = sets(11, 400, 13, 0.6)
    options = {"min_count": 40, "owned": lambda r: r % 2, "heavy": heavy_test("header", 4), "pairs": pairs, "local_cells": cells}
    plain = {r["bits"]: r["support"] for r in rows_of(paths, **options) if r["kind"] == "p"}
    assert plain == {sum(1 << i for i in p): s for p, s in brute(paths, 40).items() if max(p) % 2 == 0}
    packed = rows_of(paths, packed=True, most_rows=100, log="none", **options)
    many = [r for r in packed if r["kind"] == "p"]
    assert len(many) < len(plain) / 50
    assert sorted(x for r in many for x in zip(r["found"], r["often"])) == sorted(plain.items())
    counted = rows_of(paths, packed=True, count_only=True, **options)
    assert not [r for r in counted if r["kind"] == "p"]
    assert sum(r["support"] for r in counted if r["kind"] == "n") == len(plain)
    again = lambda rows: sum(r["support"] for r in rows if r["kind"] == "d")
    assert again(counted) == again(packed) and (again(counted) > 0) == pairs


@pytest.mark.parametrize("rule", ["depth_then_either", "header"])
@pytest.mark.parametrize("delta", [0, 3, 6])
@pytest.mark.parametrize("must", [None, 0, 5, 11])
def test_tasks_by_header(rule, delta, must):
    heavy = heavy_test(rule, delta)
    table = Table(Matrix.of(sets(3, 300, 12, 0.6), 50), 50, None, must)
    cells = lambda made: {g: (t.split[:2], t.grown[:2]) for g, t in made.items()}
    assert heavy.by_header and not heavy_test("estimate", delta).by_header
    assert cells(table.tasks(heavy, True)) == cells(table.tasks(heavy)) != {}
    assert table.count() == sum(len(found[2]) for found in table.found((), 1000))


@pytest.mark.parametrize("options", [{}, {"keying": "pair"}, {"decide": "plan"}, {"rebuild": "replay"}])
def test_count_is_that_of_the_patterns(spark, options):
    long = spark.createDataFrame([(t, f"i{i}") for t, (p, _) in enumerate(sets(11, 300, 13, 0.6)) for i in p], "tid long, item string")
    plain = RecursiveMiner(MineConfig(MinSup.count(40), q=3, delta=3, **options))
    n = plain.patterns(long).count()
    counting = RecursiveMiner(MineConfig(MinSup.count(40), q=3, delta=3, log="tasks", **options))
    assert counting.count(long) == n > 100
    assert counting.duplicates().first() == plain.duplicates().first()
    kept = lambda log: [{k: g[k] for k in ("gen", "tasks", "heavy", "light", "child_rows", "child_jobs")} for g in log]
    assert kept(counting.genlog) == kept(plain.genlog)


@pytest.mark.parametrize("items", [0, 1, 25, 63, 64])
def test_paths_from_bits(spark, items):
    from patterngrow.operators.encode import counted_paths, encode_paths, weighted_paths
    from patterngrow.operators.freq import build_frequency_index

    rows = [(t, f"i{i}") for t in range(40) for i in range(items) if (t * 7 + i * 3) % 5 or not i] or [(1, "rare")]
    long = spark.createDataFrame([*rows, (99, "rare"), (100, f"i{items - 1}")], "tid long, item string")
    index = build_frequency_index(long, MinSup.count(3))
    assert index.n_items == items
    made = lambda df: sorted((r["path"], r["w"]) for r in df.select("path", "w").collect())
    assert made(counted_paths(long, index)) == made(weighted_paths(encode_paths(long, index)))


def test_patterns_as_bytes():
    from patterngrow.operators.kernel import unheld

    paths, options = sets(11, 400, 13, 0.6), {"min_count": 40, "owned": lambda r: r % 2, "heavy": heavy_test("header", 4), "log": "none"}
    arrays = [x for r in rows_of(paths, packed=True, **options) if r["kind"] == "p" for x in zip(r["found"], r["often"])]
    blobs = [r["held"] for r in rows_of(paths, packed="bytes", most_rows=100, **options) if r["kind"] == "p"]
    batches = list(unheld([pa.RecordBatch.from_pydict({"held": pa.array(blobs[:1], pa.binary())}), pa.RecordBatch.from_pydict({"held": pa.array(blobs[1:], pa.binary())}), pa.RecordBatch.from_pydict({"held": pa.array([], pa.binary())})]))
    assert len(blobs) > 2 and len(batches) == 2
    assert sorted((r["bits"], r["support"]) for b in batches for r in b.to_pylist()) == sorted(arrays)
