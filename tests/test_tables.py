"""Tables and matrices against brute force, and local tasks against written ones."""

import itertools
import random

import pyarrow as pa
import pytest

from patterngrow.operators.kernel import MINED, TreeWorker, mine_groups
from patterngrow.operators.load import heavy_test


def brute(paths, least):
    items = sorted({i for p, _ in paths for i in p})
    sets = [(frozenset(p), w) for p, w in paths]
    every = (c for n in range(1, len(items) + 1) for c in itertools.combinations(items, n))
    return {c: s for c in every if (s := sum(w for p, w in sets if p.issuperset(c))) >= least}


def run(paths, **options):
    """(patterns, log) of all generations: log is {gen: [split, grown, header items, cells]}."""
    made = [{"gid": 0, "owner": None, "key": [], "path": list(p), "w": w} for p, w in paths]
    found, log, gen = [], {}, 0
    while made:
        schema = pa.schema([("gid", pa.int32()), ("owner", pa.int32()), ("key", pa.list_(pa.int32())), ("path", pa.list_(pa.int32())), ("w", pa.int64())])
        made.sort(key=lambda r: (r["owner"] or -1, r["key"]))
        rows = [r for b in mine_groups(TreeWorker(**options))([pa.RecordBatch.from_pylist(made, schema)]) for r in b.to_pylist()]
        found += [(tuple(sorted(r["pattern"])), r["support"]) for r in rows if r["kind"] == "p"]
        for r in rows:
            if r["kind"] in "hlHL":
                n = r["calls"] if r["kind"] in "HL" else 1
                into = log.setdefault(gen + (r["w"] or 0), [0, 0, 0, 0])
                into[r["kind"] in "lL"] += n
                into[2] += r["support"] if r["kind"] in "hH" else 0
                into[3] += r["cells"]
        made, gen = [r for r in rows if r["kind"] == "t"], gen + 1
    return sorted(found), log


def sets(seed, n, items, density):
    draw = random.Random(seed)
    paths = [tuple(i for i in range(items) if draw.random() < density * (1 - i / (2 * items))) for _ in range(n)]
    return [(p, draw.randint(1, 3)) for p in paths if p]


@pytest.mark.parametrize("rule", ["depth_then_either", "depth", "header", "estimate"])
@pytest.mark.parametrize("delta", [0, 2, 4, 6, 50])
@pytest.mark.parametrize("items, density, least", [(11, 0.8, 60), (13, 0.5, 30)])
def test_local_tasks_are_logged_as_if_written(rule, delta, items, density, least):
    paths = sets(3, 300, items, density)
    expected = sorted(brute(paths, least).items())
    options = {"min_count": least, "owned": lambda r: 0, "heavy": heavy_test(rule, delta), "most_rows": 500}
    plain, log = run(paths, tables=False, **options)
    assert plain == expected
    for cells in (0, 20_000):  # tables alone; walks as well
        assert run(paths, local_cells=cells, **options) == (plain, log)
    assert delta in (0, 50) or len(log) > 1 or rule == "estimate"


@pytest.mark.parametrize("tables", [False, True])
def test_walks_without_tables(monkeypatch, tables):
    from patterngrow.operators import kernel, tables as growth

    if tables:
        for where in (kernel, growth):
            monkeypatch.setattr(where, "table_fits", lambda items, rows: items <= 3)
    paths = sets(5, 400, 14, 0.45)
    options = {"min_count": 20, "owned": lambda r: r % 2, "heavy": heavy_test("depth_then_either", 5), "pairs": tables}
    plain = run(paths, tables=False, **options)
    assert run(paths, **options) == plain
    assert {p for p, _ in plain[0]} == {p for p in brute(paths, 20) if max(p) % 2 == 0}


def test_paired_records_and_budget():
    paths = sets(7, 500, 12, 0.7)
    expected = sorted(brute(paths, 40).items())
    options = {"min_count": 40, "owned": lambda r: 0, "heavy": heavy_test("header", 3), "pairs": True}
    plain = run(paths, tables=False, **options)
    assert run(paths, **options) == plain
    assert sorted(set(plain[0])) == expected != plain[0]
    cut = run(paths, min_count=40, owned=lambda r: 0, budget=2)[0]
    assert cut == expected


def test_batches_have_the_columns():
    from patterngrow.operators.kernel import _patterns, _tagged
    from patterngrow.operators.tables import extended

    import numpy as np

    made = _patterns([extended((4, 2), np.array([0, 1], np.int32), np.array([5, 6]))])
    assert made.schema == _tagged([]).schema and made.schema.names == [f.split()[0] for f in MINED.split(", ")]
    assert made.column("pattern").to_pylist() == [[4, 2, 0], [4, 2, 1]]


def in_bits(paths, places, batch=7, **options):
    """(patterns, found again) of all generations of a worker with places; batches cut trees."""
    made = [{"gid": 0, "owner": None, "key": [], "path": list(p), "w": w} for p, w in paths]
    schema = pa.schema([("gid", pa.int32()), ("owner", pa.int32()), ("key", pa.list_(pa.int32())), ("path", pa.list_(pa.int32())), ("w", pa.int64())])
    found, again = [], 0
    while made:
        made.sort(key=lambda r: (r["owner"] or -1, r["key"]))
        batches = pa.Table.from_pylist(made, schema).to_batches(max_chunksize=batch)
        rows = [r for b in mine_groups(TreeWorker(places=places, **options))(batches) for r in b.to_pylist()]
        assert all(r["pattern"] is None for r in rows)
        found += [(tuple(i for i, at in enumerate(places) if r["bits"] >> int(at) & 1), r["support"]) for r in rows if r["kind"] == "p"]
        again += sum(r["support"] for r in rows if r["kind"] == "d")
        made = [r for r in rows if r["kind"] == "t"]
    return sorted(found), again


@pytest.mark.parametrize("pairs", [False, True])
@pytest.mark.parametrize("cells", [0, 20_000])
def test_patterns_in_bits(pairs, cells):
    """Each pattern leaves once as a number; what paired records find again is counted."""
    import numpy as np

    paths = sets(11, 400, 13, 0.6)
    options = {"min_count": 40, "owned": lambda r: 0, "heavy": heavy_test("header", 4), "pairs": pairs, "local_cells": cells}
    places = np.array([(5 * i + 3) % 13 for i in range(13)])
    plain = run(paths, tables=False, **options)[0]
    found, again = in_bits(paths, places, **options)
    assert found == sorted(brute(paths, 40).items())
    assert again == len(plain) - len(found) and (again > 0) == pairs


def test_bits_are_published_as_lists_are(spark):
    from patterngrow import MinSup
    from patterngrow.operators.freq import build_frequency_index
    from patterngrow.operators.topk import publish

    labels = ["a|b", "\\c", "é", *(f"B{n}" for n in range(20))]
    long = spark.createDataFrame([(t, item) for t in range(3) for item in labels], "tid long, item string")
    index = build_frequency_index(long, MinSup.count(1))
    sets_ = [[0], [1, 2], [0, 7, 22], list(range(23))]
    bits = [sum(1 << index.places()[r] for r in p) for p in sets_]
    lists = publish(spark.createDataFrame([(p, 2) for p in sets_], "pattern array<int>, support long"), index)
    numbers = publish(spark.createDataFrame([(b, 2) for b in bits], "bits long, support long"), index)
    assert sorted(map(tuple, numbers.collect())) == sorted(map(tuple, lists.collect()))
