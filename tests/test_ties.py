"""Ties at place k: the texts decide, also where the labels are not broadcast."""

import pytest

from patterngrow.config import MinSup
from patterngrow.operators.kernel import BoundedHeaps, grow
from patterngrow.operators.tree import PrefixTree
from patterngrow.plans.mine import mine

# b is more frequent than a, and {a, x} ties with {b, x}: the text a|x wins at x.
ROWS = [(t, i) for t, items in enumerate(["bax", "bax", "ba", "ba", "b", "b"]) for i in items]


def best(df):
    return sorted(tuple(r) for r in df.collect())


def test_heaps_without_labels_keep_ties():
    sink = BoundedHeaps(1)
    grow(PrefixTree.from_paths([((0, 1), 2), ((0, 2), 2), ((1, 3), 2), ((2, 3), 2)]), 1, (), sink)
    got = {p for p, _ in sink.patterns()}
    assert got == {(0,), (1,), (2,), (3,)}
    sink = BoundedHeaps(2)
    grow(PrefixTree.from_paths([((0, 1), 2), ((0, 2), 2), ((1, 3), 2), ((2, 3), 2)]), 1, (), sink)
    assert {tuple(sorted(p)) for p, _ in sink.patterns()} >= {(0, 1), (0, 2), (1, 3), (2, 3)}


@pytest.mark.parametrize("bound", [1, 2_000_000])
def test_topk_does_not_depend_on_the_broadcast_bound(spark, bound):
    long = spark.createDataFrame(ROWS, "tid long, item string").coalesce(1)
    got = best(mine(long, MinSup.count(2), "sharded", q=1, k=2, broadcast_items=bound))
    assert got == [("a", 1, "a", 1, 4), ("a", 2, "a|b", 2, 4), ("b", 1, "b", 1, 6), ("b", 2, "a|b", 2, 4), ("x", 1, "x", 1, 2), ("x", 2, "a|x", 2, 2)]


def test_texts_of_ties_are_escaped():
    sink = BoundedHeaps(1, labels=["z", "p|q", "pa"])
    for pattern in ((0, 2), (0, 1)):
        sink.add(pattern, 2)
    assert [e[3] for e in sink.heaps[0]] == [(0, 1)]  # a backslash makes p|q stand before pa
