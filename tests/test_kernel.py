import itertools
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from patterngrow.config import MineConfig, MinSup
from patterngrow.operators.kernel import BoundedHeaps, Collector, combos_of_single_path, grow
from patterngrow.operators.tree import PrefixTree, pruned

# The worked transactions as ranks c0 f1 a2 b3 m4 p5.
TOY = [((0, 1, 2, 4, 5), 1), ((0, 1, 2, 3, 4), 1), ((1, 3), 1), ((0, 3, 5), 1), ((0, 1, 2, 4, 5), 1)]


def brute(paths, least):
    items = sorted({i for p, _ in paths for i in p})
    out = {}
    for n in range(1, len(items) + 1):
        for c in itertools.combinations(items, n):
            s = sum(w for p, w in paths if set(c) <= set(p))
            if s >= least:
                out[c] = s
    return out


def found(paths, least, **options):
    sink = Collector(options.pop("max_len", None))
    grow(PrefixTree.from_paths(paths), least, (), sink, **options)
    got = [(tuple(sorted(p)), s) for p, s in sink.found]
    assert len(got) == len({p for p, _ in got})  # each pattern once
    return dict(got)


paths = st.lists(st.tuples(st.frozensets(st.integers(0, 7), min_size=1).map(lambda s: tuple(sorted(s))), st.integers(1, 3)), min_size=1, max_size=12)


def test_worked_tree():
    tree = PrefixTree.from_paths(TOY)
    assert (tree.n_nodes(), tree.depth(), tree.header_size(), tree.path_depth(3)) == (11, 5, 6, 3)
    assert len(found(TOY, 3)) == 18
    assert sorted(tree.base(5)) == [((0, 1, 2, 4), 2), ((0, 3), 1)]
    assert tree.condition(4, 3).single_path() == [(0, 3), (1, 3), (2, 3)]
    assert not tree.condition(3, 3).head


@settings(max_examples=150, deadline=None)
@given(paths, st.integers(1, 6))
def test_growth_is_exact(rows, least):
    expected = brute(rows, least)
    for prune in ("none", "items", "fixpoint"):
        assert found(rows, least, prune=prune) == expected
    assert found(rows, least, max_len=2) == {p: s for p, s in expected.items() if len(p) <= 2}
    assert len(expected) <= 2 ** len({i for p, _ in rows for i in p}) - 1


@settings(max_examples=100, deadline=None)
@given(paths, st.integers(1, 4), st.integers(1, 4))
def test_budget_leaves_the_rest(rows, least, budget):
    sink = Collector()
    _, left = grow(PrefixTree.from_paths(rows), least, (), sink, budget=budget)
    got = [tuple(sorted(p)) for p, _ in sink.found]
    for key, _, rest in left:
        more = Collector()
        grow(PrefixTree.from_paths(pruned(rest, least)), least, key, more)
        got += [tuple(sorted(p)) for p, _ in more.found]
    assert sorted(got) == sorted(brute(rows, least))


@settings(max_examples=80, deadline=None)
@given(paths, st.integers(1, 3))
def test_replay_equals_steps(rows, least):
    tree = PrefixTree.from_paths(rows)
    for key in brute(rows, least):
        if len(key) < 2:
            continue
        step = tree
        for i in sorted(key, reverse=True):
            step = step.condition(i, least)
        again = tree.replay(random.sample(key, len(key)), least)
        assert sorted(again.to_paths()) == sorted(step.to_paths())
        expected = {p[0]: s for p, s in brute([(x[: x.index(min(key))], w) for x, w in rows if set(key) <= set(x) and x.index(min(key))], least).items() if len(p) == 1}
        assert {i: again.support(i) for i in again.head} == expected


@settings(max_examples=80, deadline=None)
@given(paths, st.integers(1, 3))
def test_statistics(rows, least):
    tree = PrefixTree.from_paths(rows)
    prefixes = {}
    for p, w in rows:
        for k in range(1, len(p) + 1):
            prefixes[p[:k]] = prefixes.get(p[:k], 0) + w
    assert tree.n_nodes() == len(prefixes)
    assert tree.depth() == max(map(len, prefixes)) <= tree.header_size()
    assert tree.path_depth(least) == max((len(p) for p, c in prefixes.items() if c >= least), default=0)
    assert sorted(PrefixTree.from_paths(tree.to_paths()).to_paths()) == sorted(tree.to_paths())


@settings(max_examples=100, deadline=None)
@given(paths, st.integers(1, 3), st.integers(1, 4), st.sampled_from(["containing", "rarest"]), st.booleans())
def test_heaps(rows, least, k, scope, bound):
    labels = list("abcdefgh")
    sink = BoundedHeaps(k, scope, labels=labels, bound=bound)
    grow(PrefixTree.from_paths(rows), least, (), sink)
    got = dict((tuple(sorted(p)), s) for p, s in sink.patterns())
    expected = brute(rows, least)
    order = lambda p: (-expected[p], len(p), "|".join(labels[i] for i in p))
    best = set()
    for i in {i for p in expected for i in p}:
        mine = [p for p in expected if (i in p if scope == "containing" else max(p) == i)]
        best |= set(sorted(mine, key=order)[:k])
    assert best <= set(got) and all(expected[p] == s for p, s in got.items())


def test_single_path_and_limits():
    sink = Collector()
    assert combos_of_single_path([(0, 5), (1, 4), (2, 3)], (9,), sink, 3) == 7
    assert dict(sink.found)[(9, 0, 2)] == 3
    deep = [(tuple(range(1500)), 1)]
    assert PrefixTree.from_paths(deep).depth() == 1500
    assert found([((0,), 1)], 2) == {}


def test_thresholds():
    assert MinSup.ratio(60, 100).resolve(5) == 3
    assert MinSup.ratio(1, 3).resolve(10) == 4
    assert MinSup.count(7).resolve(1) == 7
    for bad in (lambda: MinSup.count(0), lambda: MinSup.ratio(0, 5), lambda: MinSup.ratio(6, 5), lambda: MineConfig(MinSup.count(1), heavy_rule="x"), lambda: MineConfig(MinSup.count(1), k=0)):
        with pytest.raises(ValueError):
            bad()
