"""Many items, short patterns: trees below which only single items are left are not grown one by one."""

import random

import pytest
from test_tables import run

from patterngrow.operators.load import heavy_test
from patterngrow.operators.tables import Matrix, grow_matrix


def wide(items=40, n=300, density=0.3):
    draw = random.Random(9)
    return [(tuple(i for i in range(items) if draw.random() < density), 1) for _ in range(n)]


def grown(tree, **options):
    steps, calls, found = grow_matrix(tree, 8, (), 10_000, **options), None, []
    while calls is None:
        try:
            values, sizes, sup = next(steps)
        except StopIteration as end:
            calls = end.value[0]
            break
        at = 0
        for n, s in zip(sizes.tolist(), sup.tolist()):
            found.append((tuple(sorted(values[at : at + n].tolist())), s))
            at += n
    return sorted(found), calls


def test_few_calls_for_short_patterns():
    paths = wide()
    found, calls = grown(Matrix.of(paths, 8))
    plain, _ = run(paths, tables=False, min_count=8)
    assert found == plain and max(len(p) for p, _ in plain) >= 3
    heads = {p[1:] for p, _ in plain if len(p) > 1}  # trees that have an item left
    assert calls < len(heads) / 2


@pytest.mark.parametrize("must", [0, 7, 39])
def test_patterns_with_one_item(must):
    paths = wide()
    every = grown(Matrix.of(paths, 8))[0]
    assert grown(Matrix.of(paths, 8), must=must)[0] == [x for x in every if must in x[0]]


@pytest.mark.parametrize("pairs", [False, True])
def test_heavy_trees_without_a_log(pairs):
    options = {"min_count": 8, "owned": lambda r: r % 2, "heavy": heavy_test("header", 3), "pairs": pairs}
    assert run(wide(), log="none", **options)[0] == run(wide(), tables=False, **options)[0]
