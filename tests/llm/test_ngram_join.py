import random

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from patterngrow.llm import ngram_join as nj
from patterngrow.llm.components import connected_components
from patterngrow.llm.kernels import ascii_lower_table, blank_separators, shingle_sets

RULE = nj.Similarity(4, 85, 100)


def plain_set(text, k=4):
    low = (text or "").translate({c: c + 32 for c in range(65, 91)})
    words = [w for w in __import__("re").split(r"[\x20\x09-\x0D]+", low) if w]
    if not words:
        return frozenset()
    return frozenset([tuple(words)] if len(words) < k else [tuple(words[i : i + k]) for i in range(len(words) - k + 1)])


def brute(rows, rule=RULE):
    sets = [(i, plain_set(t, rule.words)) for i, t in rows]
    parent = list(range(len(sets)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in range(len(sets)):
        for b in range(a):
            x, y = sets[a][1], sets[b][1]
            if x and y and rule.den * min(len(x), len(y)) >= rule.num * max(len(x), len(y)) and rule.den * len(x & y) >= rule.num * len(x | y):
                parent[find(a)] = find(b)
    low = {}
    for k, (i, _) in enumerate(sets):
        if i is not None:
            low[find(k)] = min(i, low.get(find(k), i))
    return sorted(((i, len(s), low.get(find(k))) for k, (i, s) in enumerate(sets)), key=str)


def got(spark, rows, rule=RULE, **options):
    df = spark.createDataFrame([(i, t, 0) for i, t in rows], "doc_id long, text string, n long").repartition(5)
    return sorted((tuple(r) for r in nj.ngram_components(df, rule=rule, **options).collect()), key=str)


def corpus(seed, n=120):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(400)]
    passage = " ".join(rng.choice(words) for _ in range(60))
    rows, i = [], 0
    while len(rows) < n:
        base = [rng.choice(words) for _ in range(rng.choice([3, 8, 30, 120, 200]))]
        for _ in range(rng.choice([1, 1, 1, 2, 9])):
            copy = base[:]
            for _ in range(rng.choice([0, 0, 1, 2, 4])):
                copy[rng.randrange(len(copy))] = rng.choice(words)
            rows.append((i, " ".join(copy) + (" " + passage if rng.random() < 0.3 else "")))
            i += 1
    return rows


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_components_equal_brute_force(spark, seed):
    rows = corpus(seed)
    assert got(spark, rows) == brute(rows)


def test_default_rule_and_frequent_grams(spark):
    """A low bound for frequent n-grams splits the runs of a large group over many salts."""
    rng = random.Random(5)
    base = [f"b{i}" for i in range(90)]
    rows = [(i, " ".join(w if rng.random() > 0.02 else f"x{i}" for w in base)) for i in range(150)]
    rows += [(1000 + i, " ".join(f"o{i}-{j}" for j in range(20)) + " " + " ".join(base[:30])) for i in range(40)]
    rule = nj.Similarity()
    join = nj.NgramJoin(spark.createDataFrame(rows, "doc_id long, text string").repartition(4), rule, hot=8, counter_bits=16)
    assert sorted((tuple(r) for r in join.components().collect()), key=str) == brute(rows, rule)
    assert join.any_hot


def test_odd_rows(spark):
    rows = [(1, None), (2, ""), (3, " \t\n"), (4, "One two"), (5, "one  TWO"), (6, "one"), (None, "a b c d e"), (7, "A b C d e"), (7, "a b c d e"), (8, "x " * 30000), (9, "x " * 29000), (10, "É two"), (11, "é two")]
    assert got(spark, rows) == brute(rows)
    assert got(spark, []) == []


@settings(max_examples=80, deadline=None)
@given(st.lists(st.text("aAbB \n\té", max_size=60) | st.none(), max_size=8), st.integers(1, 5))
def test_sets(texts, k):
    sets = list(shingle_sets(pa.array(texts, pa.string()), k, blank_separators(), ascii_lower_table()))
    plain = [plain_set(t, k) for t in texts]
    assert [len(s) for s in sets] == [len(s) for s in plain]
    for i in range(len(texts)):
        for j in range(i):
            assert len(np.intersect1d(sets[i], sets[j])) == len(plain[i] & plain[j])


@settings(max_examples=200, deadline=None)
@given(st.integers(1, 400), st.integers(1, 400), st.integers(0, 400))
def test_filter_bounds(a, b, both):
    a, b = min(a, b), max(a, b)
    both = min(both, a)
    if 100 * both >= 85 * (a + b - both):
        assert both >= RULE.overlap(a, b)
        assert 100 * a >= 85 * b
        # the first shared n-gram lies within both prefixes
        assert a - both < RULE.index_prefix(a) and b - both < RULE.probe_prefix(b)
    else:
        assert both < RULE.overlap(a, b)


def test_connected_components_in_rounds(spark):
    rng = random.Random(3)
    chain = [(i, i + 1) for i in range(60)] + [(100 + i, 100 + (i + 1) % 40) for i in range(40)] + [(500, 700), (700, 500), (900, 900)]
    rng.shuffle(chain)
    links = spark.createDataFrame(chain, "a long, b long")
    expected = {i: 0 for i in range(61)} | {100 + i: 100 for i in range(40)} | {500: 500, 700: 500}
    for bound in (10, 10**6):
        assert {r["node"]: r["component"] for r in connected_components(links, bound).collect()} == expected
    assert connected_components(links.limit(0)).count() == 0


def test_a_pair_leaves_from_its_first_run_only(spark):
    """Two halves of a split group share many n-grams; each pair between them is emitted at most once."""
    rng = random.Random(9)
    base = [f"b{i}" for i in range(120)]
    rows = [(k, " ".join(w if rng.random() > 0.045 else f"x{k}-{i}" for i, w in enumerate(base))) for k in range(60)]
    join = nj.NgramJoin(spark.createDataFrame(rows, "doc_id long, text string").repartition(3), nj.Similarity(), carried=1000)
    made, real = [], join.members

    def members(placed, marked, exact):
        found = real(placed, marked, exact)
        made.append([(r["a"], r["b"]) for r in found.mapInArrow(nj._pairs_of_runs(join.rule, nj._all_crossings), "a bigint, b bigint").collect()])
        return found

    join.members = members
    assert sorted((tuple(r) for r in join.components().collect()), key=str) == brute(rows, nj.Similarity())
    assert made and all(len(pairs) == len(set(pairs)) for pairs in made) and sum(map(len, made))


@pytest.mark.parametrize("guests", [3, 10**6])
def test_guests_are_met_in_parts(guests):
    """A run with more guests than are held at once meets all of them."""
    rng = np.random.default_rng(2)
    n = 9000
    rule = nj.Similarity()
    own = np.arange(n) < 40
    rows = {"run": np.ones(n, dtype=np.int64), "token": np.ones(n, dtype=np.int64), "hot": np.ones(n, dtype=bool), "own": own, "exact": np.ones(n, dtype=bool), "n": np.full(n, 50, dtype=np.int32), "sig": rng.permutation(n).astype(np.int64) + 1, "p": np.zeros(n, dtype=np.int32), "component": np.arange(n)}
    table = pa.table({**rows, "sketch": pa.nulls(n, pa.binary()), "before": pa.array([[]] * n, pa.list_(pa.int64()))})
    pairs = [tuple(x) for b in nj._pairs_of_runs(rule, nj._all_crossings, guests)(table.to_batches(1000)) for x in zip(*(c.to_pylist() for c in b.columns))]
    sig = rows["sig"]
    wanted = {tuple(sorted((int(sig[i]), int(sig[j])))) for i in range(40) for j in range(n) if i != j}
    assert len(pairs) == len(wanted) and set(pairs) == wanted
