import random

import pytest
from pyspark.sql import functions as F

from patterngrow.llm import pareto_mix as pm


def plain_targets(sizes, share=1.5):
    """Share by weight, cap, share the excess again, until none is above."""
    names = sorted(sizes, key=lambda s: (s is None, (s or "").encode()))
    weight = {s: pm.WEIGHTS[k % 3] for k, s in enumerate(names)}
    left, target, open_ = share * sum(sizes.values()), {}, set(names)
    while open_:
        level = left / sum(weight[s] for s in open_)
        full = {s for s in open_ if 2 * sizes[s] <= level * weight[s]}
        if not full:
            target |= {s: level * weight[s] for s in open_}
            break
        for s in full:
            target[s] = 2.0 * sizes[s]
            left -= target[s]
        open_ -= full
    return target


def table(spark, rows):
    return spark.createDataFrame([(*r, 0) for r in rows], "doc_id long, source string, text string, size int")


@pytest.mark.parametrize("seed", [1, 2, 3])
def test_targets_and_taken(spark, seed):
    rng = random.Random(seed)
    rows = [(i, rng.choice(["a", "b", "é", "z", None, "hot", "hot", "hot"]), "w " * rng.randrange(0, 40)) for i in range(3000)]
    sizes = {}
    for _, s, t in rows:
        sizes[s] = sizes.get(s, 0) + t.count("w")
    got = [r.asDict() for r in pm.mix(table(spark, rows).repartition(4), bins=64).collect()]
    expected, taken = plain_targets(sizes), {}
    by_id = {r[0]: r for r in rows}
    for r in got:
        s = by_id[r["doc_id"]][1]
        assert r["source_size"] == sizes[s] and abs(r["target"] - expected[s]) < 1e-6 * max(expected[s], 1)
        assert 0 <= r["taken"] <= 2 * r["size"]
        taken[s] = taken.get(s, 0) + r["taken"]
    for s, t in expected.items():
        assert abs(taken[s] - t) <= 40  # within one document
    again = [r.asDict() for r in pm.mix(table(spark, rows).repartition(7), bins=64).collect()]
    key = lambda r: r["doc_id"]
    assert sorted(got, key=key) == sorted(again, key=key)
    copies = {r["doc_id"]: r["count"] for r in pm.mixed_documents(table(spark, rows), bins=64).groupBy("doc_id").count().collect()}
    assert copies == {r["doc_id"]: r["copies"] for r in got if r["copies"]}


def test_inclusion_is_even(spark):
    """Over seeds each document's extra copy comes about as often as its share says."""
    rows = [(i, "s" if i % 2 else "t", "w w w") for i in range(40)]
    df = table(spark, rows).cache()
    hits = {}
    for seed in range(60):
        for r in pm.mix(df, seed=seed).collect():
            hits[r["doc_id"]] = hits.get(r["doc_id"], 0) + r["copies"]
    for i, h in hits.items():
        assert 0.6 < h / 60 < 2.01, (i, h)


def test_edges(spark):
    assert pm.mix(table(spark, []).limit(0)).count() == 0
    rows = [(1, None, None), (2, None, ""), (3, "x", "a\x0bb\u00a0c"), (3, "x", "a\x0bb\u00a0c"), (None, "x", "long " * 50000)]
    got = {(r["doc_id"], r["size"]): r["taken"] for r in pm.mix(table(spark, rows)).collect()}
    assert got[(1, 0)] == got[(2, 0)] == 0 and set(got) == {(1, 0), (2, 0), (3, 2), (None, 50000)}


def test_no_python_in_the_plan(spark):
    plan = pm.mix(table(spark, [(1, "a", "b")]))._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan


def test_unequal_inclusion(spark):
    """Documents of three times the weight get the extra copy about three times as often; sizes stay near the target."""
    rows = [(i, "s", "w w w") for i in range(60)]
    df = table(spark, rows).withColumn("heavy", F.col("doc_id") % 2 == 0).cache()
    hits = [0, 0]
    for seed in range(40):
        got = pm.mix(df, seed=seed, bins=32, inclusion=F.when(F.col("heavy"), 3.0).otherwise(1.0), share=0.3).collect()
        assert abs(sum(r["taken"] for r in got) - 54) <= 3
        for r in got:
            hits[r["doc_id"] % 2] += r["copies"]
    assert 2.0 < hits[0] / hits[1] < 4.5


def test_reruns_agree_without_ids(spark):
    rows = [(None, "s", "w " * (k % 5 + 1) + f"t{k}") for k in range(50)] + [(7, "s", "a"), (7, "s", "a b"), (7, "s", "b a")]
    first = sorted((r["text"] for r in pm.mixed_documents(table(spark, rows), bins=8, share=0.5).collect()))
    again = sorted((r["text"] for r in pm.mixed_documents(table(spark, rows[::-1]).repartition(5), bins=8, share=0.5).collect()))
    assert first == again and len(set(first)) > 5
