"""The pipeline's stages against plain versions, and the whole-table queries."""

import hashlib

import sys
from pathlib import Path

import pytest
from support import SF, difference

sys.path.insert(0, str(Path(__file__).parent))
from test_ngram_join import brute  # noqa: E402

import corpus_pipeline
from patterngrow.llm import exact_dedup, ngram_join, toxicity
from patterngrow.llm.queries import ORACLES, QUERIES


@pytest.mark.parametrize("name", sorted(ORACLES))
def test_query_equals_sql(spark, name):
    assert difference(QUERIES[name](spark, SF), ORACLES[name]) == ""


def test_stages_on_whole_table(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    names = docs.columns
    stages = dict(corpus_pipeline.STAGES)
    kept = stages["toxicity"](spark, docs, SF)
    assert kept.columns == names
    flagged = {r["doc_id"] for r in QUERIES["op3_classifier_chain_toxicity"](spark, SF).where("is_toxic").collect()}
    assert {r["doc_id"] for r in kept.select("doc_id").collect()} == {r["doc_id"] for r in docs.select("doc_id").collect()} - flagged

    one = stages["exact dedup"](spark, docs, SF)
    last = {}
    for r in docs.collect():
        last[r["text"]] = max(r["doc_id"], last.get(r["text"], -1))
    assert one.columns == names and sorted(r["doc_id"] for r in one.collect()) == sorted(last.values())

    near = stages["n-gram Jaccard join"](spark, docs, SF)
    found = brute([(r["doc_id"], r["text"]) for r in docs.collect()], ngram_join.Similarity())
    assert near.columns == names and sorted(r["doc_id"] for r in near.collect()) == [i for i, _, c in sorted(found) if i == c]

    mixed = stages["mixing sources"](spark, docs, SF)
    taken = {r["doc_id"]: r["taken"] // r["size"] for r in QUERIES["op8_pareto_order_mix"](spark, SF).collect() if r["taken"]}
    counts = {r["doc_id"]: r["count"] for r in mixed.groupBy("doc_id").count().collect()}
    assert mixed.columns == names and counts == taken

    ids = stages["SentencePiece encoding"](spark, docs, SF)
    assert ids.where("parity and round_trip").count() == docs.count()


def test_run(spark):
    out = corpus_pipeline.run(spark, "/root/testdata/sf0.001")
    assert 0 < out.count() and out.where("not parity").count() == 0


def test_held_out_toxicity(spark):
    """Trained on documents of even id, judged on labelled ones of odd id."""
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    chain = toxicity.train(docs, labels.where("doc_id % 2 = 0"))
    scored = toxicity.score(docs.select("doc_id", "text"), chain).join(labels.where("doc_id % 2 = 1"), "doc_id")
    rows = [(r["toxic"], r["probabilities"][1] >= 0.35, r["quality"] == 0, r["probabilities"][0] >= 0.5) for r in scored.collect()]
    hit = sum(t == 1 and p for t, p, _, _ in rows)
    assert hit >= 0.9 * sum(t == 1 for t, *_ in rows)
    assert sum(t == 0 and p for t, p, *_ in rows) <= 0.005 * len(rows)
    assert sum(a == b for *_, a, b in rows) >= 0.97 * len(rows)


def test_toxicity_edges(spark):
    docs = spark.createDataFrame([(1, None, "x"), (2, "", "y"), (3, "fine words", None), (3, "fine words", None), (None, "z " * 50000, "q")], "doc_id long, text string, quality string")
    labels = spark.createDataFrame([(1, 1, 0), (2, None, 1), (99, 0, 1)], "doc_id long, quality int, toxic int")
    got = toxicity.toxicity(docs, labels)
    assert got.count() == 5 and got.where("is_toxic").count() == 0
    assert toxicity.without_toxic(docs, labels).columns == docs.columns
    assert toxicity.toxicity(docs.limit(0), labels.limit(0)).count() == 0
    only = spark.createDataFrame([(i, "vile slur" if i % 2 else "kind word") for i in range(40)], "doc_id long, text string")
    marks = spark.createDataFrame([(i, 1, i % 2) for i in range(40)], "doc_id long, quality int, toxic int")
    assert {r["doc_id"] for r in toxicity.toxicity(only, marks).where("is_toxic").collect()} == {i for i in range(40) if i % 2}


def test_exact_dedup_edges(spark):
    rows = [(1, "a"), (2, "a"), (2, "a"), (3, None), (4, ""), (None, "a"), (None, "only"), (7, "b" * 100000)]
    df = spark.createDataFrame([(i, t, 0) for i, t in rows], "doc_id long, text string, key int")
    got = sorted((tuple(r) for r in exact_dedup.exact_dedup(df, bucket_keys=2, max_depth=6, combine_bytes=10).collect()), key=str)
    last, size = {}, {}
    for i, t in rows:
        last[t or ""] = max([x for x in (last.get(t or ""), i) if x is not None], default=None)
        size[t or ""] = size.get(t or "", 0) + 1
    assert got == sorted(((i, last[t or ""], size[t or ""], i == last[t or ""], hashlib.sha256((t or "").encode()).hexdigest()) for i, t in rows), key=str)
    one = exact_dedup.one_of_each(df)
    assert one.columns == df.columns and one.count() == 4
    assert exact_dedup.exact_dedup(df.limit(0)).count() == 0


def test_directory_and_collisions():
    import numpy as np
    import pyarrow as pa

    rng = np.random.default_rng(1)
    histogram = rng.integers(0, 20, 256)
    histogram[17] = 500  # one prefix that cannot be split far enough
    d = exact_dedup.grow_directory(histogram, 60)
    load = np.bincount(d.bucket_of((np.arange(256, dtype=np.uint64) << np.uint64(56)).view(np.int64)), weights=histogram, minlength=d.n_buckets)
    assert load.sum() == histogram.sum() and sorted(load)[-2] <= 60 and len(d.slots) == 1 << d.depth
    assert (np.diff(d.slots) >= 0).all()  # buckets are key ranges
    batch = pa.RecordBatch.from_arrays([pa.array([0] * 4, pa.int32()), pa.array([5] * 4, pa.int64()), pa.array(["x", "y", "x", "y"]), pa.array([1, 2, 9, 4], pa.int64()), pa.array([1, 1, 2, 3], pa.int64())], names=["bucket", "key", "text", "last_id", "copies"])
    out = pa.Table.from_batches(exact_dedup.chain_collisions(iter([batch]))).to_pylist()
    assert [(r["chain"], r["keep_id"], r["group_size"]) for r in out] == [(0, 9, 3), (1, 4, 4)]


def test_one_of_each_keeps_other_columns(spark):
    """Rows equal in id and text but not otherwise: one of them stays, the same in every run; beyond the broadcast bound too."""
    rows = [(1, "a", "x", 1), (2, "a", "y", 2), (2, "a", "z", 3), (None, "n", "p", 4), (None, "n", "q", 5), (3, None, "r", 6), (4, "", "s", 7), (5, "only", "t", 8)]
    df = spark.createDataFrame(rows, "doc_id long, text string, sha string, id int")
    runs = [sorted(map(tuple, exact_dedup.one_of_each(d).collect()), key=str) for d in (df, df.repartition(5), df.orderBy(df["id"].desc()))]
    assert runs[0] == runs[1] == runs[2] and len(runs[0]) == 4
    assert {r[:2] for r in runs[0]} == {(2, "a"), (None, "n"), (4, ""), (5, "only")} and set(runs[0]) <= set(rows)
    assert exact_dedup.one_of_each(df.limit(0)).count() == 0
