import zlib

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from patterngrow.llm import ranked_ids as ri

PATH = "word_bpe_49k.json"


@pytest.fixture(scope="module")
def path():
    return pytest.importorskip("patterngrow._tokenizer_assets").path(PATH)


@settings(max_examples=100, deadline=None)
@given(st.lists(st.integers(0, 2**32 - 1) | st.integers(0, 300), max_size=50))
def test_packing_round_trip(ids):
    control, data = ri.pack(np.array(ids, dtype="<u4"))
    assert len(control) == -(-len(ids) // 4)
    assert ri.unpack(np.frombuffer(control, np.uint8), np.frombuffer(data, np.uint8), len(ids)).tolist() == ids


def test_segment_round_trip():
    docs, sizes, ids = ri.read_segment(ri.write_segment(np.array([3, 9]), np.array([2, 3]), np.array([5, 70000, 1, 2, 300])))
    assert (docs.tolist(), sizes.tolist(), ids.tolist()) == ([3, 9], [2, 3], [5, 70000, 1, 2, 300])


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(max_size=60) | st.text("aB'sltd 1½é×ßÀµ\n.,<|>#", max_size=60), max_size=5))
def test_word_path_equals_library(texts):
    path = pytest.importorskip("patterngrow._tokenizer_assets").path(PATH)
    encoder = ri.WordEncoder(path)
    assert encoder.by_word
    texts = [t.encode("utf-8", "ignore").decode() for t in texts]
    assert encoder.encode(texts) == encoder._whole(texts)


def brute(rows, path):
    from tokenizers import Tokenizer

    t, start, out = Tokenizer.from_file(path), 0, []
    for i, text in sorted(rows, key=lambda r: (r[0] is not None, r[0] or 0)):
        ids = t.encode(text or "", add_special_tokens=False).ids + [2]
        out.append((i, start, len(ids), zlib.crc32(np.array(ids, dtype="<u4").tobytes())))
        start += len(ids)
    return out


def test_store_equals_brute_force(spark, path):
    rows = [(i * 13 % 50, "word " * (i % 7) + f"Item {i}, it's ÉTÉ 日本語 <|endoftext|>" * (i % 3)) for i in range(50)] + [(60, None), (61, ""), (62, "long " * 5000), (None, "no id"), (-5, "first")]
    df = spark.createDataFrame([(a, b, "x") for a, b in rows], "doc_id long, text string, part string").repartition(5)
    got = ri.RankedStore.write(df, path, 2, most_tokens=40).read()
    assert sorted([tuple(r) for r in got.collect()], key=lambda r: r[1]) == brute(rows, path)


def test_repeated_rows_and_empty_table(spark, path):
    df = spark.createDataFrame([(1, "same text")] * 3, "doc_id long, text string")
    got = sorted(tuple(r) for r in ri.RankedStore.write(df, path, 2).read().collect())
    assert [r[1] for r in got] == [0, 3, 6] and len({r[3] for r in got}) == 1
    assert ri.RankedStore.write(df.limit(0), path, 2).read().count() == 0


def test_whole_table(spark, path):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    got = sorted([tuple(r) for r in ri.RankedStore.write(docs, path, 2).read().collect()], key=lambda r: r[1])
    assert got == brute([tuple(r) for r in docs.select("doc_id", "text").collect()], path)


def test_another_added_token_goes_through_the_library(path, tmp_path):
    """A file with one more added token, in any case, and a file that splits otherwise."""
    import json

    read = json.load(open(path, encoding="utf-8"))
    read["added_tokens"].append({"id": 49408, "content": "[MASK]", "single_word": False, "lstrip": False, "rstrip": False, "normalized": False, "special": True})
    more = tmp_path / "more.json"
    more.write_text(json.dumps(read), encoding="utf-8")
    encoder = ri.WordEncoder(str(more))
    texts = ["a [MASK] b", "plain words", "[mask]", "<|endoftext|> x", "<| y"]
    assert encoder.by_word and encoder.encode(texts) == encoder._whole(texts) and 49408 in np.frombuffer(encoder.encode(texts)[0], "<u4")
    read["pre_tokenizer"]["pretokenizers"][0]["pattern"]["Regex"] = "[a-z]+"
    other = tmp_path / "other.json"
    other.write_text(json.dumps(read), encoding="utf-8")
    encoder = ri.WordEncoder(str(other))
    assert not encoder.by_word and encoder.encode(texts) == encoder._whole(texts)


def test_ten_thousand_documents(spark, path):
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet")
    got = sorted([tuple(r) for r in ri.RankedStore.write(docs, path, 2).read().collect()], key=lambda r: r[1])
    assert got == brute([tuple(r) for r in docs.select("doc_id", "text").collect()], path)
