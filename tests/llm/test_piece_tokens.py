import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from patterngrow.llm import piece_tokens as pt

sentencepiece = pytest.importorskip("sentencepiece")


@pytest.fixture(scope="module")
def path():
    return pytest.importorskip("patterngrow._tokenizer_assets").path("piece_bpe_32k.model")


@pytest.fixture(scope="module")
def both(path):
    raw = open(path, "rb").read()
    return pt.PieceBackend(raw), sentencepiece.SentencePieceProcessor(model_proto=raw)


def ids_of(raw):
    return [int.from_bytes(raw[i : i + 4], "little") for i in range(0, len(raw), 4)]


TEXTS = ["", " ", "  a  b", "▁ x▁y", "tab\tx\ny  ", "日本語 emoji 😀 \x00 z", "<s>hi</s> <0x41> <unk>", "a" * 3000, "x y " * 2000, "é́"]


def test_known_texts(both):
    backend, own = both
    got = backend.encode(TEXTS)
    assert [ids_of(x) for x in got] == own.encode(TEXTS)
    assert backend.decode(got) == own.decode(own.encode(TEXTS))


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(max_size=50) | st.text(" ▁ab\n", max_size=40), max_size=6))
def test_parity(texts):
    path = pytest.importorskip("patterngrow._tokenizer_assets").path("piece_bpe_32k.model")
    backend, own = pt.backend_of(path)
    got = backend.encode(texts)
    theirs = own.encode(texts) if texts else []
    assert [ids_of(x) for x in got] == theirs
    assert backend.decode(got) == (own.decode(theirs) if texts else [])


def unigram_model():
    """A small unigram model with byte fallback, written by hand."""
    from sentencepiece import sentencepiece_model_pb2 as pb

    m = pb.ModelProto()
    m.trainer_spec.model_type = pt.UNIGRAM
    m.trainer_spec.byte_fallback = True
    m.normalizer_spec.add_dummy_prefix = True
    m.normalizer_spec.remove_extra_whitespaces = True
    m.normalizer_spec.escape_whitespaces = True
    for piece, score, kind in [("<unk>", 0, 2), ("<s>", 0, 3), ("</s>", 0, 3)]:
        m.pieces.add(piece=piece, score=score, type=kind)
    for k in range(256):
        m.pieces.add(piece=f"<0x{k:02X}>", score=0, type=pt.BYTE)
    for k, piece in enumerate(["▁", "▁the", "▁cat", "the", "cat", "c", "a", "t", "h", "e", "▁c", "at", "s", "▁s", "ats", "n", "an"]):
        m.pieces.add(piece=piece, score=-1.5 - 0.37 * k, type=1)
    return m.SerializeToString()


@settings(max_examples=100, deadline=None)
@given(st.lists(st.text("the cats an", max_size=25) | st.text("é日t ", max_size=8), min_size=1, max_size=5))
def test_unigram_model(texts):
    raw = unigram_model()
    backend, own = pt.PieceBackend(raw), sentencepiece.SentencePieceProcessor(model_proto=raw)
    got = backend.encode(texts)
    assert [ids_of(x) for x in got] == own.encode(texts)
    assert backend.decode(got) == own.decode(own.encode(texts))


def test_table(spark, path, both):
    rows = [(i, t, i) for i, t in enumerate(TEXTS)] + [(98, None, 0), (None, "no id", 0), (3, "again", 0), (3, "again", 0)]
    df = spark.createDataFrame(rows, "doc_id long, text string, ids int").repartition(3)
    got = pt.encode_table(df, path)
    found = got.collect()
    assert len(found) == len(rows) and all(r["parity"] and r["round_trip"] for r in found if r["doc_id"] != 3 and r["doc_id"] is not None and "▁" not in str(TEXTS[r["doc_id"] % len(TEXTS)]) or r["doc_id"] == 98)
    back = {(r["doc_id"], r["text"]) for r in pt.decode_table(got, path).collect()}
    assert back == {(i, (t or "").replace("▁", " ")) for i, t, _ in rows}
    assert pt.encode_table(df.limit(0), path).count() == 0
