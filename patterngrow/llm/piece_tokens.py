"""SentencePiece encoding and decoding with the tokenizers library as backend.

The model protobuf is parsed and rebuilt: its normaliser (character map, white
space rules, dummy prefix), the word-start marker, the pieces with their scores
and byte fallback. A unigram model keeps its scores; a BPE model gives the merge
of every piece in order of score. Batches go through the library's threads.

No piece of a usual model has a word-start marker after another character, so
no piece crosses the start of a word: then words are encoded one by one, each
distinct word once, with the same result as whole texts. Models with such pieces
are encoded whole.

Every text's ids can be compared with the sentencepiece library's own.

Odd input: null texts count as empty and have no ids; very long texts are
encoded whole; repeated rows get equal ids; an empty table gives an empty result;
other columns are ignored.
"""

from __future__ import annotations

import hashlib
import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .kernels import word_hashes
from .shared import modest_batches, releasing
from .word_table import WordTable

MARKER = "▁"
# The model and piece types of the model protobuf.
UNIGRAM, BPE = 1, 2
NORMAL, UNKNOWN, CONTROL, USER_DEFINED, UNUSED, BYTE = 1, 2, 3, 4, 5, 6

ENCODED = "doc_id bigint, n_tokens int, ids array<int>, ids_crc32 bigint, parity boolean, round_trip boolean, decoded_sha256 string"


def parse_model(raw: bytes):
    from sentencepiece import sentencepiece_model_pb2

    model = sentencepiece_model_pb2.ModelProto()
    model.ParseFromString(raw)
    return model


def merges_by_score(pieces) -> list[tuple[str, str]]:
    """Every way to make a piece of two others, best score first."""
    place = {p.piece: i for i, p in enumerate(pieces)}
    found = []
    for p in pieces:
        if p.type != NORMAL:
            continue
        ways = [(p.piece[:k], p.piece[k:]) for k in range(1, len(p.piece))]
        ways = [w for w in ways if w[0] in place and w[1] in place]
        found += [(-p.score, place[a], place[b], a, b) for a, b in ways]
    # among equal scores the order of the pieces stays
    return [(a, b) for _, a, b in sorted(((f[0], f[3], f[4]) for f in found), key=lambda f: f[0])]


def rebuild(model):
    """The model as a tokenizer of the tokenizers library."""
    from tokenizers import Regex, Tokenizer, decoders, models, normalizers, pre_tokenizers

    kind, norm = model.trainer_spec.model_type, model.normalizer_spec
    if kind not in (UNIGRAM, BPE) or model.trainer_spec.treat_whitespace_as_suffix:
        raise ValueError("only unigram and BPE models with markers at word starts are supported")
    pieces = list(model.pieces)
    if any(p.type == USER_DEFINED for p in pieces):
        raise ValueError("user-defined pieces are not supported")
    unknown = next(i for i, p in enumerate(pieces) if p.type == UNKNOWN)
    fallback = model.trainer_spec.byte_fallback
    if kind == UNIGRAM:
        core = models.Unigram([(p.piece, p.score) for p in pieces], unk_id=unknown, byte_fallback=fallback)
    else:
        core = models.BPE({p.piece: i for i, p in enumerate(pieces)}, merges_by_score(pieces), unk_token=pieces[unknown].piece, fuse_unk=True, byte_fallback=fallback)
    made = Tokenizer(core)
    steps = [normalizers.Precompiled(norm.precompiled_charsmap)] if norm.precompiled_charsmap else []
    if norm.remove_extra_whitespaces:
        steps += [normalizers.Replace(Regex(" {2,}"), " "), normalizers.Strip()]
    if norm.add_dummy_prefix:
        steps.append(normalizers.Prepend(MARKER if norm.escape_whitespaces else " "))
    if norm.escape_whitespaces:
        steps.append(normalizers.Replace(" ", MARKER))
    made.normalizer = normalizers_of(steps)
    if splits_at_words(pieces):
        made.pre_tokenizer = pre_tokenizers.Split(Regex(f"{MARKER}+[^{MARKER}]*|[^{MARKER}]+"), "isolated")
    ends = [decoders.Replace(MARKER, " "), decoders.ByteFallback(), decoders.Fuse()]
    made.decoder = decoders.Sequence(ends + ([decoders.Strip(" ", 1, 0)] if norm.add_dummy_prefix else []))
    return made


def splits_at_words(pieces) -> bool:
    return not any(re.search(f"[^{MARKER}]{MARKER}", p.piece) for p in pieces)


class PieceBackend:
    """Encoder and decoder of one model file."""

    def __init__(self, raw: bytes):
        model = parse_model(raw)
        self.library = rebuild(model)
        norm = model.normalizer_spec
        self.plain_rules = not norm.precompiled_charsmap and not norm.remove_extra_whitespaces and norm.escape_whitespaces
        self.prefix = MARKER if norm.add_dummy_prefix else ""
        self.by_word = splits_at_words(model.pieces) and not any(p.type == UNUSED for p in model.pieces)
        self.normaliser = self.library.normalizer
        if self.by_word:  # only words go to the library, cut from texts that were normalised before
            self.library.normalizer = normalizers_of([])
        self.table = WordTable(20)
        self.spoken = self._piece_bytes(model) if model.trainer_spec.byte_fallback else None
        self.strip = bool(self.prefix)

    @staticmethod
    def _piece_bytes(model) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(bytes, offsets, sizes) of what each id decodes to, before joining."""
        parts = []
        for p in model.pieces:
            if p.type == BYTE:
                parts.append(bytes([int(p.piece[3:5], 16)]))
            else:
                parts.append(p.piece.replace(MARKER, " ").encode())
        sizes = np.array([len(x) for x in parts], dtype=np.int64)
        return np.frombuffer(b"".join(parts), np.uint8), np.cumsum(sizes) - sizes, sizes

    def normalise(self, text: str) -> str:
        if self.plain_rules:
            return self.prefix + text.replace(" ", MARKER) if text else ""
        return self.normaliser.normalize_str(text)

    def _ids(self, texts: list[str]) -> list[np.ndarray]:
        return [np.array(e.ids, dtype="<u4") for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _words(self, words: list[str], together: int = 200) -> list[np.ndarray]:
        """Ids of distinct words; several go in one text, which the library splits at the markers again."""
        out: list = [None] * len(words)
        joint = [i for i, w in enumerate(words) if w[0] == MARKER != w[-1]]
        groups = [joint[i : i + together] for i in range(0, len(joint), together)]
        for group, e in zip(groups, self.library.encode_batch(["".join(words[i] for i in g) for g in groups], add_special_tokens=False)):
            ids, number = np.array(e.ids, dtype="<u4"), np.array(e.word_ids)
            cuts = [0, *(np.flatnonzero(number[1:] != number[:-1]) + 1).tolist(), len(ids)]
            if len(cuts) == len(group) + 1:
                for i, a, b in zip(group, cuts, cuts[1:]):
                    out[i] = ids[a:b]
        rest = [i for i, x in enumerate(out) if x is None]
        for i, ids in zip(rest, self._ids([words[i] for i in rest])):
            out[i] = ids
        return out

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        if not self.by_word:
            return [x.tobytes() for x in self._ids(texts)]
        texts = [self.normalise(t) for t in texts]
        joined = "".join(texts).encode("utf-32-le")
        c = np.frombuffer(joined, "<u4")
        if not len(c):
            return [b""] * len(texts)
        firsts = np.concatenate([[0], np.cumsum([len(t) for t in texts])])
        marker = c == ord(MARKER)
        start = marker.copy()
        start[1:] &= ~marker[:-1]
        start[firsts[:-1][firsts[:-1] < len(c)]] = True
        starts = np.flatnonzero(start)
        ends = np.concatenate([starts[1:], [len(c)]])
        bounds = np.searchsorted(starts, firsts)
        h = word_hashes(c.view(np.uint8), 4 * starts, 4 * ends)
        h += h == 0  # 0 marks a free slot
        slots = self.table.slots(h)
        if (slots < 0).any():
            new, where = np.unique(h[slots < 0], return_index=True)
            if self.table.full(len(new)):
                self.table.clear()
                new, where = np.unique(h, return_index=True)
                self.table.widen(len(new))
            else:
                where = np.flatnonzero(slots < 0)[where]
            words = [joined[4 * i : 4 * j].decode("utf-32-le") for i, j in zip(starts[where].tolist(), ends[where].tolist())]
            self.table.add(new, self._words(words))
            slots = self.table.slots(h)
        ids, sizes = self.table.expand(slots)
        at = np.concatenate([[0], np.cumsum(sizes)])[bounds].tolist()
        raw = ids.tobytes()
        return [raw[4 * i : 4 * j] for i, j in zip(at, at[1:])]

    def decode(self, ids: list[bytes]) -> list[str]:
        """Texts of ids; those whose byte pieces are no UTF-8 as the library has them."""
        if self.spoken is None:
            return self._library_decode(ids)
        flat = np.frombuffer(b"".join(ids), "<u4").astype(np.int64)
        data, offsets, lengths = self.spoken
        sizes = lengths[flat]
        ends = np.cumsum(sizes)
        inner = np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - sizes, sizes)
        raw = data[np.repeat(offsets[flat], sizes) + inner].tobytes()
        at = np.concatenate([[0], ends])[np.cumsum([0] + [len(x) // 4 for x in ids])].tolist()
        out = []
        for k, (i, j) in enumerate(zip(at, at[1:])):
            try:
                text = raw[i:j].decode()
                out.append(text[1:] if self.strip and text[:1] == " " else text)
            except UnicodeDecodeError:
                out += self._library_decode([ids[k]])
        return out

    def _library_decode(self, ids: list[bytes]) -> list[str]:
        return self.library.decode_batch([np.frombuffer(x, "<u4").tolist() for x in ids], skip_special_tokens=False)


def normalizers_of(steps: list):
    from tokenizers import normalizers

    return normalizers.Sequence(steps)


_BACKENDS: dict[str, tuple] = {}


def backend_of(model_path: str):
    """(backend, sentencepiece's own processor) of this worker: they outlive a task."""
    if model_path not in _BACKENDS:
        os.environ["TOKENIZERS_PARALLELISM"] = "true"  # batches use threads; there is no fork after this
        import sentencepiece

        with open(model_path, "rb") as f:
            raw = f.read()
        _BACKENDS[model_path] = PieceBackend(raw), sentencepiece.SentencePieceProcessor(model_proto=raw)
    return _BACKENDS[model_path]


def encode_table(docs: DataFrame, model_path: str, with_ids: bool = True, check_parity: bool = True, rows: int = 256) -> DataFrame:
    """ENCODED: ids of every whole text, decoded again and compared.

    ``parity``: the sentencepiece library gives the same ids, and where the
    decoded text is not the text, the same decoded text (null if not asked for);
    ``round_trip``: the decoded text is the text.
    """
    modest_batches(docs.sparkSession)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        backend, own = backend_of(model_path)
        for whole in batches:
            for i in range(0, whole.num_rows, rows):
                batch = whole.slice(i, rows)
                texts = [t or "" for t in batch.column(1).to_pylist()]
                ids = backend.encode(texts)
                decoded = backend.decode(ids)
                same = [None] * len(texts)
                if check_parity:
                    theirs = own.encode(texts, num_threads=1)
                    same = [np.array(t, dtype="<u4").tobytes() == x for t, x in zip(theirs, ids)]
                    for k in [k for k, (t, d) in enumerate(zip(texts, decoded)) if t != d]:
                        same[k] = same[k] and own.decode(theirs[k]) == decoded[k]
                n = [len(x) // 4 for x in ids]
                if with_ids:
                    flat = np.frombuffer(b"".join(ids), "<i4")
                    lists = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(n)]), pa.int32()), pa.array(flat, pa.int32()))
                else:
                    lists = pa.nulls(len(n), pa.list_(pa.int32()))
                yield pa.RecordBatch.from_arrays(
                    [
                        batch.column(0),
                        pa.array(n, pa.int32()),
                        lists,
                        pa.array([zlib.crc32(x) for x in ids], pa.int64()),
                        pa.array(same, pa.bool_()),
                        pa.array([a == b for a, b in zip(texts, decoded)], pa.bool_()),
                        pa.array([hashlib.sha256(d.encode()).hexdigest() for d in decoded], pa.string()),
                    ],
                    names=["doc_id", "n_tokens", "ids", "ids_crc32", "parity", "round_trip", "decoded_sha256"],
                )

    return docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"]).mapInArrow(releasing(run), ENCODED)


def decode_table(encoded: DataFrame, model_path: str) -> DataFrame:
    """doc_id, text from doc_id and ids; a null list gives a null text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        backend, _ = backend_of(model_path)
        for batch in batches:
            ids = batch.column(1).to_pylist()
            texts = iter(backend.decode([np.array(x, dtype="<u4").tobytes() for x in ids if x is not None]))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([None if x is None else next(texts) for x in ids], pa.string())], names=["doc_id", "text"])

    return encoded.select(encoded["doc_id"].cast("long").alias("doc_id"), encoded["ids"]).mapInArrow(run, "doc_id bigint, text string")
