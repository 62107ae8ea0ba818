"""Token-id output: frequency-ranked ids in byte-aligned variable-length coding.

Texts are encoded once, with a file of the tokenizers library, and dealt by id
range to *segments* of consecutive documents. The ids of all segments are then
counted, ranked by frequency (ties by id), and each id is written as its rank in
1 to 4 bytes. The lengths stand apart in control bytes, two bits per id, so a
reader finds all places with one table lookup and a running sum.

A segment is self-contained binary: a header, doc ids, ids per document, control
bytes, data bytes. Segments are rows of Parquet files, so that they can be read
and written wherever Spark can. The rank table and the offset of each id range
are small files beside them.

Odd input: null texts count as empty and give the end id alone; rows of equal
ids keep all their rows, ordered by their ids' bytes; a null doc_id comes first;
an empty table gives no segment; columns other than doc_id and text are ignored.
"""

from __future__ import annotations

import json
import os
import re
import struct
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .kernels import word_hashes
from .shared import modest_batches, range_bounds, remove, scratch, shuffle_width, stored
from .word_table import WordTable

# The mark and version of a segment and its header.
MAGIC, VERSION = b"RKID", 1
HEADER = struct.Struct("<4sIQQQ")
FIRST = -(1 << 63)

#: Lengths of the four ids of each control byte.
LENGTHS = ((np.arange(256)[:, None] >> np.array([0, 2, 4, 6])) & 3).astype(np.uint8) + 1

IDS = "part int, place bigint, n int, ids binary"
RUNS = "part int, segment int, first_id bigint, documents bigint, tokens bigint, places binary, sizes binary, ids binary"
SEGMENT = "part int, segment int, first_id bigint, documents bigint, tokens bigint, payload binary"

# Characters that the word path handles: no normalisation but lower case touches
# them, and their classes are those of the table below. Other texts go whole
# through the library.
_SIMPLE = re.compile(r"[\t\n\x0b\x0c\r\x20-\x7e\xa1-įı-ɏ]*")
BLANK, LETTER, DIGIT, OTHER = range(4)


def _class_table() -> np.ndarray:
    table = np.full(0x250, OTHER, dtype=np.uint8)
    for i in range(0x250):
        ch = chr(i)
        table[i] = BLANK if ch.isspace() else LETTER if ch.isalpha() else DIGIT if ch.isnumeric() else OTHER
    return table


def word_starts(c: np.ndarray, kind: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Starts and ends of the words among lower-case characters ``c`` of classes ``kind``.

    A word is a run of letters, one digit, a run of other characters, or an
    apostrophe with one of the endings s, t, m, d, re, ve, ll.
    """
    n = len(c)
    padded, kinds = np.concatenate([c, [0, 0, 0]]), np.concatenate([kind, np.zeros(3, np.uint8)])
    start = np.zeros(n + 4, dtype=bool)
    start[:n] = kind == DIGIT
    start[1:n] |= kind[1:] != kind[:-1]
    start[:1] = True
    start[:n] &= kind != BLANK
    q = np.flatnonzero(start[:n] & (c == 39))
    q = q[kinds[q + 1] == LETTER]
    one = np.isin(padded[q + 1], [ord(x) for x in "stmd"])
    two = np.isin(padded[q + 1].astype(np.int64) << 16 | padded[q + 2], [ord(x[0]) << 16 | ord(x[1]) for x in ("re", "ve", "ll")])
    start[q[one | two] + 1] = False
    for some, length in ((one, 2), (two, 3)):
        after = q[some] + length
        start[after] |= kinds[np.minimum(after, n + 2)] == LETTER
    edge = start[:n] | (kind == BLANK)
    at = np.flatnonzero(edge)
    begins = start[at]
    return at[begins], np.concatenate([at[1:], [n]])[begins] if len(at) else at


# What the tokenizer files say whose words ``word_starts`` finds.
NORMAL_FORM = [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]
WORD_SPLIT = r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"


def splits_by_word(read: dict) -> bool:
    """Whether the normaliser and the splitter of a tokenizer file are those of the word path, and ids follow from words."""
    steps = (read.get("normalizer") or {}).get("normalizers")
    splits = (read.get("pre_tokenizer") or {}).get("pretokenizers") or [{}]
    first = splits[0]
    return (
        steps == NORMAL_FORM
        and first.get("type") == "Split"
        and first.get("pattern") == {"Regex": WORD_SPLIT}
        and first.get("invert") is True
        and all(x.get("type") == "ByteLevel" and not x.get("use_regex", True) and not x.get("add_prefix_space", True) for x in splits[1:])
        and (read.get("model") or {}).get("type") == "BPE"
        and (read.get("model") or {}).get("dropout") is None
    )


class WordEncoder:
    """Encodes texts with a tokenizer file; its words are encoded once and kept.

    The word path needs a tokenizer that lower-cases, drops white space and
    splits words as ``word_starts`` does. Whether it does is read from the file,
    and checked on some texts against the library; else all texts go whole
    through the library, as do texts that hold an added token of the file. Words
    are told apart by 64-bit hashes.
    """

    def __init__(self, path: str):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_file(path)
        with open(path, encoding="utf-8") as f:
            read = json.load(f)
        added = sorted({t["content"] for t in read.get("added_tokens") or [] if t["content"]})
        self.added = re.compile("|".join(map(re.escape, added)), re.IGNORECASE) if added else None
        shared = os.path.commonprefix(added)
        self.mark = shared if shared.lower() == shared.upper() else ""  # part of every added token, in any case
        self.table = WordTable()
        self.kinds = _class_table()
        probe = ["The word's 3rd, it'll ÉTÉ naïve-test 12½ ß", "a\tb\r\nc?!'d", "", "x" * 50]
        self.by_word = splits_by_word(read) and self._by_word(probe) == self._whole(probe)

    def _simple(self, text: str) -> bool:
        return bool(_SIMPLE.fullmatch(text)) and not (self.added and self.mark in text and self.added.search(text))

    def _words(self, words: list[str], together: int = 200) -> list[np.ndarray]:
        """Ids of words: several in one text, which the library splits at the blanks again."""
        out: list[np.ndarray] = []
        groups = [words[i : i + together] for i in range(0, len(words), together)]
        for group, e in zip(groups, self.library.encode_batch([" ".join(g) for g in groups], add_special_tokens=False)):
            ids, number = np.array(e.ids, dtype="<u4"), np.array(e.word_ids)
            cuts = [0, *(np.flatnonzero(number[1:] != number[:-1]) + 1).tolist(), len(ids)]
            if len(cuts) != len(group) + 1:
                out += [np.frombuffer(x, "<u4") for x in self._whole(group)]
                continue
            out += [ids[i:j] for i, j in zip(cuts, cuts[1:])]
        return out

    def _whole(self, texts: list[str]) -> list[bytes]:
        return [np.array(e.ids, dtype="<u4").tobytes() for e in self.library.encode_batch_fast(texts, add_special_tokens=False)]

    def _by_word(self, texts: list[str]) -> list[bytes]:
        joined = "\n".join(texts).lower().encode("utf-16-le")
        c = np.frombuffer(joined, "<u2")
        starts, ends = word_starts(c, self.kinds[c])
        lengths = np.array([len(t) + 1 for t in texts])
        bounds = np.searchsorted(starts, np.concatenate([[0], np.cumsum(lengths)]))
        h = word_hashes(c.view(np.uint8), 2 * starts, 2 * ends)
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
            words = [joined[2 * i : 2 * j].decode("utf-16-le") for i, j in zip(starts[where].tolist(), ends[where].tolist())]
            self.table.add(new, self._words(words))
            slots = self.table.slots(h)
        ids, sizes = self.table.expand(slots)
        at = np.concatenate([[0], np.cumsum(sizes)])[bounds].tolist()
        raw = ids.tobytes()
        return [raw[4 * i : 4 * j] for i, j in zip(at, at[1:])]

    def encode(self, texts: list[str]) -> list[bytes]:
        """Ids of each text as little-endian unsigned 32-bit integers."""
        if not self.by_word:
            return self._whole(texts)
        simple = [self._simple(t) for t in texts]
        out: list[bytes] = [b""] * len(texts)
        for way, chosen in ((self._by_word, True), (self._whole, False)):
            where = [i for i, s in enumerate(simple) if s is chosen]
            for i, ids in zip(where, way([texts[i] for i in where]) if where else ()):
                out[i] = ids
        return out


_ENCODERS: dict[str, WordEncoder] = {}


def encoder_of(path: str) -> WordEncoder:
    """The encoder of this worker: its words outlive a task."""
    if path not in _ENCODERS:
        _ENCODERS[path] = WordEncoder(path)
    return _ENCODERS[path]


def pack(ids: np.ndarray) -> tuple[bytes, bytes]:
    """(control bytes, data bytes) of unsigned ids."""
    ids = ids.astype("<u4")
    extra = (ids > 0xFF).astype(np.uint8) + (ids > 0xFFFF) + (ids > 0xFFFFFF)
    padded = np.zeros(-(-len(ids) // 4) * 4, dtype=np.uint8)
    padded[: len(ids)] = extra
    quads = padded.reshape(-1, 4)
    control = quads[:, 0] | quads[:, 1] << 2 | quads[:, 2] << 4 | quads[:, 3] << 6
    raw = ids.view(np.uint8).reshape(-1, 4)
    return control.astype(np.uint8).tobytes(), raw[np.arange(4) <= extra[:, None]].tobytes()


def unpack(control: np.ndarray, data: np.ndarray, n: int) -> np.ndarray:
    """The ``n`` ids of control and data bytes."""
    lengths = LENGTHS[control].reshape(-1)[:n].astype(np.int64)
    starts = np.cumsum(lengths) - lengths
    out = data[starts].astype(np.uint32)
    for k in range(1, 4):
        longer = np.flatnonzero(lengths > k)
        if not len(longer):
            break
        out[longer] |= data[starts[longer] + k].astype(np.uint32) << np.uint32(8 * k)
    return out


def write_segment(doc_ids: np.ndarray, sizes: np.ndarray, ids: np.ndarray) -> bytes:
    control, data = pack(ids)
    head = HEADER.pack(MAGIC, VERSION, len(doc_ids), len(ids), len(data))
    return b"".join((head, doc_ids.astype("<i8").tobytes(), sizes.astype("<u4").tobytes(), control, data))


def read_segment(payload: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(doc ids, ids per document, ids) of one segment."""
    magic, version, docs, n, size = HEADER.unpack_from(payload)
    if (magic, version) != (MAGIC, VERSION):
        raise ValueError("not a segment of this format")
    at = HEADER.size
    doc_ids = np.frombuffer(payload, "<i8", docs, at)
    sizes = np.frombuffer(payload, "<u4", docs, at + 8 * docs)
    at += 12 * docs
    quads = -(-n // 4)
    control = np.frombuffer(payload, np.uint8, quads, at)
    data = np.frombuffer(payload, np.uint8, size, at + quads)
    return doc_ids, sizes, unpack(control, data, n)


def _encode(path: str, end_id: int, cuts: np.ndarray, rows: int = 256):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = encoder_of(path)
        last = np.array([end_id], dtype="<u4").tobytes()
        for whole in batches:
            for i in range(0, whole.num_rows, rows):
                batch = whole.slice(i, rows)
                place = batch.column(0).to_numpy()
                ids = [x + last for x in encoder.encode(batch.column(1).to_pylist())]
                n = [len(x) // 4 for x in ids]
                packed = [_narrow(x) for x in ids]
                part = np.searchsorted(cuts, place, side="right").astype(np.int32)
                yield pa.RecordBatch.from_arrays([pa.array(part), pa.array(place), pa.array(n, pa.int32()), pa.array(packed, pa.binary())], names=["part", "place", "n", "ids"])

    return run


def _narrow(raw: bytes) -> bytes:
    """Packed ids in two bytes each where they fit; a first byte tells, then the size."""
    ids = np.frombuffer(raw, "<u4")
    small = ids.max() < 1 << 16
    body = ids.astype("<u2").tobytes() if small else raw
    return struct.pack("<BQ", 2 if small else 4, len(body)) + pa.compress(body, codec="zstd", asbytes=True)


def _wide(packed: bytes) -> np.ndarray:
    width, size = struct.unpack_from("<BQ", packed)
    return np.frombuffer(pa.decompress(packed[9:], size, codec="zstd", asbytes=True), f"<u{width}")


def _runs(most_tokens: int):
    """Documents of a range in order to runs of about ``most_tokens`` ids, not yet ranked."""
    names = [f.split()[0] for f in RUNS.split(", ")]
    kinds = (pa.int32(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.binary(), pa.binary(), pa.binary())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, number, places, ids, held = None, 0, [], [], 0

        def out() -> pa.RecordBatch:
            flat = np.concatenate(ids)
            sizes = np.array([len(x) for x in ids], dtype="<u4")
            flat = flat.astype("<u4") if flat.dtype.itemsize > 2 else flat
            row = (part, number, places[0], len(places), len(flat), np.array(places, dtype="<i8").tobytes(), sizes.tobytes(), bytes([flat.dtype.itemsize]) + flat.tobytes())
            return pa.RecordBatch.from_arrays([pa.array([v], k) for v, k in zip(row, kinds)], names=names)

        for batch in batches:
            for p, place, packed in zip(*(batch.column(i).to_pylist() for i in (0, 1, 3))):
                if places and (p != part or held >= most_tokens):
                    yield out()
                    number = number + 1 if p == part else 0
                    places, ids, held = [], [], 0
                elif p != part:
                    number = 0
                part = p
                places.append(place)
                ids.append(_wide(packed))
                held += len(ids[-1])
        if places:
            yield out()

    return run


def _flat_ids(raw: bytes) -> np.ndarray:
    return np.frombuffer(raw, f"<u{raw[0]}", offset=1)


def _count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(0, dtype=np.int64)
    for batch in batches:
        for raw in batch.column(0).to_pylist():
            more = np.bincount(_flat_ids(raw))
            if len(more) > len(total):
                more, total = total, more.astype(np.int64)
            total[: len(more)] += more
    found = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(found.astype(np.int64)), pa.array(total[found])], names=["id", "count"])


def _rank(table):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ranks = table.value
            done = []
            for places, sizes, raw in zip(*(batch.column(c).to_pylist() for c in ("places", "sizes", "ids"))):
                done.append(write_segment(np.frombuffer(places, "<i8"), np.frombuffer(sizes, "<u4"), ranks[_flat_ids(raw)]))
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], pa.array(done, pa.binary())], names=[*batch.schema.names[:5], "payload"])

    return run


class RankedStore:
    """Written segments, the ids in order of rank and the offset of each range."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    @classmethod
    def write(cls, docs: DataFrame, tokenizer_path: str, end_id: int, path: str | None = None, most_tokens: int = 500_000) -> RankedStore:
        spark = docs.sparkSession
        modest_batches(spark)
        path = path or scratch(spark, "ranked-ids")
        place = F.coalesce(docs["doc_id"].cast("long"), F.lit(FIRST))
        rows = docs.select(place.alias("place"), F.coalesce(docs["text"], F.lit("")).alias("text"))
        cuts = np.array(range_bounds(rows, "place", 2 * shuffle_width(spark)), dtype=np.int64)
        ordered = (
            rows.mapInArrow(_encode(tokenizer_path, end_id, cuts), IDS)
            .repartitionById(len(cuts) + 1, F.col("part"))
            .sortWithinPartitions("part", "place", "ids")
            .mapInArrow(_runs(most_tokens), RUNS)
        )
        raw_path = scratch(spark, "raw-ids")
        raw = stored(ordered, raw_path, "zstd")
        counts = raw.select("ids").mapInArrow(_count, "id bigint, count bigint").groupBy("id").agg(F.sum("count").alias("count"))
        seen = sorted(((-r["count"], r["id"]) for r in counts.collect()))  # a row per vocabulary entry
        by_rank = np.array([i for _, i in seen], dtype=np.int64)
        ranks = np.zeros(int(by_rank.max()) + 1 if len(by_rank) else 1, dtype="<u4")
        ranks[by_rank] = np.arange(len(by_rank))
        stored(raw.mapInArrow(_rank(spark.sparkContext.broadcast(ranks)), SEGMENT), f"{path}/segments", "zstd")
        starts, at = [], 0
        for r in raw.groupBy("part").agg(F.sum("tokens").alias("tokens")).orderBy("part").collect():  # a row per range
            starts.append((r["part"], at))
            at += r["tokens"]
        spark.createDataFrame(starts, "part int, start bigint").coalesce(1).write.parquet(f"{path}/ranges")
        spark.createDataFrame([(k, int(i)) for k, i in enumerate(by_rank)], "rank int, id bigint").coalesce(1).write.parquet(f"{path}/ranks")
        remove(spark, raw_path)
        return cls(spark, path)

    def ids_by_rank(self) -> np.ndarray:
        rows = self.spark.read.parquet(f"{self.path}/ranks").collect()  # a row per vocabulary entry
        table = np.zeros(max(len(rows), 1), dtype="<u4")
        for r in rows:
            table[r["rank"]] = r["id"]
        return table

    def segments(self) -> DataFrame:
        """All segments with ``start``: the ids of all documents before them."""


        found = self.spark.read.parquet(f"{self.path}/segments")
        before = Window.partitionBy("part").orderBy("segment").rowsBetween(Window.unboundedPreceding, -1)
        light = found.select("part", "segment", "tokens")  # the payloads stay out of the window
        placed = light.withColumn("inner", F.coalesce(F.sum("tokens").over(before), F.lit(0)))
        ranges = self.spark.read.parquet(f"{self.path}/ranges")
        placed = placed.join(F.broadcast(ranges), "part").select("part", "segment", (F.col("inner") + F.col("start")).alias("start"))
        return found.join(placed, ["part", "segment"])

    def read(self) -> DataFrame:
        """doc_id, start, n_tokens, ids_crc32 of every document, decoded from the files."""
        table = self.spark.sparkContext.broadcast(self.ids_by_rank())

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for start, payload in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                    doc_ids, sizes, ranks = read_segment(payload)
                    ids = table.value[ranks]
                    sizes = sizes.astype(np.int64)
                    ends = np.cumsum(sizes)
                    sums = [zlib.crc32(ids[i:j]) for i, j in zip((ends - sizes).tolist(), ends.tolist())]
                    names = pa.array(doc_ids, pa.int64(), mask=doc_ids == FIRST)
                    yield pa.RecordBatch.from_arrays([names, pa.array(ends - sizes + start), pa.array(sizes), pa.array(sums, pa.int64())], names=["doc_id", "start", "n_tokens", "ids_crc32"])

        return self.segments().select("start", "payload").mapInArrow(run, "doc_id bigint, start bigint, n_tokens bigint, ids_crc32 bigint")
