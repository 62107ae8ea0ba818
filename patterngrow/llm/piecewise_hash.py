"""Document fingerprints by context-triggered piecewise hashing.

A rolling hash over the last seven bytes ends a piece wherever it hits the
current block size, so an edit only changes the pieces that it touches. Every
piece gives one of 64 signs; the signature of a text is the string of its signs
at its block size and at twice that size. Two fingerprints compare at a block
size that both have: the score is 1 minus the edit distance (insertions and
deletions) over the sum of the lengths, and 0 without a common run of signs.

Block sizes are 3 * 2**k. A position ends a piece of block 3 * 2**k exactly if
its hash plus one is a multiple of it, so one pass finds the ends of all sizes.
Each text has at most 64 signs at its size: the last sign covers the rest.

Odd input: null and empty texts have the fingerprint ``3::``, equal
fingerprints score 1; repeated rows have equal fingerprints; an empty table
gives an empty result; other columns are ignored; a null doc_id sorts first.
"""

from __future__ import annotations

import hashlib
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import modest_batches, range_bounds, shuffle_width

# The 64 signs, the window, the smallest block, the longest signature.
SIGNS = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"
WINDOW = 7
LEAST_BLOCK = 3
LONGEST = 64
COMMON_RUN = 7

_REPEATS = re.compile(r"(.)\1{3,}", re.S)
FINGERPRINTS = "doc_id bigint, n_chars bigint, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double"
PLACED = "part int, halo int, place bigint, text string, fingerprint string"
FIRST = -(1 << 63)


def rolling_hashes(data: np.ndarray) -> np.ndarray:
    """Hash of the window that ends at each byte, in 32 bits."""
    n = len(data)
    c = np.zeros(n + WINDOW - 1, dtype=np.uint32)
    c[WINDOW - 1 :] = data
    plain = np.zeros(n, dtype=np.uint32)
    weighted = np.zeros(n, dtype=np.uint32)
    shifted = np.zeros(n, dtype=np.uint32)
    for k in range(WINDOW):
        past = c[WINDOW - 1 - k : WINDOW - 1 - k + n]
        plain += past
        weighted += past * np.uint32(WINDOW - k)
        shifted ^= past << np.uint32(5 * k) if 5 * k < 32 else np.uint32(0)
    return plain + weighted + shifted


def signs(raw: bytes, ends: list[int]) -> str:
    """One sign per piece; the last of at most ``LONGEST`` covers the rest."""
    out, start = [], 0
    for end in ends[: LONGEST - 1]:
        out.append(SIGNS[zlib.crc32(raw[start:end]) & 63])
        start = end
    if start < len(raw):
        out.append(SIGNS[zlib.crc32(raw[start:]) & 63])
    return "".join(out)


def fingerprints(raws: list[bytes], most_bytes: int = 2 << 20) -> list[str]:
    """Fingerprints of many texts; hashes are computed over joined buffers."""
    out: list[str] = []
    i = 0
    while i < len(raws):
        j, size = i, 0
        while j < len(raws) and (j == i or size + len(raws[j]) <= most_bytes):
            size += len(raws[j]) + WINDOW
            j += 1
        out += _fingerprints(raws[i:j])
        i = j
    return out


def _fingerprints(raws: list[bytes]) -> list[str]:
    gap = bytes(WINDOW)  # no window reaches into the text before
    joined = np.frombuffer(gap.join(raws), dtype=np.uint8)
    starts = np.cumsum([0] + [len(r) + WINDOW for r in raws])
    v = rolling_hashes(joined) + np.uint32(1)
    at = np.flatnonzero(v % np.uint32(LEAST_BLOCK) == 0)
    v = v[at]
    level = np.bitwise_count((v & (~v + np.uint32(1))) - np.uint32(1)).astype(np.int64)
    level[v == 0] = 31
    bounds = np.searchsorted(at, starts)
    out = []
    for t, raw in enumerate(raws):
        if not raw:
            out.append(f"{LEAST_BLOCK}::")
            continue
        here, lv = at[bounds[t] : bounds[t + 1]] - starts[t] + 1, level[bounds[t] : bounds[t + 1]]
        inside = here <= len(raw)
        here, lv = here[inside], lv[inside]
        k = 0
        while LEAST_BLOCK * LONGEST << k < len(raw):
            k += 1
        at_least = np.cumsum(np.bincount(lv, minlength=32)[::-1])[::-1]
        while k and at_least[k] < LONGEST // 2:
            k -= 1
        one = here[lv >= k]
        two = here[lv >= k + 1]
        out.append(f"{LEAST_BLOCK << k}:{signs(raw, one.tolist())}:{signs(raw, two.tolist())}")
    return out


def common_subsequence(a: str, b: str) -> int:
    """Length of the longest common subsequence, one machine word operation per sign."""
    masks: dict[str, int] = {}
    for i, ch in enumerate(a):
        masks[ch] = masks.get(ch, 0) | 1 << i
    full = (1 << len(a)) - 1
    row = full
    for ch in b:
        hit = row & masks.get(ch, 0)
        row = ((row + hit) | (row - hit)) & full
    return len(a) - row.bit_count()


def signature_score(a: str, b: str) -> float:
    a, b = _REPEATS.sub(r"\1\1\1", a), _REPEATS.sub(r"\1\1\1", b)
    if not a or not b:
        return 0.0
    run = min(COMMON_RUN, len(a), len(b))
    grams = {a[i : i + run] for i in range(len(a) - run + 1)}
    if not any(b[i : i + run] in grams for i in range(len(b) - run + 1)):
        return 0.0
    return 2.0 * common_subsequence(a, b) / (len(a) + len(b))


def likeness(x: str, y: str) -> float:
    """0 to 1; fingerprints of incompatible block sizes score 0."""
    if x == y:
        return 1.0
    bx, x1, x2 = x.split(":")
    by, y1, y2 = y.split(":")
    bx, by = int(bx), int(by)
    if bx == by:
        return max(signature_score(x1, y1), signature_score(x2, y2))
    if bx == 2 * by:
        return signature_score(x1, y2)
    if by == 2 * bx:
        return signature_score(x2, y1)
    return 0.0


def edited(text: str, following: str) -> str:
    """The last quarter of the code points replaced by the first as many of the next text."""
    quarter = len(text) // 4
    return text[: len(text) - quarter] + following[:quarter]


def _place(cuts: np.ndarray, heads: dict[int, list[int]]):
    """Fingerprint each text and deal it to its key range.

    The first row of a range also goes, as a halo row, to the range before.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            places, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            marks = fingerprints([t.encode() for t in texts])
            parts = np.searchsorted(cuts, np.array(places, dtype=np.int64), side="right").tolist()
            rows = [(p, 0, at, t, m) for p, at, t, m in zip(parts, places, texts, marks)]
            rows += [(p, 1, at, t, m) for at, t, m in zip(places, texts, marks) for p in heads.get(at, ())]
            kinds = (pa.int32(), pa.int32(), pa.int64(), pa.string(), pa.string())
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=["part", "halo", "place", "text", "fingerprint"])

    return run


def _compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Ranges in order, each closed by its halo row, to result rows."""
    names = [f.split()[0] for f in FINGERPRINTS.split(", ")]
    kinds = (pa.int64(), pa.int64(), pa.string(), pa.string(), pa.string(), pa.float64(), pa.float64())
    pending: list[tuple] = []
    before = None

    def flush() -> pa.RecordBatch:
        raws = [edited(t, following).encode() for _, t, _, following, _ in pending]
        rows = []
        for (at, text, mark, _, next_mark), raw, other in zip(pending, raws, fingerprints(raws)):
            rows.append((None if at == FIRST else at, len(text), hashlib.sha256(raw).hexdigest(), mark, other, likeness(mark, other), likeness(mark, next_mark)))
        pending.clear()
        return pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=names)

    for batch in batches:
        for halo, at, text, mark in zip(*(batch.column(i).to_pylist() for i in (1, 2, 3, 4))):
            if before is not None:
                pending.append((*before, text, mark))
            before = None if halo else (at, text, mark)
        size = sum(len(p[1]) for p in pending)
        if size > 2_000_000 or len(pending) > 5000:
            yield flush()
    yield flush()


def fingerprint_table(docs: DataFrame, parts: int | None = None) -> DataFrame:
    """FINGERPRINTS of every row; the next document is the next higher doc_id.

    Key ranges are cut by quantiles of the ids alone; each range gets, besides
    its rows, the first row of the next one, so no ordered row is looked for in
    one task. Rows of equal ids follow each other by text.
    """
    spark = docs.sparkSession
    modest_batches(spark)
    place = F.coalesce(docs["doc_id"].cast("long"), F.lit(FIRST))
    rows = docs.select(place.alias("place"), F.coalesce(docs["text"], F.lit("")).alias("text"))
    parts = parts or 2 * shuffle_width(spark)
    cuts = np.array(range_bounds(rows, "place", parts), dtype=np.int64)

    def part_of(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.column(0).to_numpy()
            part = np.searchsorted(cuts, at, side="right")
            found = np.unique(part)
            yield pa.RecordBatch.from_arrays([pa.array(found.astype(np.int32)), pa.array([int(at[part == p].min()) for p in found], pa.int64())], names=["part", "head"])

    heads = {r["part"]: r["head"] for r in rows.select("place").mapInArrow(part_of, "part int, head bigint").groupBy("part").agg(F.min("head").alias("head")).collect()}  # one row per range
    ranges = sorted(heads)
    halo: dict[int, list[int]] = {}
    for here, following in zip(ranges, ranges[1:] + ranges[:1]):
        halo.setdefault(heads[following], []).append(here)
    return (
        rows.mapInArrow(_place(cuts, halo), PLACED)
        .repartitionById(max(len(cuts) + 1, 1), F.col("part"))
        .sortWithinPartitions("part", "halo", "place", "text")
        .mapInArrow(_only_first_halo, PLACED)
        .mapInArrow(_compare, FINGERPRINTS)
    )


def _only_first_halo(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Of several rows with the first id of the next range, the first by text closes."""
    closed = None
    for batch in batches:
        parts, halos = batch.column(0).to_pylist(), batch.column(1).to_pylist()
        keep = []
        for part, is_halo in zip(parts, halos):
            keep.append(not is_halo or closed != part)
            if is_halo:
                closed = part
        yield batch.filter(pa.array(keep, pa.bool_()))
