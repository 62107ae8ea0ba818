"""Vectorised text kernels over Arrow string columns.

A whole Arrow batch is handled as one byte buffer: word boundaries, 64-bit word
hashes and shingle hashes come from array operations, not from a loop per word.
Null texts count as empty.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash

# The multipliers of the SplitMix64 finaliser and its increment.
MIX_A = np.uint64(0xBF58476D1CE4E5B9)
MIX_B = np.uint64(0x94D049BB133111EB)
STEP = np.uint64(0x9E3779B97F4A7C15)

#: Longer words are hashed one by one, so that the loop below stays short.
LONG = 512

LOW_BYTES = np.array([0] + [(1 << (8 * k)) - 1 for k in range(1, 9)], dtype=np.uint64)


def mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(30))
    x = x * MIX_A
    x = x ^ (x >> np.uint64(27))
    x = x * MIX_B
    return x ^ (x >> np.uint64(31))


def ascii_lower_table() -> np.ndarray:
    """Bytes with A-Z lower-cased and all others unchanged."""
    low = np.arange(256, dtype=np.uint8)
    low[65:91] += 32
    return low


def blank_separators() -> np.ndarray:
    """True at the bytes that end a word: blank and \\x09-\\x0D."""
    sep = np.zeros(256, dtype=bool)
    sep[32] = True
    sep[9:14] = True
    return sep


def letter_separators() -> np.ndarray:
    """True at all bytes but ASCII letters and those of other scripts."""
    sep = np.ones(256, dtype=bool)
    sep[65:91] = sep[97:123] = sep[128:] = False
    return sep


def string_bytes(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(offsets, bytes) of a string column; offsets start at 0, nulls are empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    if column.null_count:
        column = column.fill_null("")
    wide = pa.types.is_large_string(column.type)
    kind = np.int64 if wide else np.int32
    _, raw_offsets, raw = column.buffers()
    if len(column) == 0 or raw_offsets is None:
        return np.zeros(len(column) + 1, dtype=np.int64), np.zeros(0, dtype=np.uint8)
    offsets = np.frombuffer(raw_offsets, dtype=kind)[column.offset : column.offset + len(column) + 1].astype(np.int64)
    data = np.frombuffer(raw, dtype=np.uint8) if raw is not None else np.zeros(0, dtype=np.uint8)
    return offsets - offsets[0], data[offsets[0] : offsets[-1]]


def slices_of(offsets: np.ndarray, most_bytes: int = 4 << 20) -> Iterator[tuple[int, int]]:
    """Runs [i, j) of texts of about ``most_bytes`` each, so that arrays stay small."""
    i, n = 0, len(offsets) - 1
    while i < n:
        j = int(np.searchsorted(offsets, offsets[i] + most_bytes, side="right")) - 1
        j = min(max(j, i + 1), n)
        yield i, j
        i = j


def word_spans(data: np.ndarray, offsets: np.ndarray, sep: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts and ends of all words, and the number of words of each text."""
    n = len(data)
    if n == 0:
        none = np.zeros(0, dtype=np.int64)
        return none, none, np.zeros(len(offsets) - 1, dtype=np.int64)
    inside = ~sep[data]
    first = np.zeros(n + 1, dtype=bool)
    first[offsets] = True
    after = np.empty(n, dtype=bool)
    after[0] = True
    after[1:] = ~inside[:-1]
    starts = np.flatnonzero(inside & (after | first[:n]))
    stop = np.empty(n, dtype=bool)
    stop[-1] = True
    stop[:-1] = ~inside[1:] | first[1:n]
    ends = np.flatnonzero(inside & stop) + 1
    return starts, ends, np.diff(np.searchsorted(starts, offsets))


def word_hashes(data: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
    """A 64-bit hash of each word's bytes, eight bytes at a time."""
    padded = np.zeros(len(data) + 8, dtype=np.uint8)
    padded[: len(data)] = data
    at = np.lib.stride_tricks.as_strided(padded.view(np.uint8)[:8].view(np.uint64), shape=(len(data) + 1,), strides=(1,))
    length = ends - starts
    h = at[starts] & LOW_BYTES[np.minimum(length, 8)]
    h = mix(h + length.astype(np.uint64) * STEP)
    for i in np.flatnonzero(length > LONG).tolist():
        h[i] = xxhash.xxh3_64_intdigest(data[starts[i] : ends[i]])
    left = np.flatnonzero((length > 8) & (length <= LONG))
    k = 8
    while len(left):
        rest = length[left] - k
        block = at[starts[left] + k] & LOW_BYTES[np.minimum(rest, 8)]
        h[left] = mix((h[left] * STEP) ^ block)
        left = left[rest > 8]
        k += 8
    return h


def chained(h: np.ndarray, k: int) -> np.ndarray:
    """Hashes of all windows of ``k`` consecutive word hashes."""
    n = len(h) - k + 1
    if n <= 0:
        return np.zeros(0, dtype=np.uint64)
    s = h[:n]
    for j in range(1, k):
        s = mix(s * STEP + h[j : j + n])
    return s


def shingle_sets(column: pa.Array, k: int, sep: np.ndarray, low: np.ndarray) -> Iterator[np.ndarray]:
    """Per text, in order, the ascending distinct hashes of its k-word shingles.

    A text of fewer than ``k`` words has its whole sequence as its one shingle;
    a text without words has none.
    """
    all_offsets, everything = string_bytes(column)
    for i, j in slices_of(all_offsets):
        offsets = all_offsets[i : j + 1] - all_offsets[i]
        data = low[everything[all_offsets[i] : all_offsets[j]]]
        starts, ends, counts = word_spans(data, offsets, sep)
        h = word_hashes(data, starts, ends) if len(starts) else np.zeros(0, dtype=np.uint64)
        windows = chained(h, k)
        at = 0
        for c in counts.tolist():
            if c >= k:
                s = np.sort(windows[at : at + c - k + 1])
                keep = np.empty(len(s), dtype=bool)
                keep[0] = True
                np.not_equal(s[1:], s[:-1], out=keep[1:])
                yield s[keep]
            elif c:
                yield chained(h[at : at + c], c)
            else:
                yield np.zeros(0, dtype=np.uint64)
            at += c
