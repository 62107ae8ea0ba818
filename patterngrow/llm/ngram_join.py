"""N-gram Jaccard self-join by rare-first prefix filtering, to components.

Two documents link when the Jaccard similarity of their sets of word n-grams is
at least ``num / den`` (tested in integers). The steps:

1. *Sets and order.* One pass hashes the n-grams of every text to 64 bits, gives
   each set a 64-bit signature and counts all n-grams in a table of counters of
   fixed size. The order rare-first is (counter, hash): any fixed order is
   correct, and the counters put frequent n-grams last. Equal sets are one node
   from here on, so copies never meet each other.
2. *Prefixes.* Only the first n - ceil(t n) + 1 n-grams of a set can be the
   first that it shares with a partner; of the smaller partner even fewer. Each
   task packs them as binary blocks by n-gram, and the receivers keep the
   *runs*: n-grams with two nodes or more. A frequent n-gram is split by node
   into several runs (salts).
3. *Candidates.* Length and positional filters; from each run first a star and
   a chain, not all pairs. After these links are verified, only pairs of
   different components are left, so groups of near copies cost their size, not
   its square. N-grams with few such pairs are then compared in full; those with
   many link sampled pairs first, round by round, until all are compared in full,
   which makes the components exact. A pair leaves its task from the first n-gram
   that it shares, not from each. Frequent n-grams whose runs were split compare,
   across the runs, the nodes outside the largest component with all others.
4. *Verification.* Each pair once: a suffix filter (the n-gram counts between
   fixed pivots bound the overlap), then the exact intersection. Only nodes of
   pairs that pass the filter have their sets read.

Signatures and n-gram hashes have 64 bits; a false merge needs a collision.

Odd input: null, empty and word-less texts have an empty set, link with nothing
and are components of their own; a text of fewer than n words has its whole
sequence as its only n-gram; repeated rows get equal results; an empty table
gives an empty result; columns other than doc_id and text are ignored; a null
doc_id never names a component that has another id.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import connected_components
from .kernels import STEP, ascii_lower_table, blank_separators, mix, shingle_sets
from .shared import bounded_broadcast, modest_batches, releasing, remove, scratch, shuffle_width, stored

META = "doc_id bigint, n bigint, sig bigint, sketch binary, slice int, counts binary"
BLOCK = "part int, block binary"
RUN = "run bigint, token bigint, hot boolean, sigs array<bigint>, ns array<int>, ps array<int>"
POSTING = np.dtype([("t", "<u8"), ("s", "<i8"), ("n", "<i4"), ("p", "<i4")])
PLACES = "sig bigint, n int, sketch binary, at array<struct<p:int,run:bigint,token:bigint,hot:boolean>>"
MEMBER = "run bigint, token bigint, hot boolean, own boolean, exact boolean, n int, sig bigint, p int, component bigint, sketch binary, before array<bigint>"
SLICES = 64


@dataclass(frozen=True)
class Similarity:
    """n-gram length and the threshold num / den of the Jaccard similarity."""

    words: int = 5
    num: int = 80
    den: int = 100

    def probe_prefix(self, n):
        """Prefix within which a set of size n meets any partner of its size or smaller."""
        return n + self.num * n // -self.den + 1

    def index_prefix(self, n):
        """The same for partners of its size or larger."""
        return n + 2 * self.num * n // -(self.den + self.num) + 1

    def overlap(self, a, b):
        """Smallest intersection of sets of sizes a and b that link."""
        return -(self.num * (a + b) // -(self.den + self.num))

    def passes(self, nx, px, ny, py):
        """Filters of a shared n-gram at places px, py; x is no larger than y."""
        return (px < self.index_prefix(nx)) & (self.den * nx >= self.num * ny) & (np.minimum(px, py) + np.minimum(nx - px, ny - py) >= self.overlap(nx, ny))


def signature(s: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(s.tobytes()) - (1 << 63)


def _sets(batch: pa.RecordBatch, rule: Similarity) -> Iterator[np.ndarray]:
    return shingle_sets(batch.column("text"), rule.words, blank_separators(), ascii_lower_table())


#: Classes of n-grams by the top bits of their hash, which the suffix filter counts: one for about four
#: n-grams of a set, but so many at least and at most; places in runs carry at most ``RUN_CLASSES``.
LEAST_CLASSES, MOST_CLASSES, RUN_CLASSES = 64, 2048, 256


def sketch(s: np.ndarray) -> bytes | None:
    """How many of a set's n-grams fall in each class, a byte each; None if a count is too large to store."""
    bits = min(max(LEAST_CLASSES, len(s) // 4), MOST_CLASSES).bit_length() - 1
    counts = np.bincount((s >> np.uint64(64 - bits)).astype(np.int64), minlength=1 << bits)
    return counts.astype(np.uint8).tobytes() if counts.max() < 256 else None


def coarse(counts: bytes | None, most: int = RUN_CLASSES) -> bytes | None:
    """The same counts over at most ``most`` classes."""
    if counts is None or len(counts) <= most:
        return counts
    folded = np.frombuffer(counts, np.uint8).reshape(most, -1).sum(axis=1)
    return folded.astype(np.uint8).tobytes() if folded.max() < 256 else None


class Sketches:
    """Class counts of some sets; sets of different numbers of classes meet at the smaller one."""

    def __init__(self, items: list[bytes | None]):
        self.classes = np.array([0 if x is None else len(x) for x in items], dtype=np.int64)
        self.flat = np.frombuffer(b"".join(x for x in items if x is not None), np.uint8)
        self.at = np.cumsum(self.classes) - self.classes
        self.levels: dict[int, tuple[np.ndarray, np.ndarray]] = {}

    def level(self, classes: int) -> tuple[np.ndarray, np.ndarray]:
        """(counts by ``classes`` classes of all sets that have as many, place of each set among them)."""
        if classes not in self.levels:
            place, parts, n = np.full(len(self.classes), -1), [], 0
            for c in np.unique(self.classes[self.classes >= classes]).tolist():
                rows = np.flatnonzero(self.classes == c)
                whole = self.flat[self.at[rows][:, None] + np.arange(c)[None, :]]
                parts.append(whole.reshape(len(rows), classes, c // classes).sum(axis=2, dtype=np.uint16))
                place[rows] = n + np.arange(len(rows))
                n += len(rows)
            self.levels[classes] = np.concatenate(parts), place
        return self.levels[classes]

    def enough(self, rule: Similarity, n: np.ndarray, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Suffix filter of pairs (x, y): at most the smaller count is shared in each class."""
        ok = np.ones(len(x), dtype=bool)
        common = np.minimum(self.classes[x], self.classes[y])
        for c in np.unique(common[common > 0]).tolist():
            counts, place = self.level(c)
            chosen = np.flatnonzero(common == c)
            step = max(1, (1 << 22) // c)
            for i in range(0, len(chosen), step):
                k = chosen[i : i + step]
                shared = np.minimum(counts[place[x[k]]], counts[place[y[k]]]).sum(axis=1, dtype=np.int64)
                ok[k] = shared >= rule.overlap(n[x[k]], n[y[k]])
        return ok


def _suffix_filter(rule: Similarity):
    """Pairs whose class counts leave enough overlap."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            both = Sketches(batch.column("sketch_a").to_pylist() + batch.column("sketch_b").to_pylist())
            n, m = np.concatenate([batch.column(c).to_numpy() for c in ("n_a", "n_b")]), batch.num_rows
            kept = batch.filter(pa.array(both.enough(rule, n, np.arange(m), np.arange(m, 2 * m))))
            yield pa.RecordBatch.from_arrays([kept.column("a"), kept.column("b")], names=["a", "b"])

    return run


def _describe(rule: Similarity, bits: int):
    shift = np.uint64(64 - bits)
    names = [f.split()[0] for f in META.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = np.zeros(1 << bits, dtype=np.int64)
        some = False
        for batch in batches:
            ns, sigs, sketches, seen = [], [], [], []
            held = 0
            for s in _sets(batch, rule):
                ns.append(len(s))
                sigs.append(signature(s) if len(s) else None)
                sketches.append(sketch(s) if len(s) else None)
                seen.append(s >> shift)
                held += len(s)
                if held > 400_000:
                    counts += np.bincount(np.concatenate(seen).astype(np.int64), minlength=1 << bits)
                    seen, held = [], 0
            if held:
                counts += np.bincount(np.concatenate(seen).astype(np.int64), minlength=1 << bits)
            some = some or bool(ns)
            m = len(ns)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id").cast(pa.int64()), pa.array(ns, pa.int64()), pa.array(sigs, pa.int64()), pa.array(sketches, pa.binary()), pa.nulls(m, pa.int32()), pa.nulls(m, pa.binary())], names=names)
        if some:
            pieces = [zlib.compress(x.tobytes(), 1) for x in np.split(np.minimum(counts, (1 << 32) - 1).astype("<u4"), SLICES)]
            yield pa.RecordBatch.from_arrays([pa.nulls(SLICES, pa.int64()), pa.nulls(SLICES, pa.int64()), pa.nulls(SLICES, pa.int64()), pa.nulls(SLICES, pa.binary()), pa.array(range(SLICES), pa.int32()), pa.array(pieces, pa.binary())], names=names)

    return run


def _add_slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for k, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            x = np.frombuffer(zlib.decompress(raw), dtype="<u4").astype(np.int64)
            total[k] = total[k] + x if k in total else x
    yield pa.RecordBatch.from_arrays([pa.array(total, pa.int32()), pa.array([zlib.compress(np.minimum(x, (1 << 32) - 1).astype("<u4").tobytes(), 1) for x in total.values()], pa.binary())], names=["slice", "counts"])


def _salted(tokens: np.ndarray, sigs: np.ndarray, load: np.ndarray, hot: int) -> np.ndarray:
    """Run keys: the n-gram itself, or one of several for a frequent one.

    ``load`` is what a counter has above the usual one, which holds many rare n-grams.
    """
    salts = load // hot + 1
    salt = np.where(load >= hot, (sigs.view(np.uint64) >> np.uint64(20)) % salts.astype(np.uint64), np.uint64(0))
    return np.where(load >= hot, mix(tokens + (salt + np.uint64(1)) * STEP), tokens)


def _prefixes(rule: Similarity, counts, bits: int, hot: int, usual: int, parts: int):
    shift = np.uint64(64 - bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = counts.value
        seen: set[int] = set()
        tokens, owners, held = [], [], 0

        def flush() -> Iterator[pa.RecordBatch]:
            nonlocal held
            if tokens:
                lengths = np.array([len(t) for t in tokens])
                out = np.empty(held, dtype=POSTING)
                out["t"] = np.concatenate(tokens)
                out["s"] = np.repeat(np.array([o[0] for o in owners], dtype=np.int64), lengths)
                out["n"] = np.repeat(np.array([o[1] for o in owners], dtype=np.int32), lengths)
                out["p"] = np.arange(held) - np.repeat(np.cumsum(lengths) - lengths, lengths)
                key = _salted(out["t"], out["s"], np.maximum(table[(out["t"] >> shift).astype(np.int64)].astype(np.int64) - usual, 0), hot)
                part = (mix(key) % np.uint64(parts)).astype(np.int32)
                order = np.argsort(part, kind="stable")
                out, part = out[order], part[order]
                found, at = np.unique(part, return_index=True)
                ends = [*at[1:].tolist(), held]
                yield pa.RecordBatch.from_arrays([pa.array(found, pa.int32()), pa.array([out[i:j].tobytes() for i, j in zip(at.tolist(), ends)], pa.binary())], names=["part", "block"])
                tokens.clear()
                owners.clear()
                held = 0

        for batch in batches:
            for s in _sets(batch, rule):
                if not len(s) or (sig := signature(s)) in seen:
                    continue
                if len(seen) >= 200_000:
                    seen.clear()
                seen.add(sig)
                load = table[(s >> shift).astype(np.int64)]
                first = np.argsort(load, kind="stable")[: rule.probe_prefix(len(s))]
                tokens.append(s[first])
                owners.append((sig, len(s)))
                held += len(first)
                if held > 400_000:
                    yield from flush()
        yield from flush()

    return run


def _runs(counts, bits: int, hot: int, usual: int):
    """Receiver of the prefix blocks: n-grams that two nodes or more have."""
    shift = np.uint64(64 - bits)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        blocks = [np.frombuffer(b, dtype=POSTING) for batch in batches for b in batch.column("block").to_pylist()]
        if not blocks:
            return
        all_p = np.concatenate(blocks)
        del blocks
        load = np.maximum(counts.value[(all_p["t"] >> shift).astype(np.int64)].astype(np.int64) - usual, 0)
        key = _salted(all_p["t"], all_p["s"], load, hot)
        often = load >= hot
        order = np.argsort(key, kind="stable")
        sorted_key = key[order]
        same = np.zeros(len(order) + 1, dtype=bool)
        same[1:-1] = sorted_key[1:] == sorted_key[:-1]
        order = order[same[:-1] | same[1:] | often[order]]
        p, key, often = all_p[order], key[order], often[order]
        del all_p, load
        order = np.lexsort((p["s"], p["n"], key))
        p, key, often = p[order], key[order], often[order]
        if not len(p):
            return
        fresh = np.ones(len(p), dtype=bool)  # a node may come from several tasks
        fresh[1:] = (key[1:] != key[:-1]) | (p["s"][1:] != p["s"][:-1])
        p, key, often = p[fresh], key[fresh], often[fresh]
        start = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        ends = np.concatenate([start[1:], [len(key)]])
        keep = (ends - start >= 2) | often[start]
        chosen = np.repeat(keep, ends - start)
        p, start, lengths = p[chosen], start[keep], (ends - start)[keep]
        key, token, often = key[start], None, often[start]
        offsets = np.concatenate([[0], np.cumsum(lengths)])
        token = p["t"][offsets[:-1]]
        for i in range(0, len(lengths), 20_000):
            j = min(i + 20_000, len(lengths))
            a, b = offsets[i], offsets[j]
            cut = pa.array((offsets[i : j + 1] - a).astype(np.int32))
            lists = [pa.ListArray.from_arrays(cut, pa.array(np.ascontiguousarray(p[c][a:b]), kind)) for c, kind in (("s", pa.int64()), ("n", pa.int32()), ("p", pa.int32()))]
            yield pa.RecordBatch.from_arrays([pa.array(key[i:j].view(np.int64)), pa.array(token[i:j].view(np.int64)), pa.array(often[i:j]), *lists], names=["run", "token", "hot", "sigs", "ns", "ps"])

    return run


def _pair_batch(a: np.ndarray, b: np.ndarray) -> pa.RecordBatch:
    pairs = np.unique(np.stack([np.minimum(a, b), np.maximum(a, b)], axis=1), axis=0) if len(a) else np.zeros((0, 2), dtype=np.int64)
    return pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(pairs[:, i])) for i in (0, 1)], names=["a", "b"])


def _flat(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    return column.offsets.to_numpy(), column.values.to_numpy(zero_copy_only=False)


def _stars(rule: Similarity):
    """From each run the pairs (first, other) and (previous, other) that pass the filters."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            offsets, s = _flat(batch.column("sigs"))
            n, p = (_flat(batch.column(c))[1].astype(np.int64) for c in ("ns", "ps"))
            lengths = np.diff(offsets)
            hub = np.repeat(offsets[:-1], lengths)
            other = np.arange(offsets[0], offsets[-1])
            other, hub = other[other != hub], hub[other != hub]
            x = np.concatenate([hub, other - 1])
            y = np.concatenate([other, other])
            ok = rule.passes(n[x], p[x], n[y], p[y])
            yield _pair_batch(s[x[ok]], s[y[ok]])

    return run


def _members(flags, exact, bits: int, carried: int):
    """One row per place of a node in the flagged n-grams, with the node's earlier ones.

    ``exact`` flags those whose pairs are all compared now. ``before`` holds the
    first ``carried`` of these that the node has before this n-gram in the global
    order: a pair that shares one of them meets there already.
    """
    names = [f.split()[0] for f in MEMBER.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        marked, whole = flags.value, exact.value
        for batch in batches:
            at = batch.column("at")
            offsets, values = at.offsets.to_numpy(), at.values
            place, key, token, hot = (values.field(k).to_numpy(zero_copy_only=False) for k in ("p", "run", "token", "hot"))
            i = 0
            while i < batch.num_rows:  # some nodes at a time: each has its sketch in every row
                j = max(i + 1, int(np.searchsorted(offsets, offsets[i] + 20_000, side="right")) - 1)
                node = np.repeat(np.arange(i, j), np.diff(offsets[i : j + 1]))
                chosen = np.arange(offsets[i], offsets[j])
                ok = _marked(marked, token[chosen], bits)
                chosen, node = chosen[ok], node[ok]
                full = _marked(whole, token[chosen], bits)
                done = np.concatenate([[0], np.cumsum(full)])  # exact places up to each row
                first = done[np.searchsorted(node, node)]
                lengths = np.minimum(done[:-1] - first, carried)
                ends = np.cumsum(lengths)
                inner = np.arange(ends[-1] if len(ends) else 0) - np.repeat(ends - lengths, lengths)
                earlier = token[chosen][full][np.repeat(first, lengths) + inner]
                before = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]).astype(np.int32)), pa.array(earlier, pa.int64()))
                short = pa.array([coarse(x) for x in batch.column("sketch").slice(i, j - i).to_pylist()], pa.binary()).take(pa.array(node - i))
                take = lambda name: batch.column(name).take(pa.array(node))  # noqa: B023, E731
                yield pa.RecordBatch.from_arrays([pa.array(key[chosen], pa.int64()), pa.array(token[chosen], pa.int64()), pa.array(hot[chosen], pa.bool_()), pa.array(np.ones(len(node), dtype=bool)), pa.array(full), take("n"), take("sig"), pa.array(place[chosen], pa.int32()), take("component"), short, before], names=names)
                i = j

    return run


class _RunRows:
    """Whole runs of member rows as arrays; rows of a run stand own nodes first, each part by size."""

    def __init__(self, table: pa.Table, rule: Similarity):
        self.rule = rule
        self.run, self.s, self.n, self.p, self.c = (table[k].to_numpy().astype(np.int64) for k in ("run", "sig", "n", "p", "component"))
        self.own, self.exact = (table[k].to_numpy().astype(bool) for k in ("own", "exact"))
        self.sketches = Sketches(table["sketch"].to_pylist())
        edge = np.flatnonzero(np.concatenate([[True], self.run[1:] != self.run[:-1]]))
        sizes = np.diff(np.concatenate([edge, [len(self.run)]]))
        self.start, self.end = np.repeat(edge, sizes), np.repeat(edge + sizes, sizes)
        self.before = table["before"].combine_chunks()

    def blocks(self, rows: np.ndarray, low: np.ndarray, most: int = 500_000):
        """Pairs of each of ``rows`` with the rows from its ``low`` to the end of its run that pass the filters."""
        sizes = np.maximum(self.end[rows] - low, 0)
        upto = np.concatenate([[0], np.cumsum(sizes)])
        i = 0
        while i < len(rows):
            j = max(i + 1, int(np.searchsorted(upto, upto[i] + most, side="right")) - 1)
            each = sizes[i:j]
            x = np.repeat(rows[i:j], each)
            y = np.arange(len(x)) - np.repeat(upto[i:j] - upto[i], each) + np.repeat(low[i:j], each)
            ok = self.c[x] != self.c[y]
            x, y = x[ok], y[ok]
            swap = (self.n[x] > self.n[y]) | ((self.n[x] == self.n[y]) & (x > y))
            a, b = np.where(swap, y, x), np.where(swap, x, y)
            ok = self.rule.passes(self.n[a], self.p[a], self.n[b], self.p[b])
            x, y = x[ok], y[ok]
            ok = self.sketches.enough(self.rule, self.n, x, y)
            yield x[ok], y[ok]
            i = j

    def met_before(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Pairs that share an earlier n-gram that both carry, whose run has the pair too."""
        offsets = self.before.offsets.to_numpy()
        lengths = np.diff(offsets)
        wide = int(lengths.max()) if len(lengths) else 0
        if not wide:
            return np.zeros(len(x), dtype=bool)
        held = np.zeros((len(lengths), wide), dtype=np.int64)
        held[np.arange(wide)[None, :] < lengths[:, None]] = self.before.values.to_numpy(zero_copy_only=False)[offsets[0] : offsets[-1]]
        out = np.zeros(len(x), dtype=bool)
        for i in range(0, len(x), 4096):
            a, b = held[x[i : i + 4096]], held[y[i : i + 4096]]
            out[i : i + 4096] = ((a[:, :, None] == b[:, None, :]) & (a != 0)[:, :, None]).any(axis=(1, 2))
        return out


def _all_crossings(rows: _RunRows, done: int | None) -> Iterator[pa.RecordBatch]:
    """From exact runs all pairs of different components that pass the filters, each from the first n-gram that both carry.

    Guests of a frequent n-gram's run meet its own nodes only. ``done``: a run
    whose own nodes have met each other already.
    """
    own = np.flatnonzero(rows.own & rows.exact)
    total = np.concatenate([[0], np.cumsum(rows.own)])
    own_end = rows.start + total[rows.end] - total[rows.start]
    low = np.where(rows.run[own] == done, own_end[own], own + 1) if done is not None else own + 1
    for x, y in rows.blocks(own, low):
        fresh = ~rows.met_before(x, y)
        yield _pair_batch(rows.s[x[fresh]], rows.s[y[fresh]])


def _crossings(turn: int, one_in: int, each: int = 4):
    """All pairs of exact runs, and from the others a few partners of other components for each node.

    A node draws its partners in one of ``one_in`` of its runs, by hash among
    those that pass all filters, so a node of a group of near copies soon meets
    one that it links with.
    """

    def pick(rows: _RunRows, done: int | None) -> Iterator[pa.RecordBatch]:
        yield from _all_crossings(rows, done)
        lot = rows.s.view(np.uint64)
        salt = mix(rows.run.view(np.uint64) * STEP + np.uint64(turn))
        drawn = np.flatnonzero(rows.own & ~rows.exact & (mix(lot ^ salt) % np.uint64(one_in) == 0))
        for x, y in rows.blocks(drawn, rows.start[drawn]):
            if not len(x):
                continue
            order = np.lexsort((mix(lot[x] * STEP + lot[y] + salt[x]), x))
            x, y = x[order], y[order]
            at = np.arange(len(x))
            place = at - np.maximum.accumulate(np.where(np.concatenate([[True], x[1:] != x[:-1]]), at, 0))
            yield _pair_batch(rows.s[x[place < each]], rows.s[y[place < each]])

    return pick


def _pairs_of_runs(rule: Similarity, pick, most_guests: int = 8192):
    """Mapper over member rows sorted by run, own nodes first.

    Whole runs are handled together. Own nodes of a run are bounded by the
    splitting of frequent n-grams; guests are met ``most_guests`` at a time and
    let go, so no run has to fit in memory.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[pa.Table] = []
        fresh, done = 0, None
        for batch in batches:
            if not batch.num_rows:
                continue
            held.append(pa.Table.from_batches([batch]))
            fresh += batch.num_rows
            if fresh < 4000:
                continue
            rows, held, fresh = pa.concat_tables(held).combine_chunks(), [], 0
            runs = rows["run"].to_numpy()
            other = np.flatnonzero(runs != runs[-1])
            cut = int(other[-1]) + 1 if len(other) else 0
            if cut:
                yield from pick(_RunRows(rows.slice(0, cut).combine_chunks(), rule), done)
                done = None if done != runs[-1] else done
            tail = rows.slice(cut).combine_chunks()
            own = tail["own"].to_numpy().astype(bool)
            if tail.num_rows - own.sum() >= most_guests:
                yield from pick(_RunRows(tail, rule), done)
                tail, done = tail.filter(pa.array(own)), int(runs[-1])
            held = [tail]
        if held:
            yield from pick(_RunRows(pa.concat_tables(held).combine_chunks(), rule), done)

    return run


def _candidate_bits(bits: int, among=None):
    """Flags of the 64-bit keys of the first column; with ``among`` only where the second column is flagged there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flags = np.zeros(1 << bits, dtype=bool)
        for batch in batches:
            if among is not None:
                batch = batch.filter(pa.array(_marked(among.value, batch.column(1).to_numpy(), bits)))
            s = batch.column(0).to_numpy().view(np.uint64)
            flags[(mix(s) >> np.uint64(64 - bits)).astype(np.int64)] = True
        packed = np.split(np.packbits(flags), SLICES)
        yield pa.RecordBatch.from_arrays([pa.array([k for k, x in enumerate(packed) if x.any()], pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in packed if x.any()], pa.binary())], names=["slice", "counts"])

    return run


def _or_slices(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total: dict[int, np.ndarray] = {}
    for batch in batches:
        for k, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            x = np.frombuffer(zlib.decompress(raw), dtype=np.uint8)
            total[k] = total[k] | x if k in total else x
    yield pa.RecordBatch.from_arrays([pa.array(total, pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in total.values()], pa.binary())], names=["slice", "counts"])


def _marked(packed: np.ndarray, keys: np.ndarray, bits: int) -> np.ndarray:
    """Whether each 64-bit key may be among those that set a flag."""
    at = (mix(keys.astype(np.int64).view(np.uint64)) >> np.uint64(64 - bits)).astype(np.int64)
    return (packed[at >> 3] >> (7 - (at & 7)).astype(np.uint8) & 1).astype(bool)


def _flagged(flags, bits: int):
    """Rows whose ``sig`` may be flagged."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield batch.filter(pa.array(_marked(flags.value, batch.column("sig").to_numpy(), bits)))

    return run


def _candidate_sets(rule: Similarity, flags, ids, bits: int):
    """Sets of the nodes that may be in a candidate pair (flags of fixed size).

    ``ids`` flags one document of each such node, so only their texts are
    hashed; rows without an id are always looked at.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[int] = set()
        sigs, blobs, held = [], [], 0

        def out() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array(sigs, pa.int64()), pa.array(blobs, pa.binary())], names=["sig", "grams"])

        for batch in batches:
            doc = batch.column("doc_id")
            may = _marked(ids.value, doc.fill_null(0).to_numpy(), bits) | doc.is_null().to_numpy(zero_copy_only=False)
            if not may.any():
                continue
            for s in _sets(batch.filter(pa.array(may)), rule):
                if not len(s):
                    continue
                sig = signature(s)
                if sig in seen or not _marked(flags.value, np.array([sig], dtype=np.int64), bits)[0]:
                    continue
                if len(seen) >= 200_000:
                    seen.clear()
                seen.add(sig)
                sigs.append(sig)
                blobs.append(s.tobytes())
                held += len(blobs[-1])
                if held > 2_000_000:
                    yield out()
                    sigs, blobs, held = [], [], 0
        yield out()

    return run


def overlap_of(x: np.ndarray, y: np.ndarray, least: int) -> int:
    """Size of the intersection of two ascending sets, or 0 if it is below ``least``."""
    both = np.concatenate([x, y])
    both.sort(kind="stable")
    got = int(np.count_nonzero(both[1:] == both[:-1]))
    return got if got >= least else 0


def _verify(rule: Similarity):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            links = []
            for a, b, ga, gb in zip(*(batch.column(c).to_pylist() for c in ("a", "b", "grams_a", "grams_b"))):
                x, y = np.frombuffer(ga, dtype="<u8"), np.frombuffer(gb, dtype="<u8")
                if overlap_of(x, y, rule.overlap(len(x), len(y))):
                    links.append((a, b))
            yield pa.RecordBatch.from_arrays([pa.array([p[i] for p in links], pa.int64()) for i in (0, 1)], names=["a", "b"])

    return run


class NgramJoin:
    """The join over one table of doc_id and text.

    ``hot``: nodes of an n-gram above which it is split into several runs, the
    same at every size of the input. ``carried``: earlier n-grams that a place
    knows, by which a pair is left to the first of its runs. ``pairs_per_node``:
    an n-gram with more pairs of different components for each of its nodes gets
    links between sampled pairs before all that are left are compared.
    """

    def __init__(self, docs: DataFrame, rule: Similarity = Similarity(), counter_bits: int = 20, hot: int = 4096, postings_per_part: int = 500_000, flag_bits: int = 24, carried: int = 16, pairs_per_node: int = 12):
        self.docs = docs.select(docs["doc_id"].cast("long").alias("doc_id"), docs["text"])
        self.spark, self.rule, self.bits, self.flag_bits = docs.sparkSession, rule, counter_bits, flag_bits
        self.hot, self.postings_per_part, self.carried, self.pairs_per_node = hot, postings_per_part, carried, pairs_per_node
        self.used: list[str] = []
        self.files = 0
        self.sets: DataFrame | None = None
        self.fetched = np.zeros((1 << flag_bits) // 8, dtype=np.uint8)
        modest_batches(self.spark)

    def _keep(self, df: DataFrame, name: str, compression: str = "snappy", light: bool = False) -> DataFrame:
        """Written and read again, in as many files as the data need, however many partitions a shuffle has.

        ``light``: rows of a few numbers that cost little to make.
        """
        self.used.append(scratch(self.spark, name))
        files = max(1, self.files // 6) if light else self.files
        return stored(df.coalesce(files) if files else df, self.used[-1], compression)

    def describe(self) -> None:
        """Set sizes, signatures and the counters that order the n-grams."""
        parts = self.docs.rdd.getNumPartitions()  # small input files are read several to a task
        docs = self.docs.coalesce(max(2 * self.spark.sparkContext.defaultParallelism, -(-parts // 4)))
        found = self._keep(docs.mapInArrow(releasing(_describe(self.rule, self.bits)), META), "gram-meta")
        self.meta = found.where("slice is null").select("doc_id", "n", "sig", "sketch")
        pieces = found.where("slice is not null").select("slice", "counts").repartition(SLICES, "slice").mapInArrow(_add_slices, "slice int, counts binary")
        table = np.zeros((SLICES, (1 << self.bits) // SLICES), dtype=np.uint32)
        for row in pieces.collect():  # SLICES rows of fixed size
            table[row["slice"]] = np.frombuffer(zlib.decompress(row["counts"]), dtype="<u4")
        counts = table.reshape(-1)
        self.counts = self.spark.sparkContext.broadcast(counts)
        # a counter also holds the n-grams that share it: an n-gram is as frequent as it stands out of them
        self.usual = int(np.median(counts))
        n = F.col("n")
        prefix = n - F.ceil(n * self.rule.num / self.rule.den) + 1
        self.postings = self.meta.where("n > 0").agg(F.sum(prefix)).first()[0] or 0
        self.files = max(12, -(-int(self.postings) // self.postings_per_part))

    def find_runs(self) -> None:
        parts = max(shuffle_width(self.spark), self.files)
        blocks = self.docs.mapInArrow(releasing(_prefixes(self.rule, self.counts, self.bits, self.hot, self.usual, parts)), BLOCK)
        self.runs = self._keep(blocks.repartitionById(parts, F.col("part")).mapInArrow(releasing(_runs(self.counts, self.bits, self.hot, self.usual)), RUN), "gram-runs")
        self.any_hot = bool(self.runs.where("hot").limit(1).count())

    def flags(self, keys: DataFrame, among=None) -> np.ndarray:
        """A table of fixed size that marks the 64-bit keys of the first column."""
        found = keys.mapInArrow(releasing(_candidate_bits(self.flag_bits, among)), "slice int, counts binary").repartition(SLICES, "slice").mapInArrow(_or_slices, "slice int, counts binary")
        packed = np.zeros((SLICES, (1 << self.flag_bits) // 8 // SLICES), dtype=np.uint8)
        for row in found.collect():  # SLICES rows of fixed size
            packed[row["slice"]] = np.frombuffer(zlib.decompress(row["counts"]), dtype=np.uint8)
        return packed.reshape(-1)

    def fetch_sets(self, nodes: DataFrame) -> DataFrame | None:
        """Sets of ``nodes`` (sig); hashes the texts of those that are not held yet once more."""
        wanted = self.flags(nodes)
        new = wanted & ~self.fetched
        if new.any():
            self.fetched |= new
            flags = self.spark.sparkContext.broadcast(new)
            ids = self.spark.sparkContext.broadcast(self.flags(self.nodes.select("first_id", "sig").where("first_id is not null"), flags))
            sets = self._keep(self.docs.mapInArrow(releasing(_candidate_sets(self.rule, flags, ids, self.flag_bits)), "sig bigint, grams binary"), "gram-sets", "uncompressed")  # hashes do not compress
            self.sets = sets if self.sets is None else self.sets.union(sets)
        if self.sets is None:
            return None
        flags = self.spark.sparkContext.broadcast(wanted)
        return self.sets.mapInArrow(releasing(_flagged(flags, self.flag_bits)), "sig bigint, grams binary").groupBy("sig").agg(F.any_value("grams").alias("grams"))

    def filtered(self, pairs: DataFrame) -> DataFrame:
        """Suffix filter on the full class counts of stored pairs; only their nodes' counts are moved."""
        flags = self.spark.sparkContext.broadcast(self.flags(pairs.select(F.explode(F.array("a", "b")).alias("sig"))))
        counts = self.nodes.select("sig", "n", "sketch").mapInArrow(releasing(_flagged(flags, self.flag_bits)), "sig bigint, n bigint, sketch binary")
        # stored, so that no stage has two Python steps: each would have a worker of its own beside every task
        counts = self._keep(counts, "gram-counts", light=True)
        a = counts.select(F.col("sig").alias("a"), F.col("n").alias("n_a"), F.col("sketch").alias("sketch_a"))
        b = counts.select(F.col("sig").alias("b"), F.col("n").alias("n_b"), F.col("sketch").alias("sketch_b"))
        return self._keep(pairs.join(a, "a").join(b, "b").mapInArrow(releasing(_suffix_filter(self.rule)), "a bigint, b bigint"), "gram-pairs")

    def verified(self, pairs: DataFrame) -> DataFrame:
        """Those of the stored pairs whose sets link."""
        sets = self.fetch_sets(pairs.select(F.explode(F.array("a", "b")).alias("sig")))
        if sets is None:  # no pair is left
            return pairs
        a = sets.select(F.col("sig").alias("a"), F.col("grams").alias("grams_a"))
        b = sets.select(F.col("sig").alias("b"), F.col("grams").alias("grams_b"))
        return self._keep(pairs.join(a, "a").join(b, "b").mapInArrow(releasing(_verify(self.rule)), "a bigint, b bigint"), "gram-links")

    def star_pairs(self) -> DataFrame:
        columns = ["run", "token", "hot", "sigs", "ns", "ps"]
        runs = self.runs.select(columns)
        if self.any_hot:  # the first node of each run of a frequent n-gram meets the first of all of them
            head = F.struct(F.col("ns")[0].alias("n"), F.col("sigs")[0].alias("sig"), F.col("ps")[0].alias("p"))
            heads = self.runs.where("hot").select("token", head.alias("y"))
            both = heads.join(heads.groupBy("token").agg(F.min("y").alias("x")), "token").where("x < y")
            two = lambda k: F.array(F.col(f"x.{k}"), F.col(f"y.{k}"))
            runs = runs.union(both.select(F.col("token").alias("run"), "token", F.lit(True), two("sig"), two("n"), two("p")))
        return runs.mapInArrow(releasing(_stars(self.rule)), "a bigint, b bigint").distinct()

    def find_places(self) -> None:
        """The places of each node in runs of more than three nodes; smaller runs have all their pairs among the stars."""
        rows = self.runs.where("size(sigs) > 3 or hot").select("run", "token", "hot", F.explode(F.arrays_zip("sigs", "ns", "ps")).alias("m"))
        place = F.struct(F.col("m.ps").alias("p"), "run", "token", "hot")
        each = rows.groupBy(F.col("m.sigs").alias("sig")).agg(F.min("m.ns").alias("n"), F.array_sort(F.collect_list(place)).alias("at"))  # no longer than a prefix
        self.places = self._keep(each.join(self.nodes.select("sig", "sketch"), "sig").select("sig", "n", "sketch", "at"), "gram-places")

    def members(self, placed: DataFrame, marked: np.ndarray, exact: np.ndarray) -> DataFrame:
        """Member rows of the marked n-grams, runs together and sorted."""
        flags, whole = (self.spark.sparkContext.broadcast(x) for x in (marked, exact))
        rows = placed.mapInArrow(releasing(_members(flags, whole, self.flag_bits, self.carried)), MEMBER)
        if self.any_hot:
            # a frequent n-gram's nodes outside its largest component visit all of its runs
            rows = self._keep(rows, "gram-members")
            frequent = rows.where("hot and exact")
            largest = frequent.groupBy("token", "component").count().groupBy("token").agg(F.max_by("component", F.struct("count", "component")).alias("largest"))
            away = frequent.join(largest, "token").where("component <> largest").drop("largest").withColumnRenamed("run", "home")
            homes = frequent.select("token", "run").distinct()
            visits = away.join(homes, "token").where("run <> home").withColumn("own", F.lit(False))
            rows = rows.unionByName(visits.select(rows.columns))
        return rows.repartition("run").sortWithinPartitions("run", F.desc("own"), "n", "sig")

    def components(self) -> DataFrame:
        """doc_id, n_shingles, component_id of every row."""
        self.describe()
        self.find_runs()
        self.nodes = self._keep(self.meta.where("sig is not null").groupBy("sig").agg(F.min("doc_id").alias("first_id"), F.count("*").alias("copies"), F.any_value("n").alias("n"), F.any_value("sketch").alias("sketch")), "gram-nodes")
        self.find_places()
        tested = self._keep(self.star_pairs(), "gram-met", light=True)
        links, turn, few, compared = self.verified(self.filtered(tested)), 0, False, None
        while True:
            found = connected_components(links, used=self.used)
            label = found.select(F.col("node").alias("sig"), "component")
            placed = self._keep(self.places.join(label, "sig", "left").withColumn("component", F.coalesce("component", "sig")), "gram-placed")
            per = placed.select("component", F.explode("at.token").alias("token")).groupBy("token", "component").agg(F.count("*").alias("k"))
            per = per.groupBy("token").agg(F.sum("k").alias("z"), F.sum(F.col("k") * F.col("k")).alias("within"), F.count("*").alias("components")).where("components > 1")
            if compared is not None:
                per = per.join(compared, "token", "left_anti")
            crossing = (F.col("z") * F.col("z") - F.col("within")) / 2
            # where the pairs left outgrow the nodes, some are linked first; six rounds, or one that finds little, are enough of that
            exact = F.lit(turn == 6 or few) | (crossing <= self.pairs_per_node * F.col("z"))
            still = self._keep(per.select("token", "z", exact.alias("exact")), "gram-open", light=True)
            left = still.agg(F.sum("z").alias("places"), F.count(F.when(F.col("exact"), 1)).alias("exact"), F.count("*").alias("all")).first()
            if not left["all"]:
                break
            nodes = placed.count()
            marked, whole = self.flags(still.select("token")), self.flags(still.where("exact").select("token"))
            pick = _crossings(turn, max(1, left["places"] // (2 * nodes)))
            met = self.members(placed, marked, whole).mapInArrow(releasing(_pairs_of_runs(self.rule, pick)), "a bigint, b bigint").distinct()
            pairs = self._keep(met.join(tested, ["a", "b"], "left_anti"), "gram-met", light=True)
            more = self.verified(self.filtered(pairs))
            linked = more.count()
            few = 25 * linked < nodes  # what is left is mostly pairs that do not link
            if linked:
                links = links.union(more)
            if left["exact"] == left["all"]:
                found = connected_components(links, used=self.used) if linked else found
                break
            tested = tested.union(pairs)
            done = still.where("exact").select("token")
            compared = done if compared is None else compared.union(done)
            turn += 1
        # inner joins only: nodes without a link would meet in one task by their null component
        nodes = self.nodes.select("sig", "first_id", "copies")
        known = found.select(F.col("node").alias("sig"), "component")
        linked = nodes.join(known, "sig")
        lowest = linked.groupBy("component").agg(F.min("first_id").alias("lowest"))
        named = linked.join(lowest, "component").select("sig", F.coalesce("lowest", "first_id").alias("component_id"))
        copied = nodes.where("copies > 1").join(known.select("sig"), "sig", "left_anti").select("sig", F.col("first_id").alias("component_id"))
        some = self.meta.where("sig is not null").join(named.unionByName(copied), "sig", "left")
        none = self.meta.where("sig is null").select("doc_id", F.col("n").alias("n_shingles"), F.col("doc_id").alias("component_id"))
        out = some.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id")).unionByName(none)
        result = stored(out.coalesce(self.files), scratch(self.spark, "gram-components"))
        self.clear()
        return result

    def clear(self) -> None:
        """Drop what was written on the way; the result is stored before."""
        for path in self.used:
            remove(self.spark, path)
        self.used.clear()


def ngram_components(docs: DataFrame, **options) -> DataFrame:
    return NgramJoin(docs, **options).components()


def one_of_each_component(docs: DataFrame, **options) -> DataFrame:
    """``docs`` without the rows whose component has a smaller doc_id; columns kept.

    A doc_id names one document here: rows of equal ids go or stay together.
    """
    found = ngram_components(docs, **options)
    dropped = found.where("component_id <> doc_id").select(F.col("doc_id").alias("gone")).distinct()
    return docs.join(bounded_broadcast(dropped), docs["doc_id"] == F.col("gone"), "left_anti")
