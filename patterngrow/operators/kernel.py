"""Pattern growth inside one task: an explicit stack, bounded heaps, a budget."""

from __future__ import annotations

import heapq
import itertools
import time
from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa

from .tables import Found, Matrix, Table, doubled, extended, grow_matrix, shallow, table_fits
from .tree import PrefixTree, pruned


class Collector:
    """Keeps every pattern."""

    def __init__(self, max_len: int | None = None):
        self.found: list[tuple[tuple[int, ...], int]] = []
        self.max_len = max_len
        self.added = 0
        self.owner: int | None = None  # only patterns with this item count

    def add(self, pattern: tuple[int, ...], support: int) -> None:
        if self.owner is not None and self.owner not in pattern:
            return
        self.added += 1
        self.found.append((pattern, support))

    def hopeless(self, prefix, support: int, candidates) -> bool:
        return False

    def patterns(self) -> list[tuple[tuple[int, ...], int]]:
        return self.found


class BoundedHeaps(Collector):
    """The best k patterns of every item: more support, then fewer items, then text.

    ``labels`` gives the text of a rank for ties, as the published text has it.
    Without labels all patterns that tie with the weakest of the k are kept as
    well, and the order of the published texts decides. With scope 'rarest' only
    the rarest item of a pattern counts it.
    """

    def __init__(self, k: int, scope: str = "containing", max_len: int | None = None, labels=None, bound: bool = False):
        super().__init__(max_len)
        self.k, self.scope, self.labels, self.bound = k, scope, labels, bound
        self.heaps: dict[int, list] = {}
        self.tied: dict[int, dict[tuple[int, int], list]] = {}  # without labels: item -> (support, -length) -> patterns

    def _text(self, pattern):
        return "|".join(label.replace("\\", "\\\\").replace("|", "\\|") for label in sorted(self.labels[i] for i in pattern))

    def _add_tied(self, pattern, support) -> None:
        entry = (support, -len(pattern))
        for i in pattern if self.scope == "containing" else (max(pattern),):
            heap, tied = self.heaps.setdefault(i, []), self.tied.setdefault(i, {})
            if len(heap) < self.k:
                heapq.heappush(heap, entry)
            elif entry > heap[0]:
                weakest = heapq.heapreplace(heap, entry)
                if heap[0] > weakest:  # the last of its ties left the best k, so all of them do
                    del tied[weakest]
            elif entry < heap[0]:
                continue
            tied.setdefault(entry, []).append(pattern)

    def add(self, pattern, support) -> None:
        if self.owner is not None and self.owner not in pattern:
            return
        self.added += 1
        if self.labels is None:
            self._add_tied(pattern, support)
            return
        entry, short = None, -len(pattern)
        for i in pattern if self.scope == "containing" else (max(pattern),):
            heap = self.heaps.get(i)
            if heap is None:
                heap = self.heaps[i] = []
            full = len(heap) >= self.k
            if full and (support < heap[0][0] or (support == heap[0][0] and short < heap[0][1])):
                continue  # nearly all patterns end here, without a text
            if entry is None:
                entry = (support, short, _Reversed(self, pattern), pattern)
            if not full:
                heapq.heappush(heap, entry)
            elif entry > heap[0]:
                heapq.heapreplace(heap, entry)

    def hopeless(self, prefix, support: int, candidates) -> bool:
        """No pattern below can enter a heap that it would feed.

        A pattern below has at most this support and more items than ``prefix``.
        """
        if not self.bound:
            return False
        feeds = (*prefix, *candidates) if self.scope == "containing" else (max(prefix),)
        for i in feeds:
            heap = self.heaps.get(i, ())
            if len(heap) < self.k or heap[0][:2] < (support, -len(prefix) - 1) or heap[0][:2] == (support, -len(prefix) - 1):
                return False
        return True

    def patterns(self):
        if self.labels is None:
            return list({p: entry[0] for tied in self.tied.values() for entry, found in tied.items() for p in found}.items())
        kept = {e[3]: e[0] for heap in self.heaps.values() for e in heap}
        return list(kept.items())


class _Reversed:
    """Orders texts downward inside a min-heap of best entries; a text is made at the first tie."""

    __slots__ = ("heaps", "pattern", "made")

    def __init__(self, heaps: BoundedHeaps, pattern):
        self.heaps, self.pattern, self.made = heaps, pattern, None

    @property
    def text(self) -> str:
        if self.made is None:
            self.made = self.heaps._text(self.pattern)
        return self.made

    def __lt__(self, other):
        return self.text > other.text

    def __eq__(self, other):
        return self.pattern == other.pattern or self.text == other.text


def combos_of_single_path(path: list[tuple[int, int]], prefix: tuple[int, ...], sink: Collector, min_count: int) -> int:
    """Every non-empty combination of the path's items joined with the prefix.

    Its support is the count of its deepest item. Returns the number added.
    """
    usable = [(i, c) for i, c in path if c >= min_count]
    room = None if sink.max_len is None else sink.max_len - len(prefix)
    added = 0
    stack: list[tuple[int, tuple[int, ...], int]] = [(0, (), 0)]
    while stack:
        at, chosen, support = stack.pop()
        if room is not None and len(chosen) >= room:
            continue
        for j in range(at, len(usable)):
            item, count = usable[j]
            bigger = (*chosen, item)
            sink.add((*prefix, *bigger), count)
            added += 1
            if sink.hopeless((*prefix, *bigger), count, [i for i, _ in usable[j + 1 :]]):
                continue
            stack.append((j + 1, bigger, count))
    return added


def grow_steps(tree: PrefixTree, min_count: int, prefix: tuple[int, ...], sink: Collector, only=None, budget: int | None = None, prune: str = "items"):
    """All frequent patterns of ``tree`` joined with ``prefix``, a tree at a time.

    ``only``: the items of the top level that may come first (the owned ones).
    A generator that stops after each tree, so that the caller can empty the
    sink. Its value is the number of growth calls and, if the budget ran out, the
    unfinished branches as (key, support, weighted paths); their keys are added.
    """
    calls, left = 0, []
    stack: list[tuple[PrefixTree, tuple[int, ...], object]] = [(tree, prefix, only)]
    while stack:
        here, done, allowed = stack.pop()
        if budget is not None and calls >= budget and done != prefix:
            left.append((done, 0, here.to_paths()))
            continue
        calls += 1
        if sink.max_len is not None and len(done) >= sink.max_len:
            continue
        path = here.single_path() if allowed is None else None
        if path is not None:
            combos_of_single_path(path, done, sink, min_count)
            yield
            continue
        for i in here.items():
            support = here.support(i)
            if support < min_count or (allowed is not None and i not in allowed):
                continue
            key = (*done, i)
            sink.add(key, support)
            below = here.condition(i, min_count, prune)
            if below.total and not sink.hopeless(key, support, below.total):
                stack.append((below, key, None))
        yield
    return calls, left


def grow(tree: PrefixTree, min_count: int, prefix: tuple[int, ...], sink: Collector, only=None, budget: int | None = None, prune: str = "items") -> tuple[int, list[tuple[tuple[int, ...], int, list]]]:
    """``grow_steps`` to its end; all patterns stay in the sink."""
    steps = grow_steps(tree, min_count, prefix, sink, only, budget, prune)
    while True:
        try:
            next(steps)
        except StopIteration as end:
            return end.value


#: Tagged rows: 'p' a pattern; 'l' the log of a tree that was grown (support: its patterns); 'h' of one that
#: was split (support: its records); 't' a path of a task for the next generation, or its name alone (path null).
#: Tasks done by the worker that made them have in w how many generations later they count; 'H' and 'L' sum up many
#: of those (calls: their number, support: their header items, rows: the length of their names).
#: With places for the items a pattern is in bits, and 'd' has the number of patterns that a paired record found again.
#: Packed, a row of kind 'p' has many patterns in ``found`` and their supports in ``often``, or both in ``held``, which Spark moves
#: as it is: 16 bytes each, the pattern and its support, the highest byte first; 'n' has the number of patterns of a worker that only counts.
MINED = "kind string, gid int, owner int, key array<int>, pattern array<int>, support bigint, path array<int>, w bigint, calls bigint, seconds double, rows bigint, cells bigint, bits bigint, found array<bigint>, often array<bigint>, held binary"
_NAMES = [f.split()[0] for f in MINED.split(", ")]
_INTS = pa.list_(pa.int32())
_KINDS = dict(zip(_NAMES, (pa.string(), pa.int32(), pa.int32(), _INTS, _INTS, pa.int64(), _INTS, pa.int64(), pa.int64(), pa.float64(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int64()), pa.list_(pa.int64()), pa.binary())))


def _tagged(rows: list[tuple], places: np.ndarray | None = None) -> pa.RecordBatch:
    cols = [list(c) for c in zip(*rows)] if rows else [[] for _ in _NAMES[:-4]]
    bits: list[int | None] = [None] * len(rows)
    if places is not None:
        at = _NAMES.index("pattern")
        bits = [None if p is None else sum(1 << int(places[i]) for i in p) for p in cols[at]]
        cols[at] = [None] * len(rows)
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip([*cols, bits, *[[None] * len(rows)] * 3], _KINDS.values())], names=_NAMES)


def _columns(n: int, **given) -> pa.RecordBatch:
    """``n`` rows with these columns; one value may stand for all, other columns are null."""
    cols = []
    for name, kind in _KINDS.items():
        value = given.get(name)
        if not isinstance(value, pa.Array):
            value = pa.nulls(n, kind) if value is None else pa.repeat(pa.scalar(value, kind), n)
        cols.append(value)
    return pa.RecordBatch.from_arrays(cols, names=_NAMES)


def _patterns(found: list[Found]) -> pa.RecordBatch:
    """Rows of kind 'p'."""
    values, sup = (np.concatenate([f[at] for f in found]) for at in (0, 2))
    support = pa.array(sup.astype(np.int64, copy=False))
    if found[0][1] is None:
        return _columns(len(sup), kind="p", gid=0, support=support, bits=pa.array(values))
    return _columns(len(sup), kind="p", gid=0, support=support, pattern=_lists(values, np.concatenate([f[1] for f in found])))


def _packed(found: list[Found]) -> pa.RecordBatch:
    """One row of kind 'p' with all these patterns."""
    bits, support = (pa.array(np.concatenate([f[at] for f in found]).astype(np.int64, copy=False)) for at in (0, 2))
    whole = pa.array([0, len(bits)], pa.int32())
    return _columns(1, kind="p", gid=0, found=pa.ListArray.from_arrays(whole, bits), often=pa.ListArray.from_arrays(whole, support))


def _held(found: list[Found]) -> pa.RecordBatch:
    """The same with the patterns as bytes."""
    both = np.empty((sum(len(f[2]) for f in found), 2), ">i8")
    np.concatenate([f[0] for f in found], out=both[:, 0])
    np.concatenate([f[2] for f in found], out=both[:, 1], casting="same_kind")
    return _columns(1, kind="p", gid=0, held=pa.array([both.tobytes()], pa.binary()))


def unheld(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Mapper from ``held`` to a row (bits, support) per pattern."""
    for batch in batches:
        waiting: list[bytes] = []
        for value in [*batch.column("held"), None]:
            if value is not None:
                waiting.append(value.as_py())
            if waiting and (value is None or sum(map(len, waiting)) >= 1 << 20 or len(waiting) >= 10_000):
                both = np.frombuffer(b"".join(waiting), ">i8").reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(both[:, at].astype(np.int64)) for at in (0, 1)], names=["bits", "support"])
                waiting = []


def _lists(values: np.ndarray, lengths: np.ndarray) -> pa.Array:
    ends = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(ends), pa.array(values.astype(np.int32, copy=False)))


def measures(paths, min_count: int) -> tuple[int, int, int]:
    """(depth, header size, cells): the first two over the frequent items of the paths."""
    counts: dict[int, int] = {}
    cells = 0
    for path, w in paths:
        cells += len(path)
        for i in path:
            counts[i] = counts.get(i, 0) + w
    kept = {i for i, c in counts.items() if c >= min_count}
    if len(kept) == len(counts):
        return max((len(p) for p, _ in paths), default=0), len(kept), cells
    return max((sum(i in kept for i in p) for p, _ in paths), default=0), len(kept), cells


@dataclass
class TreeWorker:
    """What a task does with each tree: grow it, or split it into tasks of the next generation.

    ``owned``: rank -> gid; at the top level only the owned items come first.
    ``heavy``: test of (is top, depth, header size, cells); a heavy tree is not
    grown: its items are named as patterns, and each item with a tree below
    becomes a task. ``names``: tasks are names only, for a worker that has the
    shard. ``pairs``: a top tree makes a record for each owned item f and owned
    header item that is no more frequent; the record finds the patterns with f.
    The heaps of ``k`` serve all trees of a task, so each tree profits from what
    the others have found; without ``k`` patterns leave as they are found.
    Tasks below a heavy tree of few items, or of up to ``local_cells`` cells, are
    not written: the worker that makes them does them, and logs them as if a
    later generation had. ``tables`` False does all growth by prefix trees.
    ``places``: rank -> bit; patterns leave as numbers. A paired record finds
    what the record of the rarest item, the first of its name, finds as well;
    with places only that one's patterns leave, those of others are counted.
    ``packed``: patterns in bits leave many to a row, as bytes if it is 'bytes'. ``count_only``: none
    leaves, their number does. ``log``: what is logged of the tasks that are
    done by the worker that made them, 'cells' all, 'tasks' all but their cells,
    'none' nothing.
    """

    min_count: int
    owned: Callable[[int], int] | None = None
    k: int | None = None
    scope: str = "containing"
    max_len: int | None = None
    labels: list[str] | None = None
    heap_prune: bool = False
    budget: int | None = None
    prune: str = "items"
    local_filter: bool = True
    heavy: Callable[[bool, int, int, int], bool] | None = None
    names: bool = False
    pairs: bool = False
    most_rows: int = 60_000
    local_cells: int = 20_000
    tables: bool = True
    places: np.ndarray | None = None
    packed: bool | str = False
    count_only: bool = False
    log: str = "cells"

    def start(self) -> None:
        self.again: int | None = None  # patterns found again by the tree at hand
        self.counted_only = 0
        self.sink = Collector(self.max_len) if self.k is None else BoundedHeaps(self.k, self.scope, self.max_len, self.labels, self.heap_prune)
        self.out: list[tuple] = []
        self.parts: list[Found] = []
        self.waiting = 0

    def counting(self) -> bool:
        """The patterns of the tree at hand do not leave."""
        return self.count_only or self.again is not None

    def put(self, found: Found | int) -> Iterator[pa.RecordBatch]:
        """Patterns leave as columns; a number of patterns is only added up."""
        n = found if isinstance(found, int) else len(found[2])
        self.sink.added += n
        if self.again is not None:
            self.again += n
        elif self.count_only:
            self.counted_only += n
        else:
            self.parts.append(found)
            self.waiting += n
            if self.waiting >= self.most_rows:
                yield from self.flush()

    def flush(self) -> Iterator[pa.RecordBatch]:
        if self.parts:
            yield _held(self.parts) if self.packed == "bytes" else _packed(self.parts) if self.packed else _patterns(self.parts)
            self.parts, self.waiting = [], 0

    def empty_sink(self) -> None:
        """Patterns of prefix trees leave with the others, or are counted."""
        found = self.sink.found
        if self.again is not None:
            self.again += len(found)
        elif self.count_only:
            self.counted_only += len(found)
        elif self.packed and found:
            self.parts.append((np.array([sum(1 << int(self.places[i]) for i in p) for p, _ in found], np.int64), None, np.array([s for _, s in found], np.int64)))
            self.waiting += len(found)
        else:
            self.out.extend(("p", 0, None, None, list(p), s, None, None, None, None, None, None) for p, s in found)
        found.clear()

    def drain(self, last: bool = False) -> Iterator[pa.RecordBatch]:
        out, most = self.out, self.most_rows
        if self.again is not None or ((self.packed or self.count_only) and self.k is None):
            self.empty_sink()
            if self.waiting >= most:
                yield from self.flush()
        if last or (self.k is None and len(self.sink.found) >= most):
            found = self.sink.patterns()
            for i in range(0, len(found), most):
                out.extend(("p", 0, None, None, list(p), s, None, None, None, None, None, None) for p, s in found[i : i + most])
                if len(out) >= most:
                    yield _tagged(out, self.places)
                    out.clear()
            self.sink.found.clear()
        if last:
            yield from self.flush()
            if self.count_only:
                out.append(("n", 0, None, None, None, self.counted_only, None, None, None, None, None, None))
        if len(out) >= most or (last and out):
            yield _tagged(out, self.places)
            out.clear()

    def _records(self, owner: int | None, key: tuple[int, ...], item: int, own) -> list[int | None]:
        """Owners of the records that ``item`` of a heavy tree makes."""
        if not self.pairs or key or own is None:
            return [owner]
        return [f for f in sorted(own) if f <= item]

    def split(self, gid: int, owner: int | None, key: tuple[int, ...], tree: PrefixTree, own, rows: int, cells: int) -> Iterator[pa.RecordBatch]:
        items = [i for i in tree.items() if tree.support(i) >= self.min_count and (own is None or i in own)]
        records = 0
        for i in items:
            named = (*key, i)
            self.sink.add(named, tree.support(i))
            owners = self._records(owner, key, i, own)
            records += len(owners)
            if self.max_len is not None and len(named) >= self.max_len:
                continue
            below = tree.frequent_base(i, self.min_count)
            for f in owners:
                if f is not None and f not in named and not any(f in p for p, _ in below):
                    continue  # no pattern of this record can hold its item
                if self.names and below:
                    self.out.append(("t", gid, f, list(named), None, None, None, None, None, None, None, None))
                elif below:
                    self.out.extend(("t", gid, f, list(named), None, None, list(p), w, None, None, None, None) for p, w in below)
            yield from self.drain()
        self.out.append(("h", gid, owner, list(key), None, records, None, None, None, None, rows, cells))

    def split_matrix(self, gid: int, owner: int | None, key: tuple[int, ...], tree: Matrix, own, rows: int, cells: int) -> Iterator[pa.RecordBatch]:
        """``split`` of a tree as a matrix; the tasks' paths leave as columns."""
        g, records = tree.pairs(), 0
        mine = [at for at, i in reversed(list(enumerate(tree.items.tolist()))) if own is None or i in own]
        named = [at for at in mine if owner is None or owner in key or owner == tree.items[at]]
        if named:
            yield from self.put(extended(key, tree.items[named], np.diagonal(g)[named], self.places))
        for at in mine:
            item = int(tree.items[at])
            name, owners = (*key, item), self._records(owner, key, item, own)
            records += len(owners)
            columns = np.flatnonzero(g[at, :at] >= self.min_count)
            owners = [f for f in owners if f is None or f in name or f in tree.items[columns]] if len(columns) else []
            if not owners:
                continue
            if self.names:
                self.out.extend(("t", gid, f, list(name), None, None, None, None, None, None, None, None) for f in owners)
                continue
            below = tree.below(at, columns)
            paths, w = _lists(below.items[np.nonzero(below.bits)[1]], below.bits.sum(axis=1)), pa.array(below.w)
            for f in owners:
                yield _columns(len(w), kind="t", gid=gid, owner=f, key=list(name), path=paths, w=w)
        self.out.append(("h", gid, owner, list(key), None, records, None, None, None, None, rows, cells))
        yield from self.drain()

    def arrays(self, gid: int, owner: int | None, key: tuple[int, ...], full: Matrix | None, rows: int, slow: Callable) -> Iterator[pa.RecordBatch]:
        """A tree as a matrix with a row per path; one of few paths, or None, is done by ``slow``."""
        if full is None:
            yield from slow()
            return
        kept = np.flatnonzero(full.w @ full.bits >= self.min_count)
        cells = int(full.bits.sum())
        tree = full if len(kept) == len(full.items) else Matrix(full.items[kept], full.bits[:, kept], full.w)
        depth, header, _ = tree.measures()
        heavy = self.heavy is not None and self.heavy(not key, depth, header, cells)
        small = table_fits(header, len(tree.w))
        if not header or not (heavy or header > 2 and (small or cells >= 2_000)):
            yield from slow()
            return
        own = None if key or self.owned is None else {i for i in tree.items.tolist() if self.owned(i) == gid}
        if not heavy:
            yield from self.light(gid, owner, key, tree, own, rows, cells)
        elif key and (small or cells <= self.local_cells):
            yield from self.finish(gid, owner, key, tree, rows)
        else:
            yield from self.split_matrix(gid, owner, key, tree, own, rows, cells)

    def counted(self, gid: int, owner: int | None, key: tuple[int, ...], steps: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """The steps of a tree; what a paired record finds again is only counted."""
        if self.places is None or not self.pairs or owner is None or owner == key[0]:
            yield from steps
            return
        self.empty_sink()
        self.again = 0
        yield from steps
        self.again += len(self.sink.found)
        self.sink.found.clear()
        self.out.append(("d", gid, owner, list(key), None, self.again, None, None, None, None, None, None))
        self.again = None

    def by_matrix(self) -> bool:
        return self.tables and self.k is None and self.max_len is None

    def finish(self, gid: int, owner: int | None, key: tuple[int, ...], tree: Matrix, rows: int) -> Iterator[pa.RecordBatch]:
        """All tasks below a heavy tree, each done here."""
        stack = [(tree, key, rows)]
        while stack:
            here, name, rows = stack.pop()
            later = len(name) - len(key)
            depth, header, cells = here.measures()
            free = owner is None or owner in name
            heavy = not later or self.heavy(False, depth, header, cells)
            if not heavy:
                yield from self.light(gid, owner, name, here, None, rows, cells, later)
                continue
            self.out.append(("h", gid, owner, list(name), None, header, None, later, None, None, rows, cells))
            if table_fits(header, len(here.w)):
                table = Table(here, self.min_count, None, None if free else int(np.flatnonzero(here.items == owner)[0]))
                for found in [table.count()] if self.counting() else table.found(name, self.most_rows, self.places):
                    yield from self.put(found)
                # without cells, trees are large by themselves only if this one is
                by_header = self.log == "tasks" and getattr(self.heavy, "by_header", False) and not self.heavy(False, -1, -1, cells)
                for level, made in table.tasks(self.heavy, by_header).items() if self.log != "none" else ():
                    for kind, (n, heads, size) in (("H", made.split), ("L", made.grown)):
                        if n:
                            self.out.append((kind, gid, owner, list(name), None, heads, None, later + level, n, None, len(name) + level, size))
                yield from self.drain()
                continue
            g = here.pairs()
            named = np.ones(header, bool) if free else here.items == owner
            yield from self.put(extended(name, here.items[named], np.diagonal(g)[named], self.places))
            left = np.ones(header, bool)
            if self.log == "none":  # tasks of single items alone are done together
                left, first, second = shallow(g, left, self.min_count)
                held = slice(None) if free else (here.items[first] == owner) | (here.items[second] == owner)
                first, second = first[held], second[held]
                if len(first):
                    yield from self.put(doubled(name, here.items[first], here.items[second], g[first, second], self.places))
            for i in np.flatnonzero(left).tolist():
                columns = np.flatnonzero(g[i, :i] >= self.min_count)
                item = int(here.items[i])
                if len(columns) and (free or item == owner or owner in here.items[columns]):
                    below = here.below(i, columns)
                    stack.append((below, (*name, item), len(below.w)))
            yield from self.drain()

    def light(self, gid: int, owner: int | None, key: tuple[int, ...], tree: Matrix, own, rows: int, cells: int, later: int | None = None) -> Iterator[pa.RecordBatch]:
        began, before = time.perf_counter(), self.sink.added
        steps = grow_matrix(tree, self.min_count, key, self.most_rows, None if own is None else np.array(sorted(own)), owner, self.budget, self.places, self.counting())
        while True:
            try:
                found = next(steps)
            except StopIteration as end:
                calls, left = end.value
                break
            yield from self.put(found)
        for branch, _, rest in left:
            self.out.extend(("t", gid, owner, list(branch), None, None, list(p), w, None, None, None, None) for p, w in rest)
        self.out.append(("l", gid, owner, list(key), None, self.sink.added - before, None, later, calls, time.perf_counter() - began, rows, cells))
        yield from self.drain()

    def tree(self, gid: int, owner: int | None, key: tuple[int, ...], tree: PrefixTree, kept, rows: int) -> Iterator[pa.RecordBatch]:
        began = time.perf_counter()
        depth, header, cells = measures(kept, self.min_count)
        own = None if key or self.owned is None else {i for i in tree.items() if self.owned(i) == gid}
        self.sink.owner = owner
        heavy = self.heavy is not None and self.heavy(not key, depth, header, cells)
        if heavy:
            yield from self.split(gid, owner, key, tree, own, rows, cells)
            return
        before = self.sink.added
        steps = grow_steps(tree, self.min_count, key, self.sink, own, self.budget, self.prune)
        while True:
            try:
                next(steps)
            except StopIteration as end:
                calls, left = end.value
                break
            yield from self.drain()
        for branch, _, rest in left:
            self.out.extend(("t", gid, owner, list(branch), None, None, list(p), w, None, None, None, None) for p, w in rest)
        self.out.append(("l", gid, owner, list(key), None, self.sink.added - before, None, None, calls, time.perf_counter() - began, rows, cells))
        yield from self.drain()


@dataclass
class Paths:
    """Paths as arrays, part by part: their items one after the other, their lengths, their weights."""

    parts: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = field(default_factory=list)

    def joined(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        return tuple(np.concatenate(part) for part in zip(*self.parts))

    def matrix(self, min_count: int) -> Matrix | None:
        made = Matrix.of_arrays(*self.joined(), min_count)
        return made and made.merged()

    def listed(self) -> list[tuple[tuple[int, ...], int]]:
        values, sizes, w = (part.tolist() for part in self.joined())
        ends = list(itertools.accumulate(sizes))
        return [(tuple(values[e - n : e]), x) for e, n, x in zip(ends, sizes, w)]


def _runs(batches: Iterable[pa.RecordBatch], names: tuple[str, ...]) -> Iterator[tuple[tuple, Paths]]:
    """(values of ``names``, paths) of each run of rows with the same ones in a batch."""
    for batch in batches:
        labels = list(zip(*([tuple(v) if isinstance(v, list) else v for v in batch.column(c).to_pylist()] for c in names)))
        column = batch.column("path")
        ends, values, w = column.offsets.to_numpy(), column.values.to_numpy(), batch.column("w").fill_null(0).to_numpy()
        first = 0
        for at in [*(i for i in range(1, len(labels)) if labels[i] != labels[i - 1]), len(labels)]:
            if at > first:
                yield labels[first], Paths([(values[ends[first] : ends[at]], np.diff(ends[first : at + 1]), w[first:at])])
            first = at


def mine_groups(worker: TreeWorker):
    """Mapper over rows (gid, owner, key, path, w) that stand sorted by the first three: one group is one tree."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.start()
        name, paths = None, Paths()
        prune = "items" if worker.local_filter and worker.prune != "none" else "none"

        def slow() -> Iterator[pa.RecordBatch]:
            held = paths.listed()
            kept = pruned(held, worker.min_count, prune)
            yield from worker.tree(*name, PrefixTree.from_paths(kept), kept, len(held))

        def close() -> Iterator[pa.RecordBatch]:
            if not worker.by_matrix():
                yield from worker.counted(*name, slow())
                return
            rows = sum(len(part[2]) for part in paths.parts)
            made = paths.matrix(worker.min_count if prune == "items" else 0)
            yield from worker.counted(*name, worker.arrays(*name, made, rows, slow))

        for here, part in _runs(batches, ("gid", "owner", "key")):
            if here == name:
                paths.parts += part.parts
                continue
            if name is not None:
                yield from close()
            name, paths = here, part
        if name is not None:
            yield from close()
        yield from worker.drain(last=True)

    return run


def replay_groups(worker: TreeWorker):
    """Mapper over rows (gid, part, key, owner, path, w) sorted so: the paths of a shard (key null), then names of its tasks.

    The shard's tree is built once; each task's tree is conditioned from it on
    the items of the name, one after the other.
    """

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        worker.start()
        shard, paths, whole, tree, first = None, Paths(), None, None, False

        def slow(gid, owner, key) -> Iterator[pa.RecordBatch]:
            nonlocal tree
            if tree is None:
                tree = PrefixTree.from_paths(pruned(paths.listed(), worker.min_count, "items"))
            here = tree.replay(key, worker.min_count)
            kept = here.to_paths()
            if kept:
                yield from worker.tree(gid, owner, key, here, kept, len(kept))

        for (gid, part, key, owner), run_paths in _runs(batches, ("gid", "part", "key", "owner")):
            if (gid, part) != shard:
                shard, paths, whole, tree, first = (gid, part), Paths(), None, None, True
            if key is None:
                paths.parts += run_paths.parts
                continue
            if first and worker.by_matrix():
                whole, first = paths.matrix(worker.min_count), False
            if whole is None:
                yield from worker.counted(gid, owner, key, slow(gid, owner, key))
                continue
            here = whole.replay(key, worker.min_count)
            if here is not None:
                task = (gid, owner, key)
                yield from worker.counted(*task, worker.arrays(*task, here, len(here.w), lambda: slow(*task)))
        yield from worker.drain(last=True)

    return run
