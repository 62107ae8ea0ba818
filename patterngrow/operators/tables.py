"""Growth by tables and matrices: the patterns of one tree, many at a time.

A tree is a matrix here: a row per path, a column per frequent item, the most
frequent first, and a weight per row. Of few items all subsets are counted in a
table at once; of more, a product of the matrix with itself counts all pairs.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np

#: Most items of a tree whose subsets are counted in one table, of 2**TABLE_ITEMS numbers.
TABLE_ITEMS = 22
#: Most numbers of a matrix.
MATRIX_CELLS = 20_000_000
#: (values, lengths, supports) of some patterns: their items one after the other, the rarest first.
#: With places for the items, the values are numbers with a bit per item and there are no lengths.
Found = tuple[np.ndarray, np.ndarray | None, np.ndarray]


def table_fits(items: int, rows: int) -> bool:
    """The table is small, and not much larger than the paths that fill it."""
    return items <= 10 or (items <= TABLE_ITEMS and (1 << items) <= 4096 * rows)


@dataclass
class Matrix:
    items: np.ndarray
    bits: np.ndarray
    w: np.ndarray

    @classmethod
    def of(cls, paths, min_count: int) -> Matrix | None:
        """None if the matrix would be too large."""
        w = np.fromiter((w for _, w in paths), np.int64, len(paths))
        sizes = np.fromiter((len(p) for p, _ in paths), np.int64, len(paths))
        return cls.of_arrays(np.fromiter((i for p, _ in paths for i in p), np.int64, int(sizes.sum())), sizes, w, min_count)

    @classmethod
    def of_arrays(cls, values: np.ndarray, sizes: np.ndarray, w: np.ndarray, min_count: int) -> Matrix | None:
        """The same of paths whose items stand one after the other."""
        seen, at = np.unique(values, return_inverse=True)
        weights = np.repeat(w, sizes)
        kept = np.bincount(at, weights, len(seen)) >= min_count
        if len(w) * int(kept.sum()) > MATRIX_CELLS:
            return None
        place = np.cumsum(kept) - 1
        bits = np.zeros((len(w), int(kept.sum())), np.uint8)
        use = kept[at]
        bits[np.repeat(np.arange(len(w)), sizes)[use], place[at[use]]] = 1
        return cls(seen[kept].astype(np.int32), bits, w)

    def merged(self) -> Matrix:
        """Equal paths are one row; empty ones none."""
        if not self.bits.shape[1]:
            return Matrix(self.items, self.bits[:0], self.w[:0])
        if len(self.items) < 63:
            names = self.masks()
        else:
            packed = np.ascontiguousarray(np.packbits(self.bits, axis=1))
            names = packed.view(f"V{packed.shape[1]}").ravel()
        _, first, which = np.unique(names, return_index=True, return_inverse=True)
        w, bits = np.bincount(which.ravel(), self.w, len(first)).astype(np.int64), self.bits[first]
        some = bits.any(axis=1)
        return Matrix(self.items, bits[some], w[some])

    def pairs(self) -> np.ndarray:
        """Supports of all pairs of items; of the single ones on the diagonal."""
        kind = np.float32 if self.w.sum() < 1 << 24 else np.float64  # exact
        b = self.bits.astype(kind)
        return (b * self.w.astype(kind)[:, None]).T @ b

    def masks(self) -> np.ndarray:
        return self.bits.astype(np.int64) @ (1 << np.arange(len(self.items), dtype=np.int64))

    def below(self, at: int, columns: np.ndarray, merge: bool = True) -> Matrix:
        """The tree of the paths with one item, cut to some columns; equal paths merged."""
        rows = self.bits[:, at] == 1
        made = Matrix(self.items[columns], self.bits[rows][:, columns], self.w[rows])
        return made.merged() if merge else made

    def replay(self, key: tuple[int, ...], min_count: int) -> Matrix | None:
        """The tree of the paths with all items of ``key``, one item after the other."""
        here = self
        for item in sorted(key, reverse=True):
            at = np.flatnonzero(here.items == item)
            if not len(at):
                return None
            rows = here.bits[:, at[0]] == 1
            columns = np.flatnonzero(here.w[rows] @ here.bits[rows][:, : at[0]].astype(np.int64) >= min_count)
            here = here.below(int(at[0]), columns)
        return here if len(here.w) else None

    def paths(self) -> list[tuple[tuple[int, ...], int]]:
        return [(tuple(self.items[row == 1].tolist()), w) for row, w in zip(self.bits, self.w.tolist()) if row.any()]

    def measures(self) -> tuple[int, int, int]:
        sizes = self.bits.sum(axis=1)
        return int(sizes.max(initial=0)), len(self.items), int(sizes.sum())


def supports(masks: np.ndarray, w: np.ndarray, m: int) -> np.ndarray:
    """Support of every subset of ``m`` items, by its mask."""
    table = np.bincount(masks, w, 1 << m).astype(np.int32 if w.sum() < 1 << 31 else np.int64)
    for r in range(m):
        v = table.reshape(-1, 2, 1 << r)
        v[:, 0] += v[:, 1]
    return table


def spelled(key: tuple[int, ...], items: np.ndarray, masks: np.ndarray, sup: np.ndarray, places: np.ndarray | None = None) -> Found:
    m = len(items)
    if places is not None:
        out = np.full(len(masks), sum(1 << int(places[i]) for i in key), np.int64)
        for low in range(0, m, 11):
            table = np.zeros(1, np.int64)
            for i in items[low : low + 11].tolist():
                table = np.concatenate([table, table | (1 << int(places[i]))])
            out |= table[(masks >> low) & (len(table) - 1)]
        return out, None, sup
    bits = np.ones((len(masks), len(key) + m), bool)
    bits[:, len(key) :] = (masks[:, None] >> np.arange(m - 1, -1, -1)) & 1
    names = np.concatenate([np.array(key, np.int32), items[::-1]])
    return np.broadcast_to(names, bits.shape)[bits], bits.sum(axis=1), sup


def extended(key: tuple[int, ...], items: np.ndarray, sup: np.ndarray, places: np.ndarray | None = None) -> Found:
    """``key`` and one more item each."""
    if places is not None:
        return sum(1 << int(places[i]) for i in key) | (np.int64(1) << places[items]), None, sup.astype(np.int64)
    out = np.empty((len(items), len(key) + 1), np.int32)
    out[:, :-1], out[:, -1] = key, items
    return out.ravel(), np.full(len(items), len(key) + 1), sup.astype(np.int64)


def shallow(g: np.ndarray, use: np.ndarray, min_count: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Which columns may have patterns of two more items before them; the frequent pairs of the others.

    Three items are only frequent together if each two of them are.
    """
    often = np.tril(g >= min_count, -1)
    linked = often.astype(np.float32)
    deep = use & ((linked @ linked > 0) & often).any(axis=1)
    return deep, *np.nonzero(often & (use & ~deep)[:, None])


def doubled(key: tuple[int, ...], first: np.ndarray, second: np.ndarray, sup: np.ndarray, places: np.ndarray | None = None) -> Found:
    """``key`` and two more items each."""
    if places is not None:
        return sum(1 << int(places[i]) for i in key) | (np.int64(1) << places[first]) | (np.int64(1) << places[second]), None, sup.astype(np.int64)
    out = np.empty((len(sup), len(key) + 2), np.int32)
    out[:, :-2], out[:, -2], out[:, -1] = key, first, second
    return out.ravel(), np.full(len(sup), len(key) + 2), sup.astype(np.int64)


@dataclass
class Tasks:
    """The tasks of one level below a tree, split or grown: their number, header items, cells."""

    split: list[int] = field(default_factory=lambda: [0, 0, 0])
    grown: list[int] = field(default_factory=lambda: [0, 0, 0])


class Table:
    """All frequent subsets of a tree's items. ``own``: only those with one of these columns as the rarest item; ``must``: only those with this column."""

    def __init__(self, tree: Matrix, min_count: int, own: np.ndarray | None = None, must: int | None = None):
        self.tree, self.m, self.must, self.own = tree, len(tree.items), must, own
        self.at = tree.masks()
        self.sup = supports(self.at, tree.w, self.m)
        self.often = self.sup >= min_count

    def count(self) -> int:
        """The number of patterns of ``found``."""
        if self.own is None and self.must is None:
            return int(np.count_nonzero(self.often)) - int(self.often[0])
        ends = range(self.m) if self.own is None else np.flatnonzero(self.own).tolist()
        total = 0
        for i in ends:  # the subsets whose rarest item is this column
            part = self.often[1 << i : 2 << i]
            if self.must is not None and self.must < i:
                part = part.reshape(-1, 2, 1 << self.must)[:, 1]
            total += int(np.count_nonzero(part)) if self.must is None or self.must <= i else 0
        return total

    def found(self, key: tuple[int, ...], most: int, places: np.ndarray | None = None) -> Iterator[Found]:
        named = np.flatnonzero(self.often)
        named = named[named > 0]
        if self.must is not None:
            named = named[(named >> self.must) & 1 == 1]
        if self.own is not None:
            named = named[self.own[np.frexp(named.astype(np.float64))[1] - 1]]
        for i in range(0, len(named), most):
            some = named[i : i + most]
            yield spelled(key, self.tree.items, some, self.sup[some].astype(np.int64), places)

    def tasks(self, heavy: Callable, by_header: bool = False) -> dict[int, Tasks]:
        """Level to the tasks that splitting this tree and every heavy tree below makes, as if each were written.

        After the subsets of the items above ``r`` are summed, a row of the table
        holds the paths below one key whose last item is ``r``. With ``by_header``
        the test is one of header sizes alone, and no cells are counted.
        """
        m, out = self.m, {}
        if by_header:
            return self._tasks_by_header(heavy)
        table = np.bincount(self.at, self.tree.w, 1 << m).astype(self.sup.dtype)
        split = np.zeros(1 << m, bool)
        split[0] = True
        for r in range(m - 1, -1, -1):
            v = table.reshape(-1, 2, 1 << r)
            above = np.arange(1 << (m - 1 - r))
            kept = self.often.reshape(-1, 2, 1 << r)[:, 1]
            rows = above[split[above << (r + 1)] & kept[:, 0]] if r else above[:0]
            for first in range(0, len(rows), step := max(1, (1 << 20) >> r)):
                some = rows[first : first + step]
                head = kept[some][:, 1 << np.arange(r)]
                use = head.any(axis=1)
                if self.must is not None:
                    use &= ((((some << 1) | 1) << r) >> self.must) & 1 == 1 if self.must >= r else head[:, self.must]
                some, head = some[use], head[use]
                if not len(some):
                    continue
                paths = v[some, 1] > 0
                for j in range(r):
                    if len(gone := np.flatnonzero(~head[:, j])):
                        part = paths[gone].reshape(len(gone), -1, 2, 1 << j)
                        part[:, :, 0] |= part[:, :, 1]
                        part[:, :, 1] = False
                        paths[gone] = part.reshape(len(gone), -1)
                sizes = np.bitwise_count(np.arange(1 << r)).astype(np.uint8)
                cells = paths @ sizes.astype(np.float64)
                depth = (paths * sizes).max(axis=1).astype(np.int64)
                header = head.sum(axis=1)
                test = np.broadcast_to(heavy(False, depth, header, cells), depth.shape)
                split[((some << 1) | 1) << r] = test
                level = np.bitwise_count(some).astype(np.int64) + 1
                for g in np.unique(level).tolist():
                    made = out.setdefault(g, Tasks())
                    for kind, which in ((made.split, test), (made.grown, ~test)):
                        which = which & (level == g)
                        kind[0] += int(which.sum())
                        kind[1] += int(header[which].sum())
                        kind[2] += int(cells[which].sum())
            v[:, 0] += v[:, 1]
        return out

    def _tasks_by_header(self, heavy: Callable) -> dict[int, Tasks]:
        """``tasks`` from the frequent subsets alone: an item is in the header of a key if both together are frequent."""
        m, out = self.m, {}
        split = np.zeros(1 << m, bool)
        split[0] = True
        for r in range(m - 1, 0, -1):
            above = np.arange(1 << (m - 1 - r))
            keys = ((above << 1) | 1) << r
            use = split[above << (r + 1)] & self.often[keys]
            above, keys = above[use], keys[use]
            for first in range(0, len(keys), 1 << 18):
                here = keys[first : first + (1 << 18)]
                header = np.zeros(len(here), np.int64)
                with_must = np.full(len(here), self.must is None)
                for j in range(r):
                    often = self.often[here | (1 << j)]
                    header += often
                    if j == self.must:
                        with_must = often
                if self.must is not None and self.must >= r:
                    with_must = (here >> self.must) & 1 == 1
                use = (header > 0) & with_must
                here, header = here[use], header[use]
                if not len(here):
                    continue
                test = np.broadcast_to(heavy(False, header, header, 0), header.shape)
                split[here] = test
                level = np.bitwise_count(here)
                for g in np.unique(level).tolist():
                    made = out.setdefault(g, Tasks())
                    for kind, which in ((made.split, test & (level == g)), (made.grown, ~test & (level == g))):
                        kind[0] += int(which.sum())
                        kind[1] += int(header[which].sum())
        return out


def grow_matrix(tree: Matrix, min_count: int, prefix: tuple[int, ...], most: int, own: np.ndarray | None = None, must: int | None = None, budget: int | None = None, places: np.ndarray | None = None, count: bool = False):
    """All frequent patterns of a tree joined with ``prefix``, in parts; its value is as that of ``grow_steps``.

    ``own`` and ``must`` name items here. A table is one call; so is a tree with
    those below it that have single items alone. With ``count`` a table gives the
    number of its patterns instead of them.
    """
    calls, left = 0, []
    stack = [(tree, prefix, own)]
    while stack:
        here, done, allowed = stack.pop()
        if budget is not None and calls >= budget and done != prefix:
            left.append((done, 0, here.paths()))
            continue
        calls += 1
        free = must is None or must in done
        use = np.ones(len(here.items), bool) if allowed is None else np.isin(here.items, allowed)
        g = None
        if fits := table_fits(len(here.items), len(here.w)):
            need = None if free else np.flatnonzero(here.items == must)
            if not free and not len(need):
                continue
        if not fits or len(here.items) > 10:
            g = here.pairs()
            deep, first, second = shallow(g, use, min_count)
        if fits and (g is None or deep.any()):
            table = Table(here, min_count, None if allowed is None else use, None if free else int(need[0]))
            yield from [table.count()] if count else table.found(done, most, places)
            continue
        alone = np.diagonal(g)
        named = use if free else use & (here.items == must)
        if named.any():
            yield extended(done, here.items[named], alone[named], places)
        if not free:
            held = (here.items[first] == must) | (here.items[second] == must)
            first, second = first[held], second[held]
        if len(first):
            yield doubled(done, here.items[first], here.items[second], g[first, second], places)
        for i in np.flatnonzero(deep).tolist():
            stack.append((here.below(i, np.flatnonzero(g[i, :i] >= min_count), merge=False), (*done, int(here.items[i])), None))
    return calls, left
