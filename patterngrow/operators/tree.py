"""Prefix tree with a header table, held in parallel arrays.

Items are ranks (0 is the most frequent) and every path is ascending, so an
item's ancestors are all more frequent. ``head[i]`` is the first node of item i
and ``next_same`` chains the others.
"""

from __future__ import annotations

from collections.abc import Iterable


class PrefixTree:
    __slots__ = ("item", "count", "parent", "next_same", "head", "total", "exact", "_children")

    def __init__(self):
        self.item, self.count, self.parent, self.next_same = [-1], [0], [-1], [-1]
        self.head: dict[int, int] = {}
        self.total: dict[int, int] = {}
        self.exact = True  # totals are the sums of the nodes; else short paths were dropped after counting
        self._children: dict[tuple[int, int], int] = {}

    @classmethod
    def from_paths(cls, paths: Iterable[tuple[tuple[int, ...], int]]) -> PrefixTree:
        tree = cls()
        for path, weight in paths:
            tree.insert(path, weight)
        return tree

    def insert(self, path, weight: int) -> None:
        node, children, count, total = 0, self._children, self.count, self.total
        for i in path:
            child = children.get((node, i))
            if child is None:
                child = len(count)
                children[node, i] = child
                self.item.append(i)
                count.append(0)
                self.parent.append(node)
                self.next_same.append(self.head.get(i, -1))
                self.head[i] = child
            count[child] += weight
            total[i] = total.get(i, 0) + weight
            node = child

    # header

    def items(self) -> list[int]:
        """Items from the rarest upward."""
        return sorted(self.total, reverse=True)

    def support(self, item: int) -> int:
        return self.total.get(item, 0)

    def base(self, item: int) -> list[tuple[tuple[int, ...], int]]:
        """Paths before the nodes of ``item`` with their weights."""
        out, node = [], self.head.get(item, -1)
        while node >= 0:
            path, up = [], self.parent[node]
            while up > 0:
                path.append(self.item[up])
                up = self.parent[up]
            path.reverse()
            out.append((tuple(path), self.count[node]))
            node = self.next_same[node]
        return out

    def frequent_base(self, item: int, min_count: int) -> list[tuple[tuple[int, ...], int]]:
        """``base`` without the items that are infrequent in it, equal paths merged; counted before any path is made."""
        items, parent, count, same = self.item, self.parent, self.count, self.next_same
        counts: dict[int, int] = {}
        node = first = self.head.get(item, -1)
        while node >= 0:
            w, up = count[node], parent[node]
            while up:
                i = items[up]
                counts[i] = counts.get(i, 0) + w
                up = parent[up]
            node = same[node]
        kept = {i for i, c in counts.items() if c >= min_count}
        if not kept:
            return []
        if len(kept) == 1:
            (i,) = kept
            return [((i,), counts[i])]
        merged: dict[tuple[int, ...], int] = {}
        node = first
        while node >= 0:
            path, up = [], parent[node]
            while up:
                i = items[up]
                if i in kept:
                    path.append(i)
                up = parent[up]
            if path:
                path.reverse()
                key = tuple(path)
                merged[key] = merged.get(key, 0) + count[node]
            node = same[node]
        return list(merged.items())

    def condition(self, item: int, min_count: int, prune: str = "items") -> PrefixTree:
        """The tree of the transactions with ``item``, cut before it.

        ``prune``: keep everything ('none'), drop infrequent items ('items'), or
        also drop, until nothing changes, what cannot be in a pattern of two
        more items ('fixpoint'; the supports of single items are taken before).
        """
        if prune == "none":
            return PrefixTree.from_paths(pruned(self.base(item), min_count, prune))
        if prune == "items":
            return PrefixTree.from_paths(self.frequent_base(item, min_count))
        paths, totals = settled(pruned(self.base(item), min_count), min_count)
        tree = PrefixTree.from_paths(paths)
        tree.exact, tree.total = tree.total == totals, totals
        return tree

    def replay(self, key, min_count: int, prune: str = "items") -> PrefixTree:
        """Condition on the items of ``key`` one after the other, in any order given."""
        tree = self
        for item in sorted(key, reverse=True):
            tree = tree.condition(item, min_count, prune)
        return tree

    def single_path(self) -> list[tuple[int, int]] | None:
        """(item, count) from the root if no node has two children, else None."""
        if not self.exact or any(n >= 0 for n in (self.next_same[h] for h in self.head.values())):
            return None
        out = []
        for node in range(1, len(self.item)):
            if self.parent[node] != node - 1:
                return None
            out.append((self.item[node], self.count[node]))
        return out

    # statistics

    def _depths(self) -> list[int]:
        d = [0] * len(self.item)
        for node in range(1, len(d)):
            d[node] = d[self.parent[node]] + 1
        return d

    def depth(self) -> int:
        return max(self._depths())

    def path_depth(self, min_count: int) -> int:
        return max((d for d, c in zip(self._depths()[1:], self.count[1:]) if c >= min_count), default=0)

    def n_nodes(self) -> int:
        return len(self.item) - 1

    def header_size(self) -> int:
        return len(self.head)

    def to_paths(self) -> list[tuple[tuple[int, ...], int]]:
        """Weighted paths that build the same tree."""
        rest = self.count[:]
        for node in range(len(rest) - 1, 0, -1):
            if self.parent[node]:
                rest[self.parent[node]] -= self.count[node]
        out = []
        for node in range(1, len(rest)):
            if rest[node]:
                path, up = [], node
                while up > 0:
                    path.append(self.item[up])
                    up = self.parent[up]
                out.append((tuple(reversed(path)), rest[node]))
        if not self.exact:
            held = dict.fromkeys(self.total, 0)
            for i, c in zip(self.item[1:], self.count[1:]):
                held[i] += c
            out.extend(((i,), c - held[i]) for i, c in self.total.items() if c > held[i])
        return out


def settled(paths, min_count: int) -> tuple[list[tuple[tuple[int, ...], int]], dict[int, int]]:
    """(paths, supports of all items): only what can be in a pattern of two or more items is left.

    ``paths`` hold frequent items only. Paths of one item are dropped once they
    are counted; items that are then infrequent in the rest are dropped from it,
    which makes more paths short, and so on until nothing changes.
    """
    totals: dict[int, int] = {}
    for path, w in paths:
        for i in path:
            totals[i] = totals.get(i, 0) + w
    while True:
        longer = [(p, w) for p, w in paths if len(p) > 1]
        counts: dict[int, int] = {}
        for path, w in longer:
            for i in path:
                counts[i] = counts.get(i, 0) + w
        gone = {i for i, c in counts.items() if c < min_count}
        if not gone:
            return longer, totals
        merged: dict[tuple[int, ...], int] = {}
        for path, w in longer:
            short = tuple(i for i in path if i not in gone)
            merged[short] = merged.get(short, 0) + w
        paths = list(merged.items())


def pruned(paths, min_count: int, prune: str = "items") -> list[tuple[tuple[int, ...], int]]:
    """Paths without the items that are infrequent among them, equal paths merged."""
    merged: dict[tuple[int, ...], int] = {}
    if prune == "none":
        for path, w in paths:
            merged[path] = merged.get(path, 0) + w
        return sorted(merged.items())
    counts: dict[int, int] = {}
    for path, w in paths:
        for i in path:
            counts[i] = counts.get(i, 0) + w
    kept = {i for i, c in counts.items() if c >= min_count}
    for path, w in paths:
        short = tuple(i for i in path if i in kept)
        if short:
            merged[short] = merged.get(short, 0) + w
    return list(merged.items())
