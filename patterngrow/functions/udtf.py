"""Table function: weighted paths of one partition to its frequent patterns."""

from __future__ import annotations

from pyspark.sql.functions import udtf


@udtf(returnType="gid int, pattern array<int>, support bigint")
class GrowPaths:
    """``grow_paths(min_count, TABLE(...) PARTITION BY gid)`` with columns gid, path, w."""

    def __init__(self):
        self.rows, self.gid, self.least = [], None, 1

    def eval(self, min_count: int, row):
        self.gid, self.least = row["gid"], min_count
        self.rows.append((tuple(row["path"]), row["w"]))

    def terminate(self):
        from patterngrow.operators.kernel import Collector, grow
        from patterngrow.operators.tree import PrefixTree

        if self.rows:
            out = Collector()
            grow(PrefixTree.from_paths(self.rows), self.least, (), out)
            for pattern, support in out.found:
                yield self.gid, list(pattern), support
