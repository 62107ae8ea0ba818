"""Connected components of a link table, distributed.

Links are first contracted within each task by union-find (same connectivity,
short paths). Then each node takes the smallest label among its own and its
neighbours', followed by one pointer jump, until nothing changes. Every round is
written to the shared folder, so the lineage stays short and a lost executor
loses no round. Nothing is collected but the number of changes.
"""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import remove, scratch, stored


def _contract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    parent: dict[int, int] = {}

    def find(x: int) -> int:
        root = x
        while (up := parent.setdefault(root, root)) != root:
            root = up
        while parent[x] != root:
            parent[x], x = root, parent[x]
        return root

    def stars() -> pa.RecordBatch:
        pairs = [(x, find(x)) for x in list(parent)]
        pairs = [p for p in pairs if p[0] != p[1]]
        parent.clear()
        return pa.RecordBatch.from_arrays([pa.array([p[i] for p in pairs], pa.int64()) for i in (0, 1)], names=["a", "b"])

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            a, b = find(a), find(b)
            if a != b:
                parent[max(a, b)] = min(a, b)
        if len(parent) > 1_000_000:  # bounded memory: the rest starts anew
            yield stars()
    yield stars()


def connected_components(links: DataFrame, links_per_task: int = 500_000, used: list[str] | None = None) -> DataFrame:
    """(node, component) of every node of ``links`` (a bigint, b bigint), a stored table.

    ``used`` gets the paths that are left written, the result's among them.

    ``links_per_task`` bounds what one task contracts. Where all links fit in
    one task, its union-find is the result already; else the rounds follow.

    The component is the smallest node. Self-links and repeated links are
    allowed; no links give an empty result.
    """
    spark = links.sparkSession
    used = [] if used is None else used
    tasks = -(-links.count() // links_per_task)
    stars = links.select(links["a"].cast("long"), links["b"].cast("long")).coalesce(max(tasks, 1)).mapInArrow(_contract, "a bigint, b bigint")
    if tasks <= 1:
        held = scratch(spark, "labels")
        used.append(held)
        roots = stars.select(F.col("b").alias("node"), F.col("b").alias("component")).distinct()
        return stored(stars.select(F.col("a").alias("node"), F.col("b").alias("component")).union(roots).coalesce(2), held)
    both = stars.union(stars.select("b", "a")).distinct()
    edge_path = scratch(spark, "edges")
    edges = stored(both, edge_path)
    held = scratch(spark, "labels")
    labels = stored(edges.groupBy(F.col("a").alias("node")).agg(F.least(F.col("node"), F.min("b")).alias("component")), held)
    while True:
        near = edges.join(labels, F.col("b") == F.col("node")).groupBy("a").agg(F.min("component").alias("near"))
        better = labels.join(near, F.col("node") == F.col("a"), "left").select("node", F.least("component", "near").alias("lower"), F.col("component").alias("was"))
        roots = labels.select(F.col("node").alias("root"), F.col("component").alias("above"))
        path = scratch(spark, "labels")
        jumped = better.join(roots, F.col("lower") == F.col("root"), "left").select("node", F.least("lower", "above").alias("component"), "was")
        written = stored(jumped, path)
        changed = written.where("component <> was").limit(1).count()
        remove(spark, held)
        labels, held = written.select("node", "component"), path
        if not changed:
            remove(spark, edge_path)
            used.append(held)
            return labels
