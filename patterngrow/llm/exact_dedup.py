"""Exact dedup with an extendible-hash index on shared files.

The *directory* maps the top bits of a 64-bit text hash to buckets. It starts
as one bucket and doubles while a bucket holds more distinct keys than it may;
a bucket splits alone as long as the directory is deep enough. The directory is
built from one histogram of leading hash bits (2**max_depth rows at most), so
its size is bounded whatever the corpus. Each *owner task* owns a run of buckets
(a key range), reads its entries in key order, chains the texts that collide on
a key and compares their bytes.

Copies are combined within each map task before they are shuffled, so a group
with a third of all rows sends a few rows per task, not all of them.

Results for odd input: null texts equal empty ones; equal rows repeat in the
output as often as in the input; an empty table gives an empty result; columns
other than ``doc_id`` and ``text`` are ignored. A null doc_id joins its group
but never stays if the group has another id.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .shared import bounded_broadcast, modest_batches, releasing, scratch, shuffle_width, stored

ENTRY = "bucket int, key bigint, text string, last_id bigint, copies bigint"
CHAIN = "bucket int, key bigint, chain int, text_sha256 string, keep_id bigint, group_size bigint"


@dataclass
class Directory:
    """slots[p] is the bucket of the keys whose top ``depth`` bits are ``p``."""

    depth: int
    slots: np.ndarray
    local_depth: list[int]

    @property
    def n_buckets(self) -> int:
        return len(self.local_depth)

    def bucket_of(self, keys: np.ndarray) -> np.ndarray:
        """Buckets of signed 64-bit keys."""
        if self.depth == 0:
            return np.zeros(len(keys), dtype=np.int32)
        return self.slots[(keys.view(np.uint64) >> np.uint64(64 - self.depth)).astype(np.int64)]


def grow_directory(histogram: np.ndarray, capacity: int) -> Directory:
    """Double and split until no bucket exceeds ``capacity`` or the bits end.

    ``histogram`` has the number of distinct keys of each prefix of log2(len)
    bits. Buckets are renumbered in key order, so equal runs of buckets are key
    ranges. A bucket that is still too large at full depth is left to chaining.
    """
    full = int(histogram.size).bit_length() - 1
    total = np.concatenate([[0], np.cumsum(histogram)])
    slots, local, span = [0], [0], [(0, histogram.size)]
    depth = 0
    while True:
        over = [b for b, (i, j) in enumerate(span) if total[j] - total[i] > capacity and local[b] < full]
        if not over:
            break
        if any(local[b] == depth for b in over):  # a doubling: every slot becomes two
            slots = [b for b in slots for _ in (0, 1)]
            depth += 1
        for b in over:
            if local[b] == depth:
                continue
            i, j = span[b]
            middle, new = (i + j) // 2, len(local)
            local[b] += 1
            local.append(local[b])
            span[b] = (i, middle)
            span.append((middle, j))
            width = histogram.size >> depth
            for p in range(middle // width, j // width):
                slots[p] = new
    order = np.argsort([i for i, _ in span])
    rank = np.empty(len(order), dtype=np.int32)
    rank[order] = np.arange(len(order), dtype=np.int32)
    return Directory(depth, rank[np.array(slots, dtype=np.int64)], [local[b] for b in order])


def combine_copies(directory: Directory, most_bytes: int):
    """Map-side combiner: one entry per distinct text and flush of a task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[str, list] = {}
        size = 0

        def flush() -> Iterator[pa.RecordBatch]:
            if held:
                keys = np.array([v[0] for v in held.values()], dtype=np.int64)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(directory.bucket_of(keys), pa.int32()), pa.array(keys), pa.array(list(held), pa.string()), pa.array([v[1] for v in held.values()], pa.int64()), pa.array([v[2] for v in held.values()], pa.int64())],
                    names=["bucket", "key", "text", "last_id", "copies"],
                )
                held.clear()

        for batch in batches:
            ids, keys, texts = (batch.column(i).to_pylist() for i in range(3))
            for doc_id, key, text in zip(ids, keys, texts):
                got = held.get(text)
                if got is None:
                    held[text] = [key, doc_id, 1]
                    size += len(text) + 100
                else:
                    got[2] += 1
                    if doc_id is not None and (got[1] is None or doc_id > got[1]):
                        got[1] = doc_id
            if size > most_bytes:
                yield from flush()
                size = 0
        yield from flush()

    return run


def chain_collisions(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Owner task: entries in key order to one row per distinct text.

    Only the texts of the current key are held. They are compared as bytes; a
    different text with the same key gets the next place of the chain.
    """
    import hashlib

    key, bucket, chain, done = None, None, [], []

    def close() -> None:
        for place, (raw, keep, copies) in enumerate(chain):
            done.append((bucket, key, place, hashlib.sha256(raw).hexdigest(), keep, copies))

    def out() -> pa.RecordBatch:
        kinds = (pa.int32(), pa.int64(), pa.int32(), pa.string(), pa.int64(), pa.int64())
        cols = list(zip(*done)) if done else [()] * 6
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=["bucket", "key", "chain", "text_sha256", "keep_id", "group_size"])

    for batch in batches:
        for b, k, text, last, copies in zip(*(batch.column(i).to_pylist() for i in range(5))):
            if k != key:
                close()
                key, bucket, chain = k, b, []
            raw = text.encode()
            for link in chain:
                if link[0] == raw:
                    link[2] += copies
                    if last is not None and (link[1] is None or last > link[1]):
                        link[1] = last
                    break
            else:
                chain.append([raw, last, copies])
        if len(done) > 20000:
            yield out()
            done.clear()
    close()
    yield out()


@dataclass
class ExtendibleIndex:
    """The index of one corpus: its directory and its chained entries on files."""

    directory: Directory
    path: str
    entries: DataFrame


def depth_for(rows: int, bucket_keys: int, most: int = 20) -> int:
    """Bits that a directory of so many keys may need: four beyond an even split, at most ``most``."""
    return min(max((-(-rows // max(bucket_keys, 1))).bit_length() + 4, 4), most)


def build_index(docs: DataFrame, bucket_keys: int = 50_000, max_depth: int | None = None, combine_bytes: int = 16 << 20) -> ExtendibleIndex:
    """Index all rows of ``docs`` (doc_id, key, text: no nulls in text).

    ``max_depth`` bounds the directory (None: by the number of rows, up to a
    million slots, which is all that comes to the driver).
    """
    spark = docs.sparkSession
    if max_depth is None:
        max_depth = depth_for(docs.count(), bucket_keys)
    top = F.shiftrightunsigned(F.col("key"), 64 - max_depth)
    counted = docs.select("key").distinct().groupBy(top.alias("slot")).count().toArrow()  # 2**max_depth rows at most
    histogram = np.zeros(1 << max_depth, dtype=np.int64)
    histogram[counted["slot"].to_numpy()] = counted["count"].to_numpy()
    directory = grow_directory(histogram, bucket_keys)
    owners = min(directory.n_buckets, max(4 * shuffle_width(spark), 1))
    per_owner = -(-directory.n_buckets // owners)
    owned = (
        docs.select("doc_id", "key", "text")
        .mapInArrow(releasing(combine_copies(directory, combine_bytes)), ENTRY)
        .repartitionById(owners, F.floor(F.col("bucket") / per_owner).cast("int"))
        .sortWithinPartitions("bucket", "key")
        .mapInArrow(releasing(chain_collisions), CHAIN)
    )
    path = scratch(spark, "extendible-index")
    return ExtendibleIndex(directory, path, stored(owned, path))


def exact_dedup(docs: DataFrame, **options) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 of every row of ``docs``."""
    modest_batches(docs.sparkSession)
    text = F.coalesce(docs["text"], F.lit(""))
    rows = docs.select(docs["doc_id"], F.xxhash64(text).alias("key"), text.alias("text"))
    index = build_index(rows, **options)
    groups = index.entries.where("group_size > 1").select("key", "text_sha256", "keep_id", "group_size")
    hashed = rows.select("doc_id", F.sha2(F.col("text"), 256).alias("text_sha256"), "key")
    joined = hashed.join(groups, ["key", "text_sha256"], "left")
    keep = F.when(F.col("group_size").isNull(), F.col("doc_id")).otherwise(F.col("keep_id"))
    return joined.select(
        "doc_id",
        keep.alias("keep_id"),
        F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"),
        F.col("doc_id").eqNullSafe(keep).alias("kept"),
        "text_sha256",
    )


def one_of_each(docs: DataFrame, **options) -> DataFrame:
    """``docs`` with one row per distinct text: the one with the largest doc_id, all columns kept.

    Rows that are equal in id and text are one row: the one with the least hash
    over all columns that can be hashed. Only such rows, and the names of those
    that go, are shuffled; the texts of the others stay where they are read.
    """
    spark = docs.sparkSession
    path = scratch(spark, "exact-marks")
    marked = stored(exact_dedup(docs, **options).select("doc_id", "text_sha256", "kept"), path)
    names = docs.columns
    rows = docs.select(F.struct(*[docs[c] for c in names]).alias("row"), docs["doc_id"].alias("id"), F.sha2(F.coalesce(docs["text"], F.lit("")), 256).alias("sha"))
    same = (F.col("sha") == F.col("other_sha")) & F.col("id").eqNullSafe(F.col("other_id"))
    named = lambda df: df.select(F.col("doc_id").alias("other_id"), F.col("text_sha256").alias("other_sha"))
    left = rows.join(bounded_broadcast(named(marked.where("not kept")).distinct()), same, "left_anti")
    repeated = named(marked.where("kept").groupBy("doc_id", "text_sha256").count().where("count > 1"))
    if repeated.isEmpty():
        return left.select("row.*")
    repeated = bounded_broadcast(repeated)
    hashed = F.xxhash64(*[F.col(f"row.`{f.name}`") for f in docs.schema.fields if "map<" not in f.dataType.simpleString()])
    one = left.join(repeated, same, "left_semi").groupBy("sha", "id").agg(F.min_by("row", hashed).alias("row")).select("row.*")
    return left.join(repeated, same, "left_anti").select("row.*").unionByName(one)
