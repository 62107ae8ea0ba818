"""Sharding by size-tiered compaction with an atomically committed manifest.

A store is a folder of immutable Parquet shards and of numbered manifests. An
*append* adds the arriving rows as small shards. *Compaction* sorts the shards of
the current manifest into tiers by size, merges ``fanout`` or more of a tier into
files of about ``target_bytes``, and commits a manifest that names the new files
instead of the old ones. A version becomes visible when its manifest is renamed
to its final name, which fails if another writer took the number; readers see
whole versions only. Files that no kept version names are removed by ``vacuum``.

A merge reads the shards of one group with one task and writes one file: there
is no shuffle, memory is one batch of rows, and a lost executor repeats one merge.

Odd input: rows are stored as they are, nulls, empty and very long texts,
repeated rows and any further columns included; columns that a later append adds
are null in the rows before it, and columns that it lacks are null in its own; a
column that comes again with another type is refused before anything is
committed; an append without rows adds no shard; an empty store reads as an empty
table of its schema.
"""

from __future__ import annotations

import json
import math
import uuid
from concurrent.futures import ThreadPoolExecutor
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .shared import remove


@dataclass(frozen=True)
class Shard:
    path: str
    rows: int
    bytes: int
    merges: int = 0


@dataclass(frozen=True)
class Tiering:
    """When and how far shards are merged.

    Tier k holds the shards of least_bytes * spread**k up to the next power. A
    tier merges once it has ``fanout`` shards; shards of half the target are done.
    """

    target_bytes: int = 128 << 20
    least_bytes: int = 64 << 10
    spread: float = 4.0
    fanout: int = 4

    def tier(self, shard: Shard) -> int:
        return max(0, int(math.log(max(shard.bytes, 1) / self.least_bytes, self.spread))) if shard.bytes > self.least_bytes else 0

    def groups(self, shards: list[Shard], finish: bool = False) -> list[list[Shard]]:
        """Groups to merge now; with ``finish`` also what is left of any tier."""
        tiers: dict[int, list[Shard]] = {}
        for s in sorted(shards, key=lambda s: (s.bytes, s.path)):
            if 2 * s.bytes < self.target_bytes:
                tiers.setdefault(-1 if finish else self.tier(s), []).append(s)
        out = []
        for _, members in sorted(tiers.items()):
            if len(members) < (2 if finish else self.fanout):
                continue
            parts = max(1, round(sum(s.bytes for s in members) / self.target_bytes))
            loads = [[0, i, []] for i in range(parts)]  # largest first to the least loaded file
            for s in reversed(members):
                least = min(loads, key=lambda x: (x[0], x[1]))
                least[0] += s.bytes
                least[2].append(s)
            out += [x[2] for x in loads if len(x[2]) > 1]
        return out


def widened(old: T.StructType | None, new: T.StructType) -> T.StructType:
    """The columns of both, nullable, the old ones first; a changed type is an error."""
    fields = {} if old is None else {f.name: f for f in old.fields}
    for f in new.fields:
        if f.name in fields and fields[f.name].dataType != f.dataType:
            raise ValueError(f"column {f.name} is {fields[f.name].dataType.simpleString()} in the store and {f.dataType.simpleString()} in the append")
        fields.setdefault(f.name, T.StructField(f.name, f.dataType, True))
    return T.StructType(list(fields.values()))


class ConcurrentCommit(RuntimeError):
    """Another writer committed this version first."""


class ShardStore:
    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        jvm = spark.sparkContext._jvm
        self._jvm, self._conf = jvm, spark.sparkContext._jsc.hadoopConfiguration()
        self._fs = self._at("").getFileSystem(self._conf)

    def _at(self, name: str):
        return self._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{name}" if name else self.root)

    # manifests

    def versions(self) -> list[int]:
        where = self._at("manifests")
        if not self._fs.exists(where):
            return []
        names = [s.getPath().getName() for s in self._fs.listStatus(where)]
        return sorted(int(n[1:-5]) for n in names if n.startswith("v") and n.endswith(".json"))

    def manifest(self, version: int | None = None) -> dict:
        found = self.versions()
        if not found:
            return {"version": 0, "shards": [], "schema": None}
        return json.loads(self._read_text(f"manifests/v{found[-1] if version is None else version:010d}.json"))

    def shards(self, version: int | None = None) -> list[Shard]:
        return [Shard(**s) for s in self.manifest(version)["shards"]]

    def _read_text(self, name: str) -> str:
        stream = self._fs.open(self._at(name))
        try:
            return self._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8")
        finally:
            stream.close()

    def commit(self, base: dict, shards: list[Shard], schema: str) -> int:
        """Make ``shards`` version base + 1, or raise if that version exists."""
        version = base["version"] + 1
        body = json.dumps({"version": version, "schema": schema, "shards": [asdict(s) for s in shards]})
        draft, final = self._at(f"manifests/.draft-{uuid.uuid4().hex}"), self._at(f"manifests/v{version:010d}.json")
        stream = self._fs.create(draft, False)
        stream.write(bytearray(body.encode()))
        stream.close()
        context = self._jvm.org.apache.hadoop.fs.FileContext.getFileContext(final.getFileSystem(self._conf).getUri(), self._conf)
        none = self._jvm.org.apache.hadoop.fs.Options.Rename.NONE
        options = self.spark.sparkContext._gateway.new_array(self._jvm.org.apache.hadoop.fs.Options.Rename, 1)
        options[0] = none
        try:
            context.rename(draft, final, options)
        except Exception as x:
            self._fs.delete(draft, False)
            if self._fs.exists(final):
                raise ConcurrentCommit(f"version {version} exists") from x
            raise
        return version

    # data

    def _written(self, folder: str, merges: int) -> list[Shard]:
        path = f"{self.root}/{folder}"
        sizes = {s.getPath().getName(): s.getLen() for s in self._fs.listStatus(self._at(folder)) if s.getPath().getName().startswith("part-")}
        names = F.element_at(F.split(F.col("_metadata.file_path"), "/"), -1)
        counts = {r["name"]: r["count"] for r in self.spark.read.parquet(path).groupBy(names.alias("name")).count().collect()} if sizes else {}  # a row per file
        return [Shard(f"{folder}/{n}", counts[n], size, merges) for n, size in sorted(sizes.items()) if counts.get(n)]

    def _schema(self, manifest: dict) -> T.StructType:
        return T.StructType.fromJson(json.loads(manifest["schema"]))

    def append(self, arrivals: DataFrame, rows_per_shard: int = 2000, compression: str = "zstd") -> int:
        """Add rows as small shards; each task writes its own. Retries a lost race."""
        folder = f"data/arrived-{uuid.uuid4().hex}"
        before = self.manifest()
        widened(self._schema(before) if before["schema"] else None, arrivals.schema)
        arrivals.write.option("maxRecordsPerFile", rows_per_shard).option("compression", compression).parquet(f"{self.root}/{folder}")
        new = self._written(folder, 0)
        while True:
            base = self.manifest()
            schema = widened(self._schema(base) if base["schema"] else None, arrivals.schema)
            try:
                return self.commit(base, [Shard(**s) for s in base["shards"]] + new, schema.json())
            except ConcurrentCommit:
                continue

    def compact(self, tiering: Tiering = Tiering(), finish: bool = True, at_once: int = 8, compression: str = "zstd", keep_versions: int = 1) -> int:
        """Merge tiers until none is full; returns the last version committed.

        With ``keep_versions`` above 1 the shards of so many versions stay for
        readers that have begun; ``vacuum`` removes them later.
        """
        while True:
            base = self.manifest()
            shards = [Shard(**s) for s in base["shards"]]
            groups = tiering.groups(shards) or (tiering.groups(shards, finish=True) if finish else [])
            if not groups:
                return base["version"]
            schema = self._schema(base)

            def merge(group: list[Shard]) -> list[Shard]:
                folder = f"data/merged-{uuid.uuid4().hex}"
                rows = self.spark.read.schema(schema).parquet(*[f"{self.root}/{s.path}" for s in group])
                rows.coalesce(1).write.option("compression", compression).parquet(f"{self.root}/{folder}")
                made = self._written(folder, 1 + max(s.merges for s in group))
                if sum(s.rows for s in made) != sum(s.rows for s in group):
                    raise RuntimeError("a merge lost rows")
                return made

            with ThreadPoolExecutor(at_once) as pool:
                merged = [s for made in pool.map(merge, groups) for s in made]
            gone = {s.path for g in groups for s in g}
            try:
                self.commit(base, [s for s in shards if s.path not in gone] + merged, base["schema"])
            except ConcurrentCommit:
                for folder in {s.path.rpartition("/")[0] for s in merged}:
                    self._fs.delete(self._at(folder), True)
                continue
            self.vacuum(keep_versions)

    def vacuum(self, keep_versions: int = 1) -> int:
        """Delete shards that only older versions name; returns their number."""
        found = self.versions()
        kept, old = found[-keep_versions:], found[:-keep_versions]
        live = {s.path for v in kept for s in self.shards(v)}
        dead = {s.path for v in old for s in self.shards(v)} - live
        for path in dead:
            self._fs.delete(self._at(path), False)
        for v in old:
            self._fs.delete(self._at(f"manifests/v{v:010d}.json"), False)
        return len(dead)

    def read(self, version: int | None = None) -> DataFrame:
        manifest = self.manifest(version)
        schema = self._schema(manifest)
        paths = [f"{self.root}/{s['path']}" for s in manifest["shards"]]
        return self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)

    def drop(self) -> None:
        remove(self.spark, self.root)
