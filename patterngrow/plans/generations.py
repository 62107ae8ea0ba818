"""Generations of child tasks with a barrier, as a loop of Spark jobs.

A divide-and-conquer method gives a step: from the tasks of a generation to the
results that it finished and the tasks of the next one. All tasks of a
generation run in the same jobs; the end of the jobs is the barrier after which
the next generation starts, and ``run`` returns only after the last one. Results
and tasks of every generation are written, so a stopped run resumes after its
last complete generation, and a lost executor repeats a part of one job.
"""

from __future__ import annotations

import json
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from patterngrow.sources.tables import shared_path, stored


@dataclass
class Step:
    """What a generation made. ``log`` holds plain numbers for the run log.

    A step that makes results and tasks in one pass gives both as ``results``,
    tagged: rows with kind 't' are the tasks. It names ``figures`` (aggregates)
    that are observed while the rows are written, and ``log`` is a function of
    them whose ``next_rows`` is the number of tasks' rows.
    """

    results: DataFrame
    tasks: DataFrame | None
    log: dict | Callable[[dict], dict] = field(default_factory=dict)
    figures: list[Column] | None = None


@dataclass
class GenerationDriver:
    spark: SparkSession
    step: Callable[[int, DataFrame], Step]
    path: str | None = None
    max_generations: int | None = None
    identity: dict | None = None

    def _fs(self, name: str):
        jvm = self.spark.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")
        return where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), where

    def _claim(self) -> None:
        """A folder belongs to one run: another configuration or another input is refused."""
        if self.identity is None:
            return
        held = self._read("_RUN")
        if held is None:
            self._write("_RUN", self.identity)
        elif held != json.loads(json.dumps(self.identity)):
            other = sorted(k for k in self.identity if held.get(k) != json.loads(json.dumps(self.identity[k])))
            raise ValueError(f"{self.path} holds the generations of another run (differs in {', '.join(other) or 'its options'})")

    def _read(self, name: str) -> dict | None:
        fs, where = self._fs(name)
        if not fs.exists(where):
            return None
        stream = fs.open(where)  # Spark's readers skip names that start so
        try:
            return json.loads(self.spark.sparkContext._jvm.org.apache.commons.io.IOUtils.toString(stream, "UTF-8"))
        finally:
            stream.close()

    def _write(self, name: str, what: dict) -> None:
        fs, where = self._fs(name)
        out = fs.create(where, True)
        out.write(bytearray(json.dumps(what).encode()))
        out.close()

    def _finished(self, gen: int) -> dict | None:
        return self._read(f"gen={gen}/_DONE")

    def _finish(self, gen: int, log: dict) -> None:
        self._write(f"gen={gen}/_DONE", log)

    def run(self, tasks: DataFrame, first: int = 0) -> tuple[DataFrame, list[dict]]:
        """(all results, run log); ``tasks`` are those of generation ``first``."""
        self.path = self.path or shared_path(self.spark, "generations")
        self._claim()
        found, logs, gen = [], [], first
        while True:
            done = self._finished(gen)
            at = f"{self.path}/gen={gen}"
            if done is None:
                fs, where = self._fs(f"gen={gen}")
                fs.delete(where, True)  # half of a generation
                made = self.step(gen, tasks)
                seen = Observation() if made.figures else None
                results = stored(made.results.observe(seen, *made.figures) if seen else made.results, f"{at}/results")
                last = self.max_generations is not None and gen - first + 1 >= self.max_generations
                if seen:
                    log = made.log(seen.get)
                    left = last and log["next_rows"]
                else:
                    left = last and made.tasks is not None and not made.tasks.isEmpty()
                if left:
                    raise RuntimeError(f"tasks are left after max_generations = {self.max_generations} generations; their results would be missing")
                if not seen:
                    more = made.tasks is not None and not last
                    log = {**made.log, "next_rows": stored(made.tasks, f"{at}/tasks").count() if more else 0}
                done = {"gen": gen, **log, "tagged": seen is not None}
                self._finish(gen, done)
            else:
                results = self.spark.read.parquet(f"{at}/results")
            if done.get("tagged"):
                results, children = results.where("kind <> 't'"), results.where("kind = 't'")
            else:
                children = self.spark.read.parquet(f"{at}/tasks") if done["next_rows"] else None
            found.append(results)
            logs.append(done)
            if not done["next_rows"]:
                break
            tasks, gen = children, gen + 1
        out = found[0]
        for df in found[1:]:
            out = out.unionByName(df)
        return out, logs


def recursive_range_counts(df: DataFrame, column: str, most: int, low: float, high: float, path: str | None = None) -> tuple[DataFrame, list[dict]]:
    """Split [low, high) of a column in halves until each part has at most ``most`` rows.

    The second divide-and-conquer method of the driver. Result rows (lo, hi, n);
    empty parts have none. Parts that cannot be split further (all values equal)
    end as they are. Null values are left out; values outside the range are an
    error. At depth g a value is in part floor((v - low) / (high - low) * 2**g),
    so rows and parts meet on a number, whatever the number of open parts.
    """
    spark = df.sparkSession
    values = df.select(F.col(column).cast("double").alias("v")).where("v is not null")
    outside = values.where((F.col("v") < low) | (F.col("v") >= high)).limit(1).count()
    if outside:
        raise ValueError(f"{column} has values outside [{low}, {high})")
    width = float(high) - float(low)

    def step(gen: int, tasks: DataFrame) -> Step:
        parts = float(2**gen)
        placed = values.select("v", F.floor((F.col("v") - low) / width * parts).cast("long").alias("part"))
        counted = placed.join(tasks, "part", "left_semi").groupBy("part").agg(F.count("*").alias("n"), F.min("v").alias("a"), F.max("v").alias("b"))
        counted = stored(counted, shared_path(spark, "ranges"))
        heavy = (F.col("n") > most) & (F.col("a") < F.col("b"))
        halves = counted.where(heavy).select(F.explode(F.array(F.col("part") * 2, F.col("part") * 2 + 1)).alias("part"))
        n = counted.where(heavy).count()
        edge = lambda k: (F.lit(float(low)) + k * width / parts).cast("double")
        return Step(counted.where(~heavy).select(edge(F.col("part")).alias("lo"), edge(F.col("part") + 1).alias("hi"), "n"), halves if n else None, {"heavy": n})

    return GenerationDriver(spark, step, path).run(spark.createDataFrame([(0,)], "part long"))
