"""Building grains in the order in which they derive, storing them, and keeping them fresh."""

from __future__ import annotations

import time
import uuid
from collections.abc import Iterable, Iterator
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass
from functools import reduce

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..operators.compute import carried, derivation_parents, grain_from_fact, roll_up
from ..operators.costs import Sizes
from ..operators.cube import CubeSpec
from ..operators.order import GrainOrder

MANIFEST = (
    "grain string, levels array<string>, paths array<string>, rows bigint, bytes bigint, parent string, measures array<string>, partition_by array<string>, "
    "batches map<string,bigint>, version bigint"
)
#: Grains up to so many rows go to one file; a grain of more segments is merged into one when it is refreshed.
ONE_FILE, SEGMENTS = 1_000_000, 8


@dataclass(frozen=True)
class BuildStep:
    grain: str
    parent: str | None
    reads: float


def build_plan(order: GrainOrder, grains: Iterable[str], sizes: Sizes, raw_rows: float) -> list[BuildStep]:
    """The base from the raw rows, every other grain from the smallest one that is there by then."""
    return [BuildStep(g, p, raw_rows if p is None else sizes[p]) for g, p in derivation_parents(order, sizes, grains)]


def build_cost(plan: list[BuildStep], raw_rows: float) -> tuple[float, float]:
    """(rows read along the order, rows read if every grain came from the raw rows)."""
    return sum(s.reads for s in plan), raw_rows * len(plan)


@dataclass(frozen=True)
class Stored:
    """A stored grain: the segments that make it up, and the rows and bytes that reading them takes."""

    grain: str
    levels: tuple[str, ...]
    paths: tuple[str, ...]
    rows: int
    bytes: int
    parent: str | None
    partition_by: tuple[str, ...]
    version: int


class Store:
    """Summary tables of one cube in a folder; a manifest, written last, says which belong to the current version.

    A grain is one segment or more: its first build, and what refreshes added.
    Segments are merged when they are read, as any finer grain would be.
    """

    def __init__(self, spark: SparkSession, path: str, spec: CubeSpec) -> None:
        self.spark, self.path, self.spec = spark, path.rstrip("/"), spec

    # Files through Hadoop, so that any store that Spark reads will do.

    def _fs(self, path: str):
        jvm = self.spark.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(path)
        return where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()), where

    def _bytes(self, path: str) -> int:
        fs, where = self._fs(path)
        return int(fs.getContentSummary(where).getLength())

    def versions(self) -> list[int]:
        fs, where = self._fs(f"{self.path}/manifest")
        if not fs.exists(where):
            return []
        found = [s.getPath() for s in fs.listStatus(where)]
        done = [p for p in found if fs.exists(self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(p, "_SUCCESS"))]
        return sorted(int(p.getName()[1:]) for p in done)

    def manifest(self) -> DataFrame:
        at = self.versions()
        if not at:
            return self.spark.createDataFrame([], MANIFEST)
        return self.spark.read.schema(MANIFEST).parquet(f"{self.path}/manifest/v{at[-1]}")

    def grains(self) -> dict[str, Stored]:
        """What is stored, on the driver: a row a grain."""
        return {
            r["grain"]: Stored(r["grain"], tuple(r["levels"]), tuple(r["paths"]), r["rows"], r["bytes"], r["parent"], tuple(r["partition_by"]), r["version"])
            for r in self.manifest().collect()
        }

    def batches(self) -> dict[str, int]:
        """The last batch of each stream that the current version has."""
        row = self.manifest().select("batches").first()
        return dict(row["batches"] or {}) if row else {}

    def segments(self, stored: Stored) -> DataFrame:
        """All rows of a grain's segments; several may hold a key."""
        return reduce(DataFrame.unionByName, [self.spark.read.parquet(p) for p in stored.paths])

    def read(self, grain: str) -> DataFrame:
        """A grain, one row a key."""
        stored = self.grains()[grain]
        rows = self.segments(stored)
        return rows if len(stored.paths) == 1 else roll_up(rows, carried(self.spec.order, grain), self.spec.measures)

    def _write(self, df: DataFrame, grain: str, rows: float, partition_by: tuple[str, ...], folder: str) -> tuple[str, int]:
        seen, sort = Observation(), [x for x in self.spec.order.levels(grain) if x not in partition_by]
        df = df.observe(seen, F.count(F.lit(1)).alias("rows"))
        if rows <= ONE_FILE:
            df = df.coalesce(1)
        if sort or partition_by:
            df = df.sortWithinPartitions(*partition_by, *sort)  # lets row groups be skipped for single members
        path = f"{folder}/{grain.replace(',', '-')}"
        writer = df.write.mode("overwrite")
        (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
        return path, int(seen.get["rows"])

    def _commit(self, rows: list[tuple], batches: dict[str, int]) -> None:
        version = (self.versions() or [0])[-1] + 1
        names = [m.name for m in self.spec.measures]
        done = [(g, list(levels), list(paths), n, size, parent, names, list(by), batches, version) for g, levels, paths, n, size, parent, by in rows]
        self.spark.createDataFrame(done, MANIFEST).coalesce(1).write.parquet(f"{self.path}/manifest/v{version}")

    def _cascade(self, plan: list[BuildStep], base: DataFrame | None, sizes: Sizes, layout: dict[str, tuple[str, ...]], folder: str, workers: int) -> dict[str, tuple[str, int]]:
        """Grain -> (path, rows): each from its parent's table once that is written, side by side; the base from ``base``."""
        order, done = self.spec.order, {}

        def one(step: BuildStep) -> None:
            keep = carried(order, step.grain)
            df = base if step.parent is None else roll_up(self.spark.read.parquet(done[step.parent][0]), keep, self.spec.measures)
            done[step.grain] = self._write(df, step.grain, sizes[step.grain], layout.get(step.grain, ()), folder)

        left = list(plan)
        with ThreadPoolExecutor(workers) as pool:
            while left:
                ready = [s for s in left if s.parent is None or s.parent in done]
                list(pool.map(one, ready))
                left = [s for s in left if s.grain not in done]
        return done

    def build(self, fact: DataFrame, grains: Iterable[str], sizes: Sizes, partition_by: dict[str, tuple[str, ...]] | None = None, workers: int = 4) -> list[BuildStep]:
        """Builds and stores the grains and the base; grains whose parents are there are built side by side."""
        order, folder = self.spec.order, f"{self.path}/data/{uuid.uuid4().hex}"
        plan, layout = build_plan(order, grains, sizes, float("inf")), partition_by or {}
        base = grain_from_fact(fact, carried(order, order.base), self.spec.measures)
        done = self._cascade(plan, base, sizes, layout, folder, workers)
        self._commit([(s.grain, order.levels(s.grain), [done[s.grain][0]], done[s.grain][1], self._bytes(done[s.grain][0]), s.parent, layout.get(s.grain, ())) for s in plan], {})
        return plan

    def refresh(self, delta: DataFrame, batch: tuple[str, int] | None = None, workers: int = 4) -> int:
        """Adds new rows to every stored grain, and commits them together; the base rows that they made.

        The new rows are aggregated to the base once, and from there along the
        same parents as in the build; each grain gets them as one more segment,
        laid out as its others are. So a refresh costs what the new rows cost.
        A grain of more than SEGMENTS is merged into one. ``batch`` (stream,
        number) is committed with the data: one that is there already, or an
        earlier one of that stream, changes nothing. A failed refresh leaves
        the old version in place.
        """
        order, folder, now, batches = self.spec.order, f"{self.path}/data/{uuid.uuid4().hex}", self.grains(), self.batches()
        if batch and batches.get(batch[0], -1) >= batch[1]:
            return 0
        base = grain_from_fact(delta, carried(order, order.base), self.spec.measures)
        plan, layout = [BuildStep(g, s.parent, 0) for g, s in now.items()], {g: s.partition_by for g, s in now.items()}
        done = self._cascade(plan, base, {g: float(s.rows) for g, s in now.items()}, layout, folder, workers)
        rows = []
        for g, old in now.items():
            paths, n = [*old.paths, done[g][0]], old.rows + done[g][1]
            if len(paths) > SEGMENTS:
                both = reduce(DataFrame.unionByName, [self.spark.read.parquet(p) for p in paths])
                path, n = self._write(roll_up(both, carried(order, g), self.spec.measures), g, n, old.partition_by, f"{folder}/merged")
                paths = [path]
            rows.append((g, old.levels, paths, n, sum(map(self._bytes, paths)), old.parent, old.partition_by))
        self._commit(rows, {**batches, batch[0]: batch[1]} if batch else batches)
        return done[order.base][1]

    def verify(self, measure: str) -> bool:
        """Does every stored grain sum up to the same total, and have the rows that the manifest says?"""
        totals = {self.segments(s).agg(F.sum(measure)).first()[0] for s in self.grains().values()}
        counted = all(self.segments(s).count() == s.rows for s in self.grains().values())
        return len(totals) <= 1 and counted

    def sweep(self) -> int:
        """Removes data folders that the current version doesn't point to, and old manifests; how many went."""
        keep = [p for s in self.grains().values() for p in s.paths]
        fs, where = self._fs(f"{self.path}/data")
        gone = [s.getPath() for s in fs.listStatus(where) if not any(f"/{s.getPath().getName()}/" in k for k in keep)]
        for p in gone:
            fs.delete(p, True)
        for v in self.versions()[:-1]:
            old_fs, old = self._fs(f"{self.path}/manifest/v{v}")
            old_fs.delete(old, True)
        return len(gone)


def _walk(plan) -> Iterator:
    """The operators of an executed plan, through what adaptive execution wraps."""
    kind = plan.getClass().getSimpleName()
    if kind == "AdaptiveSparkPlanExec":
        yield from _walk(plan.executedPlan())
    elif kind.endswith("QueryStageExec"):
        yield from _walk(plan.plan())
    else:
        yield plan
        below = plan.children()
        for i in range(below.size()):
            yield from _walk(below.apply(i))


def observe_run(df: DataFrame) -> dict[str, float]:
    """Runs a query to nowhere: rows that its scans read, rows out, bytes of the files, spilled bytes, aggregation passes, seconds.

    An aggregation that spilled went over its input twice.
    """
    run, began = df._jdf.queryExecution(), time.perf_counter()
    out = int(run.toRdd().count())
    told = {"rows": out, "seconds": time.perf_counter() - began, "rows_read": 0, "bytes_read": 0, "spilled": 0}
    for node in _walk(run.executedPlan()):
        metrics, kind = node.metrics(), node.getClass().getSimpleName()
        value = lambda name, metrics=metrics: int(metrics.apply(name).value()) if metrics.contains(name) else 0
        if "Scan" in kind:
            told["rows_read"] += value("numOutputRows")
            told["bytes_read"] += value("filesSize")
        told["spilled"] += value("spillSize")
    told["passes"] = 2 if told["spilled"] else 1
    return told


def aggregate_report(df: DataFrame) -> dict[str, bool | int]:
    """Which aggregate operators the physical plan has, and how many exchanges."""
    plan = df._jdf.queryExecution().executedPlan().toString()
    return {
        "hash": "HashAggregate" in plan.replace("ObjectHashAggregate", ""),
        "object_hash": "ObjectHashAggregate" in plan,
        "sort": "SortAggregate" in plan,
        "exchanges": plan.count("Exchange hashpartitioning") + plan.count("Exchange SinglePartition"),
    }
