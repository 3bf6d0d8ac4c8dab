"""Dimensions, grains, and the order in which grains derive from each other."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass, field
from functools import cached_property
from itertools import product
from math import comb

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

NONE = "none"


class OrderError(ValueError):
    """The levels or grains given form no usable order."""


def closure(nodes: Iterable[str], edges: Iterable[tuple[str, str]]) -> dict[str, frozenset[str]]:
    """What each node leads to along ``edges``, itself included; cycles are an error."""
    out: dict[str, set[str]] = {n: set() for n in nodes}
    for fine, coarse in edges:
        if fine not in out or coarse not in out:
            raise OrderError(f"edge {fine} -> {coarse} names an unknown level")
        out[fine].add(coarse)
    waits = {n: len(m) for n, m in out.items()}
    before: dict[str, list[str]] = {n: [] for n in out}
    for n, coarser in out.items():
        for m in coarser:
            before[m].append(n)
    done: dict[str, frozenset[str]] = {}
    ready = [n for n, k in waits.items() if not k]
    while ready:  # a node's turn comes when all it leads to are done
        n = ready.pop()
        done[n] = frozenset({n}.union(*(done[m] for m in out[n])))
        for f in before[n]:
            waits[f] -= 1
            if not waits[f]:
                ready.append(f)
    if len(done) < len(out):
        raise OrderError(f"{min(set(out) - set(done))} derives from itself")
    return {n: done[n] for n in out}


@dataclass(frozen=True)
class Dimension:
    """Levels from fine to coarse, a partial order that ends in *none*; how each level comes from the fact's columns.

    ``source``: level -> the name of a column, or what makes the expression once there is a session.
    """

    name: str
    levels: tuple[str, ...]
    edges: tuple[tuple[str, str], ...] = ()
    source: dict[str, Callable[[], Column] | str] = field(default_factory=dict, compare=False, hash=False)
    bare: bool = False

    def __post_init__(self) -> None:
        if len(set(self.levels)) != len(self.levels):
            raise OrderError(f"dimension {self.name} repeats a level")
        self.down  # noqa: B018  checks the edges

    @cached_property
    def down(self) -> dict[str, frozenset[str]]:
        """Level -> the levels that it determines, itself and *none* included."""
        known = closure(self.levels, self.edges)
        return known if self.bare else {**{n: d | {NONE} for n, d in known.items()}, NONE: frozenset({NONE})}

    @property
    def all_levels(self) -> tuple[str, ...]:
        return self.levels if self.bare else (*self.levels, NONE)

    def derives(self, coarse: str, fine: str) -> bool:
        """Is ``coarse`` a function of ``fine``?"""
        return coarse in self.down[fine]

    @classmethod
    def flat(cls, name: str, column: str | None = None) -> Dimension:
        return cls(name, (name,), source={name: column or name})

    @classmethod
    def chain(cls, name: str, *levels: str) -> Dimension:
        return cls(name, levels, tuple(zip(levels, levels[1:], strict=False)), {x: x for x in levels})

    @classmethod
    def calendar(cls, name: str, column: str, hours: bool = False) -> Dimension:
        """Day, week beside month and year: weeks straddle months, so neither determines the other."""
        source: dict[str, Callable[[], Column] | str] = {
            "day": lambda: F.to_date(column),
            "week": lambda: F.to_date(F.date_trunc("week", F.col(column))),
            "month": lambda: F.to_date(F.date_trunc("month", F.col(column))),
            "year": lambda: F.year(column),
        }
        levels, edges = ("day", "week", "month", "year"), (("day", "week"), ("day", "month"), ("month", "year"))
        if hours:
            levels, edges = ("hour", *levels), (("hour", "day"), *edges)
            source["hour"] = lambda: F.date_trunc("hour", F.col(column))
        return cls(name, levels, edges, source)


def grain_name(levels: Iterable[str]) -> str:
    return ",".join(x for x in levels if x != NONE) or NONE


class GrainOrder:
    """All grains of a product of dimensions; ``derives(w, v)``: w can be computed from v.

    Grains go by name: their levels in the order of the dimensions, joined by
    commas; the grain without levels is ``none``. Coverage is found dimension
    by dimension, so nothing is held for each pair of grains.
    """

    def __init__(self, dimensions: Iterable[Dimension], what: str = "product") -> None:
        self.dimensions = tuple(dimensions)
        self.what = what
        self.tuples: dict[str, tuple[str, ...]] = {}
        for t in product(*(d.all_levels for d in self.dimensions)):
            name = grain_name(t) if what != "edges" else t[0]
            if name in self.tuples:
                raise OrderError(f"two grains are called {name}")
            self.tuples[name] = t

    @classmethod
    def product(cls, dimensions: Iterable[Dimension]) -> GrainOrder:
        return cls(dimensions)

    @classmethod
    def hypercube(cls, attributes: Iterable[str]) -> GrainOrder:
        return cls([Dimension.flat(a) for a in attributes], "hypercube")

    @classmethod
    def from_edges(cls, edges: Iterable[tuple[str, str]]) -> GrainOrder:
        """Any partial order with one finest grain, from edges finer -> coarser."""
        edges = tuple(edges)
        nodes = tuple(dict.fromkeys(x for e in edges for x in e))
        order = cls([Dimension("grain", nodes, edges, bare=True)], "edges")
        if len(order.tops) != 1:
            raise OrderError(f"there must be one finest grain, not {sorted(order.tops)}")
        return order

    def __iter__(self) -> Iterator[str]:
        return iter(self.tuples)

    def __len__(self) -> int:
        return len(self.tuples)

    @property
    def tops(self) -> list[str]:
        if self.what != "edges":
            return [grain_name(t) for t in product(*([x for x in d.all_levels if not any(x in d.down[y] for y in d.all_levels if y != x)] for d in self.dimensions))]
        d = self.dimensions[0]
        below = {x for y, s in d.down.items() for x in s if x != y}
        return [x for x in d.levels if x not in below]

    @cached_property
    def base(self) -> str:
        if len(self.tops) != 1:
            raise OrderError(f"there must be one finest grain, not {self.tops}")
        return self.tops[0]

    def parse(self, text: str) -> str:
        """The grain's name, whatever the order of its levels and with *none* written or not."""
        if text in self.tuples:
            return text
        given = {x.strip() for x in text.split(",")} - {"", NONE}
        picked = []
        for d in self.dimensions:
            own = [x for x in d.levels if x in given]
            if len(own) > 1:
                raise OrderError(f"two levels of {d.name} in {text}")
            picked.append(own[0] if own else NONE)
            given -= set(own)
        if given:
            raise OrderError(f"unknown levels {sorted(given)}")
        return grain_name(picked)

    def levels(self, grain: str) -> list[str]:
        return [x for x in self.tuples[grain] if x != NONE]

    def derives(self, w: str, v: str) -> bool:
        return all(d.derives(a, b) for d, a, b in zip(self.dimensions, self.tuples[w], self.tuples[v], strict=True))

    def _named(self, t: tuple[str, ...]) -> str:
        return t[0] if self.what == "edges" else grain_name(t)

    def coverage(self, grain: str) -> list[str]:
        """Grains that can be computed from this one, itself included."""
        each = ([x for x in d.all_levels if x in d.down[a]] for d, a in zip(self.dimensions, self.tuples[grain], strict=True))
        return [self._named(t) for t in product(*each)]

    def ancestors(self, grain: str) -> list[str]:
        """Grains from which this one can be computed, itself included."""
        each = ([y for y in d.all_levels if a in d.down[y]] for d, a in zip(self.dimensions, self.tuples[grain], strict=True))
        return [self._named(t) for t in product(*each)]

    def edges(self) -> list[tuple[str, str]]:
        """The diagram: pairs finer -> coarser with nothing in between."""
        out = []
        for name, t in self.tuples.items():
            for k, d in enumerate(self.dimensions):
                below = d.down[t[k]] - {t[k]}
                for x in d.all_levels:
                    if x in below and not any(x in d.down[y] for y in below - {x}):
                        out.append((name, self._named((*t[:k], x, *t[k + 1 :]))))
        return out

    def to_dot(self) -> str:
        return "digraph {" + "".join(f' "{a}" -> "{b}";' for a, b in self.edges()) + " }"

    def _bound(self, a: str, b: str, up: bool) -> str | None:
        found = set(self.ancestors(a)) & set(self.ancestors(b)) if up else set(self.coverage(a)) & set(self.coverage(b))
        best = [g for g in found if all(self.derives(g, x) if up else self.derives(x, g) for x in found)]
        return best[0] if best else None

    def join(self, a: str, b: str) -> str | None:
        """The coarsest grain that both derive from, if there is just one."""
        return self._bound(a, b, True)

    def meet(self, a: str, b: str) -> str | None:
        """The finest grain that derives from both, if there is just one."""
        return self._bound(a, b, False)

    def is_lattice(self) -> bool:
        return all(self.join(a, b) is not None and self.meet(a, b) is not None for a in self for b in self)

    def rank(self, grain: str) -> int:
        """How many attributes the grain groups by."""
        return len(self.levels(grain))

    def rank_counts(self) -> dict[int, int]:
        if self.what == "hypercube":
            n = len(self.dimensions)
            return {i: comb(n, i) for i in range(n + 1)}
        out: dict[int, int] = {}
        for g in self:
            out[self.rank(g)] = out.get(self.rank(g), 0) + 1
        return out

    def mask(self, grain: str) -> int:
        """Bit k: the k-th dimension is grouped by (hypercubes)."""
        return sum(1 << k for k, x in enumerate(self.tuples[grain]) if x != NONE)

    # As DataFrames: per-dimension relations joined, so that nothing here grows with pairs on the driver.

    def _levels_frame(self, spark: SparkSession, k: int) -> DataFrame:
        d = self.dimensions[k]
        rows = [(x, y) for x in d.all_levels for y in d.all_levels if y in d.down[x]]
        return spark.createDataFrame(rows, f"v{k} string, w{k} string")

    def catalog(self, spark: SparkSession) -> DataFrame:
        """(grain, rank): the product of the level tables."""
        out = None
        for k, d in enumerate(self.dimensions):
            one = spark.createDataFrame([(x,) for x in d.all_levels], f"v{k} string")
            out = one if out is None else out.crossJoin(one)
        return out.select(
            self._name_column("v").alias("grain"),
            sum((F.when(F.col(f"v{k}") != NONE, 1).otherwise(0) for k in range(1, len(self.dimensions))), F.when(F.col("v0") != NONE, 1).otherwise(0)).cast("int").alias("rank"),
        )

    def _name_column(self, side: str) -> Column:
        if self.what == "edges":
            return F.col(f"{side}0")
        parts = [F.when(F.col(f"{side}{k}") != NONE, F.col(f"{side}{k}")) for k in range(len(self.dimensions))]
        joined = F.concat_ws(",", *parts)
        return F.when(joined == "", NONE).otherwise(joined)

    def covers_frame(self, spark: SparkSession) -> DataFrame:
        """(v, w): w derives from v."""
        out = None
        for k in range(len(self.dimensions)):
            one = self._levels_frame(spark, k)
            out = one if out is None else out.crossJoin(one)
        return out.select(self._name_column("v").alias("v"), self._name_column("w").alias("w"))


def hypercube_catalog(spark: SparkSession, attributes: list[str]) -> DataFrame:
    """(mask, grain, rank) of all 2^n grains, made where it is used."""
    names = [F.when(F.col("mask").bitwiseAND(F.lit(1 << k)) != 0, a) for k, a in enumerate(attributes)]
    joined = F.concat_ws(",", *names)
    return spark.range(1 << len(attributes)).select(
        F.col("id").alias("mask")
    ).withColumns({"grain": F.when(joined == "", NONE).otherwise(joined), "rank": F.bit_count("mask")})


def hypercube_covers(catalog: DataFrame) -> DataFrame:
    """(v, w) masks: w's bits are among v's. Each mask makes its own sub-masks; nothing is paired up."""
    n = F.bit_count("mask")
    bits = F.filter(F.sequence(F.lit(0), F.lit(62)), lambda k: F.expr("mask").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), k)) != 0)
    start = catalog.select(F.col("mask").alias("v"), n.alias("n"), bits.alias("bits"))
    subs = start.select("v", "bits", F.explode(F.sequence(F.lit(0).cast("long"), F.call_function("shiftleft", F.lit(1).cast("long"), F.col("n").cast("int")) - 1)).alias("i"))
    chosen = F.filter("bits", lambda b, at: F.col("i").bitwiseAND(F.call_function("shiftleft", F.lit(1).cast("long"), at)) != 0)
    return subs.select("v", F.aggregate(chosen, F.lit(0).cast("long"), lambda s, b: s.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), b))).alias("w"))
