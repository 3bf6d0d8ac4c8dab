"""Measures as triples: from rows, from partial results, and to the value shown."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column
from pyspark.sql import functions as F


class NotDerivable(ValueError):
    """The measure of a coarser grain doesn't follow from a finer one's."""


@dataclass(frozen=True)
class Measure:
    """``parts``: stored column -> (aggregate over raw rows, aggregate over stored rows); ``final`` reads the parts.

    ``call``: the SQL function and column that the measure answers.
    """

    name: str
    parts: dict[str, tuple[Callable[[], Column], Callable[[Column], Column]]]
    final: Callable[[], Column]
    derivable: bool = True
    call: tuple[str, str] | None = None

    def init(self) -> list[Column]:
        return [first().alias(c) for c, (first, _) in self.parts.items()]

    def merge(self) -> list[Column]:
        if not self.derivable:
            raise NotDerivable(f"{self.name} needs the raw rows")
        return [again(F.col(c)).alias(c) for c, (_, again) in self.parts.items()]

    def value(self) -> Column:
        return self.final().alias(self.name)


def money(column: str) -> Column:
    return F.col(column).cast("decimal(18,2)")


def total(column: str, name: str | None = None) -> Measure:
    """Exact sums of cents; wide enough for any number of rows."""
    name = name or f"sum_{column}"
    own = f"{name}"
    wide = lambda c: F.sum(c).cast("decimal(38,2)")
    return Measure(name, {own: (lambda: wide(money(column)), wide)}, lambda: F.col(own), call=("sum", column))


def count(name: str = "cnt") -> Measure:
    return Measure(name, {name: (lambda: F.count(F.lit(1)), F.sum)}, lambda: F.col(name), call=("count", "*"))


def least(column: str) -> Measure:
    own = f"min_{column}"
    return Measure(own, {own: (lambda: F.min(column), F.min)}, lambda: F.col(own), call=("min", column))


def most(column: str) -> Measure:
    own = f"max_{column}"
    return Measure(own, {own: (lambda: F.max(column), F.max)}, lambda: F.col(own), call=("max", column))


def average(column: str) -> Measure:
    s, n = f"{column}_sum", f"{column}_n"
    return Measure(
        f"avg_{column}",
        {s: (lambda: F.sum(money(column)).cast("decimal(38,2)"), lambda c: F.sum(c).cast("decimal(38,2)")), n: (lambda: F.count(column), F.sum)},
        lambda: F.col(s).cast("double") / F.col(n),
        call=("avg", column),
    )


def _moments(column: str) -> tuple[str, str, str, dict]:
    n, s, q = f"{column}_n", f"{column}_sum", f"{column}_sq"
    x = lambda: F.col(column).cast("decimal(18,2)")
    exact = lambda c: F.sum(c).cast("decimal(38,4)")
    parts = {n: (lambda: F.count(column), F.sum), s: (lambda: exact(x()), exact), q: (lambda: exact((x() * x()).cast("decimal(30,4)")), exact)}
    return n, s, q, parts


def variance(column: str) -> Measure:
    """Sample variance from stored count, sum and sum of squares."""
    n, s, q, parts = _moments(column)
    value = lambda: F.when(
        F.col(n) > 1, (F.col(q).cast("double") - F.col(s).cast("double") * F.col(s).cast("double") / F.col(n)) / (F.col(n) - 1)
    )
    return Measure(f"var_{column}", parts, value)


def deviation(column: str) -> Measure:
    base = variance(column)
    return Measure(f"stddev_{column}", base.parts, lambda: F.sqrt(F.greatest(base.final(), F.lit(0.0))))


def covariance(a: str, b: str) -> Measure:
    n, sa, sb, sab = f"{a}_{b}_n", f"{a}_{b}_sa", f"{a}_{b}_sb", f"{a}_{b}_sab"
    both = lambda c: F.sum(F.when(F.col(a).isNotNull() & F.col(b).isNotNull(), c))
    parts = {
        n: (lambda: both(F.lit(1)), F.sum),
        sa: (lambda: both(F.col(a).cast("double")), F.sum),
        sb: (lambda: both(F.col(b).cast("double")), F.sum),
        sab: (lambda: both(F.col(a).cast("double") * F.col(b)), F.sum),
    }
    return Measure(f"cov_{a}_{b}", parts, lambda: F.when(F.col(n) > 1, (F.col(sab) - F.col(sa) * F.col(sb) / F.col(n)) / (F.col(n) - 1)))


def distinct_sketch(column: str, lg_k: int = 12) -> Measure:
    """Distinct values, estimated; sketches of finer grains unite."""
    own = f"{column}_hll"
    return Measure(
        f"distinct_{column}",
        {own: (lambda: F.hll_sketch_agg(column, lg_k), lambda c: F.hll_union_agg(c))},
        lambda: F.hll_sketch_estimate(own),
    )


def theta_sketch(column: str, lg_k: int = 12) -> Measure:
    """Distinct values, estimated, by theta sketches: these unite, and can also be intersected or subtracted (``theta_both``)."""
    own = f"{column}_theta"
    return Measure(
        f"theta_{column}",
        {own: (lambda: F.theta_sketch_agg(column, lg_k), lambda c: F.theta_union_agg(c))},
        lambda: F.theta_sketch_estimate(own),
    )


def theta_both(a: Column, b: Column) -> Column:
    """Distinct values that two cells share, estimated."""
    return F.theta_sketch_estimate(F.theta_intersection(a, b))


def quantile_sketch(column: str, q: float = 0.5) -> Measure:
    """A quantile, estimated; sketches of finer grains merge, so a median follows from a stored grain."""
    own = f"{column}_kll"
    merged = lambda c: F.aggregate(
        F.slice(F.collect_list(c), F.lit(2), F.greatest(F.count(c) - 1, F.lit(0)).cast("int")), F.first(c, ignorenulls=True), lambda x, y: F.call_function("kll_sketch_merge_double", x, y)
    )
    return Measure(
        f"q{round(q * 100)}_{column}",
        {own: (lambda: F.expr(f"kll_sketch_agg_double(cast({column} AS double))"), merged)},
        lambda: F.expr(f"kll_sketch_get_quantile_double({own}, {q}D)"),
    )


def exact_distinct(column: str) -> Measure:
    own = f"distinct_{column}"
    return Measure(own, {own: (lambda: F.count_distinct(column), F.sum)}, lambda: F.col(own), derivable=False)


def median(column: str) -> Measure:
    own = f"median_{column}"
    return Measure(own, {own: (lambda: F.median(column), F.max)}, lambda: F.col(own), derivable=False)


def mode(column: str) -> Measure:
    own = f"mode_{column}"
    return Measure(own, {own: (lambda: F.mode(column), F.max)}, lambda: F.col(own), derivable=False)
