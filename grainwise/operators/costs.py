"""What queries cost on a stored set, and what storing one more grain gains."""

from __future__ import annotations

from collections.abc import Iterable, Mapping
from typing import Protocol

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .order import GrainOrder

Sizes = Mapping[str, float]
Weights = Mapping[str, float] | None


class CostModel(Protocol):
    """What reading a grain costs."""

    def of(self, grain: str) -> float: ...


class RowCost:
    """One for each row: the default."""

    def __init__(self, sizes: Sizes) -> None:
        self.sizes = sizes

    def of(self, grain: str) -> float:
        return self.sizes[grain]


class ByteCost(RowCost):
    """Rows of different widths."""

    def __init__(self, sizes: Sizes, widths: Mapping[str, float]) -> None:
        super().__init__({g: n * widths[g] for g, n in sizes.items()})


class LinearCost(RowCost):
    """A fixed part, and a part for each row, as fitted to timings."""

    def __init__(self, sizes: Sizes, slope: float, fixed: float) -> None:
        super().__init__({g: slope * n + fixed for g, n in sizes.items()})


def answer_source(order: GrainOrder, grain: str, stored: Iterable[str], sizes: Sizes) -> str:
    """The cheapest stored grain that the query derives from; ties by name."""
    fit = [(sizes[v], v) for v in stored if order.derives(grain, v)]
    if not fit:
        raise LookupError(f"no stored grain answers {grain}")
    return min(fit)[1]


def answer_cost(order: GrainOrder, grain: str, stored: Iterable[str], sizes: Sizes) -> float:
    return sizes[answer_source(order, grain, stored, sizes)]


def weighted_time(order: GrainOrder, stored: Iterable[str], sizes: Sizes, weights: Weights = None) -> float:
    stored = list(stored)
    return sum((1.0 if weights is None else weights.get(w, 0.0)) * answer_cost(order, w, stored, sizes) for w in order)


def total_time(order: GrainOrder, stored: Iterable[str], sizes: Sizes) -> float:
    return weighted_time(order, stored, sizes)


def average_time(order: GrainOrder, stored: Iterable[str], sizes: Sizes) -> float:
    return total_time(order, stored, sizes) / len(order)


def total_space(stored: Iterable[str], sizes: Sizes) -> float:
    return sum(sizes[g] for g in set(stored))


def gain(order: GrainOrder, grain: str, stored: Iterable[str], sizes: Sizes, weights: Weights = None) -> float:
    """What all queries together save once the grain is stored too."""
    stored = list(stored)
    saved = lambda w: max(answer_cost(order, w, stored, sizes) - sizes[grain], 0.0)
    return sum((1.0 if weights is None else weights.get(w, 0.0)) * saved(w) for w in order.coverage(grain))


def gain_rate(order: GrainOrder, grain: str, stored: Iterable[str], sizes: Sizes, weights: Weights = None) -> float:
    return gain(order, grain, stored, sizes, weights) / sizes[grain]


def set_gain(order: GrainOrder, stored: Iterable[str], sizes: Sizes, weights: Weights = None) -> float:
    base = [order.base]
    return weighted_time(order, base, sizes, weights) - weighted_time(order, {*stored, *base}, sizes, weights)


def space_saving(stored: Iterable[str], sizes: Sizes) -> float:
    """The share of the full cube's rows that a partial one does without."""
    return 1 - total_space(stored, sizes) / sum(sizes.values())


def dependent_share(base: str, sizes: Sizes) -> float:
    """The share of cells that are sums of others."""
    return 1 - sizes[base] / sum(sizes.values())


def point_cost(rows: float, mode: str = "full") -> float:
    """Rows read to find one member: all, half on average if the scan may stop, or one with an index."""
    return {"full": rows, "half": rows / 2, "indexed": 1.0}[mode]


# The same on DataFrames: covers (v, w), sizes (grain, rows), stored (grain), workload (grain, weight).


def answer_costs(covers: DataFrame, sizes: DataFrame, stored: DataFrame) -> DataFrame:
    """(grain, source, cost) for every query."""
    priced = stored.join(sizes, "grain").select(F.col("grain").alias("v"), "rows")
    best = covers.join(priced, "v").groupBy("w").agg(F.min(F.struct("rows", "v")).alias("b"))
    return best.select(F.col("w").alias("grain"), F.col("b.v").alias("source"), F.col("b.rows").alias("cost"))


def gains(covers: DataFrame, sizes: DataFrame, current: DataFrame, workload: DataFrame | None = None) -> DataFrame:
    """(grain, rows, gain) of every grain, against current (grain, cost)."""
    rows = sizes.select(F.col("grain").alias("v"), "rows")
    cost = current.select(F.col("grain").alias("w"), "cost")
    joined = covers.join(rows, "v").join(cost, "w")
    weight = F.lit(1.0)
    if workload is not None:
        joined = joined.join(workload.select(F.col("grain").alias("w"), "weight"), "w", "left")
        weight = F.coalesce("weight", F.lit(0.0))
    saved = F.greatest(F.col("cost") - F.col("rows"), F.lit(0)) * weight
    return joined.groupBy(F.col("v").alias("grain")).agg(F.first("rows").alias("rows"), F.sum(saved).alias("gain"))


def fit_linear(observations: DataFrame) -> DataFrame:
    """(slope, fixed, r2) of seconds on rows."""
    return observations.agg(
        F.regr_slope("seconds", "rows").alias("slope"), F.regr_intercept("seconds", "rows").alias("fixed"), F.regr_r2("seconds", "rows").alias("r2")
    )


def time_ratio(seconds: float, rows: float, least: float) -> float:
    """Seconds a row, beyond what an answer takes anyway."""
    return (seconds - least) / rows
