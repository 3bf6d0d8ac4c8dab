"""Cells, slices, and moves between grains."""

from __future__ import annotations

from collections.abc import Mapping
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .costs import Sizes, answer_cost
from .order import NONE, GrainOrder


def cell(cube: DataFrame, address: Mapping[str, object], order: GrainOrder) -> DataFrame:
    """The one cell of a full cube (grain, levels, ...) at ``address``; levels that aren't named are ALL."""
    grain = order.parse(",".join(address) or NONE)
    return reduce(lambda df, kv: df.where(F.col(kv[0]).eqNullSafe(F.lit(kv[1]))), address.items(), cube.where(F.col("grain") == grain)).limit(1)


def cell_by_sum(finer: DataFrame, address: Mapping[str, object], measure: str) -> DataFrame:
    """The same cell as the sum of the cells of a finer grain."""
    rows = reduce(lambda df, kv: df.where(F.col(kv[0]).eqNullSafe(F.lit(kv[1]))), address.items(), finer)
    return rows.agg(F.sum(measure).cast("decimal(38,2)").alias(measure))


def roll(order: GrainOrder, grain: str, dimension: str) -> list[str]:
    """Grains one step coarser along a dimension."""
    k = [d.name for d in order.dimensions].index(dimension)
    return [b for a, b in order.edges() if a == grain and order.tuples[a][k] != order.tuples[b][k]]


def drill(order: GrainOrder, grain: str, dimension: str) -> list[str]:
    """Grains one step finer along a dimension."""
    k = [d.name for d in order.dimensions].index(dimension)
    return [a for a, b in order.edges() if b == grain and order.tuples[a][k] != order.tuples[b][k]]


def path_costs(order: GrainOrder, path: list[str], stored: list[str], sizes: Sizes) -> list[tuple[int, str, float]]:
    """(step, grain, rows read) of a walk."""
    for a, b in zip(path, path[1:], strict=False):
        if not (order.derives(a, b) or order.derives(b, a)):
            raise ValueError(f"{a} and {b} are not on one path")
    return [(i, g, answer_cost(order, g, stored, sizes)) for i, g in enumerate(path)]


def slice_of(df: DataFrame, level: str, value: object) -> DataFrame:
    return df.where(F.col(level).eqNullSafe(F.lit(value)))


def dice(df: DataFrame, ranges: Mapping[str, object]) -> DataFrame:
    """Several levels at once: a list of values, a (low, high) pair, or one value for each."""

    def one(level: str, want: object) -> Column:
        if isinstance(want, tuple):
            return F.col(level).between(*want)
        return F.col(level).isin(want) if isinstance(want, list) else F.col(level) == F.lit(want)

    return reduce(lambda d, kv: d.where(one(*kv)), ranges.items(), df)
