"""Grains from raw rows, from finer grains, all at once, or along the order."""

from __future__ import annotations

from collections.abc import Iterable, Mapping

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.measures import Measure
from .costs import Sizes
from .cube import CubeSpec
from .order import NONE, Dimension, GrainOrder


def grain_from_fact(fact: DataFrame, levels: Iterable[str], measures: Iterable[Measure]) -> DataFrame:
    """One grain from raw rows: partial sums where the rows are, one exchange."""
    return fact.groupBy(*levels).agg(*[c for m in measures for c in m.init()])


def roll_up(stored: DataFrame, levels: Iterable[str], measures: Iterable[Measure]) -> DataFrame:
    """One grain from a finer one by merging its measures."""
    return stored.groupBy(*levels).agg(*[c for m in measures for c in m.merge()])


def show_values(stored: DataFrame, levels: Iterable[str], measures: Iterable[Measure]) -> DataFrame:
    return stored.select(*levels, *[m.value() for m in measures])


def _grain_of_id(levels: list[str], bits: Column) -> Column:
    parts = [F.when(bits.bitwiseAND(F.lit(1 << (len(levels) - 1 - k))) == 0, x) for k, x in enumerate(levels)]
    joined = F.concat_ws(",", *parts)
    return F.when(joined == "", NONE).otherwise(joined)


def grouped_by_sets(df: DataFrame, sets: list[list[str]], levels: list[str], aggregates: list[Column]) -> DataFrame:
    """All the grouping sets in one pass; ``grain`` names each row's set, so a null level value isn't taken for ALL."""
    out = df.groupingSets([[F.col(x) for x in s] for s in sets], *[F.col(x) for x in levels]).agg(F.grouping_id().alias("gw_bits"), *aggregates)
    return out.withColumn("grain", _grain_of_id(levels, F.col("gw_bits"))).drop("gw_bits")


def full_cube(fact: DataFrame, order: GrainOrder, measures: Iterable[Measure], finest: bool = True) -> DataFrame:
    """(grain, levels..., measures...) of all grains.

    The rows are first aggregated to the finest grain where the order has
    one level per dimension for it, so that what is multiplied by the number
    of grains is that grain and not the raw rows.
    """
    levels = [x for d in order.dimensions for x in d.levels]
    sets = [order.levels(g) for g in order]
    measures = list(measures)
    if finest:
        fact = grain_from_fact(fact, levels, measures)
        aggregates = [c for m in measures for c in m.merge()]
    else:
        aggregates = [c for m in measures for c in m.init()]
    return grouped_by_sets(fact, sets, levels, aggregates)


def cube_flat(df: DataFrame, levels: list[str], aggregates: list[Column]) -> DataFrame:
    return df.cube(*levels).agg(F.grouping_id().alias("gid"), *aggregates)


def rollup_path(df: DataFrame, levels: list[str], aggregates: list[Column]) -> DataFrame:
    """Coarse to fine along one path."""
    return df.rollup(*levels).agg(F.grouping_id().alias("gid"), *aggregates)


def derivation_parents(order: GrainOrder, sizes: Sizes, grains: Iterable[str]) -> list[tuple[str, str | None]]:
    """(grain, parent): the base first (no parent), each next from its smallest ancestor among those before it."""
    wanted = sorted(set(grains) | {order.base}, key=lambda g: (g != order.base, -len(order.coverage(g)), -sizes[g], g))
    out: list[tuple[str, str | None]] = []
    for g in wanted:
        built = [(sizes[p], p) for p, _ in out if p != g and order.derives(g, p)]
        out.append((g, min(built)[1] if built else None))
    return out


def cube_by_derivation(fact: DataFrame, spec: CubeSpec, sizes: Sizes, grains: Iterable[str] | None = None) -> Mapping[str, DataFrame]:
    """Plans of all grains, each from its smallest finer one; the base keeps the coarser levels as columns."""
    order, out = spec.order, {}
    for g, parent in derivation_parents(order, sizes, grains or list(order)):
        keep = carried(order, g)
        source = fact if parent is None else out[parent]
        out[g] = grain_from_fact(source, keep, spec.measures) if parent is None else roll_up(source, keep, spec.measures)
    return out


def carried(order: GrainOrder, grain: str) -> list[str]:
    """The grain's levels and all coarser ones that they determine: carrying these along adds no rows."""
    out = []
    for d, level in zip(order.dimensions, order.tuples[grain], strict=True):
        out += [x for x in d.levels if level != NONE and x in d.down[level]]
    return out


def with_all_marker(cube: DataFrame, levels: list[str], bits: str = "gid", marker: str = "ALL") -> DataFrame:
    """Level columns as text, ``marker`` where the level is aggregated away; a null value stays null."""
    n = len(levels)
    shown = {x: F.when(F.col(bits).bitwiseAND(F.lit(1 << (n - 1 - k))) != 0, marker).otherwise(F.col(x).cast("string")) for k, x in enumerate(levels)}
    return cube.withColumns(shown)


def audit_hierarchy(df: DataFrame, dimension: Dimension) -> DataFrame:
    """(fine, coarse, violations): values of a level with two or more of a coarser one. None: the level determines it."""
    out = None
    for fine, coarse in dimension.edges:
        one = df.groupBy(fine).agg(F.count_distinct(coarse).alias("k")).agg(F.count(F.when(F.col("k") > 1, 1)).alias("violations"))
        one = one.select(F.lit(fine).alias("fine"), F.lit(coarse).alias("coarse"), "violations")
        out = one if out is None else out.unionByName(one)
    return out
