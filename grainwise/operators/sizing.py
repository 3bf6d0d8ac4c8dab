"""How many rows grains have: counted, computed from domains, sampled, or sketched."""

from __future__ import annotations

import math
from collections.abc import Mapping
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .compute import carried, grouped_by_sets
from .order import NONE, GrainOrder


def _levels(order: GrainOrder) -> list[str]:
    return [x for d in order.dimensions for x in d.levels]


def sizes_exact(fact: DataFrame, order: GrainOrder) -> DataFrame:
    """(grain, rows): a distinct count for each grain; simple, and one scan for each."""
    parts = []
    for g in order:
        own = order.levels(g)
        counted = fact.select(*own).distinct() if own else fact.limit(1)
        parts.append(counted.agg(F.count(F.lit(1)).alias("rows")).select(F.lit(g).alias("grain"), "rows"))
    return reduce(DataFrame.unionByName, parts)


def sizes_grouping_sets(fact: DataFrame, order: GrainOrder) -> DataFrame:
    """(grain, rows) in one scan. What is expanded is the finest grain, not the raw rows."""
    levels = _levels(order)
    distinct = fact.select(*levels).distinct()
    cube = grouped_by_sets(distinct, [order.levels(g) for g in order], levels, [F.count(F.lit(1)).alias("gw_n")])
    counted = cube.groupBy("grain").agg(F.count(F.lit(1)).alias("rows"))
    return counted


def sizes_cascade(fact: DataFrame, order: GrainOrder, path: str) -> DataFrame:
    """Exact sizes without expanding rows: each grain's keys come from those of its smallest parent.

    The base's distinct keys are written to ``path`` (a shared folder) once,
    with the coarser levels they determine, and so are those of every grain
    that others come from. What is read in all is the sum of the parents, and
    not the base times the number of grains.
    """
    spark, rows, done = fact.sparkSession, {}, {}
    keep = lambda g: carried(order, g)
    for g in sorted(order, key=lambda g: (-len(order.coverage(g)), g)):
        above = [(rows[v], v) for v in order.ancestors(g) if v in done and v != g]
        source = done[min(above)[1]] if above else fact
        if not order.levels(g):
            rows[g] = 1 if source.limit(1).count() else 0
        elif len(order.coverage(g)) > 2:
            source.select(*keep(g)).distinct().write.mode("overwrite").parquet(f"{path}/{g.replace(',', '-')}")
            done[g] = spark.read.parquet(f"{path}/{g.replace(',', '-')}")
            rows[g] = done[g].count()
        else:
            rows[g] = source.select(*order.levels(g)).distinct().count()
    return spark.createDataFrame([(g, rows[g]) for g in order], "grain string, rows bigint")


def sizes_from_base(base: DataFrame, order: GrainOrder) -> DataFrame:
    """The same from a stored base grain that carries its coarser levels."""
    return sizes_grouping_sets(base, order)


def domains_of(fact: DataFrame, levels: list[str], exact: bool = True) -> dict[str, int]:
    """Distinct values of each level; one row comes to the driver."""
    how = F.count_distinct if exact else (lambda c: F.approx_count_distinct(c, 0.02))
    row = fact.agg(*[how(x).alias(x) for x in levels]).first()
    return {x: int(row[x]) for x in levels}


def _by_product(spark: SparkSession, order: GrainOrder, domains: Mapping[str, int]) -> DataFrame:
    rows = [(g, float(math.prod(domains[x] for x in order.levels(g)))) for g in order]
    return spark.createDataFrame(rows, "grain string, product double")


def sizes_cap(spark: SparkSession, order: GrainOrder, domains: Mapping[str, int], m: int) -> DataFrame:
    """Independence: the product of the domains, at most the raw rows."""
    return _by_product(spark, order, domains).select("grain", F.least("product", F.lit(float(m))).alias("rows"))


def sizes_equal(spark: SparkSession, n: int, r: int, m: float) -> DataFrame:
    """(rank, rows) for n equal domains of r values."""
    return spark.range(n + 1).select(F.col("id").cast("int").alias("rank"), F.least(F.pow(F.lit(float(r)), "id"), F.lit(float(m))).alias("rows"))


def occupancy(product: Column, m: Column) -> Column:
    """Cells hit when m rows fall on ``product`` cells at random; exact also where the product is very large."""
    return F.when(product <= 1, product).otherwise(-product * F.expm1(m * F.log1p(-1 / product)))


def occupancy_plain(product: Column, m: Column) -> Column:
    """The same as the formula stands, as SQL has it: 1 - 1 / product is rounded, which at 1e10 cells and 3.6 million rows makes two rows."""
    return F.when(product <= 1, product).otherwise(product * (1 - F.pow(1 - 1 / product, m)))


def sizes_occupancy(spark: SparkSession, order: GrainOrder, domains: Mapping[str, int], m: int, plain: bool = False) -> DataFrame:
    formula = occupancy_plain if plain else occupancy
    return _by_product(spark, order, domains).select("grain", formula(F.col("product"), F.lit(float(m))).alias("rows"))


def sizes_subset(fact: DataFrame, order: GrainOrder, fraction: float = 1.0, seed: int = 1) -> DataFrame:
    """Sizes of the grains of a part of the rows: a random one, or ``fact`` itself if it is a sample already."""
    return sizes_grouping_sets(fact.sample(fraction, seed) if fraction < 1 else fact, order)


def frequencies(sample: DataFrame, order: GrainOrder) -> DataFrame:
    """(grain, d, n, f1, f2): distinct keys, rows, and keys seen once and twice in a sample."""
    levels = _levels(order)
    rows = sample.groupBy(*levels).agg(F.count(F.lit(1)).alias("gw_c"))
    cube = grouped_by_sets(rows, [order.levels(g) for g in order], levels, [F.sum("gw_c").alias("gw_c")])
    return cube.groupBy("grain").agg(
        F.count(F.lit(1)).alias("d"),
        F.sum("gw_c").alias("n"),
        F.count(F.when(F.col("gw_c") == 1, 1)).alias("f1"),
        F.count(F.when(F.col("gw_c") == 2, 1)).alias("f2"),
    )


def estimate(kind: str, fraction: float) -> Column:
    """Distinct keys of the whole, from (d, f1, f2) of a part of it."""
    d, f1, f2 = F.col("d").cast("double"), F.col("f1").cast("double"), F.col("f2").cast("double")
    return {
        "scale_up": d / fraction,
        "gee": F.lit(1 / math.sqrt(fraction)) * f1 + (d - f1),
        "chao": d + F.when(f2 > 0, f1 * f1 / (2 * f2)).otherwise(f1 * (f1 - 1) / 2),
        "jackknife": d / (1 - (1 - fraction) * f1 / F.col("n")),
    }[kind]


def sizes_sampled(sample: DataFrame, order: GrainOrder, fraction: float, estimator: str, most: float | None = None) -> DataFrame:
    """(grain, rows); ``none`` is one row whatever the estimator says; ``most`` caps."""
    rows = F.when(F.col("grain") == NONE, 1.0).otherwise(estimate(estimator, fraction))
    return frequencies(sample, order).select("grain", (F.least(rows, F.lit(float(most))) if most else rows).alias("rows"))


def sizes_sketch(fact: DataFrame, order: GrainOrder, lg_k: int = 12, domains: Mapping[str, int] | None = None, m: int | None = None) -> DataFrame:
    """(grain, rows) from one sketch a grain, all in one scan without expanding; capped by product and rows where known."""
    grains = list(order)
    hashed = [F.xxhash64(*[F.col(x) for x in order.levels(g)]) if order.levels(g) else F.lit(0).cast("long") for g in grains]
    row = fact.agg(*[F.hll_sketch_estimate(F.hll_sketch_agg(h, lg_k)).alias(f"g{i}") for i, h in enumerate(hashed)])
    cap = lambda g: min(float(m or math.inf), float(math.prod(domains[x] for x in order.levels(g))) if domains else math.inf)
    pairs = F.array(*[F.struct(F.lit(g).alias("grain"), F.least(F.col(f"g{i}").cast("double"), F.lit(cap(g))).alias("rows")) for i, g in enumerate(grains)])
    return row.select(F.inline(pairs))


def size_error(estimated: DataFrame, exact: DataFrame) -> DataFrame:
    """(grain, estimated, exact, q_error, rel_error)."""
    e = estimated.select("grain", F.col("rows").cast("double").alias("estimated"))
    x = exact.select("grain", F.col("rows").cast("double").alias("exact"))
    both = e.join(x, "grain")
    q = F.greatest(F.col("estimated") / F.col("exact"), F.col("exact") / F.col("estimated"))
    return both.withColumns({"q_error": q, "rel_error": (F.col("estimated") - F.col("exact")) / F.col("exact")})


def make_monotone(sizes: Mapping[str, float], order: GrainOrder) -> dict[str, float]:
    """No grain larger than one it derives from."""
    return {g: min(sizes[v] for v in order.ancestors(g)) for g in order}


def as_dict(sizes: DataFrame) -> dict[str, float]:
    """Sizes on the driver: a number for each grain."""
    return {r["grain"]: r["rows"] for r in sizes.select("grain", "rows").collect()}
