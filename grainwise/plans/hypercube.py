"""Hypercubes by formula: how grains grow with their rank, where growth stops, and the extremes of space and time."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from math import comb, prod

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def cliff_rank(r: int, m: float) -> int:
    """The least number of attributes with m combinations or more, by multiplication (logs would round)."""
    k, size = 0, 1
    while size < m and r > 1:
        size *= r
        k += 1
    return k


def peak_rank(n: int, r: int) -> int:
    """The rank with the most rows in all its grains, were there no limit; the smaller of equal ones."""
    return max(range(n + 1), key=lambda j: (r**j * comb(n, j), -j))


def rank_rows(n: int, r: int, m: float) -> list[tuple[int, int, float]]:
    """(rank, grains, rows of each)."""
    return [(i, comb(n, i), min(float(r**i), float(m))) for i in range(n + 1)]


def base_only(n: int, m: float) -> tuple[float, float]:
    """(space, time) if only the base is stored."""
    return float(m), float(m) * 2**n


def time_best(n: int, r: int, m: float, store_above_cliff: bool = False) -> tuple[float, float]:
    """(space, time) if every query costs no more than its own grain: all grains below the cliff, and the base.

    Those above cost m either way; storing them too only takes space.
    """
    rows = rank_rows(n, r, m)
    time = sum(c * s for _, c, s in rows)
    own = sum(c * s for i, c, s in rows if i < n and (s < m or store_above_cliff))
    return own + m, time


@dataclass(frozen=True)
class Regime:
    """Which of the three cases holds, the printed closed forms, and the exact sums."""

    k: int
    j: int
    case: str
    printed_space: float
    printed_time: float
    exact_space: float
    exact_time: float


def regime(n: int, r: int, m: float) -> Regime:
    k, j = cliff_rank(r, m), peak_rank(n, r)
    space, time = time_best(n, r, m)
    if k > j:
        each = (2 * r ** (r / (r + 1))) ** n
        return Regime(k, j, "cliff above peak", each, each, space, time)
    if k <= n / 2:
        return Regime(k, j, "cliff at or below half", float(m), m * 2.0**n, space, time)
    return Regime(k, j, "cliff between half and peak", float(m), float(comb(n, j) * r**j), space, time)


def rank_profile(spark: SparkSession, n: int, r: int, m: float) -> DataFrame:
    """(rank, grains, rows_each, rows_total), computed where it is used."""
    i = F.col("id")
    ways = F.factorial(F.lit(n)) / (F.factorial(i.cast("int")) * F.factorial((F.lit(n) - i).cast("int"))) if n <= 20 else None
    if ways is None:
        rows = [(a, float(b), c, b * c) for a, b, c in rank_rows(n, r, m)]
        return spark.createDataFrame(rows, "rank int, grains double, rows_each double, rows_total double")
    each = F.least(F.pow(F.lit(float(r)), i), F.lit(float(m)))
    return spark.range(n + 1).select(
        i.cast("int").alias("rank"), F.round(ways).alias("grains"), each.alias("rows_each"), (F.round(ways) * each).alias("rows_total")
    )


def sizes_of_domains(spark: SparkSession, domains: dict[str, int], m: float) -> DataFrame:
    """(mask, grain, rank, product, rows) for unequal domains: the product of the domains, at most m."""
    names = sorted(domains)
    bit = lambda k: F.col("mask").bitwiseAND(F.lit(1 << k)) != 0
    size = reduce(lambda a, b: a * b, (F.when(bit(k), float(domains[x])).otherwise(1.0) for k, x in enumerate(names)))
    joined = F.concat_ws(",", *(F.when(bit(k), x) for k, x in enumerate(names)))
    return (
        spark.range(1 << len(names)).withColumnRenamed("id", "mask")
        .withColumns({"grain": F.when(joined == "", "none").otherwise(joined), "rank": F.bit_count("mask"), "product": size})
        .withColumn("rows", F.least("product", F.lit(float(m))))
    )


def cliff_frontier(spark: SparkSession, domains: dict[str, int], m: float) -> DataFrame:
    """(grain, rank, product): grains at the limit none of whose attributes can go."""
    names = sorted(domains)
    sized = sizes_of_domains(spark, domains, m).where(F.col("product") >= float(m))
    bit = lambda k: F.col("mask").bitwiseAND(F.lit(1 << k)) != 0
    least = F.least(*(F.when(bit(k), float(domains[x])).otherwise(float("inf")) for k, x in enumerate(names)))
    return sized.where(F.col("product") / least < float(m)).select("grain", "rank", "product")


def domain_product(domains: dict[str, int], grain: str) -> int:
    return prod(domains[x] for x in grain.split(",")) if grain != "none" else 1
