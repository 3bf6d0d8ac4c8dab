"""Relational operators around cubes: joins by range, time and interval, windows, shares, top-k, comparisons."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Rows that a group of periods without a key may have.
PERIODS = 100_000


def band(column: str, cuts: list[float], names: list[str]) -> Column:
    """The name of the interval a value is in: below the first cut, from cut to cut, from the last on."""
    out = F.when(F.col(column) < cuts[0], names[0])
    for cut, name in zip(cuts[1:], names[1:-1], strict=True):
        out = out.when(F.col(column) < cut, name)
    return out.when(F.col(column).isNotNull(), names[-1])


def range_join(df: DataFrame, bands: DataFrame, column: str, low: str, high: str, width: float) -> DataFrame:
    """Rows with the bands [low, high) that hold their value: an equality join on bins of ``width``, then the exact test.

    A band appears once in each bin that it touches, so ``width`` should be about as wide as bands are.
    """
    bin_of = lambda c: F.floor(c / width).cast("long")
    wide = bands.withColumn("gw_bin", F.explode(F.sequence(bin_of(F.col(low)), bin_of(F.col(high)))))
    keyed = df.withColumn("gw_bin", bin_of(F.col(column)))
    return keyed.join(wide, "gw_bin").where((F.col(column) >= F.col(low)) & (F.col(column) < F.col(high))).drop("gw_bin")


def asof_join(left: DataFrame, right: DataFrame, on: list[str], at: str, values: list[str], tolerance: str | None = None, strict: bool = False) -> DataFrame:
    """Left rows with the values of the latest right row of the same key at or before them (before, if ``strict``).

    One sort of both sides together by key and time; no pairs are made.
    """
    mark = F.struct(F.col(at).alias("gw_when"), *[F.col(v).alias(v) for v in values])
    tagged = left.withColumns({"gw_side": F.lit(0 if strict else 1), "gw_hit": F.lit(None).cast(right.select(mark.alias("m")).schema["m"].dataType)})
    other = right.select(*on, at, F.lit(1 if strict else 0).alias("gw_side"), mark.alias("gw_hit"))
    window = Window.partitionBy(*on).orderBy(at, "gw_side").rowsBetween(Window.unboundedPreceding, -1 if strict else 0)
    both = tagged.unionByName(other, allowMissingColumns=True).withColumn("gw_last", F.last("gw_hit", ignorenulls=True).over(window))
    out = both.where(F.col("gw_side") == (0 if strict else 1))
    hit = F.col("gw_last")
    if tolerance:
        hit = F.when(F.col("gw_last.gw_when") >= F.col(at) - F.expr(f"INTERVAL {tolerance}"), hit)
    return out.withColumn("gw_last", hit).select(*left.columns, *[F.col(f"gw_last.{v}").alias(f"asof_{v}") for v in values])


def interval_join(a: DataFrame, b: DataFrame, on: str, at_a: str, at_b: str, lower: str, upper: str) -> DataFrame:
    """Pairs with equal keys whose times differ by an amount from ``lower`` to ``upper``.

    The key is joined together with bins of time as wide as the range: a row of
    ``a`` looks into the two or three bins its range touches, so a key with very
    many rows makes pairs only within them.
    """
    low, high = F.expr(f"INTERVAL {lower}"), F.expr(f"INTERVAL {upper}")
    micros = lambda c: F.unix_micros(c.cast("timestamp"))
    zero = F.lit("2000-01-01 00:00:00").cast("timestamp")
    width = F.greatest(F.unix_micros(zero + high) - F.unix_micros(zero + low), F.lit(1).cast("long"))
    bin_of = lambda c: F.floor(micros(c) / width).cast("long")
    left = a.withColumn("gw_bin", F.explode(F.sequence(bin_of(F.col(at_a) + low), bin_of(F.col(at_a) + high))))
    right = b.select(*[F.col(c).alias(f"gw_b_{c}") for c in b.columns], bin_of(F.col(at_b)).alias("gw_bin_b"))
    there = F.col(f"gw_b_{at_b}")
    near = (F.col(on) == F.col(f"gw_b_{on}")) & (F.col("gw_bin") == F.col("gw_bin_b")) & (there >= F.col(at_a) + low) & (there <= F.col(at_a) + high)
    both = left.join(right, near)
    return both.select(*a.columns, *[F.col(f"gw_b_{c}").alias(c) for c in b.columns if c not in a.columns])


def outer_gap(left: DataFrame, right: DataFrame, on: str, measure: str) -> DataFrame:
    """Left keys with the right side's sum, 0 where there is none."""
    summed = right.groupBy(on).agg(F.sum(measure).alias(measure))
    return left.join(summed, on, "left").select(*left.columns, F.coalesce(measure, F.lit(0)).alias(measure))


def outer_match(left: DataFrame, right: DataFrame, on: str, how: str = "full") -> DataFrame:
    """Both sides with a mark of where each key was found: ``both``, ``left`` or ``right``."""
    a, b = left.withColumn("gw_l", F.lit(True)), right.withColumn("gw_r", F.lit(True))
    side = F.when(F.col("gw_l") & F.col("gw_r"), "both").when(F.col("gw_l"), "left").otherwise("right")
    return a.join(b, on, how).withColumn("side", side).drop("gw_l", "gw_r")


def having_sales(left: DataFrame, right: DataFrame, on: Column) -> DataFrame:
    return left.join(right, on, "left_semi")


def without_sales(left: DataFrame, right: DataFrame, on: Column) -> DataFrame:
    return left.join(right, on, "left_anti")


def distinct_count(df: DataFrame, by: list[str], column: str) -> DataFrame:
    return df.groupBy(*by).agg(F.count_distinct(column).alias(f"distinct_{column}"))


def sum_if(condition: Column, column: str) -> Column:
    return F.sum(F.when(condition, F.col(column)))


def pivot_measure(df: DataFrame, by: list[str], column: str, values: list, measure: Column) -> DataFrame:
    """One column a value; the values are given, so no job looks for them."""
    return df.groupBy(*by).pivot(column, values).agg(measure)


def unpivot_measure(df: DataFrame, by: list[str], columns: list[str], name: str, value: str) -> DataFrame:
    return df.unpivot(by, columns, name, value)


def rank_within(df: DataFrame, by: list[str], order: list[Column]) -> DataFrame:
    w = Window.partitionBy(*by).orderBy(*order)
    return df.withColumns(
        {"row_number": F.row_number().over(w), "rank": F.rank().over(w), "dense_rank": F.dense_rank().over(w), "percent_rank": F.percent_rank().over(w), "quartile": F.ntile(4).over(w)}
    )


def period_delta(df: DataFrame, by: list[str], order: str, measure: str, steps: int = 1) -> DataFrame:
    """A measure beside its value ``steps`` periods before, and the difference.

    Without ``by`` all periods are one group, in one task, so there may only be PERIODS of them.
    """
    if not by and df.limit(PERIODS + 1).count() > PERIODS:
        raise ValueError(f"more than {PERIODS} periods in one group")
    w = Window.partitionBy(*by).orderBy(order) if by else Window.orderBy(order)
    return df.withColumn("before", F.lag(measure, steps).over(w)).withColumn("delta", F.col(measure) - F.col("before"))


def within_range(df: DataFrame, by: list[str], order: Column, measure: str, low: int, high: int) -> DataFrame:
    """The sum over rows whose ``order`` (a number) differs by ``low`` to ``high``, gaps and ties included."""
    w = Window.partitionBy(*by).orderBy(order).rangeBetween(low, high)
    return df.withColumns({"range_sum": F.sum(measure).over(w), "range_rows": F.count(measure).over(w)})


def neighbours(df: DataFrame, by: list[str], order: str, measure: str, nth: int = 2) -> DataFrame:
    """The next value, and the first and nth of the group."""
    w = Window.partitionBy(*by).orderBy(order)
    whole = w.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return df.withColumns({"following": F.lead(measure).over(w), "opening": F.first(measure).over(whole), "nth": F.nth_value(measure, nth).over(whole)})


def moving(df: DataFrame, by: list[str], order: str, measure: str, rows: int) -> DataFrame:
    """Sum and mean of the last ``rows`` rows, and the running sum, within each group."""
    w = Window.partitionBy(*by).orderBy(order)
    last = w.rowsBetween(1 - rows, 0)
    return df.withColumns(
        {
            "moving_sum": F.sum(measure).over(last),
            "moving_rows": F.count(measure).over(last),
            "running_sum": F.sum(measure).over(w.rowsBetween(Window.unboundedPreceding, 0)),
        }
    )


def share_of_parent(df: DataFrame, parent: list[str], measure: str) -> DataFrame:
    """A measure as a share of the sum over its parent."""
    return df.withColumn("share", F.col(measure).cast("double") / F.sum(measure).over(Window.partitionBy(*parent)).cast("double"))


def top_k(df: DataFrame, n: int, by: list[Column], offset: int = 0) -> DataFrame:
    out = df.orderBy(*by)
    return (out.offset(offset) if offset else out).limit(n)


def cube_diff(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows of either that the other lacks, repeats counted; empty if they are the same."""
    return a.exceptAll(b).unionAll(b.exceptAll(a))


def union_of(frames: list[DataFrame]) -> DataFrame:
    return reduce(lambda x, y: x.unionByName(y, allowMissingColumns=True), frames)


def event_props(df: DataFrame, schema: str = "k int") -> DataFrame:
    return df.withColumn("props", F.from_json("props", schema))


def hash_sample(df: DataFrame, column: str, one_in: int) -> DataFrame:
    """The same rows every time: those whose key falls into one of ``one_in`` classes."""
    return df.where(F.pmod(F.col(column), F.lit(one_in)) == 0)


def weights_map(workload: DataFrame) -> DataFrame:
    """One row with a map grain -> weight; a row a grain goes in."""
    return workload.agg(F.map_from_entries(F.collect_list(F.struct("grain", "weight"))).alias("weights"))
