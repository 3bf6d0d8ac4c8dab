"""Facts of the cubes: star joins that read only the columns asked for."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .catalog import load_table

#: Bytes up to which a dimension table may be broadcast, as the optimizer sizes it; beyond it the join shuffles.
BROADCAST_BYTES = 64 * 1024 * 1024


def planned_bytes(df: DataFrame) -> int:
    """What the optimizer takes a frame's size to be; no job runs."""
    return int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def star_join(fact: DataFrame, dimension: DataFrame, on: Column, strategy: str = "auto") -> DataFrame:
    """``auto`` broadcasts a dimension of a checked size, and else leaves the join to the planner.

    Its size is the optimizer's, from file sizes and the columns read; rows of
    a Parquet file may take several times that in memory, so the bound is far
    below what an executor holds. ``broadcast``, ``merge`` and ``shuffle_hash``
    force one way.
    """
    if strategy == "auto":
        return fact.join(F.broadcast(dimension) if planned_bytes(dimension) <= BROADCAST_BYTES else dimension, on)
    if strategy not in ("broadcast", "merge", "shuffle_hash"):
        raise ValueError(f"unknown strategy {strategy}")
    return fact.join(dimension.hint(strategy), on)


def _money() -> Column:
    return F.col("l_extendedprice").cast("decimal(18,2)").alias("sales")


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """lineitem with its order: the only join of two large tables; both can be bucketed on the order key."""
    li, o = load_table(spark, sf_dir, "lineitem"), load_table(spark, sf_dir, "orders")
    return li.join(o, li.l_orderkey == o.o_orderkey)


def flat_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """p, s, c, sales."""
    return lines(spark, sf_dir).select(F.col("l_partkey").alias("p"), F.col("l_suppkey").alias("s"), F.col("o_custkey").alias("c"), _money())


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k_c"), F.col("c_nationkey").alias("n"))


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("k_p"), F.col("p_size").alias("s"), F.col("p_type").alias("t"))


def hier_rows(spark: SparkSession, sf_dir: str, strategy: str = "auto", levels: tuple[str, ...] = ("c", "n", "p", "s", "t")) -> DataFrame:
    """c, n, p, s, t, sales. A dimension none of whose coarser levels are asked for isn't joined."""
    df = lines(spark, sf_dir).select(F.col("o_custkey").alias("c"), F.col("l_partkey").alias("p"), _money())
    return attach_levels(spark, sf_dir, df, strategy, levels).select(*levels, "sales")


def attach_levels(spark: SparkSession, sf_dir: str, df: DataFrame, strategy: str = "auto", levels: tuple[str, ...] = ("c", "n", "p", "s", "t")) -> DataFrame:
    """n for c, and s and t for p: levels are functions of keys, so rows stay as they are.

    On an aggregate by keys this comes after the only large exchange.
    """
    if "n" in levels:
        one = customers(spark, sf_dir)
        df = star_join(df, one, df["c"] == one["k_c"], strategy).drop("k_c")
    if "s" in levels or "t" in levels:
        two = parts(spark, sf_dir)
        df = star_join(df, two, df["p"] == two["k_p"], strategy).drop("k_p")
    return df


def five_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """z size, b brand, n nation of the customer, m month of shipping, o priority, sales."""
    df = lines(spark, sf_dir).select(
        "o_custkey", "l_partkey", F.to_date(F.date_trunc("month", "l_shipdate")).alias("m"), F.col("o_orderpriority").alias("o"), _money()
    )
    one = customers(spark, sf_dir)
    two = load_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("k_p"), F.col("p_size").alias("z"), F.col("p_brand").alias("b"))
    df = star_join(df, one, df["o_custkey"] == one["k_c"])
    return star_join(df, two, df["l_partkey"] == two["k_p"]).select("z", "b", "n", "m", "o", "sales")


def time_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = load_table(spark, sf_dir, "lineitem").select("l_partkey", F.col("l_shipdate").alias("at"), _money())
    kinds = load_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("k_p"), F.col("p_type").alias("type"))
    return star_join(li, kinds, li["l_partkey"] == kinds["k_p"]).select("at", "type", "sales")


def geo_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    nations = load_table(spark, sf_dir, "nation")
    place = lambda side: nations.select(F.col("n_nationkey").alias(f"{side}n"), F.col("n_regionkey").alias(f"{side}r"))
    df = flat_rows(spark, sf_dir)
    cust = load_table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("k_c"), F.col("c_nationkey").alias("k_cn"))
    supp = load_table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("k_s"), F.col("s_nationkey").alias("k_sn"))
    part = load_table(spark, sf_dir, "part").select(
        F.col("p_partkey").alias("k_p"), F.col("p_size").alias("size"), F.col("p_type").alias("type"), F.col("p_brand").alias("brand")
    )
    df = star_join(df, cust, df["c"] == cust["k_c"])
    df = star_join(df, place("c"), F.col("k_cn") == F.col("cn"))
    df = star_join(df, supp, df["s"] == supp["k_s"])
    df = star_join(df, place("s"), F.col("k_sn") == F.col("sn"))
    df = star_join(df, part, df["p"] == part["k_p"])
    return df.select("c", "cn", "cr", "s", "sn", "sr", "p", "size", "type", "brand", "sales")


def event_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load_table(spark, sf_dir, "events").select(F.col("user_id").alias("user"), F.col("event_type").alias("type"), F.col("ts").alias("at"), "value")


def length_band(column: str) -> Column:
    return F.when(F.col(column) < 500, "short").when(F.col(column) < 2000, "middle").otherwise("long")


def document_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    d, x = load_table(spark, sf_dir, "documents"), load_table(spark, sf_dir, "labels")
    d = d.select("doc_id", "lang", "source", "n_chars")
    return d.join(x, "doc_id", "left").select("lang", "source", length_band("n_chars").alias("band"), "quality", "toxic", "n_chars")


def chat_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = load_table(spark, sf_dir, "conversations")
    return c.select("role", "turn", F.col("conv_id").alias("conv"), F.length("text").cast("long").alias("n_chars"))
