"""Declared table schemas, readers, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import types as T

#: The columns of the given tables.
TABLES = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, "
    "l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
}


class SchemaError(ValueError):
    """A table lacks a declared column or has it with another type."""


def schema_of(name: str) -> T.StructType:
    return T.StructType.fromDDL(TABLES[name])


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The table with its declared schema: nothing is inferred, and only the columns used are read."""
    return spark.read.schema(schema_of(name)).parquet(f"{sf_dir}/{name}.parquet")


def validate(df: DataFrame, name: str) -> DataFrame:
    """``df`` itself, if the columns that ``name`` declares are all there; more may be."""
    have = {f.name: f.dataType for f in df.schema}
    for f in schema_of(name):
        if f.name not in have:
            raise SchemaError(f"{name} has no column {f.name}")
        if have[f.name] != f.dataType:
            raise SchemaError(f"{name}.{f.name} is {have[f.name].simpleString()}, not {f.dataType.simpleString()}")
    return df


def read_any(spark: SparkSession, path: str, fmt: str, schema: str | T.StructType | None = None, **options: str) -> DataFrame:
    """parquet, orc, json, csv or text."""
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema and fmt != "text" else reader).load(path)


def write_any(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite", partition_by: tuple[str, ...] = (), **options: str) -> None:
    writer = df.write.format(fmt).mode(mode).options(**options)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def write_bucketed(df: DataFrame, name: str, buckets: int, keys: list[str]) -> None:
    """A managed table, bucketed and sorted on ``keys``: joins and aggregates on them need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
