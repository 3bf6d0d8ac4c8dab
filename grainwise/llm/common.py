"""Pieces that several corpus operators share.

Conventions of all operators here: a null text is an empty text; a null doc_id
counts as the largest id; rows repeated under one doc_id each get their own
(equal) result; an empty table gives an empty result with the same schema;
columns an operator does not know are ignored, or handed through where the
operator returns documents.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Fixed value: the ASCII white space [\x20\x09-\x0D].
WHITE = " \t\n\x0b\x0c\r"
WORD = r"[^\x20\x09-\x0D]+"
LAST_ID = 9223372036854775807


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def text_of(df: DataFrame, column: str = "text") -> Column:
    return F.coalesce(df[column].cast("string"), F.lit(""))


def id_of(df: DataFrame, column: str = "doc_id") -> Column:
    return F.coalesce(df[column].cast("long"), F.lit(LAST_ID))


def ascii_lower(c: Column) -> Column:
    """A-Z lower-cased, all other code points untouched."""
    upper = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
    pure = F.length(c) == F.octet_length(c)
    return F.when(pure, F.lower(c)).otherwise(F.translate(c, upper, upper.lower()))


def wide_key(c: Column) -> tuple[Column, Column]:
    """Two independent 64-bit hashes; together they stand for the value."""
    return F.xxhash64(c), F.xxhash64(F.lit("second lane"), c)


def row_mark(docs: DataFrame) -> Column:
    """A hash of a row's values, save maps."""
    return F.xxhash64(*[F.col(c) for c, kind in docs.dtypes if "map<" not in kind])


def keep_first(docs: DataFrame, groups: DataFrame) -> DataFrame:
    """One row of each gw_group of ``groups`` (gw_id, gw_row, gw_group): the smallest id, then the smallest hash of the row."""
    first = groups.groupBy("gw_group").agg(F.min(F.struct("gw_id", "gw_row")).alias("gw_p"))
    first = first.selectExpr("gw_p.gw_id AS gw_fid", "gw_p.gw_row AS gw_frow").distinct()
    keyed = docs.withColumns({"gw_id": id_of(docs), "gw_row": row_mark(docs)})
    kept = keyed.join(first, (F.col("gw_id") == F.col("gw_fid")) & (F.col("gw_row") == F.col("gw_frow")), "left_semi")
    return kept.dropDuplicates(["gw_id", "gw_row"]).select(*docs.columns)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``; a temporary one only in a local session without it."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found
    if not spark.sparkContext.master.startswith("local") or spark.sparkContext.master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    if not _local:
        _local.append(tempfile.mkdtemp(prefix="grainwise-"))
        atexit.register(shutil.rmtree, _local[0], ignore_errors=True)
    return _local[0]


_local: list[str] = []
#: Shuffle files of a written step go with it, as nothing runs the step again.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"


class Scratch:
    """Intermediate tables in the shared folder, as Parquet.

    They cut lineage and survive lost executors; ``drop`` removes one that no
    later plan reads, the rest go when the driver ends.
    """

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.root = spark, f"{shared_dir(spark)}/grainwise-{uuid.uuid4().hex}"
        atexit.register(self._remove, self.root)

    def _remove(self, path: str) -> None:
        try:
            jvm = self.spark.sparkContext._jvm
            where = jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
        except Exception:  # the session may be gone at exit
            pass

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        path, before = f"{self.root}/{name}", self.spark.conf.get(CLEANUP, "false")
        self.spark.conf.set(CLEANUP, "true")
        try:
            df.write.mode("overwrite").parquet(path)
        finally:
            self.spark.conf.set(CLEANUP, before)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str) -> None:
        self._remove(f"{self.root}/{name}")


def number_repeats(df: DataFrame, key: str, scratch: Scratch, name: str = "repeats") -> DataFrame:
    """``df`` with gw_nth: 0, 1, ... among rows of an equal long ``key``, 0 where there is one.

    Keys are counted first; where none repeats, nothing else happens. Rows that
    repeat are numbered within the partition they came from, from the count of
    those before, so a key of very many rows is spread; what they got is kept,
    so that later plans see the same numbers.
    """
    many = df.groupBy(key).count().where("count > 1").selectExpr(f"~{key} AS gw_many")
    many = scratch.keep(many, f"{name}_keys")
    if many.isEmpty():
        return df.withColumn("gw_nth", F.lit(0))
    found = df.withColumn("gw_from", F.spark_partition_id()).join(many, F.expr(f"~{key}") == F.col("gw_many")).drop("gw_many")
    found = scratch.keep(found, f"{name}_found")
    sizes = found.groupBy(key, "gw_from").agg(F.count("*").alias("gw_size"))
    before = F.sum("gw_size").over(Window.partitionBy(key).orderBy("gw_from").rowsBetween(Window.unboundedPreceding, -1))
    sizes = sizes.select(F.col(key).alias("gw_skey"), F.col("gw_from").alias("gw_sfrom"), F.coalesce(before, F.lit(0)).alias("gw_before"))
    inside = F.row_number().over(Window.partitionBy(key, "gw_from").orderBy(F.lit(0)))
    numbered = found.withColumn("gw_in", inside).join(sizes, (F.col(key) == F.col("gw_skey")) & (F.col("gw_from") == F.col("gw_sfrom")))
    numbered = scratch.keep(numbered.select(*df.columns, (F.col("gw_before") + F.col("gw_in") - 1).cast("int").alias("gw_nth")), f"{name}_numbered")
    scratch.drop(f"{name}_found")
    rest = df.join(many, F.expr(f"~{key}") == F.col("gw_many"), "left_anti").withColumn("gw_nth", F.lit(0))
    return rest.unionByName(numbered)
