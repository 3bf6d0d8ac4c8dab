import time

from pyspark.sql import functions as F

from grainwise.llm.near_copies import alike_pairs


def test_only_sets_that_pairs_name_are_exchanged(spark, tmp_path):
    """Two pairs of 4000 sets: all sets (some 19 MB) went through an exchange before, whatever was compared."""
    runs = F.transform(F.sequence(F.lit(0), F.lit(599)), lambda k: F.xxhash64(k, F.col("id") % 2000))
    spark.range(4000).select(F.col("id").alias("gw_node"), runs.alias("gw_runs")).write.parquet(f"{tmp_path}/sets")
    sets = spark.read.parquet(f"{tmp_path}/sets")
    spark.createDataFrame([(3, 2003), (4, 5)], "gw_a long, gw_b long").write.parquet(f"{tmp_path}/pairs")
    pairs = spark.read.parquet(f"{tmp_path}/pairs")  # kept, as group_rows keeps them

    def written() -> int:
        executors = spark._jsc.sc().statusStore().executorList(True)
        return sum(executors.apply(i).totalShuffleWrite() for i in range(executors.size()))

    time.sleep(1)
    before = written()
    assert [tuple(r) for r in alike_pairs(pairs, sets).collect()] == [(3, 2003)]
    time.sleep(1)  # what tasks tell comes in a moment later
    assert written() - before < 1_000_000
