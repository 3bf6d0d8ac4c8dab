import duckdb
from pyspark.sql import functions as F

from grainwise.operators import sizing

CASES = [(1.08e10, 3.6e6), (1.08e12, 3.6e7), (90000.0, 3.6e6), (1.0, 5.0)]


def test_the_plain_formula_is_the_one_of_sql(spark):
    """At the first of these the exact form is two rows off what the SQL of the size queries says."""
    got = [r[0] for r in spark.createDataFrame(CASES, "p double, m double").select(F.round(sizing.occupancy_plain(F.col("p"), F.col("m")), 0)).collect()]
    want = [duckdb.sql(f"SELECT round(CASE WHEN p <= 1 THEN p ELSE p * (1 - pow(1 - 1 / p, m)) END) FROM (SELECT {p}::DOUBLE AS p, {m}::DOUBLE AS m) t").fetchall()[0][0] for p, m in CASES]
    assert got == want
