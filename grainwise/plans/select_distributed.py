"""Greedy selection where the order itself is data: rounds of joins and aggregates, and rounds as SQL text."""

from __future__ import annotations

import atexit
import heapq
import shutil
import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_local: list[str] = []


def scratch_path(spark: SparkSession) -> str:
    """A new folder that driver and executors share, in ``spark.checkpoint.dir``; it goes when the driver ends.

    Only a local session may be without that setting: it gets a temporary folder.
    """
    root, master = spark.conf.get("spark.checkpoint.dir", None), spark.sparkContext.master
    if not root:
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
        if not _local:
            _local.append(tempfile.mkdtemp(prefix="grainwise-"))
        root = _local[0]
    path = f"{root}/rounds-{uuid.uuid4().hex}"
    atexit.register(drop_folder, spark, path)
    return path


def drop_folder(spark: SparkSession, path: str) -> None:
    try:
        where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
    except Exception:  # the session may be gone at exit
        shutil.rmtree(path, ignore_errors=True)


#: Cover pairs up to which rounds run on the driver; beyond it they are jobs.
DRIVER_PAIRS = 2_000_000


def greedy_frames(spark: SparkSession, covers: DataFrame, sizes: DataFrame, base: str | int, k: int, weights: DataFrame | None = None, driver_pairs: int = DRIVER_PAIRS) -> DataFrame:
    """(step, grain, gain, rows) from covers (v, w), sizes (grain, rows) and weights (grain, weight).

    Up to ``driver_pairs`` cover pairs the tables are small whatever the facts
    are: they come to the driver once and rounds are array operations. Beyond,
    the state is the answer cost of each grain, a table in the shared folder. A
    round joins candidates with the costs of what they cover, sums savings, and
    brings one row, the best, to the driver; a grain that very many cover is
    summed up before it is exchanged by candidate. The new state needs the
    coverage of the picked grain only.
    """
    kind = "string" if isinstance(base, str) else "long"
    schema = f"step int, grain {kind}, gain double, rows long"
    few = covers.limit(driver_pairs + 1)
    if few.count() <= driver_pairs:
        return spark.createDataFrame(_on_driver(covers, sizes, base, k, weights), schema)
    path = scratch_path(spark)
    priced = covers.join(sizes.select(F.col("grain").alias("v"), "rows"), "v")
    priced.write.parquet(f"{path}/priced")
    priced = spark.read.parquet(f"{path}/priced")
    first = sizes.where(F.col("grain") == F.lit(base)).select("rows").first()[0]
    state = sizes.select(F.col("grain").alias("w"), F.lit(first).cast("double").alias("cost"))
    state = state.withColumn("weight", F.lit(1.0))
    if weights is not None:
        state = state.drop("weight").join(weights.select(F.col("grain").alias("w"), F.col("weight").cast("double")), "w", "left").na.fill(0.0, ["weight"])
    state.write.parquet(f"{path}/state0")
    taken, out = [base], [(0, base, None, int(first))]
    for step in range(1, k + 1):
        state = spark.read.parquet(f"{path}/state{step - 1}")
        saved = F.greatest(F.col("cost") - F.col("rows"), F.lit(0.0)) * F.col("weight")
        best = (
            priced.where(~F.col("v").isin(taken))
            .join(state, "w")
            .groupBy("v")
            .agg(F.sum(saved).alias("gain"), F.first("rows").alias("rows"))
            .orderBy(F.desc("gain"), "rows", "v")
            .first()
        )
        if best is None:
            break
        taken.append(best["v"])
        out.append((step, best["v"], float(best["gain"]), int(best["rows"])))
        below = priced.where(F.col("v") == F.lit(best["v"])).select("w", F.lit(float(best["rows"])).alias("new"))
        state = state.join(below, "w", "left").select("w", F.least("cost", F.coalesce("new", "cost")).alias("cost"), "weight")
        state.write.parquet(f"{path}/state{step}")
        drop_folder(spark, f"{path}/state{step - 1}")
    drop_folder(spark, path)
    return spark.createDataFrame(out, schema)


def _on_driver(covers: DataFrame, sizes: DataFrame, base: str | int, k: int, weights: DataFrame | None) -> list[tuple]:
    """The same rounds on arrays, with lazy gains: gains only shrink, so a renewed one that is still first is the best."""
    rows = {r["grain"]: int(r["rows"]) for r in sizes.select("grain", "rows").collect()}
    names = list(rows)
    at = {g: i for i, g in enumerate(names)}
    pairs = np.array([(at[r[0]], at[r[1]]) for r in covers.select("v", "w").collect()], np.int64).reshape(-1, 2)
    pairs = pairs[np.argsort(pairs[:, 0], kind="stable")]
    below = dict(enumerate(np.split(pairs[:, 1], np.searchsorted(pairs[:, 0], np.arange(1, len(names))))))
    weight = np.ones(len(names))
    if weights is not None:
        weight[:] = 0.0
        for r in weights.select("grain", F.col("weight").cast("double").alias("weight")).collect():
            if r["grain"] in at:
                weight[at[r["grain"]]] = r["weight"]
    cost = np.full(len(names), float(rows[base]))

    def key(g: str | int) -> tuple:
        own = below[at[g]]
        return (-float(np.dot(np.maximum(cost[own] - rows[g], 0.0), weight[own])), rows[g], g)

    heap, out = [(*key(g), 0) for g in names if g != base], [(0, base, None, rows[base])]
    heapq.heapify(heap)
    while heap and len(out) <= k:
        less, _, g, turn = heapq.heappop(heap)
        if turn < len(out) - 1:
            heapq.heappush(heap, (*key(g), len(out) - 1))
            continue
        out.append((len(out), g, -less, rows[g]))
        cost[below[at[g]]] = np.minimum(cost[below[at[g]]], rows[g])
    return out


def greedy_sql(
    k: int, sizes: str = "sizes", covers: str = "covers", workload: str | None = None, materialized: bool = False, budget: str | None = None
) -> str:
    """SELECT for the steps of ``k`` rounds, each a few common table expressions.

    ``sizes`` (grain, rows), ``covers`` (v, w) and ``workload`` (grain, weight)
    name relations. With a ``budget`` (an SQL expression for rows beside the
    base) picks go by gain per row, among those that fit and gain. With
    ``materialized``, for engines that else expand a common table expression
    wherever it is read.
    """
    how = "AS MATERIALIZED" if materialized else "AS"
    weight = "coalesce(f.weight, 0)" if workload else "1"
    joined = f"LEFT JOIN {workload} f ON f.grain = cur.grain" if workload else ""
    key = "gain / rows DESC, rows, grain" if budget else "gain DESC, rows, grain"
    parts = [
        f"base {how} (SELECT s.grain, s.rows FROM {sizes} s JOIN {covers} c ON c.v = s.grain GROUP BY s.grain, s.rows ORDER BY count(*) DESC LIMIT 1)",
        f"cur0 {how} (SELECT s.grain, b.rows AS cost FROM {sizes} s CROSS JOIN base b)",
        f"taken0 {how} (SELECT grain, 0 AS used FROM base)",
    ]
    for i in range(1, k + 1):
        fits = f"AND s.rows + (SELECT sum(used) FROM taken{i - 1}) <= {budget}" if budget else ""
        parts += [
            f"gain{i} {how} (SELECT s.grain, s.rows, sum({weight} * greatest(cur.cost - s.rows, 0)) AS gain FROM {sizes} s "
            f"JOIN {covers} c ON c.v = s.grain JOIN cur{i - 1} cur ON cur.grain = c.w {joined} "
            f"WHERE s.grain NOT IN (SELECT grain FROM taken{i - 1}) {fits} GROUP BY s.grain, s.rows)",
            f"pick{i} {how} (SELECT * FROM gain{i} {'WHERE gain > 0' if budget else ''} ORDER BY {key} LIMIT 1)",
            f"taken{i} {how} (SELECT grain, used FROM taken{i - 1} UNION ALL SELECT grain, rows AS used FROM pick{i})",
            f"cur{i} {how} (SELECT cur.grain, CASE WHEN c.w IS NULL THEN cur.cost ELSE least(cur.cost, p.rows) END AS cost "
            f"FROM cur{i - 1} cur LEFT JOIN pick{i} p ON 1 = 1 LEFT JOIN {covers} c ON c.v = p.grain AND c.w = cur.grain)",
        ]
    time = f"(SELECT sum({weight} * cur.cost) FROM cur{{i}} cur {joined})"
    rows = [f"SELECT 0 AS step, grain, CAST(NULL AS DOUBLE) AS gain, CAST({time.format(i=0)} AS DOUBLE) AS total_time, CAST(rows AS DOUBLE) AS own_rows FROM base"]
    rows += [
        f"SELECT {i} AS step, grain, CAST(gain AS DOUBLE) AS gain, CAST({time.format(i=i)} AS DOUBLE) AS total_time, CAST(rows AS DOUBLE) AS own_rows FROM pick{i}"
        for i in range(1, k + 1)
    ]
    return "WITH " + ",\n".join(parts) + "\n" + "\nUNION ALL ".join(rows)
