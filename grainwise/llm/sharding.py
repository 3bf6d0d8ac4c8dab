"""A uniform shuffle into shards of exact size, planned by a communication matrix."""

from __future__ import annotations

import math
import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import Scratch, id_of, number_repeats, text_of

#: Rows a block holds on average; a block is permuted by one task.
BLOCK_ROWS = 65536
#: Bound of the matrix: beyond it blocks get larger, not more.
MOST_BLOCKS = 16384


def hypergeometric(rng: random.Random, good: int, bad: int, drawn: int) -> int:
    """How many of ``drawn`` balls are good. Exact by inversion from the mode.

    The walk goes outwards from the mode, so it takes about as many steps as
    the standard deviation, which is small beside the block size.
    """
    total = good + bad
    low, high = max(0, drawn - bad), min(drawn, good)
    if low == high:
        return low
    at = min(high, max(low, ((drawn + 1) * (good + 1)) // (total + 2)))
    log_choose = lambda n, k: math.lgamma(n + 1) - math.lgamma(k + 1) - math.lgamma(n - k + 1)
    mass = math.exp(log_choose(good, at) + log_choose(bad, drawn - at) - log_choose(total, drawn))
    left = rng.random() - mass
    up = down = at
    p_up = p_down = mass
    while left > 0 and (up < high or down > low):
        if up < high:
            p_up *= (good - up) * (drawn - up) / ((up + 1) * (bad - drawn + up + 1))
            up += 1
            left -= p_up
            if left <= 0:
                return up
        if down > low:
            p_down *= down * (bad - drawn + down) / ((good - down + 1) * (drawn - down + 1))
            down -= 1
            left -= p_down
            if left <= 0:
                return down
    return at


def communication_matrix(block_rows: dict[int, int], shards: int, seed: int) -> list[tuple[int, int, int, int]]:
    """(block, shard, first, end) ranks: row sums are the blocks, column sums at most one apart.

    Each block in turn draws, without replacement, from the seats that are
    still free in the shards; splitting a uniform permutation at the block
    borders gives exactly this law.
    """
    rows = sum(block_rows.values())
    rng = random.Random(seed)
    free = [rows // shards + (k < rows % shards) for k in range(shards)]
    out = []
    for block in sorted(block_rows):
        want, rest, start = block_rows[block], sum(free), 0
        for k in range(shards):
            got = hypergeometric(rng, free[k], rest - free[k], want)
            rest -= free[k]
            want -= got
            free[k] -= got
            if got:
                out.append((block, k, start, start + got))
                start += got
    return out


def shard_rows(docs: DataFrame, spark: SparkSession, shards: int = 16, seed: int = 7, block_rows: int = BLOCK_ROWS) -> DataFrame:
    """``docs`` with gw_shard and gw_slot; slots of a shard run from 0 without gaps.

    Blocks are hash buckets of the rows, so they are the same at every rerun.
    Only their counts reach the driver: as many as the table has blocks. Each
    block is permuted (a seeded hash gives the order) and cut by its row of the
    matrix; the pieces go to their shards, where they are permuted again, in
    sub-blocks whose offsets are a prefix sum over counts. Null ids and texts
    are values like any others. Rows that repeat an id and a text are numbered,
    so that they too are dealt over the blocks. An empty table stays empty.
    """
    text = text_of(docs)
    keyed = number_repeats(docs.withColumn("gw_key", F.xxhash64(F.lit(seed), id_of(docs), text)), "gw_key", Scratch(spark))
    keyed = keyed.withColumn("gw_row", F.when(F.col("gw_nth") == 0, F.col("gw_key")).otherwise(F.xxhash64("gw_key", "gw_nth")))
    total = docs.count()
    blocks = min(MOST_BLOCKS, max(1, min(64, total // 256), -(-total // block_rows)))
    keyed = keyed.withColumns(
        {
            "gw_block": F.pmod(F.xxhash64(F.lit("block"), "gw_row"), F.lit(blocks)).cast("int"),
            "gw_turn1": F.xxhash64(F.lit("inside"), "gw_row"),
            "gw_turn2": F.xxhash64(F.lit("again"), "gw_row"),
        }
    )
    counts = {r[0]: r[1] for r in keyed.groupBy("gw_block").count().collect()}
    plan = communication_matrix(counts, shards, seed)
    schema = "gw_b int, gw_shard int, gw_from long, gw_end long"
    matrix = spark.createDataFrame(plan, schema)  # at most blocks x shards rows
    ranked = keyed.withColumn(
        "gw_rank", F.row_number().over(Window.partitionBy("gw_block").orderBy("gw_turn1", "gw_row")).cast("long") - 1
    )
    dealt = ranked.join(
        F.broadcast(matrix),
        (F.col("gw_block") == F.col("gw_b")) & (F.col("gw_rank") >= F.col("gw_from")) & (F.col("gw_rank") < F.col("gw_end")),
    ).withColumn("gw_part", F.shiftrightunsigned(F.col("gw_turn2"), 64 - max(1, (max(1, blocks - 1)).bit_length())).cast("int"))
    sizes = dealt.groupBy("gw_shard", "gw_part").agg(F.count("*").alias("gw_n"))
    before = Window.partitionBy("gw_shard").orderBy("gw_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select(
        F.col("gw_shard").alias("gw_os"),
        F.col("gw_part").alias("gw_op"),
        F.coalesce(F.sum("gw_n").over(before), F.lit(0)).alias("gw_offset"),
    )
    inside = F.row_number().over(Window.partitionBy("gw_shard", "gw_part").orderBy("gw_turn2", "gw_row", "gw_rank"))
    # One row a sub-block: no more than the matrix has.
    return (
        dealt.withColumn("gw_in", inside.cast("long") - 1)
        .join(F.broadcast(offsets), (F.col("gw_shard") == F.col("gw_os")) & (F.col("gw_part") == F.col("gw_op")))
        .withColumn("gw_slot", F.col("gw_offset") + F.col("gw_in"))
        .select(*docs.columns, "gw_shard", "gw_slot")
    )


def shard_report(docs: DataFrame, spark: SparkSession) -> DataFrame:
    """(doc_id, size, text_crc32, law, shard, slot, grown_shard), one row a row, by the law ``rows``.

    A null text has size 1, like an empty one; null and repeated ids are rows
    like any others; an empty table gives no rows; other columns are not read.
    """
    text = text_of(docs)
    light = docs.select(
        "doc_id",
        (F.octet_length(text) + 1).cast("long").alias("size"),
        F.crc32(F.encode(text, "UTF-8")).cast("long").alias("text_crc32"),
        F.concat_ws(":", F.xxhash64(text), F.xxhash64(F.lit(1), text)).alias("text"),
    )
    return shard_rows(light, spark).select(
        "doc_id",
        "size",
        "text_crc32",
        F.lit("rows").alias("law"),
        F.col("gw_shard").cast("int").alias("shard"),
        F.col("gw_slot").cast("long").alias("slot"),
        F.lit(None).cast("int").alias("grown_shard"),
    )
