"""SimHash fingerprints, their links within a few bits, and the groups they form."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from .common import Scratch, id_of, text_of

#: Segments of two bits, and the lower bit of each.
SEGMENTS = 32
LOW_BITS = 0x5555555555555555
SEED = 42
#: Differing bits of linked fingerprints; members up to which a cell is compared pair by pair.
BITS, CELL = 2, 64
_WORDS = re.compile(rb"[^\x20\x09-\x0D]+")
_LOWER = bytes.maketrans(b"ABCDEFGHIJKLMNOPQRSTUVWXYZ", b"abcdefghijklmnopqrstuvwxyz")


def simhash(text: str, words: int = 3) -> int:
    """64 majority bits of the shingles' XXH64; repeats count, a tie is 0, no words: 0."""
    found = _WORDS.findall(text.encode("utf-8").translate(_LOWER))
    if not found:
        return 0
    joined = b" ".join(found)
    ends = np.cumsum([len(w) + 1 for w in found]) - 1
    if len(found) <= words:
        starts, stops = [0], [len(joined)]
    else:
        starts, stops = [0, *(ends[:-words] + 1).tolist()], ends[words - 1 :].tolist()
    counts, n = np.zeros(64, np.int64), len(starts)
    for at in range(0, n, 65536):  # bounded memory for very long texts
        hashes = [xxh64_intdigest(joined[a:b], SEED) for a, b in zip(starts[at : at + 65536], stops[at : at + 65536], strict=True)]
        counts += np.unpackbits(np.array(hashes, ">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > n).tobytes(), "big")


def fingerprint_documents(docs: DataFrame, words: int = 3) -> DataFrame:
    """(doc_id, gw_id, gw_fp long) of whole texts."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            prints = np.array([simhash(t, words) for t in batch.column("gw_text").to_pylist()], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("gw_id"), pa.array(prints, pa.int64())], names=["doc_id", "gw_id", "gw_fp"])

    light = docs.select(F.col("doc_id").cast("long").alias("doc_id"), id_of(docs).alias("gw_id"), text_of(docs).alias("gw_text"))
    return light.mapInArrow(run, "doc_id long, gw_id long, gw_fp long")


def point_of(fp: str) -> str:
    """SQL for the embedding of a fingerprint: the popcounts of its 32 segments of two bits.

    A count c from 0 to 2 is written as c ones from the right, so a step of one
    is one flipped bit of the point, and Manhattan distances are differing bits.
    """
    return f"((({fp} | shiftrightunsigned({fp}, 1)) & {LOW_BITS}L) | shiftleft(({fp} & shiftrightunsigned({fp}, 1)) & {LOW_BITS}L, 1))"


def link_stars(prints: DataFrame, scratch: Scratch) -> DataFrame:
    """(gw_a, gw_b) edges that connect the distinct fingerprints ``prints`` (gw_fp) exactly as all links of two bits would.

    One flipped bit of a fingerprint is one step of its point in the grid of
    segment popcounts: the Manhattan distance of two points is at most the
    Hamming distance, and points within two steps have a cell within one step
    of both. So the range join: every fingerprint goes to the cell of its point
    and those one step away, and cells that only one reaches are dropped. What
    meets in a cell is then verified by its differing bits. A cell of more
    than CELL fingerprints isn't compared pair by pair: there, fingerprints
    that share a midpoint (one bit from both) are within two bits of each
    other, and a star over each midpoint, which at most 65 have, replaces
    their pairs. Nothing grows with the square of a cell.
    """
    fp = "gw_fp"
    steps = []
    for k in range(SEGMENTS):
        low, high = f"shiftleft(1L, {2 * k})", f"shiftleft(1L, {2 * k + 1})"
        steps.append(f"if((gw_point & {high}) = 0, gw_point ^ {low}, NULL)")  # between 0 and 1
        steps.append(f"if((gw_point & {low}) <> 0, gw_point ^ {high}, NULL)")  # between 1 and 2
    parts = int(scratch.spark.conf.get("spark.sql.shuffle.partitions"))  # a fingerprint becomes some 48 rows, so its bytes say little
    placed = prints.repartition(parts, fp).selectExpr(fp, f"{point_of(fp)} AS gw_point")
    reach = placed.selectExpr(fp, f"explode(array_compact(array(gw_point, {', '.join(steps)}))) AS gw_cell")
    live = reach.groupBy("gw_cell").agg(F.count("*").alias("gw_many")).where("gw_many > 1").withColumnRenamed("gw_cell", "gw_live")
    live = scratch.keep(live, "live")
    meet = scratch.keep(reach.join(live, F.col("gw_cell") == F.col("gw_live")).select(fp, "gw_cell", "gw_many"), "meet")
    few = meet.where(F.col("gw_many") <= CELL).groupBy("gw_cell").agg(F.collect_list(fp).alias("gw_all"))
    close = f"filter(gw_all, y -> y > x AND bit_count(x ^ y) <= {BITS})"
    links = few.selectExpr(f"explode(flatten(transform(gw_all, x -> transform({close}, y -> struct(x AS gw_a, y AS gw_b))))) AS gw_l")
    full = meet.where(F.col("gw_many") > CELL)
    flips = ", ".join(f"{fp} ^ shiftleft(1L, {i})" for i in range(64))
    mids = full.select(fp).distinct().selectExpr(fp, f"explode(array({fp}, {flips})) AS gw_mid").selectExpr(fp, "gw_mid", f"{point_of('gw_mid')} AS gw_cell")
    found = mids.join(full.select("gw_cell").distinct(), "gw_cell", "left_semi").groupBy("gw_mid").agg(F.collect_list(fp).alias("gw_all"))
    stars = found.where(F.size("gw_all") > 1).select(F.array_min("gw_all").alias("gw_a"), F.explode("gw_all").alias("gw_b"))
    return links.select("gw_l.*").union(stars.where("gw_a <> gw_b")).distinct()


def components(edges: DataFrame, scratch: Scratch, name: str = "cc") -> DataFrame:
    """(gw_node, gw_root): the smallest node reachable, for every node with an edge.

    Alternating large and small stars: each round links the neighbours of a
    node to the smallest one, first those larger than it, then those smaller.
    The number of rounds grows with the logarithm of the longest chain. Edges
    are kept in the shared folder, the rounds before are dropped. The joins are
    on the complements of the keys: so both sides are exchanged, and a node of
    very many edges can be split over tasks.
    """
    edges = scratch.keep(edges.selectExpr("least(gw_a, gw_b) AS gw_a", "greatest(gw_a, gw_b) AS gw_b").distinct(), f"{name}0")
    mark, at = None, 0
    while True:
        both = edges.union(edges.selectExpr("gw_b", "gw_a"))
        low = both.groupBy("gw_a").agg(F.min("gw_b").alias("gw_m")).selectExpr("~gw_a AS gw_n", "least(gw_a, gw_m) AS gw_m")
        large = both.where("gw_b > gw_a").join(low, F.expr("~gw_a") == F.col("gw_n")).selectExpr("gw_m AS gw_a", "gw_b").where("gw_a <> gw_b").distinct()
        down = large.selectExpr("greatest(gw_a, gw_b) AS gw_n", "least(gw_a, gw_b) AS gw_s")
        least = down.groupBy("gw_n").agg(F.min("gw_s").alias("gw_m")).selectExpr("~gw_n AS gw_l", "gw_m")
        small = down.join(least, F.expr("~gw_n") == F.col("gw_l")).selectExpr("gw_m AS gw_a", "explode(array(gw_n, gw_s)) AS gw_b").where("gw_a <> gw_b").distinct()
        at += 1
        seen = Observation()
        summed = small.observe(seen, F.count("*").alias("n"), F.sum(F.shiftright(F.xxhash64("gw_a", "gw_b"), 20)).alias("s"))
        edges = scratch.keep(summed, f"{name}{at}")
        scratch.drop(f"{name}{at - 1}")
        now = tuple(seen.get.values())
        if now == mark:
            break
        mark = now
    return edges.selectExpr("gw_b AS gw_node", "gw_a AS gw_root")


def group_documents(docs: DataFrame, spark: SparkSession, words: int = 3) -> DataFrame:
    """(doc_id, gw_fp, gw_component): one row a row; the component is the smallest doc_id reachable over links of two bits."""
    scratch = Scratch(spark)
    prints = scratch.keep(fingerprint_documents(docs, words), "prints")
    nodes = prints.groupBy("gw_fp").agg(F.min("gw_id").alias("gw_first"))
    nodes = scratch.keep(nodes, "nodes")
    edges = scratch.keep(link_stars(nodes.select("gw_fp"), scratch), "edges")
    roots = components(edges, scratch)
    named = nodes.join(roots, F.col("gw_fp") == F.col("gw_node"), "left").select(
        "gw_fp", "gw_first", F.coalesce("gw_root", "gw_fp").alias("gw_root")
    )
    # Only linked fingerprints have other nodes beside them.
    smallest = named.groupBy("gw_root").agg(F.min("gw_first").alias("gw_component")).selectExpr("~gw_root AS gw_r", "gw_component")
    table = named.join(smallest, F.expr("~gw_root") == F.col("gw_r")).select(F.col("gw_fp").alias("gw_key"), "gw_component")
    return prints.join(table, F.col("gw_fp") == F.col("gw_key")).select("doc_id", "gw_fp", "gw_component")


def simhash_report(docs: DataFrame, spark: SparkSession) -> DataFrame:
    """(doc_id, fingerprint, component_id), one row a row of ``docs``.

    Null and empty texts have the fingerprint zero and are linked like any
    others; rows that repeat an id each get their own fingerprint, and share
    their component where their texts are linked; a null id counts as the
    largest, so a component of null ids alone is named by it. An empty table
    gives no rows; other columns are not read.
    """
    return group_documents(docs, spark).select(
        "doc_id",
        F.lpad(F.lower(F.hex("gw_fp")), 16, "0").alias("fingerprint"),
        F.col("gw_component").alias("component_id"),
    )
