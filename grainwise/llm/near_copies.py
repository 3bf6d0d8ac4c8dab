"""SimHash near-dedup of documents: near copies by runs of five words at a Jaccard similarity of 0.8 or more.

The popcount grid proposes pairs whose fingerprints are within two bits; what
it proposes is verified by whole sets of runs. Near copies of 0.8 differ in
about ten bits of 64, which no grid of steps reaches, so an exact pass over
the rarest runs of each document then finds the links that are left.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from .common import Scratch, id_of, keep_first, row_mark, text_of
from .simhash_dedup import _LOWER, _WORDS, SEED, components, link_stars

#: Words in a run, and the least similarity as a fraction: exact in integers.
WORDS, ALIKE = 5, (4, 5)
#: One document of so many is looked at for common runs; runs held by one of COMMON of these are common.
SAMPLE, COMMON = 8, 16384
#: Members up to which a cell gives all its pairs; of larger cells, those compared with all others: one in the first
#: round, four times as many in each later one, and at most PIVOTS.
CELL, PIVOTS = 32, 4096
#: Words of 64 bits of a set's sketch, and their columns.
LANES = 8
SKETCH = [f"gw_b{k}" for k in range(LANES)]


def runs_of(text: str, words: int = WORDS) -> np.ndarray:
    """The distinct runs of ``words`` words as sorted 64-bit hashes; a shorter text is one run, no words: 0."""
    found = _WORDS.findall(text.encode("utf-8").translate(_LOWER))
    if not found:
        return np.zeros(1, np.uint64)
    each = np.array([xxh64_intdigest(w, SEED) for w in found], np.uint64)
    long = min(words, len(each))
    count = len(each) - long + 1
    out = np.full(count, long, np.uint64)
    for k in range(long):
        out = (out ^ each[k : k + count]) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    return np.unique(out)


def print_of(runs: np.ndarray) -> int:
    """The SimHash of a set: of each bit, what over half of the runs' hashes have."""
    counts = np.zeros(64, np.int64)
    for at in range(0, len(runs), 65536):
        part = runs[at : at + 65536].astype(">u8").view(np.uint8).reshape(-1, 8)
        counts += np.unpackbits(part, axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(2 * counts > len(runs)).tobytes(), "big")


def sketch_of(runs: np.ndarray) -> np.ndarray:
    """64 * LANES bits: each run turns one bit over, so what two sketches differ in is at most what their sets differ in."""
    odd = np.bincount((runs >> np.uint64(64 - 9)).astype(np.int64) % (64 * LANES), minlength=64 * LANES) & 1
    return np.packbits(odd.astype(np.uint8)).view(np.int64)


def sketches_allow(one: str, two: str, n_one: str, n_two: str, alike: tuple[int, int] = ALIKE) -> str:
    """SQL: sets of these sizes may be alike, as their sketches (``{}`` stands for a lane) differ in no more than alike sets can.

    Exact: alike sets are never turned away. It tells most others from up to
    some 1,000 runs; of longer texts it lets more pass, which whole sets decide.
    """
    differ = " + ".join(f"bit_count({one.format(c)} ^ {two.format(c)})" for c in SKETCH)
    return f"({differ}) * {alike[1] + alike[0]} <= ({n_one} + {n_two}) * {alike[1] - alike[0]}"


def needed(n: int, alike: tuple[int, int] = ALIKE) -> int:
    """How many of its ``n`` runs a text shares at least with any text that is alike."""
    return -(-n * alike[0] // alike[1])


def _slices(batches: Iterator, rows: int = 500) -> Iterator:
    """Batches of few rows, so that a worker holds few texts and sets at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def _keyed(docs: DataFrame) -> DataFrame:
    return docs.select(id_of(docs).alias("gw_id"), row_mark(docs).alias("gw_row"), text_of(docs).alias("gw_text"))


def common_runs(docs: DataFrame, words: int = WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(sorted hashes, ranks) of the runs that a sample's documents share most.

    It only orders runs, so that cells of the others are small; whatever is
    in it, no pair is lost. The threshold follows the sample, so the
    driver's part doesn't grow with the corpus.
    """

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in batches:
            for text in batch.column("gw_text").to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(runs_of(text, words).view(np.int64))], names=["gw_h"])

    some = _keyed(docs).where(F.pmod(F.xxhash64("gw_id", "gw_row"), F.lit(SAMPLE)) == 0)
    least = max(4, some.count() // COMMON)
    held = some.mapInArrow(run, "gw_h long").groupBy("gw_h").agg(F.count("*").alias("gw_docs")).where(F.col("gw_docs") >= least)
    rows = np.array([tuple(r) for r in held.collect()], np.int64).reshape(-1, 2)
    hashes = rows[:, 0].astype(np.int64).view(np.uint64) if len(rows) else np.zeros(0, np.uint64)
    order = np.argsort(hashes)
    return hashes[order], rows[order, 1]


def mark_documents(docs: DataFrame, common: tuple[np.ndarray, np.ndarray], words: int = WORDS, alike: tuple[int, int] = ALIKE) -> DataFrame:
    """(gw_id, gw_row, gw_node, gw_n, gw_fp, gw_few, gw_b0 ...): a row's set by its hash, its size, its SimHash, the rarest of its runs, its sketch.

    Two sets that are alike share one of these runs: of each, all but so few
    are listed that the others can't hold all that is shared.
    """
    hashes, ranks = common

    def few(own: np.ndarray) -> np.ndarray:
        take = len(own) - needed(len(own), alike) + 1
        if len(hashes):
            at = np.minimum(np.searchsorted(hashes, own), len(hashes) - 1)
            rank = np.where(hashes[at] == own, ranks[at], 0)
            own = own[np.lexsort((own, rank))]
        return own[:take].view(np.int64)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for batch in _slices(batches):
            sets = [runs_of(t, words) for t in batch.column("gw_text").to_pylist()]
            bits = np.array([sketch_of(s) for s in sets], np.int64).reshape(-1, LANES)
            nodes = np.array([xxh64_intdigest(s.tobytes(), SEED) for s in sets], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("gw_id"), batch.column("gw_row"), pa.array(nodes), pa.array([len(s) for s in sets], pa.int64()),
                    pa.array(np.array([print_of(s) for s in sets], np.uint64).view(np.int64)), pa.array([few(s) for s in sets], pa.list_(pa.int64())),
                    *[pa.array(bits[:, k]) for k in range(LANES)],
                ],
                names=["gw_id", "gw_row", "gw_node", "gw_n", "gw_fp", "gw_few", *SKETCH],
            )

    return _keyed(docs).mapInArrow(run, "gw_id long, gw_row long, gw_node long, gw_n long, gw_fp long, gw_few array<long>, " + ", ".join(f"{c} long" for c in SKETCH))


def whole_sets(docs: DataFrame, wanted: DataFrame, words: int = WORDS) -> DataFrame:
    """(gw_node, gw_runs): all runs of one row of each node; ``wanted`` has (gw_node, gw_id, gw_row)."""

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for part in _slices(batches):
            sets = [runs_of(t, words).view(np.int64) for t in part.column("gw_text").to_pylist()]
            yield pa.RecordBatch.from_arrays([part.column("gw_node"), pa.array(sets, pa.list_(pa.int64()))], names=["gw_node", "gw_runs"])

    wanted = wanted.selectExpr("gw_node", "~gw_row AS gw_wrow", "gw_id AS gw_wid")
    found = _keyed(docs).join(wanted, (F.expr("~gw_row") == F.col("gw_wrow")) & (F.col("gw_id") == F.col("gw_wid")))
    return found.dropDuplicates(["gw_node"]).select("gw_node", "gw_text").mapInArrow(run, "gw_node long, gw_runs array<long>")


def named_by(rows: DataFrame, pairs: DataFrame) -> DataFrame:
    """Of ``rows`` by gw_node those that ``pairs`` (gw_a, gw_b) name, so that only these are exchanged."""
    names = pairs.selectExpr("gw_a AS gw_w").union(pairs.selectExpr("gw_b")).distinct().selectExpr("~gw_w AS gw_w")
    return rows.join(names, F.expr("~gw_node") == F.col("gw_w"), "left_semi")


def alike_pairs(pairs: DataFrame, sets: DataFrame, alike: tuple[int, int] = ALIKE) -> DataFrame:
    """The (gw_a, gw_b) of ``pairs`` (kept) whose sets are alike, by their whole sets."""
    sets = named_by(sets, pairs)
    one = sets.selectExpr("~gw_node AS gw_one", "gw_runs AS gw_first")
    two = sets.selectExpr("~gw_node AS gw_two", "gw_runs AS gw_second")
    both = pairs.join(one, F.expr("~gw_a") == F.col("gw_one")).join(two, F.expr("~gw_b") == F.col("gw_two"))
    both = both.selectExpr("gw_a", "gw_b", "size(gw_first) + size(gw_second) AS gw_all", "size(array_intersect(gw_first, gw_second)) AS gw_both")
    return both.where(f"gw_both * {alike[1]} >= {alike[0]} * (gw_all - gw_both)").select("gw_a", "gw_b")


def grid_pairs(nodes: DataFrame, scratch: Scratch) -> DataFrame:
    """(gw_node, gw_n, gw_pnode, gw_pn): sets that the popcount grid proposes, by stars over equal fingerprints and over those within two bits."""
    firsts = scratch.keep(nodes.groupBy("gw_fp").agg(F.min(F.struct("gw_node", "gw_n")).alias("gw_p")), "firsts")
    links = scratch.keep(link_stars(firsts.select("gw_fp"), scratch), "links")
    own = firsts.selectExpr("~gw_fp AS gw_key", "gw_p.gw_node AS gw_pnode", "gw_p.gw_n AS gw_pn")
    equal = nodes.join(own, F.expr("~gw_fp") == F.col("gw_key")).select("gw_node", "gw_n", "gw_pnode", "gw_pn")
    one = links.join(own, F.expr("~gw_a") == F.col("gw_key")).selectExpr("gw_b", "gw_pnode AS gw_node", "gw_pn AS gw_n")
    two = one.join(own, F.expr("~gw_b") == F.col("gw_key")).select("gw_node", "gw_n", "gw_pnode", "gw_pn")
    return equal.union(two).where("gw_node <> gw_pnode")


def group_rows(docs: DataFrame, spark: SparkSession, words: int = WORDS, alike: tuple[int, int] = ALIKE) -> DataFrame:
    """(gw_id, gw_row, gw_group): rows in one group are linked by pairs of a Jaccard similarity of ``alike`` or more.

    Equal sets are one node. The SimHash grid proposes pairs of nodes; the
    exact rest comes from cells, a run and the nodes that list it. Cells of up
    to CELL members give their pairs, and how often a pair comes up bounds what
    it can share: those that can't be alike go, unless they also meet in a
    larger cell, which sees to them. Larger cells go by rounds: some members
    (one, then four times as many each round, up to PIVOTS) are compared with those that are not yet linked
    to them, and then leave the cell; cells whose members are all linked are
    done. So every pair that shares a cell ends up compared or linked, and a
    round makes rows in proportion to the cells, not to their squares. Their
    pairs are bounded first: by sketches of the whole sets, which go along with
    the cells, then by the runs that both sets list.
    """
    scratch = Scratch(spark)
    whole = scratch.keep(mark_documents(docs, common_runs(docs, words), words, alike), "marks")
    marks = scratch.keep(whole.select("gw_id", "gw_row", "gw_node"), "rows")
    listed = whole.groupBy("gw_node").agg(
        F.min(F.struct("gw_id", "gw_row")).alias("gw_p"), F.first("gw_n").alias("gw_n"), F.first("gw_fp").alias("gw_fp"), F.first("gw_few").alias("gw_few"),
        *[F.first(c).alias(c) for c in SKETCH],
    )
    listed = scratch.keep(listed, "listed")
    scratch.drop("marks")
    nodes = scratch.keep(listed.drop("gw_few"), "nodes")
    bits = nodes.selectExpr("~gw_node AS gw_bkey", *SKETCH)
    reach = listed.select("gw_node", "gw_n", F.explode("gw_few").alias("gw_h"))
    live = reach.groupBy("gw_h").agg(F.count("*").alias("gw_many")).where("gw_many > 1").selectExpr("~gw_h AS gw_live", "gw_many")
    cells = scratch.keep(reach.join(live, F.expr("~gw_h") == F.col("gw_live")).select("gw_h", "gw_node", "gw_n", "gw_many"), "all_cells")
    large = cells.where(F.col("gw_many") > CELL).join(bits, F.expr("~gw_node") == F.col("gw_bkey")).select("gw_h", "gw_node", "gw_n", *SKETCH)
    large = scratch.keep(large, "cells0")
    in_large = large.selectExpr("~gw_node AS gw_key").distinct()
    few = scratch.keep(listed.join(in_large, F.expr("~gw_node") == F.col("gw_key"), "left_semi").select("gw_node", "gw_few"), "few")
    scratch.drop("listed")

    def sized(a: str, b: str) -> str:
        return f"least({a}, {b}) * {alike[1]} >= greatest({a}, {b}) * {alike[0]}"

    pair = ("least(gw_node, gw_pnode) AS gw_a", "greatest(gw_node, gw_pnode) AS gw_b")
    own_sizes = ("if(gw_node < gw_pnode, gw_n, gw_pn) AS gw_na", "if(gw_node < gw_pnode, gw_pn, gw_n) AS gw_nb")
    grid = grid_pairs(nodes.select("gw_node", "gw_n", "gw_fp"), scratch).where(sized("gw_n", "gw_pn")).selectExpr(*pair, *own_sizes)
    small = cells.where(F.col("gw_many") <= CELL).groupBy("gw_h").agg(F.collect_list(F.struct("gw_node", "gw_n")).alias("gw_all"))
    close = f"filter(gw_all, y -> y.gw_node > x.gw_node AND {sized('x.gw_n', 'y.gw_n')})"
    inside = small.selectExpr(
        f"explode(flatten(transform(gw_all, x -> transform({close}, y -> struct(x.gw_node AS gw_a, y.gw_node AS gw_b, x.gw_n AS gw_na, y.gw_n AS gw_nb))))) AS gw_l"
    )
    # Of the larger set's runs that aren't listed all may be shared, of the listed ones those that were counted.
    need = lambda n, d: f"(({n}) + {d} - 1) div {d}"
    reached = f"gw_times + {need(f'greatest(gw_na, gw_nb) * {alike[0]}', alike[1])} - 1 >= {need(f'(gw_na + gw_nb) * {alike[0]}', alike[0] + alike[1])}"

    def may_be_alike(pairs: DataFrame) -> DataFrame:
        """Of kept (gw_a, gw_b, gw_na, gw_nb) those whose listed runs allow it: a fifth of what whole sets would take."""
        own = named_by(few, pairs)
        one, two = own.selectExpr("~gw_node AS gw_one", "gw_few AS gw_first"), own.selectExpr("~gw_node AS gw_two", "gw_few AS gw_second")
        both = pairs.join(one, F.expr("~gw_a") == F.col("gw_one")).join(two, F.expr("~gw_b") == F.col("gw_two"))
        return both.withColumn("gw_times", F.size(F.array_intersect("gw_first", "gw_second"))).where(reached).select("gw_a", "gw_b")

    counted = inside.groupBy("gw_l.gw_a", "gw_l.gw_b", "gw_l.gw_na", "gw_l.gw_nb").agg(F.count("*").alias("gw_times")).where(reached)
    proposed = grid.union(counted.select("gw_a", "gw_b", "gw_na", "gw_nb")).distinct()
    one, two = (nodes.selectExpr(f"~gw_node AS gw_{x}", *[f"{c} AS {c}{x}" for c in SKETCH]) for x in ("one", "two"))
    proposed = proposed.join(one, F.expr("~gw_a") == F.col("gw_one")).join(two, F.expr("~gw_b") == F.col("gw_two"))
    pairs = scratch.keep(proposed.where(sketches_allow("{}one", "{}two", "gw_na", "gw_nb", alike)).select("gw_a", "gw_b"), "pairs")
    scratch.drop("all_cells")
    # Whole sets of every node that any pair can name.
    named = pairs.selectExpr("gw_a AS gw_w").union(pairs.selectExpr("gw_b")).union(large.selectExpr("gw_node")).distinct().selectExpr("~gw_w AS gw_w")
    wanted = nodes.join(named, F.expr("~gw_node") == F.col("gw_w"), "left_semi")
    sets = scratch.keep(whole_sets(docs, wanted.select("gw_node", "gw_p.gw_id", "gw_p.gw_row"), words), "sets")
    roots = components(alike_pairs(pairs, sets, alike), scratch, "cc")
    at = 0
    while True:
        to = roots.selectExpr("~gw_node AS gw_key", "gw_root")
        own = large.join(to, F.expr("~gw_node") == F.col("gw_key"), "left").select(*large.columns, F.coalesce("gw_root", "gw_node").alias("gw_root"))
        open_ = own.groupBy("gw_h").agg(F.min("gw_root").alias("gw_low"), F.max("gw_root").alias("gw_high")).where("gw_low <> gw_high")
        own = scratch.keep(own.join(open_.selectExpr("~gw_h AS gw_open"), F.expr("~gw_h") == F.col("gw_open"), "left_semi"), f"own{at}")
        scratch.drop(f"cells{at}")
        if own.isEmpty():
            break
        bucket = F.pmod(F.xxhash64("gw_node"), F.lit(min(4**at, PIVOTS)))
        pivots = own.groupBy("gw_h", bucket.alias("gw_bucket")).agg(F.min(F.struct("gw_node", "gw_root", "gw_n", *SKETCH)).alias("gw_p"))
        lanes = [f"gw_p.{c} AS {c}p" for c in SKETCH]
        pivots = scratch.keep(pivots.selectExpr("~gw_h AS gw_ph", "gw_p.gw_node AS gw_pnode", "gw_p.gw_root AS gw_proot", "gw_p.gw_n AS gw_pn", *lanes), f"pivots{at}")
        more = own.join(pivots, F.expr("~gw_h") == F.col("gw_ph")).where(f"gw_root <> gw_proot AND {sized('gw_n', 'gw_pn')}")
        more = more.where(sketches_allow("{}", "{}p", "gw_n", "gw_pn", alike))
        more = scratch.keep(more.selectExpr(*pair, *own_sizes).distinct(), f"more{at}")
        close = scratch.keep(may_be_alike(more), f"pairs{at}")
        edges = scratch.keep(alike_pairs(close, sets, alike), f"edges{at}")
        if not edges.isEmpty():
            roots = components(edges.union(roots.selectExpr("gw_root", "gw_node")), scratch, f"cc{at}_")
        gone = (F.expr("~gw_h") == F.col("gw_ph")) & (F.col("gw_node") == F.col("gw_pnode"))
        large = scratch.keep(own.join(pivots, gone, "left_anti").select("gw_h", "gw_node", "gw_n", *SKETCH), f"cells{at + 1}")
        for name in ("own", "pivots", "more", "pairs", "edges"):
            scratch.drop(f"{name}{at}")
        at += 1
    scratch.drop("sets")
    scratch.drop("few")
    to = roots.selectExpr("~gw_node AS gw_key", "gw_root")
    out = marks.select("gw_id", "gw_row", "gw_node").join(to, F.expr("~gw_node") == F.col("gw_key"), "left")
    return out.select("gw_id", "gw_row", F.coalesce("gw_root", "gw_node").alias("gw_group"))


def drop_near_copies(docs: DataFrame, spark: SparkSession, words: int = WORDS, alike: tuple[int, int] = ALIKE) -> DataFrame:
    """``docs`` with one row of each group of near copies: the smallest doc_id, then the smallest hash of the row.

    Null and empty texts are one set, so one of them stays. Rows under one id
    (or without one) are grouped by their texts, so unrelated ones all stay.
    An empty table stays empty; all columns are handed on.
    """
    return keep_first(docs, group_rows(docs, spark, words, alike))
