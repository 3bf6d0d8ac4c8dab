"""Remove word windows that an earlier document already holds, found by difference-cover anchors."""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from .common import Scratch, id_of, number_repeats, text_of

#: A perfect difference set. Every distance modulo 31 is a difference of two members.
PERIOD, COVER = 31, (1, 5, 11, 24, 25, 27)
WINDOW = 50
#: Parts in which the windows are compared.
SLICES = 4
_WORDS = re.compile(rb"[^\x20\x09-\x0D]+")
#: Odd multipliers of the two rolling hashes.
_BASES = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)
_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _table(base: int, n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of ``base`` and of its inverse, modulo 2^64."""
    known = _powers.get(base)
    if known is None or len(known[0]) < n:
        size = max(4096, 2 * n)
        grow = lambda b: np.concatenate([np.ones(1, np.uint64), np.cumprod(np.full(size - 1, b, np.uint64))])
        known = _powers[base] = grow(base), grow(pow(base, -1, 1 << 64))
    return known


def word_hashes(words: list[bytes]) -> np.ndarray:
    return np.fromiter(map(xxh64_intdigest, words), np.uint64, len(words))


def window_hashes(x: np.ndarray, starts: np.ndarray, width: int, lane: int = 0) -> np.ndarray:
    """A rolling hash of ``width`` word hashes from each start; lanes are independent."""
    if lane:
        x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
        x ^= x >> np.uint64(32)
    up, down = _table(_BASES[lane], len(x) + 1)
    sums = np.zeros(len(x) + 1, np.uint64)
    np.cumsum(x * up[: len(x)], out=sums[1:])
    h = (sums[starts + width] - sums[starts]) * down[starts]
    h = (h ^ (h >> np.uint64(31))) * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(30))


def anchor_positions(n_words: int, window: int) -> np.ndarray:
    """Cover positions from which an anchor of window - PERIOD + 1 words fits."""
    last = n_words - (window - PERIOD + 1)
    if n_words < window:
        return np.zeros(0, np.int64)
    grid = (np.arange(0, last + 1, PERIOD)[:, None] + np.array(COVER)).ravel()
    return grid[grid <= last]


def _anchors(docs: DataFrame, window: int) -> DataFrame:
    """(gw_id, gw_anchors array<long>) in the order of their positions."""

    def run(batches: Iterator) -> Iterator:
        for batch in batches:
            ids, found = [], []
            for key, text in zip(batch.column("gw_id").to_pylist(), batch.column("gw_text").to_pylist(), strict=True):
                words = _WORDS.findall(text.encode("utf-8"))
                at = anchor_positions(len(words), window)
                if len(at):
                    ids.append(key)
                    found.append(window_hashes(word_hashes(words), at, window - PERIOD + 1).view(np.int64))
            sizes = np.cumsum([0, *map(len, found)])
            flat = np.concatenate(found) if found else np.zeros(0, np.int64)
            lists = pa.ListArray.from_arrays(pa.array(sizes, pa.int32()), pa.array(flat, pa.int64()))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), lists], names=["gw_id", "gw_anchors"])

    return docs.select("gw_id", "gw_text").mapInArrow(run, "gw_id long, gw_anchors array<long>")


def _windows(docs: DataFrame, window: int) -> DataFrame:
    """(gw_h1, gw_h2, gw_id, gw_mark, gw_start): the windows around shared anchors, hashed to 64 + 32 bits."""
    kinds = pa.schema(
        [("gw_h1", pa.int64()), ("gw_h2", pa.int32()), ("gw_id", pa.int64()), ("gw_mark", pa.int32()), ("gw_start", pa.int32())]
    )

    def run(batches: Iterator) -> Iterator:
        for batch in batches:
            columns = [batch.column(n).to_pylist() for n in ("gw_id", "gw_mark", "gw_text", "gw_found")]
            for key, mark, text, found in zip(*columns, strict=True):
                words = _WORDS.findall(text.encode("utf-8"))
                at = anchor_positions(len(words), window)
                found = np.array([i for i in found if i < len(at)], np.int64)
                if not len(found):
                    continue
                # Starts whose window holds a shared anchor: mark intervals by their ends, then sum up.
                edge = np.zeros(len(words) + 2, np.int32)
                np.add.at(edge, np.maximum(at[found] - PERIOD + 1, 0), 1)
                np.add.at(edge, at[found] + 1, -1)
                starts = np.flatnonzero(np.cumsum(edge)[: len(words) - window + 1] > 0)
                x, n = word_hashes(words), len(starts)
                if n:
                    one = window_hashes(x, starts, window).view(np.int64)
                    two = (window_hashes(x, starts, window, 1) >> np.uint64(32)).astype(np.uint32).view(np.int32)
                    rest = [np.full(n, key, np.int64), np.full(n, mark, np.int32), starts.astype(np.int32)]
                    yield pa.RecordBatch.from_arrays([pa.array(a) for a in (one, two, *rest)], schema=kinds)

    return docs.mapInArrow(run, "gw_h1 long, gw_h2 int, gw_id long, gw_mark int, gw_start int")


def marked_rows(docs: DataFrame, scratch: Scratch) -> DataFrame:
    """(doc_id, gw_id, gw_text, gw_mark): the mark, almost always 0, numbers rows that share an id."""
    keyed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), id_of(docs).alias("gw_id"), text_of(docs).alias("gw_text"))
    return number_repeats(keyed, "gw_id", scratch, "ids").withColumnRenamed("gw_nth", "gw_mark")


def repeated_starts(keyed: DataFrame, scratch: Scratch, window: int = WINDOW) -> DataFrame:
    """(gw_id, gw_mark, gw_starts): where windows of ``marked_rows`` start that also start in a smaller doc_id.

    Two equal windows at i and j have an offset below PERIOD at which both are
    at cover positions, so they share an anchor there. Anchors (a fifth of the
    positions) are counted over the corpus; only around those of two documents
    or more whole windows are hashed, in 96 bits, and the smallest document of
    each hash found. Nothing pairs up documents.
    """
    if window < PERIOD:
        raise ValueError("a window must be as long as the cover's period")
    anchors = scratch.keep(_anchors(keyed, window), "anchors")
    once = anchors.select(F.explode(F.array_distinct("gw_anchors")).alias("gw_shared"))
    shared = scratch.keep(once.groupBy("gw_shared").count().where("count > 1").select("gw_shared"), "shared")
    spots = anchors.select("gw_id", F.posexplode("gw_anchors").alias("gw_at", "gw_h"))
    found = spots.join(shared, F.col("gw_h") == F.col("gw_shared"), "left_semi")
    found = scratch.keep(found.groupBy("gw_id").agg(F.collect_set("gw_at").alias("gw_found")), "found")
    scratch.drop("anchors")
    near = keyed.join(found.withColumnRenamed("gw_id", "gw_fid"), F.col("gw_id") == F.col("gw_fid"))
    windows = scratch.keep(_windows(near.select("gw_id", "gw_mark", "gw_text", "gw_found"), window), "windows")
    # Slice by slice of the hashes, so that the shuffle files of one are gone before the next.
    parts = []
    for k in range(SLICES):
        own = windows.where(F.pmod("gw_h1", F.lit(SLICES)) == k)
        first = own.groupBy("gw_h1", "gw_h2").agg(F.min("gw_id").alias("gw_first"), F.max("gw_id").alias("gw_last"))
        first = first.where("gw_first < gw_last").select(F.col("gw_h1").alias("gw_f1"), F.col("gw_h2").alias("gw_f2"), "gw_first")
        # Joined on one lane, so that both sides are exchanged and a common window can be split over tasks.
        late = own.join(first, (F.col("gw_h1") == F.col("gw_f1")) & (F.expr("gw_h2 ^ gw_f2") == 0)).where("gw_id > gw_first")
        late = late.groupBy("gw_id", "gw_mark").agg(F.collect_set("gw_start").alias("gw_some"))
        parts.append(scratch.keep(late, f"starts{k}"))
    every = reduce(DataFrame.unionByName, parts)
    out = scratch.keep(every.groupBy("gw_id", "gw_mark").agg(F.flatten(F.collect_list("gw_some")).alias("gw_starts")), "starts")
    scratch.drop("windows")
    return out


def _covered(n: int, starts: list[int] | None, window: int) -> np.ndarray:
    edge = np.zeros(n + 1, np.int32)
    at = np.array(starts or [], np.int64)
    np.add.at(edge, at, 1)
    np.add.at(edge, at + window, -1)
    return np.cumsum(edge[:n]) > 0


def remove_repeats(docs: DataFrame, spark: SparkSession, window: int = WINDOW) -> DataFrame:
    """(doc_id, n_words, n_removed, kept): the words that are left, joined by one space.

    A word goes if a window of ``window`` words that covers it also starts in a
    document with a smaller id; judged on the input. Null texts have no words;
    rows with equal ids don't remove each other's words; a null id counts as
    the largest. An empty table gives no rows; other columns are not read.
    """
    return _with_starts(docs, spark, window).mapInArrow(_cutter(window, False), "doc_id long, n_words long, n_removed long, kept string")


def substring_report(docs: DataFrame, spark: SparkSession, window: int = WINDOW) -> DataFrame:
    """As ``remove_repeats``, with the SHA-256 of the words that are left instead of them."""
    return _with_starts(docs, spark, window).mapInArrow(
        _cutter(window, True), "doc_id long, n_words long, n_removed long, kept_sha256 string"
    )


def _with_starts(docs: DataFrame, spark: SparkSession, window: int) -> DataFrame:
    scratch = Scratch(spark)
    keyed = marked_rows(docs, scratch)
    starts = repeated_starts(keyed, scratch, window).select(F.col("gw_id").alias("gw_sid"), F.col("gw_mark").alias("gw_smark"), "gw_starts")
    joined = keyed.join(starts, (F.col("gw_id") == F.col("gw_sid")) & (F.col("gw_mark") == F.col("gw_smark")), "left")
    return joined.select("doc_id", "gw_text", "gw_starts")


def _cutter(window: int, digest: bool):
    def run(batches: Iterator) -> Iterator:
        for batch in batches:
            total, gone, kept = [], [], []
            for text, starts in zip(batch.column("gw_text").to_pylist(), batch.column("gw_starts").to_pylist(), strict=True):
                words = _WORDS.findall(text.encode("utf-8"))
                total.append(len(words))
                if starts:
                    out = _covered(len(words), starts, window)
                    words = [w for w, cut in zip(words, out.tolist(), strict=True) if not cut]
                gone.append(total[-1] - len(words))
                rest = b" ".join(words)
                kept.append(hashlib.sha256(rest).hexdigest() if digest else rest.decode("utf-8"))
            arrays = [batch.column("doc_id"), pa.array(total, pa.int64()), pa.array(gone, pa.int64()), pa.array(kept, pa.string())]
            yield pa.RecordBatch.from_arrays(arrays, names=["doc_id", "n_words", "n_removed", "kept_sha256" if digest else "kept"])

    return run
