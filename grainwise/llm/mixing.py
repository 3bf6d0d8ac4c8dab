"""Mix sources to target shares of the words, by entropy balancing."""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WHITE, Scratch, id_of, number_repeats, text_of

#: No document counts more often than this; no target is above as many times its source's size.
MOST_COPIES = 3
WEIGHTS = (5, 2, 1)
#: Bands of sizes (powers of two), and bins of the rounding order in each.
BANDS, BINS = 48, 1024
#: Step between equal rows: any number of them lies evenly in (0, 1).
GOLDEN = 0.6180339887498949


def words_in(text: Column) -> Column:
    inner = F.btrim(text, F.lit(WHITE))
    return F.when(inner == "", 0).otherwise(F.size(F.split(inner, r"[\x20\x09-\x0D]+"))).cast("long")


def target_sizes(sizes: list[int], weights: list[float], most: float = MOST_COPIES) -> list[float]:
    """Shares of the total by weight; what is above ``most`` times a size is shared out among the others, again and again."""
    total, targets = float(sum(sizes)), [0.0] * len(sizes)
    free, left = set(range(len(sizes))), total
    while free and left > 0:
        per = left / sum(weights[i] for i in free)
        full = [i for i in sorted(free) if weights[i] * per > most * sizes[i]]
        if not full:
            for i in free:
                targets[i] = weights[i] * per
            break
        for i in full:
            targets[i] = float(most * sizes[i])
            free.discard(i)
            left -= targets[i]
    return targets


@dataclass
class Tilt:
    """One source's state on the way to its multiplier."""

    size: int
    docs: int
    target: float
    low: float = -math.inf
    high: float = math.inf
    at: float = 0.0
    done: bool = False

    @property
    def scale(self) -> float:
        return self.size / self.docs if self.size else 1.0

    def step(self, words: float, slope: float) -> None:
        """A Newton step of the dual, kept inside the interval known to hold the root."""
        gap = words - self.target
        if abs(gap) <= 1e-10 * max(self.target, 1):
            self.done = True
            return
        if gap > 0:
            self.high = self.at
        else:
            self.low = self.at
        to = self.at - gap / slope if slope > 0 else math.nan
        if not self.low < to < self.high or math.isnan(to):
            if math.isinf(self.low):
                to = min(2 * self.at, self.at - 1)
            elif math.isinf(self.high):
                to = max(2 * self.at, self.at + 1)
            else:
                to = (self.low + self.high) / 2
        self.done = abs(to - self.at) <= 1e-13 * max(1.0, abs(to))
        self.at = to


def rate_of(size: Column, tilt: Column, scale: Column) -> Column:
    """Copies a document should have on average: exponential in its size, bounded."""
    power = F.least(tilt * size / scale, F.lit(math.log(MOST_COPIES)))
    return F.when(power >= math.log(MOST_COPIES), F.lit(float(MOST_COPIES))).otherwise(F.exp(power))


@dataclass
class Mix:
    """Per source: gw_name, gw_no, gw_size, gw_target, gw_tilt, gw_scale, gw_cuts; as many rows as there are sources."""

    plan: DataFrame
    rounds: int


def _rounding(df: DataFrame) -> DataFrame:
    """gw_base copies for certain, and the bin in which one more is due: small bins first."""
    rate = rate_of(F.col("gw_words"), F.col("gw_tilt"), F.col("gw_scale"))
    df = df.withColumn("gw_rate", rate).withColumn("gw_base", F.floor("gw_rate").cast("long"))
    part = F.col("gw_rate") - F.col("gw_base")
    late = F.col("gw_u") / (F.col("gw_u") + part)  # one half where the part is just reached
    order = F.when(part > 1e-12, F.floor(late * (BINS - 1))).otherwise(F.lit(BINS - 1))
    band = F.when(F.col("gw_words") > 0, F.floor(F.log2(F.col("gw_words").cast("double") + 0.5))).otherwise(F.lit(0))
    return df.withColumns({"gw_bin": order.cast("int"), "gw_band": band.cast("int")})


def _cuts(of_source: pd.DataFrame) -> pd.DataFrame:
    """From the band of the longest documents down: the cut that brings the words nearest to what is due so far."""
    owed, cuts = 0.0, [0] * BANDS
    for band, rows in sorted(of_source.groupby("gw_band"), reverse=True, key=lambda x: x[0]):
        mass = np.zeros(BINS)
        mass[rows["gw_bin"]] = rows["gw_mass"]
        steps = np.concatenate([[0.0], np.cumsum(mass[: BINS - 1])])
        owed += rows["gw_due"].sum() / (1 << 20) - rows["gw_sure"].sum()
        cut = int(np.argmin(np.abs(steps - owed)))
        owed -= steps[cut]
        cuts[band] = cut
    return pd.DataFrame({"gw_cno": [of_source["gw_no"].iloc[0]], "gw_cuts": [cuts]})


def balance(sizes: DataFrame, spark: SparkSession, scratch: Scratch, weights: tuple[float, ...] = WEIGHTS, rounds: int = 80) -> Mix:
    """Multipliers and rounding cuts for ``sizes`` (gw_source, gw_words, gw_u).

    Of all rates, those with the sources' token sums that are nearest in
    relative entropy to one copy each, and at most MOST_COPIES, are
    exp(multiplier * size), cut at that bound. The convex dual falls apart by
    source; each Newton round is one distributed aggregate over the spectrum
    (source, size, documents), and a number of rows per source comes back. So
    the driver holds what there is per source, and nothing per document.
    """
    spectrum = sizes.groupBy("gw_source", "gw_words").agg(F.count("*").alias("gw_docs"))
    spectrum = scratch.keep(spectrum, "spectrum")
    totals = spectrum.groupBy("gw_source").agg(F.sum(F.col("gw_words") * F.col("gw_docs")), F.sum("gw_docs")).collect()
    totals = sorted(totals, key=lambda r: (r[0] is None, r[0] or ""))
    targets = target_sizes([r[1] for r in totals], [weights[i % len(weights)] for i in range(len(totals))])
    tilts = []
    for row, target in zip(totals, targets, strict=True):
        t = Tilt(row[1], row[2], target)
        t.done = not t.size
        if target >= MOST_COPIES * t.size * (1 - 1e-12):
            t.at, t.done = 1e9, True  # every document is at its bound
        elif t.size and target > 0:
            t.at = math.log(target / t.size)
        tilts.append(t)

    def known(pending_only: bool) -> DataFrame:
        rows = [(r[0], i, float(t.at), float(t.scale)) for i, (r, t) in enumerate(zip(totals, tilts, strict=True)) if not (pending_only and t.done)]
        return spark.createDataFrame(rows, "gw_name string, gw_no int, gw_tilt double, gw_scale double")

    used = 0
    while used < rounds and not all(t.done for t in tilts):
        used += 1
        joined = spectrum.join(F.broadcast(known(True)), F.col("gw_source").eqNullSafe(F.col("gw_name")))
        rate = rate_of(F.col("gw_words"), F.col("gw_tilt"), F.col("gw_scale"))
        words = F.col("gw_docs") * F.col("gw_words") * rate
        slope = F.when(rate < MOST_COPIES, words * F.col("gw_words") / F.col("gw_scale")).otherwise(0.0)
        for row in joined.groupBy("gw_no").agg(F.sum(words), F.sum(slope)).collect():
            tilts[row[0]].step(row[1], row[2])
    for t in tilts:
        t.at = float(f"{t.at:.11g}")  # the same whatever the order of sums was
    plan = known(False)
    facts = [(i, int(r[1]), float(x)) for i, (r, x) in enumerate(zip(totals, targets, strict=True))]
    plan = plan.join(F.broadcast(spark.createDataFrame(facts, "gw_fno int, gw_size long, gw_target double")), F.col("gw_no") == F.col("gw_fno"))
    placed = _rounding(sizes.join(F.broadcast(plan), F.col("gw_source").eqNullSafe(F.col("gw_name"))))
    mass = placed.groupBy("gw_no", "gw_band", "gw_bin").agg(
        F.sum("gw_words").alias("gw_mass"),
        F.sum(F.col("gw_base") * F.col("gw_words")).alias("gw_sure"),
        F.sum(F.round(F.col("gw_rate") * F.col("gw_words") * float(1 << 20)).cast("long")).alias("gw_due"),
    )
    # At most BANDS x BINS rows a source.
    cuts = mass.groupBy("gw_no").applyInPandas(_cuts, "gw_cno int, gw_cuts array<int>")
    plan = plan.join(cuts, F.col("gw_no") == F.col("gw_cno"), "left").select(
        "gw_name", "gw_no", "gw_size", "gw_target", "gw_tilt", "gw_scale", "gw_cuts"
    )
    return Mix(scratch.keep(plan, "plan"), used)


def _with_copies(df: DataFrame, mix: Mix) -> DataFrame:
    joined = _rounding(df.join(F.broadcast(mix.plan), F.col("gw_source").eqNullSafe(F.col("gw_name"))))
    more = F.coalesce(F.col("gw_bin") < F.get("gw_cuts", F.col("gw_band")), F.lit(False))
    return joined.withColumn("gw_copies", F.col("gw_base") + F.when(more, 1).otherwise(0))


def _columns(docs: DataFrame, seed: int) -> DataFrame:
    text = text_of(docs)
    return docs.withColumns({"gw_source": F.col("source").cast("string"), "gw_words": words_in(text), "gw_key": F.xxhash64(F.lit(seed), id_of(docs), text)})


def _spread(keyed: DataFrame, scratch: Scratch) -> DataFrame:
    """gw_u in (0, 1), from the hash of id and text; equal rows are spread evenly from there on."""
    numbered = number_repeats(keyed, "gw_key", scratch)
    first = (F.shiftrightunsigned("gw_key", 11).cast("double") + 0.5) / float(1 << 53)
    return numbered.withColumn("gw_u", F.when(F.col("gw_nth") == 0, first).otherwise(F.pmod(first + F.col("gw_nth") * GOLDEN, F.lit(1.0))))


def mix_report(docs: DataFrame, spark: SparkSession, seed: int = 11) -> DataFrame:
    """(doc_id, size, source_size, target, taken, copies), one row a row.

    A null source is one source, the last; a null text has no words and no
    copies cost anything; rows that repeat are rounded apart from each other,
    so their source's words come near its target too. An empty table gives no
    rows; other columns are not read.
    """
    scratch = Scratch(spark)
    sizes = _columns(docs, seed).select(F.col("doc_id").cast("long").alias("doc_id"), "gw_source", "gw_words", "gw_key")
    sizes = scratch.keep(_spread(sizes, scratch), "sizes")
    out = _with_copies(sizes, balance(sizes, spark, scratch))
    return out.select(
        "doc_id",
        F.col("gw_words").alias("size"),
        F.col("gw_size").alias("source_size"),
        F.col("gw_target").alias("target"),
        (F.col("gw_copies") * F.col("gw_words")).alias("taken"),
        F.col("gw_copies").alias("copies"),
    )


def mix_documents(docs: DataFrame, spark: SparkSession, seed: int = 11) -> DataFrame:
    """``docs``, each row as often as the mix takes it. Texts are read, never shuffled, but for rows that repeat.

    Nulls and repeats as in ``mix_report``; all columns are handed on.
    """
    scratch = Scratch(spark)
    keyed = _spread(_columns(docs, seed), scratch)
    sizes = scratch.keep(keyed.select("gw_source", "gw_words", "gw_u"), "sizes")
    out = _with_copies(keyed, balance(sizes, spark, scratch)).where("gw_copies > 0")
    return out.withColumn("gw_copy", F.explode(F.sequence(F.lit(1).cast("long"), F.col("gw_copies")))).select(*docs.columns)
