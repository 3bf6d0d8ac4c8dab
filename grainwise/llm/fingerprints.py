"""Homomorphic fingerprints: sums of hashed paragraph vectors, modulo powers of two.

A text is the multiset of its paragraphs: lines with the breaks behind them,
cut where they are longer. Cuts depend on content, behind a word whose last
letter is one of CUTS (from LEAST words on), or after MOST words where none comes, so that a change
moves no cut but those next to it. Paragraphs keep their white space, so all of
a text is in one of them. Each paragraph hashes to a vector of 128 lanes of one
bit and two lanes of 32 bits; a text's vector is the sum. So the order of
paragraphs doesn't matter, and one more or one less is an addition or a
subtraction. Equal multisets have equal vectors; the one-bit lanes also tell
how alike two multisets are, as their signed forms are random projections.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import id_of, text_of

#: Words of a paragraph at least (where its line has them) and at most; last letters behind which a line is cut.
LEAST, MOST, CUTS = 2, 8, r"dnry\p{P}\p{N}"
LANES = 128
#: Ids that share a bucket, as a power of two; and how many buckets there may be, which bounds what is broadcast.
LEAST_SHIFT, MOST_BUCKETS = 7, 131072


def paragraphs(text: Column) -> Column:
    """array<string> that joined give the text; white space at its very start is one of them, an empty text has none."""
    word, gap, rest = r"[^\x20\x09-\x0D]", r"[\x20\x09\x0B\x0C\x0D]+", r"(?:[\x20\x09-\x0D]++|\z)"
    inner = rf"(?:{word}++{gap}+(?={word}))"
    cut = rf"{inner}{{{LEAST - 1},{MOST - 1}}}?{word}*[{CUTS}]{rest}"
    return F.regexp_extract_all(text, F.lit(rf"\A[\x20\x09-\x0D]++|{cut}|{inner}{{0,{MOST - 1}}}+{word}++{rest}"), F.lit(0))


def lane_sums(paragraph: Column) -> list[Column]:
    """Aggregates over exploded paragraphs (null: none): their number, 64 sums of two lanes each, two wide sums."""
    there = paragraph.isNotNull()
    one, two = F.xxhash64(paragraph), F.xxhash64(F.lit("wide"), paragraph)
    counted = lambda c: F.sum(F.when(there, c).otherwise(F.lit(0).cast("long")))
    pair = F.lit(4294967297).cast("long")  # bits 0 and 32
    out = [counted(F.lit(1).cast("long")).alias("gw_n")]
    out += [counted(F.shiftrightunsigned(h, k).bitwiseAND(pair)).alias(f"gw_{name}{k}") for name, h in (("s", one), ("t", two)) for k in range(32)]
    low = F.lit(4294967295).cast("long")
    return [*out, counted(two.bitwiseAND(low)).alias("gw_w0"), counted(F.shiftrightunsigned(two, 32)).alias("gw_w1")]


def vector() -> Column:
    """array<long>: number of paragraphs, the 128 lanes, the two wide lanes; each modulo its power of two."""
    low = F.lit(4294967295).cast("long")
    names = [f"gw_{name}{k}" for name in "st" for k in range(32)]
    first = [F.col(x).bitwiseAND(low) for x in names]
    second = [F.shiftrightunsigned(F.col(x), 32) for x in names]
    return F.array("gw_n", *first, *second, F.col("gw_w0").bitwiseAND(low), F.col("gw_w1").bitwiseAND(low))


def combine(a: Column, b: Column, sign: int = 1) -> Column:
    """The vector after inserting (or, with sign -1, deleting) the paragraphs of ``b``."""
    low = F.lit(4294967295).cast("long")
    return F.zip_with(a.cast("array<long>"), b.cast("array<long>"), lambda x, y: (x + sign * y).bitwiseAND(low))


def as_text(v: Column) -> Column:
    """Lanes as hex: 4 digits for each of the 128 (modulo 2^16), 8 for the number and the wide ones."""
    narrow = F.transform(F.slice(v, 2, LANES), lambda x: F.lpad(F.lower(F.hex(x.bitwiseAND(F.lit(65535).cast("long")))), 4, "0"))
    wide = F.transform(
        F.array(F.get(v, F.lit(0)), F.get(v, F.lit(LANES + 1)), F.get(v, F.lit(LANES + 2))),
        lambda x: F.lpad(F.lower(F.hex(x)), 8, "0"),
    )
    return F.concat(F.array_join(narrow, ""), F.array_join(wide, ""))


def likeness(a: Column, b: Column) -> Column:
    """Shared against mean paragraphs, 0 to 1, from the signed lanes: 1 for equal vectors, near 0 for strangers."""
    signed = lambda v: F.transform(F.slice(v, 2, LANES), lambda x: 2 * x - F.get(v, F.lit(0)))
    total = lambda xs: F.aggregate(xs, F.lit(0).cast("double"), lambda s, x: s + x.cast("double"))
    square = lambda xs: total(F.transform(xs, lambda x: x.cast("double") * x))
    both = total(F.zip_with(signed(a), signed(b), lambda x, y: x.cast("double") * y))
    mean = (square(signed(a)) + square(signed(b))) / 2
    return F.when(a == b, 1.0).when(mean == 0, 0.0).otherwise(F.greatest(F.lit(0.0), F.least(F.lit(1.0), both / mean)))


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, gw_vector) for whole texts; one row a row of ``docs``, rows with equal ids included."""
    keyed = docs.select("doc_id", F.monotonically_increasing_id().alias("gw_row"), text_of(docs).alias("gw_text"))
    pieces = keyed.select("doc_id", "gw_row", F.explode_outer(paragraphs(F.col("gw_text"))).alias("gw_p"))
    return pieces.groupBy("doc_id", "gw_row").agg(*lane_sums(F.col("gw_p"))).select("doc_id", vector().alias("gw_vector"))


def with_next(docs: DataFrame) -> DataFrame:
    """(doc_id, gw_bucket, gw_seq, gw_guest, gw_text, gw_next): each text with the next one's, ascending id, the last with the first's.

    Guests are the copies of rows that stand behind a bucket's last one. Rows are dealt by buckets of neighbouring ids. The width of a bucket
    follows from how many buckets are not empty; their smallest ids, at most
    MOST_BUCKETS rows, are broadcast, so that each bucket also gets a copy of
    the row that comes behind it. Null ids come last; equal ids by text.
    """
    rows = docs.select("doc_id", id_of(docs).alias("gw_id"), text_of(docs).alias("gw_text"))
    shifts = range(LEAST_SHIFT, 64, 4)
    ids = rows.select("gw_id")
    seen = ids.agg(*[F.approx_count_distinct(F.shiftright("gw_id", s), 0.02).alias(f"s{s}") for s in shifts]).first()
    shift = next(s for s in shifts if seen[f"s{s}"] <= MOST_BUCKETS * 0.9)
    rows = rows.withColumn("gw_bucket", F.shiftright("gw_id", shift))
    heads = rows.groupBy("gw_bucket").agg(F.min("gw_id").alias("gw_head"))
    order = Window.orderBy("gw_head")
    before = F.coalesce(F.lag("gw_bucket").over(order), F.last("gw_bucket").over(order.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)))
    heads = heads.select("gw_head", before.alias("gw_to"))
    guests = rows.join(F.broadcast(heads), F.col("gw_id") == F.col("gw_head")).select(
        "doc_id", "gw_id", "gw_text", F.col("gw_to").alias("gw_bucket"), F.lit(True).alias("gw_guest")
    )
    every = rows.select("doc_id", "gw_id", "gw_text", "gw_bucket", F.lit(False).alias("gw_guest")).unionByName(guests)
    inside = Window.partitionBy("gw_bucket").orderBy("gw_guest", "gw_id", "gw_text")
    return every.withColumns({"gw_next": F.lead("gw_text").over(inside), "gw_seq": F.row_number().over(inside)}).drop("gw_id")


def fingerprint_report(docs: DataFrame) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next), one row a row.

    Null texts are empty; null ids come last, rows of one id follow each other
    by text; an empty table gives no rows; other columns are not read. What is
    near the next document is told by its finished vector, a bucket's last row
    having a guest behind it, so each text is taken apart once, and its edit.
    """
    pairs = with_next(docs)
    n = F.length("gw_text")
    tail = F.floor(n / 4).cast("int")
    edited = F.when(~F.col("gw_guest"), F.concat(F.left("gw_text", n - tail), F.left("gw_next", tail)))
    pairs = pairs.withColumns({"n_chars": n.cast("long"), "gw_edited": edited}).withColumn("edited_sha256", F.sha2("gw_edited", 256))
    key = ["gw_bucket", "gw_seq", "gw_guest", "doc_id", "n_chars", "edited_sha256"]
    two = pairs.select(*key, F.posexplode(F.array("gw_text", "gw_edited")).alias("gw_which", "gw_t"))
    pieces = two.select(*key, "gw_which", F.explode_outer(paragraphs(F.col("gw_t"))).alias("gw_p"))
    # Buckets stay where they are: neither aggregate nor the window needs another exchange.
    summed = pieces.groupBy(*key, "gw_which").agg(*lane_sums(F.col("gw_p"))).select(*key, "gw_which", vector().alias("gw_v"))
    of = lambda k: F.first(F.when(F.col("gw_which") == k, F.col("gw_v")), ignorenulls=True)
    wide = summed.groupBy(*key).agg(of(0).alias("gw_own"), of(1).alias("gw_edit"))
    wide = wide.withColumn("gw_nxt", F.lead("gw_own").over(Window.partitionBy("gw_bucket").orderBy("gw_seq"))).where(~F.col("gw_guest"))
    own, edit, nxt = F.col("gw_own"), F.col("gw_edit"), F.col("gw_nxt")
    return wide.select(
        "doc_id",
        "n_chars",
        "edited_sha256",
        as_text(own).alias("fingerprint"),
        as_text(edit).alias("edited_fingerprint"),
        likeness(own, edit).alias("near_edited"),
        likeness(own, nxt).alias("near_next"),
    )
