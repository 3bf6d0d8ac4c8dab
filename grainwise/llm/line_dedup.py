"""Drop lines that several documents share, keeping the first document's copy."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import WHITE, ascii_lower, id_of, text_of, wide_key


def shared_line_positions(docs: DataFrame, min_chars: int = 10, min_docs: int = 2) -> DataFrame:
    """(gw_id, gw_text_hash, gw_drop): positions of the lines to drop, by document.

    Lines are hashed, the distinct documents of each hash counted, and the rows
    of frequent hashes found by a join on the hash. Smallest and largest
    document tell whether there are two; only for higher thresholds a real
    distinct count is made, on rows already reduced to one a document and hash.
    The join key is one of the two hash lanes so that both sides are exchanged
    and a very common line can be split over tasks.
    """
    text = text_of(docs)
    lines = docs.select(
        id_of(docs).alias("gw_id"),
        F.xxhash64(text).alias("gw_text_hash"),
        F.posexplode(F.split(text, "\n", -1)).alias("gw_pos", "gw_line"),
    ).withColumn("gw_key", ascii_lower(F.btrim("gw_line", F.lit(WHITE))))
    one, two = wide_key(F.col("gw_key"))
    hashed = lines.where(F.length("gw_key") >= min_chars).select(
        "gw_id", "gw_text_hash", "gw_pos", one.alias("gw_h1"), two.alias("gw_h2")
    )
    if min_docs <= 2:
        spread = hashed.groupBy("gw_h1", "gw_h2").agg(F.min("gw_id").alias("gw_first"), F.max("gw_id").alias("gw_last"))
        spread = spread.where("gw_first < gw_last") if min_docs == 2 else spread
    else:
        spread = (
            hashed.select("gw_h1", "gw_h2", "gw_id").distinct().groupBy("gw_h1", "gw_h2")
            .agg(F.min("gw_id").alias("gw_first"), F.count("*").alias("gw_docs")).where(F.col("gw_docs") >= min_docs)
        )
    spread = spread.select(F.col("gw_h1").alias("gw_s1"), F.col("gw_h2").alias("gw_s2"), "gw_first")
    return (
        hashed.join(spread, (F.col("gw_h1") == F.col("gw_s1")) & (F.expr("gw_h2 ^ gw_s2") == 0))
        .where(F.col("gw_id") > F.col("gw_first"))
        .groupBy("gw_id", "gw_text_hash")
        .agg(F.sort_array(F.collect_set("gw_pos")).alias("gw_drop"))
    )


def dedup_lines(docs: DataFrame, min_chars: int = 10, min_docs: int = 2) -> DataFrame:
    """``docs`` with shared lines dropped from ``text``, and gw_n_lines, gw_n_dropped.

    A line's key is the line stripped of ASCII white space and with A-Z
    lower-cased. Keys of ``min_chars`` code points or more that ``min_docs``
    documents hold lose all their lines except in the smallest doc_id. Null or
    empty texts are one empty line and come back as an empty text. Rows that
    share a doc_id count as one document.
    """
    drops = shared_line_positions(docs, min_chars, min_docs).select(
        F.col("gw_id").alias("gw_did"), F.col("gw_text_hash").alias("gw_dhash"), "gw_drop"
    )
    keyed = docs.withColumns({"gw_id": id_of(docs), "gw_text_hash": F.xxhash64(text_of(docs))})
    joined = keyed.join(drops, (F.col("gw_id") == F.col("gw_did")) & (F.col("gw_text_hash") == F.col("gw_dhash")), "left")
    # A flag by position, dense up to the last dropped line: gaps of kept lines, then a dropped one.
    flags = F.flatten(
        F.transform(
            "gw_drop",
            lambda p, i: F.concat(
                F.array_repeat(F.lit(False), p - F.coalesce(F.get("gw_drop", i - 1), F.lit(-1)) - 1), F.array(F.lit(True))
            ),
        )
    )
    joined = joined.withColumns({"gw_lines": F.split(text_of(joined), "\n", -1), "gw_flags": flags})
    kept = F.when(F.col("gw_drop").isNull(), text_of(joined)).otherwise(
        F.array_join(F.filter("gw_lines", lambda x, i: ~F.coalesce(F.get("gw_flags", i), F.lit(False))), "\n")
    )
    return joined.withColumns(
        {
            "gw_n_lines": F.size("gw_lines").cast("long"),
            "gw_n_dropped": F.coalesce(F.size("gw_drop"), F.lit(0)).cast("long"),
            "gw_kept": kept,
        }
    ).select(
        *[F.col("gw_kept").alias(c) if c == "text" else F.col(c) for c in docs.columns], "gw_n_lines", "gw_n_dropped"
    )


def with_lengths(docs: DataFrame) -> DataFrame:
    """``docs`` with ``n_chars``, if it is a column, counted anew."""
    return docs.withColumn("n_chars", F.length(text_of(docs)).cast("long")) if "n_chars" in docs.columns else docs


def line_report(docs: DataFrame) -> DataFrame:
    """(doc_id, n_lines, n_dropped, kept_sha256), one row a row.

    A null text is one empty line; a null id counts as the largest; rows of one
    id are one document, each with its own result; an empty table gives no
    rows; other columns are not read.
    """
    out = dedup_lines(docs.select("doc_id", "text"))
    return out.select(
        "doc_id",
        F.col("gw_n_lines").alias("n_lines"),
        F.col("gw_n_dropped").alias("n_dropped"),
        F.sha2(F.col("text"), 256).alias("kept_sha256"),
    )
