"""Dropping lines that many documents share.

Each text is split at line feeds. A line's key is the line without blanks at
both ends, A-Z lower-cased. Keys of at least ``min_chars`` code points that at
least ``min_docs`` documents hold lose all their lines except in the document
with the largest id. What stays keeps its order and is joined by line feeds.

Texts are never shuffled to find the keys: first only (hash, doc_id) travels,
once for each document and key, then only the (document, position) pairs that
go. A hot key is counted by partial sums before the shuffle, and the join of
lines with the few shared keys is a plain equi-join whose large partitions
Spark may split.

Defined results: a null or empty text is one empty line; rows of one doc_id
count as one document; a null doc_id counts as one document, smaller than any
other; several rows may have one doc_id, each keeps its own lines; other
columns pass through; an empty table gives an empty one.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import BLANKS, free_name, let, lower_ascii, store

MIN_CHARS = 20
MIN_DOCS = 3
#: Below any real id.
NO_ID = -(2**63)


def line_keys(text: Column) -> Column:
    lines = F.split(lower_ascii(F.coalesce(text, F.lit(""))), "\n")
    return F.transform(lines, lambda x: F.btrim(x, F.lit(BLANKS)))


def _hashed(docs: DataFrame, min_chars: int) -> DataFrame:
    """Document, text hash, and each long line's position and 96-bit key hash."""
    long = F.filter(
        F.transform(line_keys(F.col("text")), lambda x, i: F.struct(i.alias("pos"), x.alias("key"))),
        lambda s: F.char_length(s["key"]) >= min_chars,
    )
    hashed = F.transform(
        long, lambda s: F.struct(s["pos"].alias("pos"), F.xxhash64(s["key"]).alias("h1"), F.hash(s["key"]).alias("h2"))
    )
    lines = docs.select(
        F.coalesce(F.col("doc_id"), F.lit(NO_ID)).alias("id"), F.xxhash64("text").alias("th"), hashed.alias("all")
    )
    return lines.select("id", "th", F.explode_outer("all").alias("x")).where("x IS NOT NULL").select("id", "th", F.col("x.pos").alias("pos"), F.col("x.h1").alias("h1"), F.col("x.h2").alias("h2"))


def dropped_lines(docs: DataFrame, min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS) -> DataFrame:
    """id, th and the sorted array ``gone`` of positions for every document that loses lines."""
    lines = store(_hashed(docs.select("doc_id", "text"), min_chars), "line-keys")
    shared = store(
        lines.select("h1", "h2", "id")
        .distinct()
        .groupBy("h1", "h2")
        .agg(F.count(F.lit(1)).alias("docs"), F.max("id").alias("keeper"))
        .where(F.col("docs") >= min_docs)
        .select("h1", "h2", "keeper"),
        "line-shared",
    )
    gone = lines.join(shared, ["h1", "h2"]).where(F.col("id") != F.col("keeper"))
    return gone.groupBy("id", "th").agg(F.array_sort(F.collect_set("pos")).alias("gone"))


def line_dedup(docs: DataFrame, min_chars: int = MIN_CHARS, min_docs: int = MIN_DOCS, text_out: str = "text") -> DataFrame:
    """``docs`` with the lines that stay as ``text_out``, and n_lines and n_dropped.

    A text that loses nothing is returned as it came, a null one as null.
    """
    gone = dropped_lines(docs, min_chars, min_docs)
    a, b, c = (free_name(docs, x) for x in ("gone_id", "gone_th", "gone_at"))
    gone = gone.withColumnsRenamed({"id": a, "th": b, "gone": c})
    here = (F.coalesce(docs["doc_id"], F.lit(NO_ID)) == gone[a]) & (F.xxhash64(docs["text"]) == gone[b])
    joined = docs.join(gone, here, "left").drop(a, b)
    n_lines, n_dropped, kept = (free_name(joined, x) for x in ("lines_all", "lines_gone", "lines_kept"))
    lines = F.split(F.coalesce(F.col("text"), F.lit("")), "\n")
    joined = joined.withColumn(n_lines, F.size(lines).cast("bigint"))
    joined = joined.withColumn(n_dropped, F.coalesce(F.size(c), F.lit(0)).cast("bigint"))
    stays = F.array_except(F.sequence(F.lit(0), F.size(lines) - 1), F.col(c))
    text = F.when(F.col(c).isNull(), F.col("text")).otherwise(_pick(lines, stays))
    joined = joined.withColumn(kept, text)
    if text_out in docs.columns:
        joined = joined.drop(text_out)
    names = {"n_lines", "n_dropped"} & set(joined.columns)
    joined = joined.drop(*names)
    return joined.drop(c).withColumnsRenamed({kept: text_out, n_lines: "n_lines", n_dropped: "n_dropped"})


def _pick(lines: Column, positions: Column) -> Column:
    return let(lines, lambda all_: F.array_join(F.transform(positions, lambda i: all_[i]), "\n"))
