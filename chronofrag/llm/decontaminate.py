"""Benchmark decontamination: size-partitioned MinHash containment search.

A test item is found in a document that holds at least ``percent`` % of the
item's distinct word shingles. Jaccard similarity says little where a short
item lies in a long text, so the search is for containment. A shingle's 64-bit
hash is its place in the one permutation used.

Items are partitioned by the power of two of their size. An item's sketch is its
``n - need + 1`` least hash values, where ``need`` of its ``n`` shingles have to
be found: a document that holds so many can't avoid all values of the sketch.
So each partition has its own setting: the greatest value of its sketches, up to
which documents have to be sketched for it, and the least number of windows with
which a document can hold one of its items.

Documents are partitioned by their number of windows: those that reach the
floors of the same item partitions form one, and are sketched by their hash
values up to the greatest limit of these (a MinHash sketch that grows with the
text, as containment needs). Only sketches are exploded and matched; no case is
missed, as item sketches lie below the limits whole. Candidates are then
verified on whole sets.

An item with fewer words than a shingle has is searched by windows of just its
own length, so documents are cut into windows of every width that occurs.

Sketches and items are broadcast only if they were counted and found to be at
most ``BROADCAST_ROWS`` values; otherwise both joins are shuffled.

Defined results: null or empty texts hold nothing, null or empty items are in
nothing; repeated items are one item; rows of one doc_id and one text are one
document, a null doc_id too; other columns pass through where rows are filtered;
an empty table gives an empty one.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import each_window, free_name, let, lower_ascii, store, windows, word_hashes, words

WIDTH, PERCENT = 5, 80
#: Values of 8 or 16 bytes that are sent to every executor at most.
BROADCAST_ROWS = 1_000_000
NO_ID = -(2**63)


def _need(n: Column, percent: int) -> Column:
    return F.ceil(n * percent / F.lit(100)).cast("int")


def items_of(benchmark: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """item_id, its shingles, their number n, how many are needed, and its partition."""
    rows = benchmark.select("item_id", "text").where("item_id IS NOT NULL").distinct()
    n = F.size(words(F.col("text")))
    sets = F.array().cast("array<bigint>")
    for k in range(1, width + 1):
        here = (n >= k) if k == width else (n == k)
        sets = F.when(here, each_window(F.col("text"), [k])).otherwise(sets)
    rows = rows.select("item_id", F.least(n, F.lit(width)).alias("width"), sets.alias("shingles")).where("width > 0")
    rows = rows.withColumn("n", F.size("shingles"))
    return rows.withColumns({"need": _need(F.col("n"), percent), "size_class": F.floor(F.log2("n")).cast("int")})


def sketch_of(items: DataFrame) -> DataFrame:
    """shingle, item_id, size_class, need: each item's least hash values."""
    least = F.slice(F.array_sort("shingles"), 1, F.col("n") - F.col("need") + 1)
    return items.select("item_id", "size_class", "need", F.explode(least).alias("shingle"))


def settings(sketch: DataFrame) -> list[tuple[int, int]]:
    """(windows, limit) of the document partitions, by rising number of windows: from so many on a document
    is sketched up to ``limit``. One for each power of two of an item's size at most."""
    rows = sketch.groupBy("size_class").agg(F.min("need").alias("floor"), F.max("shingle").alias("limit")).collect()
    out: list[tuple[int, int]] = []
    for r in sorted(rows, key=lambda r: (r["floor"], -r["limit"])):
        if not out or r["limit"] > out[-1][1]:
            out.append((r["floor"], r["limit"]))
    return out


def sketched(text: Column, widths: list[int], partitions: list[tuple[int, int]]) -> Column:
    """A whole text's sketch: its distinct window hashes up to the limit of its partition."""

    def cut(h: Column) -> Column:
        n = F.size(h)
        count = reduce(lambda a, b: a + b, [F.greatest(n - (k - 1), F.lit(0)) for k in widths])
        limit = F.lit(-(2**63)).cast("bigint")  # too short for any item
        for floor, value in partitions:
            limit = F.when(count >= floor, F.lit(value).cast("bigint")).otherwise(limit)
        every = F.concat(*[windows(h, n, k) for k in widths])
        return let(limit, lambda top: F.array_distinct(F.filter(every, lambda x: x <= top)))

    return let(word_hashes(words(lower_ascii(text))), cut)


def found_items(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """doc_id, th (hash of the text), item_id, n_item and n_shared for each document that holds an item."""
    items = store(items_of(benchmark, width, percent), "items")
    widths = sorted(r["width"] for r in items.select("width").distinct().limit(width).collect()) or [width]
    sketch = store(sketch_of(items), "item-sketches")
    partitions = settings(sketch)
    small = sketch.count() <= BROADCAST_ROWS
    sides = (lambda x: F.broadcast(x)) if small else (lambda x: x)
    bare = docs.select(F.coalesce("doc_id", F.lit(NO_ID)).alias("id"), "text").where("text IS NOT NULL")
    texts = bare.withColumn("th", F.xxhash64("text"))
    # outer, so that no filter on the array's size is moved to the scan; and no array is carried along
    cut = texts.select("id", "th", F.explode_outer(sketched(F.col("text"), widths, partitions)).alias("shingle"))
    hit = cut.join(sides(sketch.select("shingle", "item_id")), "shingle").select("id", "th", "item_id").distinct()
    hits = store(hit.groupBy("id", "th").agg(F.collect_list("item_id").alias("item_ids")), "item-candidates")
    held = each_window(F.col("text"), widths)
    both = texts.join(hits, ["id", "th"]).dropDuplicates(["id", "th"]).withColumn("held", held)
    both = both.select("id", "th", "held", F.explode_outer("item_ids").alias("item_id"))
    whole = items.agg(F.sum("n").alias("n")).first()["n"] or 0
    known = items.select("item_id", "shingles", "n", "need")
    both = both.join(F.broadcast(known) if whole <= BROADCAST_ROWS else known, "item_id")
    both = both.withColumn("n_shared", F.size(F.array_intersect("shingles", "held")))
    return both.where("n_shared >= need").select(
        F.nullif("id", F.lit(NO_ID)).alias("doc_id"),
        "th",
        "item_id",
        F.col("n").cast("bigint").alias("n_item"),
        F.col("n_shared").cast("bigint").alias("n_shared"),
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """The rows of ``docs`` that hold no test item; all columns stay."""
    a, b = free_name(docs, "leak_id"), free_name(docs, "leak_th")
    bad = found_items(docs, benchmark, width, percent).select(F.coalesce("doc_id", F.lit(NO_ID)).alias(a), F.col("th").alias(b)).distinct()
    return docs.join(bad, (F.coalesce(docs["doc_id"], F.lit(NO_ID)) == bad[a]) & (F.xxhash64(docs["text"]) == bad[b]), "left_anti")
