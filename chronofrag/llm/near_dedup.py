"""Near duplicates by circulant MinHash, banding and exact Jaccard verification.

Signature: one permutation spreads a document's shingle hashes over [0, 2**32),
a second one is applied at every circular shift of that range; coordinate k is
the least value under shift k. So two permutations give all coordinates.
Coordinates are cut into bands; documents that agree in a band are candidates.
With ``BANDS`` bands of ``ROWS`` coordinates a pair at similarity 0.8 is missed
with probability (1 - 0.8**5)**30 = 7e-6, one at 0.9 with 1e-11.

Texts with equal shingle sets form a class; only one representative of a class
is banded, so thousands of copies cost one row. Candidates in a bucket are not
expanded into pairs. First each member meets the bucket's smallest member (a
linear number of pairs), links are confirmed on whole sets, and components are
formed. Buckets whose members then lie in one component are finished. In the
others members of different components still have to meet. An exact prefix filter
tells who can have a link at all: two sets that are similar enough share one of
their rarest shingles, and sets that have only a common frame don't. Buckets of
those who can are cut into blocks; a task takes two blocks, compares signatures
as arrays, and checks on whole sets what the signatures can't rule out; it emits
links only, and skips pairs that it has linked already.

Defined results: null or empty texts have an empty set, are linked with
nothing and kept; with fewer words than a shingle the whole sequence is one;
rows of one doc_id count as one document that has each of its texts (they are
linked); a null doc_id is a document of its own, with null component_id, kept;
other columns pass through; an empty table gives an empty one.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.functions import arrow_udf
from pyspark.sql.types import ArrayType, LongType

from .common import free_name, shingles, store
from .components import components

BANDS, ROWS = 30, 5
WIDTH, PERCENT = 5, 80
#: Members of a bucket that one side of a block task holds at most.
BLOCK = 256
#: Shingles that one side of a block task holds, about.
BLOCK_SHINGLES = 2_000_000


def _spread(x: np.ndarray) -> np.ndarray:
    """The first permutation: 64-bit hashes onto the 32-bit ring."""
    x = x ^ (x >> np.uint64(31))
    x = x * np.uint64(0x9E3779B97F4A7C15)
    return (x >> np.uint64(32)).astype(np.uint32)


def _permute(x: np.ndarray) -> np.ndarray:
    """The second permutation of the ring, in place: xor-shifts and odd factors."""
    t = x >> np.uint32(16)
    x ^= t
    x *= np.uint32(0x7FEB352D)
    np.right_shift(x, np.uint32(15), out=t)
    x ^= t
    x *= np.uint32(0x846CA68B)
    np.right_shift(x, np.uint32(16), out=t)
    x ^= t
    return x


def signature(hashes: np.ndarray, coordinates: int = BANDS * ROWS, chunk: int = 256) -> np.ndarray:
    """All coordinates of one set from two permutations, in chunks that fit a cache."""
    ring = _spread(hashes.view(np.uint64))
    shifts = np.arange(coordinates, dtype=np.uint32)
    least = np.full(coordinates, np.uint32(0xFFFFFFFF))
    for i in range(0, len(ring), chunk):
        np.minimum(least, _permute(ring[i : i + chunk, None] + shifts).min(axis=0), out=least)
    return least


def _lists(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Values and offsets of an array<bigint> column without copying each row."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return column.values.to_numpy(zero_copy_only=False).astype(np.int64, copy=False), column.offsets.to_numpy()


def bands(sets: pa.Array) -> pa.Array:
    """Each set's ``BANDS`` band keys; an empty set has none."""
    values, offsets = _lists(sets)
    filled = np.flatnonzero(np.diff(offsets))
    sig = np.empty((len(filled), BANDS * ROWS), dtype=np.uint32)
    for k, i in enumerate(filled):
        sig[k] = signature(values[offsets[i] : offsets[i + 1]])
    keys = np.zeros((len(filled), BANDS), dtype=np.uint64) + np.arange(1, BANDS + 1, dtype=np.uint64)
    for part in np.moveaxis(sig.reshape(len(filled), BANDS, ROWS), 2, 0):
        keys = (keys ^ part) * np.uint64(0x9E3779B97F4A7C15)
        keys ^= keys >> np.uint64(29)
    lengths = np.zeros(len(sets), dtype=np.int32)
    lengths[filled] = BANDS
    at = np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(at), pa.array(keys.reshape(-1).view(np.int64)))


def _keyed(docs: DataFrame, width: int) -> DataFrame:
    """doc_id, n_shingles, two 64-bit names of the set, and its band keys."""
    sets = docs.select("doc_id", shingles(F.col("text"), width).alias("shingles"))
    mix = lambda seed: F.aggregate(
        "shingles", F.lit(0).cast("bigint"), lambda a, x: a.bitwiseXOR(F.xxhash64(x, F.lit(seed)))
    )
    return sets.select(
        "doc_id", F.size("shingles").cast("bigint").alias("n_shingles"), mix(1).alias("k1"), mix(2).alias("k2"), arrow_udf(bands, ArrayType(LongType()))("shingles").alias("bands")
    )


def _buckets(classes: DataFrame) -> DataFrame:
    """bucket, id, n of buckets with two members or more, and the hub's id and n."""
    rows = store(classes.select(F.col("rep").alias("id"), F.col("n_shingles").alias("n"), F.explode_outer("bands").alias("bucket")), "near-bands")
    size = (
        rows.groupBy("bucket")
        .agg(F.min(F.struct("id", "n")).alias("hub"), F.max("id").alias("last"))
        .where("last > hub.id")
        .select("bucket", F.col("hub.id").alias("hub"), F.col("hub.n").alias("hub_n"))
    )
    return store(rows.join(size, "bucket"), "near-buckets")


def _confirmed(pairs: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Those pairs (a, b) whose whole sets are as similar as asked."""
    left, right = sets.toDF("a", "sa"), sets.toDF("b", "sb")
    shared = F.size(F.array_intersect("sa", "sb"))
    union = F.size("sa") + F.size("sb") - shared
    return pairs.join(left, "a").join(right, "b").where(100 * shared >= percent * union).select("a", "b")


def _prefixes(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """id, root, n, shingle, at, indexed: each member's rarest shingles, of which a similar set must hold some.

    Shingles are ordered by the number of members that have them. A set of n
    that is as similar as asked to another one shares, with the larger of two,
    one of its first n - need + 1 shingles; the smaller of two finds one among
    still fewer, those marked ``indexed``. What only one member has comes first
    and is counted, not listed.
    """
    rows = members.join(sets.toDF("id", "shingles"), "id")
    rows = rows.select("id", "root", "shingles", F.xxhash64("shingles").alias("text"), F.size("shingles").cast("bigint").alias("n"))
    # apart, or the text's hash would be made anew for each shingle
    rows = rows.select("id", "root", "text", "n", F.explode("shingles").alias("shingle"))
    many = rows.groupBy("shingle").agg(F.count(F.lit(1)).alias("df")).where("df > 1")
    mine = Window.partitionBy("id", "text")  # a doc_id may have several texts
    by_rarity = mine.orderBy("df", "shingle")
    shared = F.count(F.lit(1)).over(mine)
    rows = rows.join(many, "shingle").withColumn("at", F.col("n") - shared + F.row_number().over(by_rarity) - 1)
    need, both = _ceil(percent * F.col("n"), 100), _ceil(2 * percent * F.col("n"), 100 + percent)
    rows = rows.where(F.col("at") <= F.col("n") - need)
    return rows.select("id", "root", "n", "shingle", "at", (F.col("at") <= F.col("n") - both).alias("indexed"))


def _ceil(part: Column, whole: int) -> Column:
    """Whole numbers only."""
    return ((part + (whole - 1)) / whole).cast("bigint")


def _may_link(members: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Ids of the members that share a shingle, by which similar sets must meet, with a member of another component.

    Each shingle's group is summed up by its least and greatest component, so no pair is made.
    """
    rows = store(_prefixes(members, sets, percent), "near-prefixes")
    first = F.when(F.col("indexed"), F.col("root"))
    group = rows.groupBy("shingle").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.min(first).alias("lo_first"), F.max(first).alias("hi_first"))
    group = group.where("lo_first IS NOT NULL AND lo <> hi")
    other = lambda low, high: (F.col(low) != F.col("root")) | (F.col(high) != F.col("root"))
    rows = rows.join(group, "shingle").where(other("lo_first", "hi_first") | (F.col("indexed") & other("lo", "hi")))
    return rows.select("id").distinct()


def _least_agreement(percent: int, coordinates: int = BANDS * ROWS) -> float:
    """The share of equal coordinates below which two sets can't be a link: six standard deviations under the threshold."""
    t = percent / 100
    return t - 6 * (t * (1 - t) / coordinates) ** 0.5


def _block_links(percent: int):
    """For one pair of blocks of a bucket: links between members of different components."""
    maybe = _least_agreement(percent)

    def links(key, rows: pd.DataFrame) -> pd.DataFrame:
        none = pd.DataFrame({"a": pd.Series(dtype="int64"), "b": pd.Series(dtype="int64")})
        if len(rows) < 2:
            return none
        ids, side = rows["id"].to_numpy(), rows["block"].to_numpy()
        sets = [np.sort(np.asarray(x)) for x in rows["shingles"]]
        sig = np.stack([signature(x) for x in sets])
        size = np.array([len(x) for x in sets])
        group = rows["root"].to_numpy().copy()
        same = key[1] == key[2]
        found = []
        for i in range(len(rows)):
            if not same and side[i] != key[1]:
                continue
            others = np.arange(i + 1, len(rows)) if same else np.flatnonzero(side == key[2])
            others = others[(group[others] != group[i])]
            low, high = np.minimum(size[others], size[i]), np.maximum(size[others], size[i])
            others = others[100 * low >= percent * high]
            if len(others):
                others = others[(sig[others] == sig[i]).mean(axis=1) >= maybe]
            for j in others:
                if group[i] == group[j]:
                    continue
                at = np.searchsorted(sets[j], sets[i])
                at[at == size[j]] = 0
                shared = int((sets[j][at] == sets[i]).sum())
                if 100 * shared >= percent * (size[i] + size[j] - shared):
                    found.append((ids[i], ids[j]))
                    group[group == group[j]] = group[i]
        return pd.DataFrame(found, columns=["a", "b"]) if found else none

    return links


def _rest(buckets: DataFrame, roots: DataFrame, sets: DataFrame, percent: int) -> DataFrame:
    """Links that the meetings with the hubs left open, block by block.

    Of the members of buckets that still span several components only those
    that may have a link to another one go on: texts that share a frame and are
    not similar don't, however many they are.
    """
    at = buckets.join(roots.toDF("id", "r"), "id", "left").select("bucket", "id", "n", F.coalesce("r", "id").alias("root"))
    open_ = at.groupBy("bucket").agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select("bucket")
    at = store(at.join(open_, "bucket"), "near-open")
    at = at.join(_may_link(at.select("id", "root").distinct(), sets, percent), "id")
    still = (
        at.groupBy("bucket")
        .agg(
            F.min("root").alias("lo"),
            F.max("root").alias("hi"),
            F.count(F.lit(1)).alias("m"),
            F.sum("n").alias("weight"),
            F.sum(F.xxhash64("id").cast("decimal(38,0)")).alias("who"),
        )
        .where("lo <> hi")
    )
    # bands that gather the same members are looked at once
    once = still.groupBy("m", "who").agg(F.min(F.struct("bucket", "weight")).alias("x")).select("x.*", "m")
    blocks = F.greatest(F.ceil(F.col("m") / BLOCK), F.ceil(F.col("weight") / BLOCK_SHINGLES)).cast("int")
    rows = at.join(once, "bucket").withColumn("blocks", blocks)
    rows = rows.withColumn("block", F.pmod(F.xxhash64("id", F.lit(3)), F.col("blocks")).cast("int"))
    rows = rows.select("bucket", "id", "root", "block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    rows = rows.select("bucket", "id", "root", "block", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"))
    rows = rows.join(sets.toDF("id", "shingles"), "id")
    return rows.groupBy("bucket", "lo", "hi").applyInPandas(_block_links(percent), "a bigint, b bigint")


def links_and_classes(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> tuple[DataFrame, DataFrame, DataFrame]:
    """(keyed rows, classes of equal sets, confirmed links between classes' smallest ids)."""
    keyed = store(_keyed(docs.where("doc_id IS NOT NULL"), width), "near-keys")
    names = ["k1", "k2", "n_shingles"]
    filled = keyed.where("n_shingles > 0")
    classes = store(filled.groupBy(*names).agg(F.min("doc_id").alias("rep"), F.first("bands").alias("bands")), "near-classes")
    buckets = _buckets(classes)
    wanted = buckets.select(F.col("id").alias("doc_id")).distinct()
    texts = docs.select("doc_id", "text").join(wanted, "doc_id", "left_semi")
    sets = store(texts.select("doc_id", shingles(F.col("text"), width).alias("shingles")), "near-sets")
    pairs = (
        buckets.where("id <> hub")
        .where(100 * F.least("n", "hub_n") >= percent * F.greatest("n", "hub_n"))
        .select(F.col("hub").alias("a"), F.col("id").alias("b"))
        .distinct()
    )
    links = store(_confirmed(pairs, sets, percent), "near-links")
    several = filled.groupBy("doc_id").agg(F.count(F.lit(1)).alias("rows")).where("rows > 1").select("doc_id")
    owners = filled.join(several, "doc_id").join(classes.select(*names, "rep"), names)
    links = links.union(owners.select(F.col("doc_id").alias("a"), F.col("rep").alias("b")).where("a <> b").distinct())
    roots = store(components(links), "near-roots")
    more = store(_rest(buckets, roots, sets, percent), "near-more")
    return keyed, classes, links.union(more)


def near_duplicates(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """doc_id, n_shingles, component_id and kept, a row for each row of ``docs``."""
    keyed, classes, links = links_and_classes(docs, width, percent)
    roots = store(components(links), "near-roots")
    names = ["k1", "k2", "n_shingles"]
    of = classes.select(*names, "rep").join(roots.toDF("rep", "root"), "rep", "left")
    of = of.select(*names, F.coalesce("root", "rep").alias("root"))
    rows = keyed.drop("bands").join(of, names, "left")
    named = rows.select("doc_id", "n_shingles", F.coalesce("root", "doc_id").alias("component_id"))
    nameless = docs.where("doc_id IS NULL")
    nameless = nameless.select("doc_id", F.size(shingles(F.col("text"), width)).cast("bigint").alias("n_shingles"), F.lit(None).cast("bigint").alias("component_id"))
    return named.union(nameless).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def drop_near_duplicates(docs: DataFrame, width: int = WIDTH, percent: int = PERCENT) -> DataFrame:
    """The rows of ``docs`` without those that are near copies of a smaller doc_id; all columns stay.

    Rows that repeat a doc_id stay together, as one document.
    """
    gone = near_duplicates(docs, width, percent).where("NOT kept").select(F.col("doc_id")).distinct()
    name = free_name(docs, "gone_id")
    gone = gone.toDF(name)
    return docs.join(gone, docs["doc_id"] == gone[name], "left_anti")
