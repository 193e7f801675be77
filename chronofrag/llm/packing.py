"""Best-fit packing of tokenised documents into sequences of bounded length.

Texts become token ids and an end id; what is longer than ``capacity`` is cut
into full pieces, the first piece taking the remainder. Then bulk-synchronous
best fit over two tables, pieces still to be placed and gaps (the free ends of
open sequences), in supersteps on the executors:

* a piece of more than half a sequence opens its own. The others are taken by
  bands of lengths, longest first; pieces of one band need as many places as
  fit a sequence, or lengths within a factor of two;
* range sort: pieces and gaps are ordered by size, gaps first among equals. A
  row's place is its rank among those of its size (counts of each size and salt,
  and a row number inside those, so no task holds a common size whole) and the
  counts of the sizes before it, of which there are ``capacity`` at most;
* successor sweep: from the largest size down, gaps are put on a stack and each
  piece takes the top one, which is the tightest that fits. As a table that's a
  running depth: the stack's depth before each size follows from the counts, and
  a row's own depth from its rank. A gap with room for several pieces of the
  band takes as many levels;
* conflicts: pieces that compete for one gap have different ranks and so
  different depths; a piece belongs to the latest gap before it at its depth;
* gaps are updated. Pieces that no gap is large enough for open as many
  sequences as they need, and the superstep is repeated until none of the band
  is left.

The number of supersteps depends on ``capacity`` and on how lengths are spread,
not on the number of rows. The result has as many sequences as best fit one by
one in falling order on all inputs tried (``best_fit`` is that, for tests).

Defined results: a null text is an empty one, and an empty one is the end id
alone; repeated rows are packed as often as they come, a null doc_id like any
other; further columns are not carried; an empty table gives an empty one.
"""

from __future__ import annotations

import base64
import bisect
import re
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import Rounds, stage_path, store

CAPACITY = 1024
END_ID = 2
#: Distinct words whose ids one worker remembers.
REMEMBERED = 500_000
#: Rows of one size and salt that a task ranks, about.
RANK_ROWS = 50_000
#: Rows of three numbers that one task takes alone.
TASK_ROWS = 250_000

PIECE = T.StructType(
    [
        T.StructField("doc_id", T.LongType()),
        T.StructField("piece", T.IntegerType()),
        T.StructField("start", T.LongType()),
        T.StructField("length", T.LongType()),
        T.StructField("ids_crc32", T.LongType()),
    ]
)
IDS = T.StructField("ids", T.ArrayType(T.IntegerType()))


#: Blank characters other than space and line feed.
OTHER_BLANKS = [chr(c) for c in range(0x3001) if chr(c).isspace() and chr(c) not in " \n"]
ASCII_BLANKS = [c for c in OTHER_BLANKS if c.isascii()]
CUT = "\0"


class WordIds(dict):
    """From a word, with its leading space if it has one, to its ids as little-endian bytes.

    A byte-level BPE joins no bytes across a space or line feed that stands
    between two non-blank characters, nor across a letter and a full stop or
    comma, so ids of a text are those of its pieces in a row.
    """

    #: Where a text with runs of blanks may be cut.
    cut = re.compile(r"(?<=\S)(?= \S)")

    def __init__(self, encoding) -> None:
        super().__init__()
        self.encoding = encoding

    def __missing__(self, word: str) -> bytes:
        if word[-1:] in (".", ",") and word[-2:-1].isalpha():
            ids = self[word[:-1]] + self[word[-1]]
        elif "<|" in word:
            ids = array("I", self.encoding.encode(word, allowed_special="all")).tobytes()
        else:
            ids = array("I", self.encoding.encode_ordinary(word)).tobytes()
        if len(self) < REMEMBERED and len(word) < 64:
            self[word] = ids
        return ids

    def of(self, text: str) -> bytes:
        if self._plain(text):
            pieces = text.replace(" ", CUT + " ").replace("\n", CUT + "\n" + CUT).split(CUT)
        else:
            pieces = self.cut.split(text)
        return b"".join(map(self.__getitem__, pieces))

    @staticmethod
    def _plain(text: str) -> bool:
        """Only single spaces and line feeds, each between non-blank characters."""
        if not text or text[0] in " \n" or text[-1] in " \n":
            return False
        if any(x in text for x in ("  ", " \n", "\n ", "\n\n", CUT)):
            return False
        return not any(c in text for c in (ASCII_BLANKS if text.isascii() else OTHER_BLANKS))


@lru_cache(maxsize=2)
def byte_bpe(ranks_file: str, end_of_text: int) -> WordIds:
    """The encoder of a rank file with one special token, which texts may hold."""
    from chronofrag import _tokenizer_assets
    import tiktoken

    with open(ranks_file, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    return WordIds(
        tiktoken.Encoding(
            "byte-bpe", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={"<|endoftext|>": end_of_text}
        )
    )


def _cutter(ranks_file: str | None, capacity: int, end_id: int, keep_ids: bool):
    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        path = ranks_file
        if path is None:
            from chronofrag import _tokenizer_assets

            path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
        encoder = byte_bpe(path, 50256)
        end = np.array([end_id], dtype="<u4").tobytes()
        for batch in batches:
            rows: list[tuple] = []
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = encoder.of(text.as_py() or "") + end
                total = len(ids) // 4
                first = total % capacity or capacity
                at = 0
                for k in range(-(-total // capacity)):
                    size = first if k == 0 else capacity
                    part = ids[4 * at : 4 * (at + size)]
                    rows.append((doc_id, k, at, size, zlib.crc32(part), *([np.frombuffer(part, "<i4")] if keep_ids else [])))
                    at += size
            columns = list(zip(*rows, strict=True)) if rows else [[] for _ in range(5 + keep_ids)]
            kinds = [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.list_(pa.int32())]
            names = [*PIECE.names, "ids"]
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, k) for c, k in zip(columns, kinds, strict=False)], names=names[: len(columns)]
            )

    return cut


def pieces_of(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, ranks_file: str | None = None, keep_ids: bool = False) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32 (and ids) of every piece of every document."""
    schema = T.StructType([*PIECE.fields, *([IDS] if keep_ids else [])])
    return docs.select(F.col("doc_id").cast("bigint"), "text").mapInArrow(_cutter(ranks_file, capacity, end_id, keep_ids), schema)


def best_fit(counts: dict[int, int], capacity: int = CAPACITY) -> np.ndarray:
    """Best fit one by one, longest first, over runs: rows of length, first rank, first sequence, pieces a gap, offset.

    ``counts`` has the number of pieces of each length. For tests: ``place`` is held against its number of sequences.
    """
    gaps: dict[int, list[tuple[int, int]]] = {}  # residual -> runs (first sequence, how many)
    order: list[int] = []  # residuals that have runs, rising
    moves: list[tuple[int, int, int, int, int]] = []
    opened = 0

    def free(residual: int, first: int, many: int) -> None:
        if residual and many:
            if residual not in gaps:
                bisect.insort(order, residual)
                gaps[residual] = []
            gaps[residual].append((first, many))

    for length in sorted(counts, reverse=True):
        rank, left = 0, counts[length]
        while left:
            at = bisect.bisect_left(order, length)
            if at < len(order):
                residual = order[at]
                first, many = gaps[residual].pop()
                if not gaps[residual]:
                    del gaps[residual], order[at]
            else:
                residual, first, many = capacity, opened, -(-left // (capacity // length))
                opened += many
            each = residual // length
            full, rest = divmod(min(left, each * many), each)
            moves.append((length, rank, first, each, capacity - residual))
            free(residual - each * length, first, full)
            if rest:
                free(residual - rest * length, first + full, 1)
            free(residual, first + full + bool(rest), many - full - bool(rest))
            rank += full * each + rest
            left -= full * each + rest
    return np.array(moves, dtype=np.int64).reshape(-1, 5)


def bands_of(capacity: int) -> list[tuple[int, int]]:
    """(shortest, longest) of the pieces of each band, falling: by the number that fits a sequence up to eight,
    then by halves."""
    out, high = [], capacity // 2
    while high:
        fit = capacity // high
        low = capacity // (fit + 1) if fit < 8 else high // 2
        out.append((low + 1, high))
        high = low
    return out


def _ranked(rows: DataFrame, many: int) -> DataFrame:
    """``rows`` (kind, size, id) with ``rank``: 0, 1, ... among those of one kind and size; ``many`` rows at most."""
    salts = max(1, -(-many // RANK_ROWS))
    rows = rows.withColumn("salt", F.pmod(F.xxhash64("id"), F.lit(salts)).cast("int"))
    within = Window.partitionBy("kind", "size", "salt").orderBy("id")
    rows = rows.withColumn("rank", F.row_number().over(within).cast("bigint") - 1)
    if salts == 1:
        return rows.drop("salt")
    before = Window.partitionBy("kind", "size").orderBy("salt").rowsBetween(Window.unboundedPreceding, -1)
    base = rows.groupBy("kind", "size", "salt").agg(F.count(F.lit(1)).alias("here"))
    base = base.select("kind", "size", "salt", F.coalesce(F.sum("here").over(before), F.lit(0)).alias("base"))
    return rows.join(base, ["kind", "size", "salt"]).withColumn("rank", F.col("base") + F.col("rank")).drop("salt", "base")


def _depths(rows: DataFrame, longest: int) -> DataFrame:
    """size, levels, base, top, floor for each size that occurs: levels of a gap of that size, the stack's depth
    before and after its gaps, and the depth that the stack comes down to from there on.

    A row for each size, ``capacity`` at most, so one task does the sweep over them and all get them.
    """
    gaps = F.count(F.when(F.col("kind") == 0, 1))
    levels = F.greatest(F.lit(1), F.floor(F.col("size") / F.lit(longest))).cast("bigint")
    counts = rows.groupBy("size").agg(gaps.alias("gaps"), (F.count(F.lit(1)) - gaps).alias("pieces")).withColumn("levels", levels)
    down = Window.orderBy(F.col("size").desc()).rowsBetween(Window.unboundedPreceding, 0)
    onward = Window.orderBy(F.col("size").desc()).rowsBetween(0, Window.unboundedFollowing)
    counts = counts.withColumn("sum", F.sum(F.col("gaps") * F.col("levels") - F.col("pieces")).over(down))
    counts = counts.withColumn("depth", F.col("sum") - F.least(F.lit(0), F.min("sum").over(down)))  # never below zero
    base = F.coalesce(F.lag("depth").over(Window.orderBy(F.col("size").desc())), F.lit(0))
    counts = counts.withColumns({"base": base, "floor": F.min("depth").over(onward)})
    return counts.select("size", "levels", "base", (F.col("base") + F.col("gaps") * F.col("levels")).alias("top"), "floor")


def _together(rows: DataFrame, many: int) -> DataFrame:
    """Rows that one task can sort in passing need no shuffle at all; more are dealt out as Spark sees fit."""
    return rows.coalesce(1) if many <= TASK_ROWS else rows


def superstep(pieces: DataFrame, gaps: DataFrame, longest: int, many: int, capacity: int = CAPACITY) -> DataFrame:
    """row, length, sequence_id and offset of ``pieces`` (row, length) after one sweep over ``gaps`` (sequence_id,
    residual); null where none was found. No piece is longer than ``longest``; ``many``: rows at most."""
    rows = gaps.select(F.lit(0).alias("kind"), F.col("residual").alias("size"), F.col("sequence_id").alias("id"))
    rows = _together(rows.union(pieces.select(F.lit(1), "length", "row")), many)
    placed = _ranked(rows, many).join(F.broadcast(_depths(rows, longest)), "size")
    low = F.greatest(F.col("base") + F.col("rank") * F.col("levels"), F.col("floor"))
    high = F.col("base") + (F.col("rank") + 1) * F.col("levels")
    own = F.col("top") - F.col("rank")
    # of a gap only the levels that a piece comes down to; a piece that none is left for goes apart
    one = F.array(F.when(own >= 1, own).otherwise(-F.col("id") - 1))
    some = F.when(F.col("kind") == 1, one).when(high > low, F.sequence(low + 1, high))
    events = placed.select("kind", "size", "id", F.explode(some).alias("level"))
    order = Window.partitionBy("level").orderBy(F.col("size").desc(), "kind")
    gap = F.when(F.col("kind") == 0, F.struct(F.col("id").alias("sequence_id"), F.col("size").alias("residual")))
    found = events.withColumn("gap", F.lag(gap).over(order)).where("kind = 1")
    found = found.select(F.col("id").alias("row"), F.col("size").alias("length"), "gap.sequence_id", "gap.residual", "level")
    hit = F.col("sequence_id").isNotNull()
    before = Window.partitionBy(F.coalesce("sequence_id", F.xxhash64("row"))).orderBy("level").rowsBetween(Window.unboundedPreceding, -1)
    offset = F.lit(capacity) - F.col("residual") + F.coalesce(F.sum(F.when(hit, F.col("length"))).over(before), F.lit(0))
    return found.select("row", "length", "sequence_id", F.when(hit, offset).alias("offset"))


def _fresh(lengths: dict[int, int], above: int, capacity: int) -> int:
    """How many new sequences the pieces longer than ``above`` need, at least."""
    stuck = {k: n for k, n in lengths.items() if k > above}
    if not stuck:
        return 0
    fit = capacity // max(stuck)
    return -(-sum(stuck.values()) // fit) if fit < 8 else -(-sum(k * n for k, n in stuck.items()) // capacity)


def _left(pieces: DataFrame, gaps: DataFrame, many: int) -> tuple[dict[int, int], int, int]:
    """How many pieces of each length there are, the largest gap, and the number of gaps: ``capacity`` rows at most."""
    both = pieces.select("length", F.lit(1).alias("kind")).union(gaps.select("residual", F.lit(0)))
    size = F.when(F.col("kind") == 1, F.col("length"))
    rows = _together(both, many).groupBy("kind", size.alias("size")).agg(F.count(F.lit(1)).alias("n"), F.max("length").alias("most")).collect()
    room = next((r for r in rows if r["kind"] == 0), None)
    return {r["size"]: r["n"] for r in rows if r["kind"] == 1}, room["most"] if room else 0, room["n"] if room else 0


def place(pieces: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """Stored ``pieces``, each with a ``row`` number of its own, with sequence_id and offset.

    After each superstep the driver sees how many pieces of each length are left
    in the band and the largest gap; that says whether sequences are opened and
    what a gap has room for. All pieces and gaps stay on the executors.
    """
    spark = pieces.sparkSession
    bands = bands_of(capacity)
    band = F.lit(-1)
    for k, (low, high) in enumerate(bands):
        band = F.when(F.col("length").between(low, high), k).otherwise(band)
    path = stage_path(spark, "pack-lengths")
    pieces.select("row", F.col("length").cast("bigint").alias("length"), band.alias("band")).write.partitionBy("band").parquet(path)
    lengths = spark.read.schema("row bigint, length bigint, band int").parquet(path)
    alone = lengths.where("band = -1")
    open_ = alone.where(F.col("length") < capacity).select(F.col("row").alias("sequence_id"), (F.lit(capacity) - F.col("length")).alias("residual"))
    gaps = Rounds(open_, "pack-gaps")
    every, room, n_gaps = _left(lengths.where("band >= 0"), gaps.rows, TASK_ROWS + 1)
    steps, opened = [], 0
    for k, (low, high) in enumerate(bands):
        counts = {x: n for x, n in every.items() if low <= x <= high}
        left = lengths.where(F.col("band") == k).select("row", "length")
        while counts:
            fresh = _fresh(counts, room, capacity)
            new = spark.range(opened + 1, opened + fresh + 1).select((-F.col("id")).alias("sequence_id"), F.lit(capacity).cast("bigint").alias("residual"))
            open_, opened = gaps.rows.union(new) if fresh else gaps.rows, opened + fresh
            many = sum(counts.values()) + n_gaps + fresh
            steps.append(stage_path(spark, "pack-step"))
            step = store(superstep(left, open_.where(F.col("residual") >= low), max(counts), many, capacity), path=steps[-1])
            used = step.where("sequence_id IS NOT NULL").select("sequence_id", (-F.col("length")).alias("residual"))
            now = _together(open_.union(used), many).groupBy("sequence_id").agg(F.sum("residual").alias("residual"))
            gaps.put(now.where("residual > 0"))
            left = step.where("sequence_id IS NULL").select("row", "length")
            counts, room, n_gaps = _left(left, gaps.rows, many)
    found = alone.select("row", F.col("row").alias("sequence_id"), F.lit(0).cast("bigint").alias("offset"))
    if steps:
        rows = spark.read.schema("row bigint, length bigint, sequence_id bigint, offset bigint").parquet(*steps)
        found = found.union(rows.where("sequence_id IS NOT NULL").select("row", "sequence_id", "offset"))
    return pieces.join(found, "row").select(*[c for c in pieces.columns if c != "row"], "sequence_id", "offset")


def pack(docs: DataFrame, capacity: int = CAPACITY, end_id: int = END_ID, ranks_file: str | None = None, keep_ids: bool = False) -> DataFrame:
    """One row for each piece with its sequence and its place there."""
    pieces = pieces_of(docs, capacity, end_id, ranks_file, keep_ids)
    return place(store(pieces.withColumn("row", F.monotonically_increasing_id()), "pieces"), capacity)


def sequences(packed: DataFrame) -> DataFrame:
    """sequence_id, ids and the pieces' doc_ids and lengths, of pieces packed with ``keep_ids``.

    A group has at most ``capacity`` tokens.
    """
    parts = F.array_sort(F.collect_list(F.struct("offset", "doc_id", "length", "ids")))
    rows = packed.groupBy("sequence_id").agg(parts.alias("p"))
    return rows.select("sequence_id", F.flatten("p.ids").alias("ids"), F.col("p.doc_id").alias("doc_ids"), F.col("p.length").alias("lengths"))
