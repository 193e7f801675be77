"""Web archives: writing pages as WARC records and reading them back safely.

Writing is a plain DataFrame write, so Spark's committer places the files and
a lost executor costs one task. Equal payloads of at least ``MIN_REVISIT`` bytes
are stored once, by the page with the smallest id; the others become revisits
that keep the HTTP headers, the digest and a reference.

Reading is boundary-chain verification. The archive is split anywhere; a reader
cuts at each occurrence of the record magic, also at those inside payloads. A
task knows for each candidate record where its declared length says the next
one begins, follows those steps inside its own split, and emits the candidate
with its successor and the place where its chain leaves the split. Offsets get
absolute by a prefix sum over the splits of a file. Then pointers are doubled
from split to split: from the file's start, the reached set doubles its range
each round, and only candidates on the reached chains are records. Payloads
that hold the magic were cut; they are put together again by record.

Defined results: a null html is an empty payload; control characters and blanks
in urls are percent-encoded; a null url is left out; pages that share the
smallest id of a payload are all responses; a null page_id comes after all
others; repeated rows give repeated records; other columns are not archived; an
empty table gives an empty result. An archive that is damaged (a length that
leads to no record, a record that the file's end cuts) is refused, or read up to
there on demand, and the bytes left over are counted.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Rounds, stage_path, store

MAGIC = "WARC/1.1\r\n"
END = "\r\n\r\n"
MIN_REVISIT = 100
#: Rows (32-byte digest and id) of payloads that occur more than once, to broadcast at most.
BROADCAST_ROWS = 200_000


def _payloads(pages: DataFrame) -> DataFrame:
    html = F.coalesce("html", F.lit(""))
    return pages.select("page_id", "url", html.alias("html")).withColumns(
        {"bytes": F.octet_length("html"), "digest": F.sha2(F.col("html").cast("binary"), 256)}
    )


def records(pages: DataFrame, date: str = "2024-01-01T00:00:00Z") -> DataFrame:
    """One column ``value``: the text of each page's record without the closing blank lines."""
    rows = _payloads(pages)
    same = (
        rows.where(F.col("bytes") >= MIN_REVISIT)
        .groupBy("digest")
        .agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("n"))
        .where("n > 1")
        .select(F.col("digest").alias("of"), "first")
    )
    same = store(same, "warc-same")
    if same.count() <= BROADCAST_ROWS:
        same = F.broadcast(same)
    rows = rows.join(same, (F.col("digest") == F.col("of")) & (F.col("bytes") >= MIN_REVISIT), "left")
    again = F.col("first").isNotNull() & ~F.col("page_id").eqNullSafe(F.col("first"))
    http = F.concat(
        F.lit("HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: "), F.col("bytes").cast("string"), F.lit(END)
    )
    url = F.regexp_replace("url", r"[\x00-\x20\x7F]+", "%20")
    head = F.concat(
        F.lit(MAGIC + "WARC-Type: "),
        F.when(again, F.lit("revisit")).otherwise(F.lit("response")),
        F.lit("\r\nWARC-Record-ID: <urn:page:"),
        F.coalesce(F.col("page_id").cast("string"), F.lit("none")),
        F.lit(f">\r\nWARC-Date: {date}\r\n"),
        F.coalesce(F.concat(F.lit("WARC-Target-URI: "), url, F.lit("\r\n")), F.lit("")),
        F.when(
            again,
            F.concat(
                F.lit("WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest\r\nWARC-Refers-To: <urn:page:"),
                F.col("first").cast("string"),
                F.lit(">\r\n"),
            ),
        ).otherwise(F.lit("")),
        F.lit("WARC-Payload-Digest: sha256:"),
        F.col("digest"),
        F.lit("\r\nContent-Type: application/http;msgtype=response\r\nContent-Length: "),
        F.when(again, F.octet_length("http")).otherwise(F.octet_length("http") + F.col("bytes")).cast("string"),
        F.lit(END),
    )
    rows = rows.withColumn("http", http)
    return rows.select(F.concat(head, F.col("http"), F.when(again, F.lit("")).otherwise(F.col("html"))).alias("value"))


def write_archives(pages: DataFrame, path: str) -> None:
    """WARC files of ``pages`` under ``path``."""
    records(pages).write.option("lineSep", END).text(path)


CANDIDATE = (
    "file string, split bigint, at bigint, span bigint, next bigint, leaves bigint, kind string, record_id string, refers string, "
    "declared string, http_length bigint, length bigint, head bigint, whole boolean, bytes bigint, digest string"
)
_FIELDS = [x.split()[0] for x in CANDIDATE.split(", ")]
_KINDS = {"string": pa.string(), "bigint": pa.int64(), "boolean": pa.bool_()}
_ARROW = pa.schema([(x.split()[0], _KINDS[x.split()[1]]) for x in CANDIDATE.split(", ")])


def _field(name: bytes, head: bytes) -> str | None:
    found = re.search(rb"(?im)^" + name + rb":[ \t]*(.*?)\r?$", head)
    return found[1].decode("utf-8", "replace") if found else None


def _whole(block: bytes) -> tuple[int, str, int | None]:
    """Bytes and digest of a block's payload, and the length its HTTP headers declare."""
    cut = block.find(b"\r\n\r\n")
    head, payload = (block[:cut], block[cut + 4 :]) if cut >= 0 else (b"", block)
    length = _field(b"Content-Length", head)
    return len(payload), hashlib.sha256(payload).hexdigest(), int(length) if length and length.isdigit() else None


def _candidate(segment: bytes, at: int) -> dict:
    """What a segment after a magic says, if it is a record; ``at`` is the magic's place."""
    cut = segment.find(b"\r\n\r\n")
    if cut < 0:
        return {}
    head = segment[:cut]
    length = _field(b"Content-Length", head)
    if not length or not length.isdigit():
        return {}
    size, start = int(length), cut + 4
    whole = len(segment) >= start + size
    out = {
        "next": at + len(MAGIC) + start + size + len(END),
        "kind": _field(b"WARC-Type", head),
        "record_id": _field(b"WARC-Record-ID", head),
        "refers": _field(b"WARC-Refers-To", head),
        "declared": _field(b"WARC-Payload-Digest", head),
        "length": size,
        "head": start,
        "whole": whole,
    }
    if whole:
        out["bytes"], out["digest"], out["http_length"] = _whole(segment[start : start + size])
    return out


def _split_rows(file: str, split: int, rows: list[dict]) -> pa.RecordBatch:
    """Rows of one split, each with the place where its chain leaves the split."""
    leaves: dict[int, int | None] = {}
    for row in reversed(rows):
        row["leaves"] = leaves[row["at"]] = leaves.get(row["next"], row["next"]) if row.get("next") is not None else None
    return pa.RecordBatch.from_pylist([{"file": file, "split": split, **row} for row in rows], schema=_ARROW)


def _scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Candidates of each split in order; only their headers are held, until the split ends."""
    key, rows, at = None, [], 0
    for batch in batches:
        for value, file, split in zip(batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
            if (file, split) != key:
                if rows:
                    yield _split_rows(*key, rows)
                key, rows, at = (file, split), [], 0
                if split == 0:  # before the first magic; empty in our files
                    at = len(value.as_buffer())
                    rows.append({"at": -1, "span": at})
                    continue
            segment = value.as_buffer().to_pybytes()
            span = len(MAGIC) + len(segment)
            rows.append({"at": at, "span": span, **_candidate(segment, at)})
            at += span
    if rows:
        yield _split_rows(*key, rows)


def _segments(spark: SparkSession, path: str) -> DataFrame:
    raw = spark.read.option("lineSep", MAGIC).text(path)
    return raw.select(
        F.col("value").cast("binary").alias("value"), F.col("_metadata.file_path").alias("file"), F.col("_metadata.file_block_start").alias("split")
    )


def _bases(found: DataFrame) -> DataFrame:
    """Each split's first offset: the bytes that the splits before it cover."""
    before = Window.partitionBy("file").orderBy("split").rowsBetween(Window.unboundedPreceding, -1)
    sums = found.groupBy("file", "split").agg(F.sum("span").alias("covers"))
    return sums.withColumn("base", F.coalesce(F.sum("covers").over(before), F.lit(0)))


def _entries(candidates: DataFrame) -> DataFrame:
    """(file, offset) of the candidates at which a split is entered from the file's start.

    Pointer jumping over the splits: each round doubles how far a pointer
    reaches, and adds what the reached set's pointers lead to.
    """
    goes = candidates.where("leaves IS NOT NULL").select("file", "offset", F.col("leaves").alias("to"))
    heads = candidates.select("file", F.col("offset").alias("to")).distinct()
    goes = goes.join(heads, ["file", "to"])  # to candidates only
    # a pointer is needed from entries only: the start and what some pointer leads to
    entry = goes.select("file", F.col("to").alias("offset")).union(candidates.where("offset = 0").select("file", "offset")).distinct()
    jump = Rounds(goes.join(entry, ["file", "offset"]), "warc-jump")
    reached = Rounds(candidates.where("offset = 0").select("file", "offset").distinct(), "warc-reached")
    n = reached.rows.count()
    while True:
        more = reached.rows.join(jump.rows, ["file", "offset"]).select("file", F.col("to").alias("offset"))
        reached.put(reached.rows.union(more).distinct())
        before, n = n, reached.rows.count()
        if n == before:
            return reached.rows
        twice = jump.rows.select("file", F.col("offset").alias("to"), F.col("to").alias("far"))
        jump.put(jump.rows.join(twice, ["file", "to"]).select("file", "offset", F.col("far").alias("to")))


def _walk(rows: pd.DataFrame) -> pd.DataFrame:
    """The candidates of one split on the chain from its reached entries."""
    go = dict(zip(rows["offset"], rows["goes"], strict=True))
    seen: set[int] = set()
    for at in rows.loc[rows["entered"], "offset"]:
        while at in go and at not in seen:
            seen.add(at)
            at = go[at]
    return rows[rows["offset"].isin(seen)]


def _joined(key, rows: pd.DataFrame) -> pd.DataFrame:
    """A payload that was cut at magics inside it, whole again."""
    rows = rows.sort_values("part")
    text = MAGIC.encode().join(bytes(x) for x in rows["value"])
    head, length = int(rows["head"].iloc[0]), int(rows["length"].iloc[0])
    size, digest, http = _whole(text[head : head + length])
    return pd.DataFrame([[key[0], key[1], size, digest, http]], columns=["file", "offset", "bytes", "digest", "http_length"])


class DamagedArchive(ValueError):
    """Archives whose chains of records end before their files do."""


def _unreached(chain: DataFrame, bases: DataFrame) -> DataFrame:
    """file, file_bytes, reached and n_records of the files that their chain doesn't cover to the last byte."""
    size = bases.groupBy("file").agg(F.sum("covers").alias("file_bytes"))
    ends = chain.groupBy("file").agg(F.max("goes").alias("reached"), F.count(F.lit(1)).alias("n_records"))
    both = size.join(ends, "file", "left").fillna(0, ["reached", "n_records"])
    return both.where("reached <> file_bytes")


def _chains(spark: SparkSession, path: str) -> tuple[DataFrame, DataFrame]:
    """Stored candidates on the chains from the files' starts, and each split's base."""
    found = store(_segments(spark, path).mapInArrow(_scan, CANDIDATE), "warc-candidates")
    bases = store(_bases(found), "warc-bases")
    placed = found.where("at >= 0 AND next IS NOT NULL").join(bases.drop("covers"), ["file", "split"])
    placed = placed.withColumns({"offset": F.col("base") + F.col("at"), "goes": F.col("base") + F.col("next"), "leaves": F.col("base") + F.col("leaves")})
    placed = store(placed.drop("at", "next", "base", "span"), "warc-placed")
    entered = _entries(placed).withColumn("entered", F.lit(True))
    marked = placed.join(entered, ["file", "offset"], "left").fillna(False, ["entered"])
    return store(marked.groupBy("file", "split").applyInPandas(_walk, marked.schema), "warc-records"), bases


def damage(spark: SparkSession, path: str) -> DataFrame:
    """The files under ``path`` with bytes that no chain reaches, or that end inside a record: file,
    file_bytes, reached (where the chain ends) and n_records."""
    return _unreached(*_chains(spark, path))


def verified(spark: SparkSession, path: str, on_damage: str = "fail") -> DataFrame:
    """The records of the archives under ``path``: file, offset, header fields, payload bytes and digest.

    A chain that doesn't end where its file does is damage: 'fail' raises, 'keep'
    gives the records up to there (``damage`` tells what is left over).
    """
    chain, bases = _chains(spark, path)
    if on_damage == "fail":
        lost = _unreached(chain, bases).agg(F.count(F.lit(1)).alias("n"), F.min("file").alias("file"), F.sum("file_bytes").alias("b"), F.sum("reached").alias("r")).first()
        if lost["n"]:
            raise DamagedArchive(f"{lost['n']} files ({lost['file']}, ...): chains end at {lost['r']} of {lost['b']} bytes")
    elif on_damage != "keep":
        raise ValueError(f"on_damage is fail or keep, not {on_damage}")
    cut = chain.where("NOT whole")
    if not cut.isEmpty():
        chain = _with_cut(spark, path, chain, cut, bases)
    return chain.drop("goes", "leaves", "entered", "whole", "split")


def _with_cut(spark: SparkSession, path: str, chain: DataFrame, cut: DataFrame, bases: DataFrame) -> DataFrame:
    def parts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, at = None, 0
        for batch in batches:
            where = []
            for value, file, split in zip(batch.column(0), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                fresh = (file, split) != key
                key, at = (file, split), 0 if fresh else at
                where.append(-1 if fresh and split == 0 else at)
                at += len(value.as_buffer()) + (0 if fresh and split == 0 else len(MAGIC))
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(where, pa.int64())], names=["value", "file", "split", "at"])

    ends = cut.select("file", "offset", "head", "length", F.col("goes").alias("end"))
    touched = ends.join(bases, "file").where("base < end AND base + covers > offset").select("file", "split", "base", "offset", "head", "length", "end")
    again = _segments(spark, path).mapInArrow(parts, "value binary, file string, split bigint, at bigint").where("at >= 0")
    held = again.join(touched, ["file", "split"]).withColumn("part", F.col("base") + F.col("at")).where("part >= offset AND part < end")
    whole = held.select("file", "offset", "head", "length", "part", "value").groupBy("file", "offset").applyInPandas(
        _joined, "file string, offset bigint, bytes bigint, digest string, http_length bigint"
    )
    rest = chain.where("NOT whole").drop("bytes", "digest", "http_length").join(whole, ["file", "offset"])
    return chain.where("whole").unionByName(rest)


def read_pages(spark: SparkSession, path: str, on_damage: str = "fail") -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to and intact of each record.

    A revisit has no payload of its own; its HTTP headers and its digest are
    those of the full one. ``intact``: a response's payload has the digest that
    its header declares, and a revisit's size and digest are those found in a
    response of the page that it names. Null for records of other kinds.
    """
    page = "try_cast(regexp_extract({}, '^<urn:page:(-?[0-9]+)>$', 1) AS BIGINT)"
    own = F.col("kind") == "response"
    rows = verified(spark, path, on_damage).select(
        F.expr(page.format("record_id")).alias("page_id"),
        F.when(own, F.col("bytes")).otherwise(F.col("http_length")).alias("payload_bytes"),
        F.when(own, F.col("digest")).otherwise(F.regexp_replace("declared", "^sha256:", "")).alias("payload_digest"),
        F.col("kind").alias("record_type"),
        F.expr(page.format("refers")).alias("refers_to"),
        (F.col("digest") == F.regexp_replace("declared", "^sha256:", "")).alias("as_declared"),
    )
    claim = ["refers_to", "payload_bytes", "payload_digest"]
    # what revisits say, once each: a page with a third of all revisits is one row
    said = rows.where(F.col("record_type") == "revisit").select(*claim).distinct()
    full = rows.where(F.col("record_type") == "response").select(F.col("page_id").alias("refers_to"), *claim[1:]).distinct()
    true = store(said.join(full, claim).withColumn("true", F.lit(True)), "warc-claims")
    true = F.broadcast(true) if true.count() <= BROADCAST_ROWS else true
    own, again = F.col("record_type") == "response", F.col("record_type") == "revisit"
    intact = F.when(own, F.coalesce("as_declared", F.lit(False))).when(again, F.coalesce("true", F.lit(False)))
    return rows.join(true, claim, "left").select("page_id", *claim[1:], "record_type", "refers_to", intact.alias("intact"))


def round_trip(pages: DataFrame) -> DataFrame:
    """Write ``pages`` to the shared folder as archives and read them back."""
    spark = pages.sparkSession
    path = stage_path(spark, "archives")
    write_archives(pages, path)
    return read_pages(spark, path)
