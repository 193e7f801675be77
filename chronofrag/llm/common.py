"""Expressions and helpers that several corpus operators share."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Callable
from functools import lru_cache

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Characters that separate words: space, tab, line feed, vertical tab, form feed, carriage return.
BLANKS = " \t\n\x0b\x0c\r"
BLANK_RUN = r"[\x20\x09-\x0D]+"
UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """Bind ``value`` once inside an expression, whatever ``body`` does with it."""
    return F.transform(F.array(value), body)[0]


def lower_ascii(text: Column) -> Column:
    """A-Z in lower case and nothing else changed; pure ASCII takes the quick built-in."""
    return F.when(F.octet_length(text) == F.char_length(text), F.lower(text)).otherwise(
        F.translate(text, UPPER, UPPER.lower())
    )


def words(text: Column) -> Column:
    """Maximal runs of non-blank characters, in order; a null text has none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), BLANK_RUN), "")


def word_hashes(word_array: Column) -> Column:
    return F.transform(word_array, lambda w: F.xxhash64(w))


def windows(hashes: Column, n: Column, width: int) -> Column:
    """A 64-bit hash for every ``width`` neighbouring words; none where the text is shorter."""
    return F.when(
        n >= width,
        F.transform(
            F.sequence(F.lit(0), n - width),
            lambda i: F.xxhash64(*[hashes[i + k] for k in range(width)]),
        ),
    ).otherwise(F.array().cast("array<bigint>"))


def each_window(text: Column, widths: list[int]) -> Column:
    """Hashes of the distinct windows of all ``widths`` of a whole text, lower-cased.

    One expression that binds its parts: Catalyst may move or repeat it, and no
    part is then computed again for each window.
    """

    def cut(h: Column) -> Column:
        return F.array_distinct(F.concat(*[windows(h, F.size(h), k) for k in widths]))

    return let(word_hashes(words(lower_ascii(text))), cut)


def shingles(text: Column, width: int) -> Column:
    """The set of distinct word shingles of a whole text as 64-bit hashes.

    Fewer than ``width`` words make one shingle of the whole sequence; no words
    make an empty set.
    """

    def cut(h: Column) -> Column:
        n = F.size(h)
        return (
            F.when(n == 0, F.array().cast("array<bigint>"))
            .when(n < width, F.array(F.xxhash64(h)))
            .otherwise(F.array_distinct(windows(h, n, width)))
        )

    return let(word_hashes(words(lower_ascii(text))), cut)


@lru_cache(maxsize=1)
def _own_dir() -> str:
    path = tempfile.mkdtemp(prefix="chronofrag-")
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    return path


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share, as the cluster names it.

    Where none is named a local master takes a temporary folder, which goes with
    the process. Executors on other machines couldn't read that, so any other
    master is refused.
    """
    path = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if path:
        return path.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("spark.checkpoint.dir has to name a folder that driver and executors share")
    return _own_dir()


def stages_dir(spark: SparkSession) -> str:
    """All that this application stores, in one folder."""
    return f"{shared_dir(spark)}/chronofrag-{spark.sparkContext.applicationId}"


def stage_path(spark: SparkSession, what: str) -> str:
    return f"{stages_dir(spark)}/{what}-{uuid.uuid4().hex}"


def discard(spark: SparkSession, path: str) -> None:
    """Remove a folder that nothing reads any more."""
    there = spark._jvm.org.apache.hadoop.fs.Path(path)
    there.getFileSystem(spark._jsc.hadoopConfiguration()).delete(there, True)


def clean(spark: SparkSession) -> None:
    """Remove all that this application stored; for when its results have been written or are no longer wanted."""
    discard(spark, stages_dir(spark))


def store(df: DataFrame, what: str = "stage", path: str | None = None) -> DataFrame:
    """Write rows to the shared folder and read them back: lineage ends there,
    later readers take only the columns they need, and a lost executor costs
    nothing that was written before."""
    spark = df.sparkSession
    path = path or stage_path(spark, what)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


class Rounds:
    """A table that each round of an iteration replaces: stored, and the one before removed."""

    def __init__(self, rows: DataFrame, what: str) -> None:
        self.what, self.path = what, ""
        self.put(rows)

    def put(self, rows: DataFrame) -> None:
        spark, old = rows.sparkSession, self.path
        self.path = stage_path(spark, self.what)
        self.rows = store(rows, path=self.path)
        if old:
            discard(spark, old)


def free_name(df: DataFrame, wanted: str) -> str:
    """A column name that ``df`` doesn't have yet."""
    taken = {c.lower() for c in df.columns}
    while wanted.lower() in taken:
        wanted = f"_{wanted}"
    return wanted
