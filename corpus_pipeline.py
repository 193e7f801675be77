"""The corpus pipeline: quality rules, line dedup, near dedup, decontamination, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written
as Parquet and read again as the next one's ``docs``. All but the last return
the columns of ``documents``. No SQL expresses the last stage, so ORACLE_SQL is
None and the tests hold run() against a brute-force version.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from chronofrag.llm.common import store
from chronofrag.llm.decontaminate import drop_contaminated
from chronofrag.llm.line_dedup import line_dedup
from chronofrag.llm.near_dedup import drop_near_duplicates
from chronofrag.llm.packing import pack
from chronofrag.llm.quality_rules import filter_quality
from chronofrag.llm.queries import table

ORACLE_SQL = None


def _quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return filter_quality(docs)


def _lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without shared lines; n_chars follows the text."""
    return line_dedup(docs).drop("n_lines", "n_dropped").selectExpr(
        *[f"char_length(text) AS `{c}`" if c == "n_chars" else f"`{c}`" for c in docs.columns]
    )


def _near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_near_duplicates(docs)


def _clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return drop_contaminated(docs, table(spark, sf_dir, "benchmark"))


def _pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return pack(docs)


STAGES: list[tuple[str, Callable[[SparkSession, DataFrame, str], DataFrame]]] = [
    ("quality_rules", _quality),
    ("line_dedup", _lines),
    ("minhash_near_dedup", _near),
    ("benchmark_decontamination", _clean),
    ("best_fit_packing", _pack),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for name, stage in STAGES[:-1]:
        docs = store(stage(spark, docs, sf_dir), f"pipeline-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)
