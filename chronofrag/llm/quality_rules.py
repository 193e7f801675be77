"""Quality rules with thresholds that follow each language and source.

Every document is measured once. The measures go into quantile sketches: for
each (language, source, measure) a histogram over logarithmic buckets, so that
two sketches merge by adding counts and a quantile has a known relative error.
A document is rejected where it lies beyond a fence that its own group's sketch
gives. The fence of a measure that junk raises starts at the median and is
spaced by the *lower* half-spread (median less the low decile), and the other
way round, so that up to half of a group may be junk without moving it.

Groups with too few documents take the sketch of their language (the sum of its
sources' sketches), languages with too few that of the whole corpus.

Defined results: a null text is an empty one and fails the base rules; null
language or source form a group of their own; rows repeated in the input stay
repeated; other columns pass through; an empty table gives an empty one.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import BLANKS, free_name, let, store, windows, word_hashes, words

SYMBOLS = r"[#*$%&|<>]"
REPEAT_WIDTH = 5
BASE = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
#: Half of a sketch's relative error; one bucket spans a factor of (1 + A) / (1 - A).
ACCURACY = 0.01


@dataclass(frozen=True)
class Measure:
    """``high``: junk has more of it; spread and share keep the fence off the bulk."""

    name: str
    over: str
    under: str
    high: bool
    times: float
    least_spread: float


#: What is compared with the fences: over / under. Fixed values of this operator.
MEASURES = (
    Measure("symbols", "n_symbols", "n_words", True, 6.0, 0.025),
    Measure("dup_lines", "n_dup_lines", "n_lines", True, 6.0, 0.05),
    Measure("repeats", "n_repeat_words", "n_words", True, 6.0, 0.025),
    Measure("long_words", "word_chars", "n_words", True, 6.0, 0.75),
    Measure("short_words", "word_chars", "n_words", False, 6.0, 0.40),
)
MIN_GROUP = 50


def _covered(hashes: Column) -> Column:
    """Words inside windows whose hash occurs again in the same array."""

    def from_sorted(s: Column) -> Column:
        again = F.filter(
            s,
            lambda e, j: F.coalesce(F.get(s, j - 1)["h"] == e["h"], F.lit(False))
            | F.coalesce(F.get(s, j + 1)["h"] == e["h"], F.lit(False)),
        )
        return let(F.sort_array(F.transform(again, lambda e: e["i"])), total)

    def total(p: Column) -> Column:
        steps = F.transform(
            p, lambda x, j: F.least(F.lit(REPEAT_WIDTH), F.coalesce(F.get(p, j + 1) - x, F.lit(REPEAT_WIDTH)))
        )
        return F.aggregate(steps, F.lit(0).cast("bigint"), lambda a, x: a + x)

    pairs = F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i")))
    return let(F.sort_array(pairs), from_sorted)


def measured(df: DataFrame, text: str = "text") -> DataFrame:
    """``df`` with the six counts of each whole text, all as long.

    The counts of words are one expression that binds its parts, so that no
    part is computed again for each word wherever Catalyst moves it.
    """
    t = F.coalesce(F.col(text), F.lit(""))

    def of_windows(w: Column, x: Column) -> Column:
        again = F.when(F.size(F.array_distinct(x)) < F.size(x), _covered(x)).otherwise(F.lit(0).cast("bigint"))
        return F.struct(
            F.size(w).cast("bigint").alias("n_words"), F.length(F.array_join(w, "")).cast("bigint").alias("word_chars"), again.alias("n_repeat_words")
        )

    def of_words(w: Column) -> Column:
        return let(word_hashes(w), lambda h: let(windows(h, F.size(h), REPEAT_WIDTH), lambda x: of_windows(w, x)))

    def of_lines(lines: Column) -> Column:
        n = F.size(lines).cast("bigint")
        return F.struct(n.alias("n_lines"), (n - F.size(F.array_distinct(lines))).alias("n_dup_lines"))

    worded = F.filter(F.split(t, "\n"), lambda x: F.length(F.btrim(x, F.lit(BLANKS))) > 0)
    m, n = free_name(df, "word_counts"), free_name(df, "line_counts")
    df = df.withColumns({m: let(words(F.col(text)), of_words), n: let(worded, of_lines), "n_symbols": F.regexp_count(t, F.lit(SYMBOLS)).cast("bigint")})
    return df.withColumns(
        {c: F.col(f"{m}.{c}") for c in ("n_words", "word_chars", "n_repeat_words")} | {c: F.col(f"{n}.{c}") for c in ("n_lines", "n_dup_lines")}
    ).drop(m, n)


def base_failed() -> Column:
    return (F.col("n_words") < 10) | (100 * F.col("n_repeat_words") > 20 * F.col("n_words"))


def _value(m: Measure) -> Column:
    under = F.col(m.under)
    return F.when(under > 0, F.col(m.over) / under).otherwise(F.lit(0.0))


def _log_gamma() -> float:
    return math.log((1 + ACCURACY) / (1 - ACCURACY))


def sketches(features: DataFrame) -> DataFrame:
    """Mergeable sketches: lang, source, measure, bucket, n. Bucket is null for zero."""
    cells = F.explode_outer(
        F.array(
            *[
                F.struct(
                    F.lit(k).alias("measure"),
                    F.when(_value(m) > 0, F.ceil(F.log(_value(m)) / F.lit(_log_gamma())).cast("int")).alias("bucket"),
                )
                for k, m in enumerate(MEASURES)
            ]
        )
    )
    rows = features.where(~base_failed()).select("lang", "source", cells.alias("c"))
    return rows.groupBy("lang", "source", "c.measure", "c.bucket").agg(F.count(F.lit(1)).alias("n"))


def _quantiles(cells: DataFrame, keys: list[str]) -> DataFrame:
    """Median, low and high decile of each sketch, with its number of documents."""
    order = Window.partitionBy(*keys, "measure").orderBy(F.col("bucket").asc_nulls_first())
    run = cells.groupBy(*keys, "measure", "bucket").agg(F.sum("n").alias("n"))
    run = run.withColumn("upto", F.sum("n").over(order.rowsBetween(Window.unboundedPreceding, 0)))
    run = run.withColumn("all", F.sum("n").over(Window.partitionBy(*keys, "measure")))
    middle = F.coalesce(
        F.exp(F.col("bucket") * F.lit(_log_gamma())) * F.lit(1 - ACCURACY), F.lit(0.0)
    )
    at = lambda q: F.min(F.when(F.col("upto") >= F.col("all") * F.lit(q), middle))
    return run.groupBy(*keys, "measure").agg(
        at(0.5).alias("mid"), at(0.1).alias("low"), at(0.9).alias("high"), F.max("all").alias("docs")
    )


def fences(cells: DataFrame, min_group: int = MIN_GROUP) -> DataFrame:
    """One row for each (lang, source): an upper or lower bound for every measure."""
    whole = cells.withColumn("any", F.lit(1))
    own = _quantiles(cells, ["lang", "source"])
    lang = _quantiles(cells, ["lang"]).withColumnsRenamed({c: f"l_{c}" for c in ("lang", "measure", "mid", "low", "high", "docs")})
    all_ = _quantiles(whole, ["any"]).drop("any").withColumnsRenamed({c: f"a_{c}" for c in ("measure", "mid", "low", "high", "docs")})
    x = own.join(lang, own["lang"].eqNullSafe(lang["l_lang"]) & (own["measure"] == lang["l_measure"]))
    x = x.join(all_, x["measure"] == all_["a_measure"])

    def pick(c: str) -> Column:
        return (
            F.when(F.col("docs") >= min_group, F.col(c))
            .when(F.col("l_docs") >= min_group, F.col(f"l_{c}"))
            .otherwise(F.col(f"a_{c}"))
        )

    x = x.select("lang", "source", "measure", *[pick(c).alias(c) for c in ("mid", "low", "high")])
    bounds = []
    for k, m in enumerate(MEASURES):
        spread = F.col("mid") - F.col("low") if m.high else F.col("high") - F.col("mid")
        step = F.lit(m.times) * F.greatest(spread, F.lit(m.least_spread))
        bound = F.col("mid") + step if m.high else F.col("mid") - step
        bounds.append(F.max(F.when(F.col("measure") == k, bound)).alias(f"fence_{m.name}"))
    return x.groupBy("lang", "source").agg(*bounds)


def _within() -> Column:
    ok = F.lit(True)
    for m in MEASURES:
        fence = F.col(f"fence_{m.name}")
        beyond = _value(m) > fence if m.high else _value(m) < fence
        ok = ok & ~F.coalesce(beyond, F.lit(False))
    return ok


def judge(features: DataFrame, bounds: DataFrame) -> DataFrame:
    """Join measures with their group's fences: adds base_failed and kept.

    A plain equi-join: Spark broadcasts the fences only while they are small,
    and splits a source that holds much of the rows otherwise.
    """
    lang, source = free_name(features, "fence_lang"), free_name(features, "fence_source")
    bounds = bounds.withColumnsRenamed({"lang": lang, "source": source})
    joined = features.join(
        bounds, features["lang"].eqNullSafe(bounds[lang]) & features["source"].eqNullSafe(bounds[source]), "left"
    )
    failed = F.coalesce(base_failed(), F.lit(True))
    # one sum, not a conjunction: a filter on it stays whole, above the measures and the join
    kept = F.when(failed, 1).otherwise(0) + F.when(_within(), 0).otherwise(1) == 0
    return joined.withColumns({"base_failed": failed, "kept": kept}).drop(
        lang, source, *[f"fence_{m.name}" for m in MEASURES]
    )


def quality_rules(docs: DataFrame, min_group: int = MIN_GROUP) -> DataFrame:
    """doc_id, lang, source, the counts, base_failed and kept of each row of ``docs``."""
    features = store(measured(docs.select("doc_id", "lang", "source", "text")).drop("text"), "quality-features")
    bounds = store(fences(sketches(features), min_group), "quality-fences")
    return judge(features, bounds)


def filter_quality(docs: DataFrame, min_group: int = MIN_GROUP) -> DataFrame:
    """The rows of ``docs`` that the rules keep, with all their columns.

    The texts are read twice, once for the sketches and once for the verdict;
    they are moved only if the fences are too many to broadcast.
    """
    pick = [c for c in docs.columns]
    bare = docs.select("lang", "source", "text")
    features = store(measured(bare).drop("text"), "quality-features")
    bounds = store(fences(sketches(features), min_group), "quality-fences")
    work = {c: free_name(docs, f"keep_{c}") for c in pick if c in {*BASE, "n_lines", "base_failed", "kept"}}
    held = docs.withColumnsRenamed(work)
    kept = judge(measured(held), bounds).where("kept")
    return kept.select(*[F.col(f"`{work.get(c, c)}`").alias(c) for c in pick])
