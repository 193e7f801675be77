"""A quality classifier: regularised quadratic discriminant analysis.

Documents are described by transformed statistics of their whole text. Each
class gets a mean and a covariance, shrunk towards a scaled identity; both come
from sums over *all* labelled training rows, added up on the executors, so the
fit has no sample and its size doesn't depend on the input. The covariances'
Cholesky factors are computed once and travel with the scorer; a score is the
logistic of the difference of the classes' Mahalanobis log densities plus the
log prior.

Labels of held-out rows (crc32 of the id as text, mod 3, is 1) are never read
by the fit, and id, language, source and labels are no inputs of a score.

Defined results: a null text is an empty one, and empty texts get a score; a
null doc_id is never held out and has no label; null labels are ignored and
repeated ones count once; without rows of both classes every score is the share
of class 1, or 0.5; repeated rows are scored as often as they come; an empty
table gives an empty one.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import store
from .quality_rules import measured

#: How far a class covariance moves to the identity, and the least variance.
SHRINK, RIDGE = 0.05, 1e-4
#: How many statistics a text has.
STATISTICS = 13
FOLDS, HELD_OUT = 3, 1


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == HELD_OUT, F.lit(False))


def _share(part: Column, whole: Column) -> Column:
    return F.when(whole > 0, part / whole).otherwise(F.lit(0.0))


def statistics(docs: DataFrame) -> DataFrame:
    """``doc_id`` and ``x``: the transformed statistics of each text, in a fixed order."""
    t = F.coalesce(F.col("text"), F.lit(""))
    rows = measured(docs.select("doc_id", "text"))
    for name, pattern in (("upper", r"\p{Lu}"), ("digits", r"\d"), ("bangs", r"[!?]"), ("stops", r"[.,;:]"), ("bars", r"[|]"), ("marks", r"[#*$%&]")):
        rows = rows.withColumn(name, F.regexp_count(t, F.lit(pattern)))
    rows = rows.withColumn("feeds", F.size(F.split(t, "\n"))).withColumn("wide", F.octet_length(t) - F.char_length(t)).drop("text")
    rows = store(rows, "quality-statistics")
    n, chars = F.col("n_words"), F.col("word_chars")
    root = lambda part, whole: F.sqrt(_share(F.col(part), whole))
    x = [
        F.log1p(n),
        F.log1p(_share(chars, n)),
        root("n_symbols", n),
        root("n_repeat_words", n),
        root("n_dup_lines", F.col("n_lines")),
        root("upper", chars),
        root("digits", chars),
        root("bangs", n),
        root("stops", n),
        root("bars", n),
        root("marks", n),
        F.log1p(_share(n, F.col("feeds"))),
        root("wide", chars),
    ]
    return rows.select("doc_id", F.array(*[c.cast("double") for c in x]).alias("x"))


def _sums(rows: DataFrame, d: int) -> dict[int, np.ndarray]:
    """Count, sums and products of each class's ``d`` statistics: two rows of a fixed width reach the driver."""
    x = [F.col("x")[i] for i in range(d)]
    one = [F.count(F.lit(1)).cast("double"), *map(F.sum, x), *[F.sum(x[i] * x[j]) for i in range(d) for j in range(i, d)]]
    out = {}
    for r in rows.groupBy("label").agg(*[c.alias(f"v{k}") for k, c in enumerate(one)]).collect():
        v = np.array(r[1:], float)
        products = np.zeros((d, d))
        products[np.triu_indices(d)] = v[d + 1 :]
        out[r["label"]] = np.concatenate([v[: d + 1], (products + np.triu(products, 1).T).ravel()])
    return out


@dataclass(frozen=True)
class Model:
    """Shift and scale of the statistics; per class mean, inverse Cholesky factor, log density's constant."""

    shift: np.ndarray
    scale: np.ndarray
    means: list[np.ndarray]
    factors: list[np.ndarray]
    constants: list[float]
    prior: float

    def score(self) -> Column:
        """Of the array ``x``: the factors are constants of one expression, so no row leaves the JVM."""
        if not self.factors:
            return F.lit(self.prior)
        number = lambda v: f"({float(v)!r}D)"
        log = []
        for mean, factor, constant in zip(self.means, self.factors, self.constants, strict=True):
            slope, start = factor / self.scale, -factor @ (self.shift / self.scale + mean)
            terms = [" + ".join([number(start[i]), *[f"{number(slope[i, j])} * x[{j}]" for j in range(i + 1)]]) for i in range(len(start))]
            log.append(f"({number(constant)} - 0.5D * (" + " + ".join(f"power({t}, 2)" for t in terms) + "))")
        return F.expr(f"1D / (1D + exp(greatest(least({log[0]} - {log[1]}, 500D), -500D)))")


def fit(statistics_: DataFrame, labels: DataFrame, shrink: float = SHRINK) -> Model:
    """The model of all labelled rows that aren't held out."""
    known = labels.select("doc_id", F.col("quality").cast("int").alias("label")).where("doc_id IS NOT NULL AND label IN (0, 1)")
    known = known.where(~held_out(F.col("doc_id"))).distinct()
    rows = statistics_.join(known, "doc_id").select("label", "x")
    d = STATISTICS
    sums = _sums(rows, d)
    if len(sums) < 2:
        share = float(next(iter(sums))) if sums else 0.5
        return Model(np.zeros(0), np.ones(0), [], [], [], share)
    n = np.array([sums[c][0] for c in (0, 1)])
    first = [sums[c][1 : d + 1] for c in (0, 1)]
    second = [sums[c][d + 1 :].reshape(d, d) for c in (0, 1)]
    shift = (first[0] + first[1]) / n.sum()
    spread = np.diag(second[0] + second[1]) / n.sum() - shift**2
    scale = np.sqrt(np.maximum(spread, 1e-12))
    scale[scale < 1e-5] = 1.0
    means, factors, constants = [], [], []
    for c in (0, 1):
        mean = first[c] / n[c]
        cov = (second[c] / n[c] - np.outer(mean, mean)) / np.outer(scale, scale)
        cov = (1 - shrink) * cov + shrink * max(np.trace(cov) / d, RIDGE) * np.eye(d) + RIDGE * np.eye(d)
        low = np.linalg.cholesky(cov)
        means.append((mean - shift) / scale)
        factors.append(np.linalg.inv(low))
        constants.append(float(np.log(n[c] / n.sum()) - np.log(np.diag(low)).sum()))
    return Model(shift, scale, means, factors, constants, float(n[1] / n.sum()))


def classify(docs: DataFrame, labels: DataFrame, shrink: float = SHRINK) -> DataFrame:
    """doc_id, held_out, score and predicted of each row of ``docs``."""
    stats = store(statistics(docs), "quality-x")
    model = fit(stats, labels, shrink)

    rows = stats.withColumn("score", model.score())
    return rows.select(
        "doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", F.when(F.col("score") >= 0.5, 1).otherwise(0).alias("predicted")
    )
