"""Damaged archives, revisits that don't match, chats taken in groups, and the classifier's fit computed directly."""

import zlib

import numpy as np
import pyarrow as pa
import pytest

from chronofrag.llm import chat, quality_model, warc
from chronofrag.llm.common import stage_path
from tests.conftest import SMALL

PAGES = "page_id bigint, url string, html string"


def archive(spark, rows, change):
    """One file of ``rows``' records, with a text changed in it."""
    path = stage_path(spark, "test-damage")
    warc.write_archives(spark.createDataFrame(rows, PAGES).coalesce(1), f"{path}/a")
    (text,) = [bytes(r["content"]).decode() for r in spark.read.format("binaryFile").load(f"{path}/a").collect() if r["length"]]
    changed = change(text)
    # the text writer ends a value with its separator, so the last one is left to it
    end = "\r\n\r\n" if changed.endswith("\r\n\r\n") else "\n"
    spark.createDataFrame([(changed.removesuffix(end),)], "value string").coalesce(1).write.option("lineSep", end).text(f"{path}/b")
    return f"{path}/b"


ROWS = [(i, "u", f"page {i} " * 20) for i in range(20)]


@pytest.mark.parametrize(
    "change, kept",
    [
        (lambda t: t.replace("page:5>\r\n", "page:5>\r\nX: ", 1).replace("Content-Length: 2", "Content-Length: 9", 1), None),
        (lambda t: t[: len(t) // 2], None),
        (lambda t: t + "rubbish at the end", 20),
        (lambda t: "rubbish at the start" + t, 0),
    ],
)
def test_damage_is_never_silent(spark, change, kept):
    path = archive(spark, ROWS, change)
    with pytest.raises(warc.DamagedArchive):
        warc.read_pages(spark, path)
    (row,) = warc.damage(spark, path).collect()
    assert row["reached"] != row["file_bytes"]
    n = warc.read_pages(spark, path, "keep").count()
    assert n == row["n_records"] and n <= 20 and (kept is None or n == kept)


def test_whole_archives_have_no_damage(spark):
    path = archive(spark, ROWS, lambda t: t)
    assert warc.damage(spark, path).count() == 0 and warc.read_pages(spark, path).count() == 20


def test_revisits_are_checked_against_their_response(spark):
    same = "the same payload, long enough to be stored once only; " * 3
    rows = [(1, "u", same), (2, "u", same), (3, "u", same), (4, "u", "other " * 30)]
    good = warc.read_pages(spark, archive(spark, rows, lambda t: t))
    assert all(r["intact"] for r in good.collect())
    # a revisit that names another page, and a response whose bytes differ from its digest
    moved = archive(spark, rows, lambda t: t.replace("WARC-Refers-To: <urn:page:1>", "WARC-Refers-To: <urn:page:4>", 1))
    assert sorted(r["page_id"] for r in warc.read_pages(spark, moved).where("NOT intact").collect()) == [2]
    spoilt = archive(spark, rows, lambda t: t.replace("the same", "THE SAME", 1))
    assert sorted(r["page_id"] for r in warc.read_pages(spark, spoilt).where("NOT intact").collect()) == [1, 2, 3]


def test_chats_in_groups_are_the_same():
    turns = [(c, "assistant" if t % 2 else "user", f"é{c} " * t + "<|im_end|>") for c in [*range(25), None] for t in range(c or 3)]
    table = pa.table({"conv_id": pa.array([t[0] for t in turns], pa.int64()), "role": [t[1] for t in turns], "text": [t[2] for t in turns]})
    whole = [r for b in chat._whole(table) for r in b.to_pylist()]
    for at_once in (1, 100, 1000):
        groups = list(chat._whole(table, at_once))
        assert len(groups) > 2 and [r for b in groups for r in b.to_pylist()] == whole


def test_the_fit_computed_directly(spark):
    """Scores of the sums' model against means, covariances and densities taken over all rows at once."""
    docs, labels = (spark.read.parquet(f"{SMALL}/{t}.parquet") for t in ("documents", "labels"))
    x = {r["doc_id"]: np.array(r["x"]) for r in quality_model.statistics(docs).collect()}
    y = {r["doc_id"]: r["quality"] for r in labels.collect() if zlib.crc32(str(r["doc_id"]).encode()) % 3 != 1 and r["quality"] is not None}
    rows = np.array([x[d] for d in y])
    of = np.array([y[d] for d in y])
    shift, scale = rows.mean(0), rows.std(0)
    scale[scale < 1e-5] = 1.0
    z = (rows - shift) / scale
    log = {}
    every = (np.array([x[d] for d in sorted(x)]) - shift) / scale
    for c in (0, 1):
        mine = z[of == c]
        cov = np.cov(mine.T, bias=True)
        cov = (1 - quality_model.SHRINK) * cov + (quality_model.SHRINK * np.trace(cov) / len(cov) + quality_model.RIDGE) * np.eye(len(cov))
        away = every - mine.mean(0)
        log[c] = np.log((of == c).mean()) - 0.5 * np.linalg.slogdet(cov)[1] - 0.5 * np.einsum("ij,jk,ik->i", away, np.linalg.inv(cov), away)
    want = 1 / (1 + np.exp(np.clip(log[0] - log[1], -500, 500)))
    got = {r["doc_id"]: r["score"] for r in quality_model.classify(docs, labels).collect()}
    assert [got[d] for d in sorted(x)] == pytest.approx(want.tolist(), abs=1e-6)
