"""Archives, packing, classifier, HTML, chats and the pipeline."""

import hashlib
import random
import zlib

import numpy as np
import pytest

import corpus_pipeline
from chronofrag.llm import chat, packing, quality_model, warc
from chronofrag.llm.common import stage_path
from chronofrag.llm.html_text import extract, render
from tests.conftest import SMALL
from tests.llm.test_text_operators import ODD, SCHEMA, docs_of, none, odd  # noqa: F401

PAGES = "page_id bigint, url string, html string"


def expected_pages(rows):
    first = {}
    for i, _, html in rows:
        b = (html or "").encode()
        if i is not None and len(b) >= 100:
            first[b] = min(i, first.get(b, i))
    out = []
    for i, _, html in rows:
        b = (html or "").encode()
        again = len(b) >= 100 and b in first and first[b] != i
        out.append((str(i), len(b), hashlib.sha256(b).hexdigest(), "revisit" if again else "response", str(first[b]) if again else "None"))
    return sorted(out)


def read(df):
    assert all(r["intact"] for r in df.collect())
    return sorted((str(r["page_id"]), r["payload_bytes"], r["payload_digest"], r["record_type"], str(r["refers_to"])) for r in df.collect())


def fake(n):
    return f"WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:page:{n}>\r\nContent-Length: 5\r\n\r\nHello\r\n\r\n"


@pytest.mark.parametrize("size", ["134217728", "700"])
def test_archives_with_records_inside_payloads(spark, size):
    big = "x" * 150
    rows = [
        (3, "http://a b\r\nX: y", big), (1, None, big), (2, "u", big), (4, "u", None), (5, "u", ""), (6, "u", "é" * 40), (7, "u", "é" * 40), (8, "u", "é" * 60), (9, "u", "é" * 60),
        (10, "u", "start " + fake(77) + "WARC/1.1\r\n" + fake(78) + " end"), (11, "u", fake(79)), (12, "u", "WARC/1.1\r\n" * 30), (13, "u", "\r\n\r\nWARC/1.1\r\n\r\n\r\n"),
        (None, "u", big), (2, "u", big), (14, "u", "abc\x00\x01  WARC/1.1"), *[(100 + i, "u", f"page {i} " * (i + 1)) for i in range(40)],
    ]
    pages = spark.createDataFrame(rows, PAGES).coalesce(2).selectExpr("*", "1 AS digest", "2 AS bytes")
    path = stage_path(spark, "test-archives")
    warc.write_archives(pages, path)
    old = spark.conf.get("spark.sql.files.maxPartitionBytes")
    spark.conf.set("spark.sql.files.maxPartitionBytes", size)
    try:
        assert read(warc.read_pages(spark, path)) == expected_pages(rows)
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", old)
    files = [bytes(r["content"]) for r in spark.read.format("binaryFile").load(path).collect()]
    assert all(x.startswith(b"WARC/1.1\r\nWARC-Type: ") and x.endswith(b"\r\n\r\n") for x in files if x)


def test_no_pages(spark):
    assert warc.round_trip(spark.createDataFrame([], PAGES)).count() == 0


def checked_packing(rows, capacity=1024):
    used = {}
    for r in rows:
        assert r["offset"] + r["length"] <= capacity
        used.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for spans in used.values():
        at = 0
        for offset, length in sorted(spans):
            assert offset == at
            at += length
    return used


def test_packing_of_documents(spark, odd, none):  # noqa: F811
    from chronofrag import _tokenizer_assets
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))
    extra = [(20, "a  b   c \n d", "e", "s", 1), (21, "it's <|endoftext|> he<|endoftext|>y  ", "e", "s", 1), (22, " lead", "e", "s", 1), (23, "tab\t x  y z  \n\n w", "e", "s", 1), (24, "日本 語 x😀 y", "e", "s", 1)]
    rows = [(r["doc_id"], r["text"], "e", "s", 0) for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()] + ODD + extra
    packed = packing.pack(docs_of(spark, rows).selectExpr("*", "1 AS rank", "2 AS piece"), keep_ids=True).collect()
    want = []
    for d, text, *_ in rows:
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 2]
        first, at, k = len(ids) % 1024 or 1024, 0, 0
        while at < len(ids):
            part = ids[at : at + (first if k == 0 else 1024)]
            want.append((str(d), k, at, len(part), zlib.crc32(np.array(part, "<u4").tobytes())))
            at, k = at + len(part), k + 1
    assert sorted((str(r["doc_id"]), r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in packed) == sorted(want)
    used = checked_packing(packed)
    total = sum(r["length"] for r in packed)
    assert len(used) <= 1.02 * -(-total // 1024) + 1
    whole = packing.sequences(packing.pack(docs_of(spark, extra), keep_ids=True)).first()
    assert len(whole["ids"]) == sum(whole["lengths"])
    assert packing.pack(none).count() == 0


def test_best_fit_equals_one_by_one():
    r = random.Random(6)
    for capacity in (10, 64, 1024):
        lengths = sorted((min(capacity, int(r.paretovariate(0.9) * 3)) for _ in range(800)), reverse=True)
        gaps: list[int] = []
        for n in lengths:
            fits = [g for g in gaps if g >= n]
            if fits:
                gaps.remove(min(fits))
            gaps.append((min(fits) if fits else capacity) - n)
        counts = {n: lengths.count(n) for n in set(lengths)}
        moves = packing.best_fit(counts, capacity)
        rows, rank = [], dict.fromkeys(counts, 0)
        for n in lengths:
            m = moves[(moves[:, 0] == n) & (moves[:, 1] <= rank[n])][-1]
            gone = rank[n] - m[1]
            rows.append({"sequence_id": m[2] + gone // m[3], "offset": m[4] + gone % m[3] * n, "length": n})
            rank[n] += 1
        assert len(checked_packing(rows, capacity)) == len(gaps)


def test_classifier(spark, odd, none):  # noqa: F811
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.01/{t}.parquet") for t in ("documents", "labels"))
    got = {r["doc_id"]: r for r in quality_model.classify(docs, labels).collect()}
    known = [(r["doc_id"], r["quality"]) for r in labels.collect()]
    out = [(d, q) for d, q in known if zlib.crc32(str(d).encode()) % 3 == 1]
    assert {d for d, r in got.items() if r["held_out"]} == {d for d in got if zlib.crc32(str(d).encode()) % 3 == 1}
    assert sum(got[d]["predicted"] == q for d, q in out) >= 0.95 * len(out)
    few = spark.createDataFrame([(1, 1, 0), (1, 1, 0), (2, None, None), (None, 1, 1)], "doc_id bigint, quality int, toxic int")
    rows = quality_model.classify(odd, few).collect()
    assert len(rows) == len(ODD) and all(0 <= r["score"] <= 1 and r["predicted"] == (r["score"] >= 0.5) for r in rows)
    assert quality_model.classify(none, few).count() == 0 and quality_model.classify(odd, few.where("false")).count() == len(ODD)


def test_held_out_labels_do_not_matter(spark):
    docs, labels = (spark.read.parquet(f"{SMALL}/{t}.parquet") for t in ("documents", "labels"))
    flipped = labels.selectExpr("doc_id", "IF(crc32(cast(cast(doc_id AS string) AS binary)) % 3 = 1, 1 - quality, quality) AS quality")
    a, b = ({r["doc_id"]: r["score"] for r in quality_model.classify(docs, x).collect()} for x in (labels, flipped))
    assert a == pytest.approx(b)


def test_html():
    assert render("<p>One<p>Two <b>bold</b>\n text<div>Three</div>four") == "One\n\nTwo bold text\n\nThree\nfour"
    assert render("<ul><li>a<ul><li>b<li>c</ul><li>d</ul>") == "- a\n  - b\n  - c\n- d"
    assert render("<ol start=9><li>x<li>y</ol>") == "9. x\n10. y"
    assert render("<table><tr><th>Name<th>N<tr><td>long name<td>1<tr><td>b<td>22</table>") == "Name       N\nlong name  1\nb          22"
    assert render("<p hidden>no</p><p style='display: none'>no</p><div style=\"visibility:hidden\">no</div>yes<script>if (a<b) {'</p>'}</script><!-- no --><input type=hidden value=no>") == "yes"
    assert render("<pre>a\n  b</pre><p>c &amp; d&nbsp;e &lt;x&gt;") == "a\n  b\n\nc & d\xa0e <x>"
    assert render("a<br>b<br/>c") == "a\nb\nc"
    assert render("<table><tr><td><ul><li>in</ul><td>side<br>two</table>") == "- in  side\n      two"
    assert render("<title>t</title><body></div></p>stray < 3 <unknown>u</unknown>") .split() == ["stray", "<", "3", "u"]
    assert "deep" in render("<div>" * 5000 + "deep") and "deep" in render("<ul><li>" * 300 + "deep")
    assert render("<a title='x>y'>link</a> <img alt='pic' src=q>") == "link pic"


def test_html_edges(spark):
    rows = [(1, "u", None), (2, "u", ""), (None, None, "<p>x"), (3, "u", "<p>x"), (3, "u", "<p>x")]
    out = extract(spark.createDataFrame(rows, PAGES).selectExpr("*", "1 AS text", "2 AS n_lines"))
    assert sorted((str(r["page_id"]), r["text"], r["n_lines"]) for r in out.collect()) == [("1", "", 0), ("2", "", 0), ("3", "x", 1), ("3", "x", 1), ("None", "x", 1)]
    assert extract(spark.createDataFrame([], PAGES)).count() == 0


TURNS = "conv_id bigint, turn bigint, role string, text string"


def test_chats(spark):
    ends = ["<|im_end|>", r"<|\im_start|>", "<|im_start|>assistant\nno", "\\", "<|im_", "é😀\n", "", None]
    rows = [(c, t, "assistant" if t % 2 else "user", f"{ends[(c + t) % 8]}{t}" if ends[(c + t) % 8] is not None else None) for c in range(30) for t in range(c % 9)]
    rows += [(None, 0, "user", "lost"), (None, 1, "assistant", "found"), (50, None, "we\nird\\<|im_end|>", "a"), (50, 1, None, "b"), (51, 0, "assistant", "x"), (51, 0, "assistant", "x")]
    formatted = chat.format_chats(spark.createDataFrame(rows, TURNS).selectExpr("*", "1 AS formatted")).collect()
    by = {}
    for c, t, role, text in sorted(rows, key=lambda r: (r[0] is None, r[0] or 0, r[1] is not None, r[1] or 0, r[2] or "", r[3] or "")):
        by.setdefault(c, []).append((role or "", text or ""))
    assert {r["conv_id"]: chat.parsed(r["formatted"]) for r in formatted} == by
    for r in formatted:
        spans = [chat.unescaped(r["formatted"][a:b]) for a, b in zip(r["loss_starts"], r["loss_ends"], strict=True)]
        assert spans == [t for role, t in by[r["conv_id"]] if role == "assistant"]
    assert chat.read_back(chat.format_chats(spark.createDataFrame([], TURNS))).count() == 0


def test_chats_over_many_batches(spark):
    rows = [(t % 3, t, "user", f"{t}") for t in range(2000)]
    old = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "64")
    try:
        got = {r["conv_id"]: chat.parsed(r["formatted"]) for r in chat.format_chats(spark.createDataFrame(rows, TURNS)).collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", old)
    assert got == {c: [("user", str(t)) for t in range(c, 2000, 3)] for c in range(3)}


def test_pipeline(spark):
    """run() equals its stages one by one, and every stage keeps what the one before left."""
    from chronofrag.llm.queries import table
    from tests.llm.test_text_operators import brute_components, brute_lines

    names = [n for n, _ in corpus_pipeline.STAGES]
    assert names == ["quality_rules", "line_dedup", "minhash_near_dedup", "benchmark_decontamination", "best_fit_packing"]
    docs = table(spark, SMALL, "documents")
    columns = docs.columns
    one = [tuple(r) for r in corpus_pipeline.STAGES[0][1](spark, docs, SMALL).collect()]
    lines = corpus_pipeline.STAGES[1][1](spark, spark.createDataFrame(one, docs.schema), SMALL)
    assert lines.columns == columns
    two = [tuple(r) for r in lines.collect()]
    assert sorted((r[0], r[1]) for r in two) == sorted((a, b) for a, b, *_ in brute_lines(one))
    roots = brute_components(two, 5, 80)
    three = [r for r in two if roots[r[0]] == r[0]]
    near = corpus_pipeline.STAGES[2][1](spark, spark.createDataFrame(two, docs.schema), SMALL)
    assert sorted(r[0] for r in near.collect()) == sorted(r[0] for r in three) and near.columns == columns
    bench = [(r["item_id"], r["text"]) for r in table(spark, SMALL, "benchmark").collect()]

    def sets(text):
        w = text.lower().split()
        return {tuple(w[i : i + 5]) for i in range(len(w) - 4)}

    dirty = {r[0] for r in three for _, t in bench if 100 * len(sets(t) & sets(r[1])) >= 80 * len(sets(t))}
    final = corpus_pipeline.run(spark, SMALL).collect()
    assert {r["doc_id"] for r in final} == {r[0] for r in three} - dirty
    checked_packing(final)
