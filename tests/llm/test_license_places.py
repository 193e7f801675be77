"""All places of a notice, and notices that are common in source files."""

import random
import re

from chronofrag.llm import licenses, queries
from tests.conftest import SMALL

VOCAB = [f"w{i}" for i in range(400)]


def rows_of(spark, texts, **kw):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    return licenses.scan_licenses(docs, **kw).collect()


def test_each_place_of_a_notice(spark):
    r = random.Random(8)
    notice = {t: licenses.TEMPLATES[t][-1] for t in ("MIT", "Apache-2.0", "GPL-3.0")}
    texts, expected = [], set()
    for d, gap in enumerate((0, 1, 7, 30, 400, 40_000)):
        words: list[str] = []
        for t in ["MIT", "MIT", "GPL-3.0", "MIT", "Apache-2.0", "Apache-2.0", "MIT"]:
            own = notice[t].replace(",", "").split()
            expected.add((d, t, notice[t], len(words), len(words) + len(own) - 1))
            words += own + r.choices(VOCAB, k=gap)
        texts.append(" ".join(words))
    got = [(x["doc_id"], x["license"], x["template"], x["first_word"], x["last_word"]) for x in rows_of(spark, texts)]
    assert len(got) == len(set(got))
    assert {x for x in got if x[2] in notice.values()} == expected


def test_edited_copies_side_by_side(spark):
    text = licenses.TEMPLATES["Apache-2.0"][2]
    words = text.replace(",", "").split()
    copies = [words[2:], words[:-2], ["so", *words], words[3:]]
    found = [x for x in rows_of(spark, [" ".join(sum(copies, []))]) if x["template"] == text]
    assert len(found) == 4 and all(a["last_word"] < b["first_word"] for a, b in zip(found, found[1:], strict=False))


def test_common_headers(spark):
    gpl = "is free software; you can redistribute it and/or modify it under the terms of the GNU {}General Public License as published by the Free Software Foundation; either version {} of the License, or (at your option) any later version."
    texts = [gpl.format("", 2), gpl.format("", 3), gpl.format("Lesser ", 2.1), "x licensed under the BSD 2-Clause License."]
    got = {(x["doc_id"], x["license"]) for x in rows_of(spark, texts)}
    assert got == {(0, "GPL-2.0"), (1, "GPL-3.0"), (2, "LGPL-2.1"), (3, "BSD-2-Clause")}


WORD = re.compile(r"[^\W_]+(?:[.+\-][^\W_]+)*")


def shingles(text):
    words = WORD.findall(text.lower())
    return [tuple(words[i : i + 5]) for i in range(len(words) - 4)]


def held(stretch, template):
    return 100 * len(set(stretch) & template) >= 80 * len(template)


def bordering(seed, n):
    """Texts with notices of which just about four fifths are left, at any place and of any kind."""
    r = random.Random(seed)
    pool = [t for ts in licenses.TEMPLATES.values() for t in ts]
    for _ in range(n):
        words = r.choices(VOCAB, k=r.randint(0, 90))
        for t in r.sample(pool, r.randint(1, 3)):
            own = re.findall(r"\S+", t)
            many = len(shingles(t))
            cut = max(0, round(many / 5) + r.randint(-2, 1))
            if r.random() < 0.5:
                own = own[cut:] if r.random() < 0.5 else own[: len(own) - cut]
            elif cut >= 5:
                own[r.randrange(len(own))] = "zzz"
            words += own + r.choices(VOCAB, k=r.choice((0, 3, 50)))
        yield " ".join(words)


def test_the_border_against_every_stretch(spark):
    """No template is missed that a stretch of its own length holds, and none is found that no window holds."""
    texts = [*bordering(5, 250), "", "one two three four", licenses.TEMPLATES["MIT"][2].upper()]
    got = {(x["doc_id"], x["template"]) for x in rows_of(spark, texts)}
    must, may = set(), set()
    for d, text in enumerate(texts):
        own = shingles(text)
        for t in (t for ts in licenses.TEMPLATES.values() for t in ts):
            template, n = set(shingles(t)), len(shingles(t))
            wide = 3 * max(2, 1 << (n - 1).bit_length()) // 2
            if any(held(own[i : i + n], template) for i in range(max(1, len(own) - n + 1))):
                must.add((d, t))
            if any(held(own[i : i + wide], template) for i in range(max(1, len(own) - wide + 1))):
                may.add((d, t))
    assert must <= got <= may and len(must) > 200


def test_the_query_against_every_stretch(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet").select("doc_id", "text").collect()
    got = {(x["doc_id"], x["template"]) for x in queries.op3_license_scan(spark, SMALL).collect()}
    must = set()
    for t in (t for ts in licenses.TEMPLATES.values() for t in ts):
        template, n = set(shingles(t)), len(shingles(t))
        for doc in docs:
            own = shingles(doc["text"] or "")
            near = [i for i, s in enumerate(own) if s in template]
            if any(held(own[max(0, i - n + 1) : i + 1], template) for i in near):
                must.add((doc["doc_id"], t))
    assert must and must == got


def test_long_texts_and_slices(spark):
    """Texts of many windows, and batches that don't begin at their buffer's start."""
    notice = licenses.TEMPLATES["Apache-2.0"][1]
    r = random.Random(3)
    long = " ".join([*r.choices(VOCAB, k=150_000), notice, *r.choices(VOCAB, k=70_001), notice])
    found = [x for x in rows_of(spark, ["a b c d e f", None, long, notice]) if x["template"] == notice]
    assert [(x["doc_id"], x["first_word"]) for x in found] == [(2, 150_000), (2, 150_000 + 70_001 + len(notice.split())), (3, 0)]
