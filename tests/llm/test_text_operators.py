"""Quality rules, line dedup, near dedup, decontamination and licences against brute force and edge cases."""

import random

import numpy as np
import pytest

from chronofrag.llm import decontaminate, licenses, line_dedup, near_dedup, oracles, quality_rules, queries
from chronofrag.llm.components import components
from tests.conftest import SMALL

VOCAB = [f"w{i}" for i in range(400)]
#: Rows that every operator has to take: nulls in any column, empty and long texts, repeats, odd blanks.
ODD = [
    (1, "a b c d e f g h i j k", "en", "s", 1), (1, "a b c d e f g h i j k", "en", "s", 1), (None, "a b c d e f g h i j k", None, None, None),
    (2, None, "en", None, 0), (3, "", None, "s", 0), (4, " \t\n\x0b\x0c\r ", "en", "s", 3), (5, "one", "en", "s", 1), (6, "ÄB cd\nÄB cd\n", "de", "s", 1),
    (7, "x " * 60_000, "en", "s", 9), (None, None, None, None, None), (8, "\n\n", "en", "t", 2),
]
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint"


def docs_of(spark, rows):
    return spark.createDataFrame(rows, SCHEMA)


@pytest.fixture(scope="module")
def odd(spark):
    """With columns whose names clash with those that operators use or return."""
    return docs_of(spark, ODD).selectExpr("*", "1 AS n_words", "2 AS kept", "3 AS gone_id", "4 AS n_lines", "5 AS component_id", "6 AS id", "7 AS shingles")


@pytest.fixture(scope="module")
def none(spark):
    return docs_of(spark, []).selectExpr("*", "1 AS kept")


@pytest.mark.parametrize("name", sorted(oracles.oracle_sql()))
def test_query_equals_sql(spark, duck, name):
    df = queries.queries()[name](spark, SMALL)
    columns = sorted(df.columns)
    out = duck.execute(oracles.oracle_sql()[name])
    names = [d[0] for d in out.description]
    expected = [dict(zip(names, r, strict=True)) for r in out.fetchall()]
    assert sorted(names) == columns
    key = lambda r: str([r[c] for c in columns])
    assert sorted(map(key, (r.asDict() for r in df.collect()))) == sorted(map(key, expected))


def test_quality_counts(spark):
    texts = ["a b c d e a b c d e f", "x\nx\n y\nx ", "# a $b |c", "t " * 30]
    rows = quality_rules.measured(spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")).orderBy("doc_id").collect()
    assert [r["n_repeat_words"] for r in rows] == [10, 0, 0, 30]
    assert [r["n_dup_lines"] for r in rows] == [0, 1, 0, 0] and [r["n_symbols"] for r in rows] == [0, 0, 3, 0]


def test_quality_fences_follow_the_group(spark):
    r = random.Random(1)
    clean = lambda i, s: (i, " ".join(r.choices(VOCAB, k=80)), "en", s, 0)
    junk = lambda i, s: (i, " ".join(w + "###" for w in r.choices(VOCAB, k=80)), "en", s, 0)
    rows = [clean(i, "a") for i in range(100)] + [junk(i, "a") for i in range(100, 140)] + [clean(i, "b") for i in range(200, 210)] + [junk(300, "b")]
    got = {x["doc_id"]: x["kept"] for x in quality_rules.quality_rules(docs_of(spark, rows)).collect()}
    assert all(got[i] for i in range(100)) and not any(got[i] for i in range(100, 140)) and not got[300] and all(got[i] for i in range(200, 210))


def test_sketches_merge_and_bound_their_error(spark):
    from pyspark.sql import functions as F

    values = sorted(random.Random(2).lognormvariate(1, 1) for _ in range(3000))
    rows = [(i, "e", "s", 100, 0, int(v * 100), 1, 0, 0) for i, v in enumerate(values)]
    feats = spark.createDataFrame(rows, "doc_id bigint, lang string, source string, n_words bigint, word_chars bigint, n_symbols bigint, n_lines bigint, n_dup_lines bigint, n_repeat_words bigint")
    cells = quality_rules.sketches(feats)
    twice = quality_rules._quantiles(cells.union(cells), ["lang"]).where("measure = 0").first()
    once = quality_rules._quantiles(cells, ["lang"]).where("measure = 0").first()
    exact = sorted(int(v * 100) / 100 for v in values)[1500]
    assert once["mid"] == twice["mid"] and abs(once["mid"] / exact - 1) < 0.025 and twice["docs"] == 6000
    assert cells.agg(F.sum("n")).first()[0] == 5 * 3000


def test_quality_edges(odd, none):
    kept = quality_rules.filter_quality(odd)
    assert kept.columns == odd.columns and {r["doc_id"] for r in kept.collect()} == {1, None}
    assert quality_rules.quality_rules(odd).count() == len(ODD) and quality_rules.filter_quality(none).count() == 0


def brute_lines(rows):
    keys = lambda t: [x.strip(" \t\n\x0b\x0c\r").translate({c: c + 32 for c in range(65, 91)}) for x in (t or "").split("\n")]
    held = {}
    for r in rows:
        for k in keys(r[1]):
            if len(k) >= 20:
                held.setdefault(k, set()).add(-(2**63) if r[0] is None else r[0])
    out = []
    for r in rows:
        me = -(2**63) if r[0] is None else r[0]
        gone = [len(k) >= 20 and len(held[k]) >= 3 and max(held[k]) != me for k in keys(r[1])]
        out.append((r[0], "\n".join(x for x, g in zip((r[1] or "").split("\n"), gone, strict=True) if not g), len(gone), sum(gone)))
    return out


def test_line_dedup(spark, odd, none):
    r = random.Random(3)
    lines = [" ".join(r.choices(VOCAB, k=6)) for _ in range(30)] + ["short", "", "É" * 20, "  Some Long Line Of Text HERE\t"]
    rows = [(i // 2 * 2 if i % 7 == 0 else i, "\n".join(r.choices(lines, k=r.randint(0, 12))), "e", "s", 0) for i in range(60)]
    rows += [(None, lines[0] + "\n" + lines[1], None, None, None), (5, lines[-1].upper(), "e", "s", 1)]
    got = sorted((str(x["doc_id"]), x["text"], x["n_lines"], x["n_dropped"]) for x in line_dedup.line_dedup(docs_of(spark, rows)).collect())
    assert got == sorted((str(a), *b) for a, *b in brute_lines(rows))
    out = line_dedup.line_dedup(odd)
    assert out.count() == len(ODD) and line_dedup.line_dedup(none).count() == 0
    assert {x["doc_id"]: x["text"] for x in out.collect()}[2] is None


def shingle_set(text, width):
    w = (text or "").translate({c: c + 32 for c in range(65, 91)}).replace("\t", " ").replace("\n", " ").split(" ")
    w = [x for x in w if x.strip(" \t\n\x0b\x0c\r")]
    return {tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))} if w else set()


def brute_components(rows, width, percent):
    sets = [(r[0], shingle_set(r[1], width)) for r in rows]
    root = {d: d for d, _ in sets}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    for i, (a, x) in enumerate(sets):
        for b, y in sets[:i]:
            if x and y and 100 * len(x & y) >= percent * len(x | y):
                p, q = sorted((find(a), find(b)))
                root[q] = p
    return {d: find(d) for d in root}


def edited(r, base, share):
    words = list(base)
    for i in r.sample(range(len(words)), max(1, int(share * len(words)))):
        words[i] = r.choice(VOCAB) + "x"
    return " ".join(words)


@pytest.mark.parametrize("width", [4, 5])
def test_near_duplicates(spark, width):
    r = random.Random(width)
    rows = [(i, " ".join(r.choices(VOCAB, k=r.randint(1, 60))), "e", "s", 0) for i in range(60)]
    for g in range(4):
        base = r.choices(VOCAB, k=150)
        rows += [(100 * (g + 1) + i, edited(r, base, r.choice([0.004, 0.01, 0.02, 0.03])), "e", "s", 0) for i in range(40)]
        rows += [(100 * (g + 1) + 50 + i, " ".join(base), "e", "s", 0) for i in range(5)]
    rows += [(900, "", "e", "s", 0), (901, None, None, None, None), (902, "just two", "e", "s", 0), (903, "Just TWO", "e", "s", 0)]
    got = {x["doc_id"]: (x["component_id"], x["n_shingles"], x["kept"]) for x in near_dedup.near_duplicates(docs_of(spark, rows), width, 80).collect()}
    expected = brute_components(rows, width, 80)
    assert {d: c for d, (c, _, _) in got.items()} == expected
    assert all(n == len(shingle_set(t, width)) for d, t, *_ in rows for n in [got[d][1]])
    assert got[903] == (902, 1, False) and got[900] == (900, 0, True)


def test_near_edges(spark, odd, none):
    out = near_dedup.drop_near_duplicates(odd)
    assert out.columns == odd.columns and out.count() == len(ODD)
    assert near_dedup.near_duplicates(odd).count() == len(ODD) and near_dedup.drop_near_duplicates(none).count() == 0
    two = [(1, "a b c d e f g", "e", "s", 0), (1, "h i j k l m n", "e", "s", 0), (2, "h i j k l m n", "e", "s", 0), (3, "a b c d e f g", "e", "s", 0)]
    assert {x["component_id"] for x in near_dedup.near_duplicates(docs_of(spark, two)).collect()} == {1}


def test_circulant_signature_estimates_jaccard():
    r = np.random.default_rng(0)
    pool = r.integers(-(2**63), 2**63, 1400)
    a, b = pool[:1200], pool[200:]
    same = (near_dedup.signature(a) == near_dedup.signature(b)).mean()
    assert abs(same - 1000 / 1400) < 0.15
    assert (near_dedup.signature(a, chunk=7) == near_dedup.signature(a)).all()
    ring = np.arange(1 << 16, dtype=np.uint32)
    assert len(np.unique(near_dedup._permute(ring.copy()))) == len(ring)


def test_components_of_long_chains(spark):
    edges = [(i, i + 1) for i in range(0, 50)] + [(200, 100), (100, 150), (7, 7)]
    got = {r["node"]: r["root"] for r in components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert got == {i: 0 for i in range(51)} | {200: 100, 100: 100, 150: 100}


def test_decontamination(spark, odd, none):
    r = random.Random(4)
    items = [(i, " ".join(r.choices(VOCAB, k=n))) for i, n in enumerate([1, 2, 3, 4, 5, 6, 9, 20, 40, 70])] + [(10, None), (11, ""), (None, "a b c d e f")]
    rows = []
    for i in range(60):
        words = r.choices([v + "y" for v in VOCAB], k=200)
        if i % 3 == 0:
            item = items[i // 3 % 10][1].split()
            if i % 2 and len(item) > 8:
                item[len(item) // 2] = "changed"
            words[50:50] = item
        rows.append((i if i else None, " ".join(words).title(), "e", "s", 0))
    bench = spark.createDataFrame(items, "item_id bigint, text string")

    def shingles(text, k):
        w = text.lower().split()
        return {tuple(w[i : i + k]) for i in range(len(w) - k + 1)}

    expected = set()
    for d, t, *_ in rows:
        for i, s in items:
            if s and i is not None:
                k = min(5, len(s.split()))
                q = shingles(s, k)
                if 100 * len(q & shingles(t, k)) >= 80 * len(q):
                    expected.add((d, i))
    got = {(x["doc_id"], x["item_id"]) for x in decontaminate.found_items(docs_of(spark, rows), bench).collect()}
    assert got == expected and len(expected) >= 15
    parts = decontaminate.settings(spark.createDataFrame([(1, 4, 9), (1, 5, -7), (2, 4, 5), (3, 9, 12), (3, 16, 8), (0, 2, -5)], "size_class int, need int, shingle bigint"))
    assert parts == [(2, -5), (4, 9), (9, 12)]
    left = decontaminate.drop_contaminated(docs_of(spark, rows), bench)
    assert left.count() == len(rows) - len({d for d, _ in expected})
    held = decontaminate.drop_contaminated(odd, spark.createDataFrame([(1, "b c d e f g")], "item_id bigint, text string"))
    assert held.columns == odd.columns and held.count() == len(ODD) - 3
    assert decontaminate.drop_contaminated(none, bench).count() == 0
    assert decontaminate.drop_contaminated(odd, bench.where("false")).count() == len(ODD)


def test_licenses(spark, odd, none):
    r = random.Random(5)
    texts = [t for ts in licenses.TEMPLATES.values() for t in ts]
    rows = [(i, " ".join(r.choices(VOCAB, k=r.choice([0, 40, 3000]))) + "\n" + t.upper() + ".\n" + " ".join(r.choices(VOCAB, k=40)), "e", "s", 0) for i, t in enumerate(texts)]
    found = licenses.scan_licenses(docs_of(spark, rows)).collect()
    hits = {(x["doc_id"], x["template"]) for x in found}
    assert all((i, t) in hits for i, t in enumerate(texts))
    part = texts[1].split()
    cut = [(1, " ".join(part[:12]), "e", "s", 0)]
    assert (1, texts[1]) not in {(x["doc_id"], x["template"]) for x in licenses.scan_licenses(docs_of(spark, cut)).collect()}
    assert licenses.scan_licenses(odd).count() == 0 and licenses.scan_licenses(none).count() == 0
    place = next(x for x in found if x["template"] == texts[0] and x["doc_id"] == 0)
    assert place["last_word"] - place["first_word"] == len(texts[0].replace(",", "").split()) - 1
