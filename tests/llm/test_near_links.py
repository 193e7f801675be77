"""Links between members of one bucket that the bucket's hub doesn't bring together."""

import random

import pytest

from chronofrag.llm import near_dedup
from tests.llm.test_text_operators import brute_components, docs_of

VOCAB = [f"v{i}" for i in range(5000)]


def rest(spark, sets, percent=80, roots=()):
    """Links of one bucket that holds all sets, where every member is a component of its own."""
    buckets = spark.createDataFrame([(1, i, len(s)) for i, s in sets.items()], "bucket bigint, id bigint, n bigint")
    known = spark.createDataFrame(list(roots), "node bigint, root bigint")
    rows = spark.createDataFrame([(i, sorted(s)) for i, s in sets.items()], "doc_id bigint, shingles array<bigint>")
    return {(r["a"], r["b"]) for r in near_dedup._rest(buckets, known, rows, percent).collect()}


@pytest.mark.parametrize("percent", [50, 80, 95])
@pytest.mark.parametrize("seed", [1, 2])
def test_every_link_is_found(spark, seed, percent):
    r = random.Random(seed)
    frame = list(range(r.choice((0, 40, 85))))
    sets = {}
    for i in range(90):
        own = r.sample(range(1000, 3000 if i % 2 else 1120), r.randint(1, 100))
        sets[i] = set(r.sample(frame, r.randint(len(frame) // 2, len(frame))) + own)
        if i % 5 == 4:  # a near copy, smaller or larger
            sets[i] = set(list(sets[i - 1])[r.randint(0, 2) :]) | set(range(5000 + i, 5000 + i + r.randint(0, 2)))
    want = {(a, b) for a in sets for b in sets if a != b and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b])}
    got = rest(spark, sets, percent)
    assert got <= want and want

    def joined(links):
        root = {i: i for i in sets}
        for _ in sets:
            for a, b in links:
                root[a] = root[b] = min(root[a], root[b])
        return root

    assert joined(got) == joined(want)  # a task skips what it has linked already


@pytest.mark.parametrize("percent", [50, 80, 95])
def test_who_may_link(spark, percent):
    """No member with a link to another component is left out, and most without one are."""
    r = random.Random(percent)
    sets = {i: set(range(40)) | set(r.sample(range(1000, 9000), r.randint(60, 90))) for i in range(60)}
    sets |= {100 + i: set(list(sets[i])[r.randint(0, 2) :]) | {20_000 + i} for i in range(0, 60, 6)}
    linked = {x for a in sets for b in sets if a != b and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]) for x in (a, b)}
    members = spark.createDataFrame([(i, i) for i in sets], "id bigint, root bigint")
    rows = spark.createDataFrame([(i, sorted(s)) for i, s in sets.items()], "doc_id bigint, shingles array<bigint>")
    got = {x["id"] for x in near_dedup._may_link(members, rows, percent).collect()}
    assert linked <= got and len(linked) == 20 and (percent == 50 or len(got) <= 30)


def test_members_of_one_component_do_not_meet(spark):
    sets = {1: range(100), 2: range(1, 101), 3: range(2, 102), 9: range(5000, 5100)}
    sets = {k: set(v) for k, v in sets.items()}
    got = rest(spark, sets, roots=[(1, 1), (2, 1), (3, 3)])
    assert {frozenset(p) for p in got} <= {frozenset((1, 3)), frozenset((2, 3))} and got


@pytest.mark.parametrize("share", [0.6, 0.85])
def test_texts_that_share_a_frame(spark, share):
    """Many texts with a common frame, linked or not."""
    r = random.Random(9)
    frame = r.choices(VOCAB, k=int(200 * share))
    rows = [(i, " ".join(frame + [f"own{i}x{k}" for k in range(200 - len(frame))]), "e", "s", 0) for i in range(150)]
    rows += [(1000 + i, rows[i][1] + " and one more", "e", "s", 0) for i in range(0, 150, 10)]
    got = {x["doc_id"]: x["component_id"] for x in near_dedup.near_duplicates(docs_of(spark, rows)).collect()}
    assert got == brute_components(rows, 5, 80)


def test_several_texts_of_one_id(spark):
    r = random.Random(2)
    a, b = (r.choices(VOCAB, k=100) for _ in range(2))
    rows = [(1, " ".join(a), "e", "s", 0), (1, " ".join(b), "e", "s", 0), (2, " ".join(a[:-2]), "e", "s", 0), (3, " ".join(b[2:]), "e", "s", 0), (4, " ".join(r.choices(VOCAB, k=100)), "e", "s", 0)]
    got = {x["doc_id"]: x["component_id"] for x in near_dedup.near_duplicates(docs_of(spark, rows)).collect()}
    assert got == {1: 1, 2: 1, 3: 1, 4: 4}
