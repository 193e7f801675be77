"""Bulk-synchronous packing against best fit one by one: as few sequences, and every sweep a valid one."""

import random
from collections import Counter

import pytest

from chronofrag.llm import packing
from tests.llm.test_files_and_tokens import checked_packing


def one_by_one(lengths, capacity):
    gaps: list[int] = []
    for n in sorted(lengths, reverse=True):
        fits = [g for g in gaps if g >= n]
        if fits:
            gaps.remove(min(fits))
        gaps.append((min(fits) if fits else capacity) - n)
    return len(gaps)


def drawn(kind, capacity, n=600):
    r = random.Random(11)
    if kind == "hot":  # a third of all pieces have one length, and a third are whole sequences
        return [capacity // 7] * (n // 3) + [capacity] * (n // 3) + [r.randint(1, capacity) for _ in range(n // 3)]
    if kind == "short":
        return [r.randint(1, capacity // 5) for _ in range(n)]
    return [min(capacity, int(r.paretovariate(0.9) * 3)) for _ in range(n)]


@pytest.mark.parametrize("kind, capacity, spread", [("hot", 64, True), ("short", 64, False), ("tail", 1024, False), ("tail", 30, True)])
def test_as_few_as_one_by_one(spark, monkeypatch, kind, capacity, spread):
    if spread:  # more rows than a task takes
        monkeypatch.setattr(packing, "TASK_ROWS", 0)
        monkeypatch.setattr(packing, "RANK_ROWS", 60)
    lengths = drawn(kind, capacity)
    pieces = spark.createDataFrame([(i, n) for i, n in enumerate(lengths)], "row bigint, length bigint")
    placed = packing.place(pieces.selectExpr("row", "length", "row AS doc_id"), capacity).collect()
    assert Counter(r["length"] for r in placed) == Counter(lengths) and len({r["doc_id"] for r in placed}) == len(lengths)
    assert len(checked_packing(placed, capacity)) == one_by_one(lengths, capacity)


@pytest.mark.parametrize("seed", range(4))
def test_a_sweep_gives_each_piece_the_tightest_free_gap(spark, seed):
    """One superstep, where no gap takes two pieces, is best fit one by one."""
    r = random.Random(seed)
    gaps, pieces = [r.randint(1, 40) for _ in range(60)], [r.randint(41 if seed == 3 else 21, 41) for _ in range(r.choice((20, 90)))]
    rows = packing.superstep(
        spark.createDataFrame([(i, n) for i, n in enumerate(pieces)], "row bigint, length bigint"),
        spark.createDataFrame([(100 + i, n) for i, n in enumerate(gaps)], "sequence_id bigint, residual bigint"), max(pieces), 1000, 100,
    ).collect()
    free, want = list(gaps), []
    for n in sorted(pieces, reverse=True):
        fits = [g for g in free if g >= n]
        want.append((n, min(fits) if fits else None))
        if fits:
            free.remove(min(fits))
    got = [(x["length"], None if x["sequence_id"] is None else gaps[x["sequence_id"] - 100]) for x in rows]
    assert sorted(map(str, got)) == sorted(map(str, want))
    taken = [x["sequence_id"] for x in rows if x["sequence_id"] is not None]
    assert len(taken) == len(set(taken)) and all(x["offset"] == 100 - gaps[x["sequence_id"] - 100] for x in rows if x["sequence_id"] is not None)


@pytest.mark.parametrize("capacity", [1, 2, 3, 10, 64, 1024])
def test_bands_cover_all_shorter_pieces(capacity):
    covered = [n for low, high in packing.bands_of(capacity) for n in range(low, high + 1)]
    assert sorted(covered) == list(range(1, capacity // 2 + 1))
