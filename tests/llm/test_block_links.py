"""Links between two blocks of a bucket, whatever the order of the rows."""

import itertools

import pandas as pd
import pytest

from chronofrag.llm import near_dedup

SETS = {1: range(100), 2: range(1000, 1100), 3: range(2000, 2100), 4: range(1, 101)}


@pytest.mark.parametrize("order", list(itertools.permutations(SETS)))
def test_each_row_of_a_block_meets_the_other_block(order):
    side = {1: 0, 2: 0, 3: 1, 4: 1}
    rows = pd.DataFrame({"id": order, "root": order, "block": [side[i] for i in order], "shingles": [list(SETS[i]) for i in order]})
    found = near_dedup._block_links(80)((7, 0, 1), rows)
    assert [tuple(x) for x in found.itertuples(index=False)] == [(1, 4)]


@pytest.mark.parametrize("order", list(itertools.permutations(SETS)))
def test_each_row_of_one_block_meets_the_others(order):
    rows = pd.DataFrame({"id": order, "root": order, "block": 0, "shingles": [list(SETS[i]) for i in order]})
    found = near_dedup._block_links(80)((7, 0, 0), rows)
    assert [set(x) for x in found.itertuples(index=False)] == [{1, 4}]
