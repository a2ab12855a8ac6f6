"""Closed patterns are found without visiting the others."""

import random

import pytest

from tests.test_worked_examples import TWELVE, as_dict, brute, frame
from topgrove.operators import levelwise as L
from topgrove.operators import mining as X

DRAW = random.Random(8)
BASKETS = [*TWELVE, *("".join(DRAW.sample("abcdefgh", DRAW.randint(1, 7))) for _ in range(60)), "xyz", "xyz", "e"]


def closed(baskets, least):
    """Those that are what all their baskets have in common."""
    found = {}
    for p, support in brute(baskets).items():
        held = [set(b) for b in baskets if set(p.split("|")) <= set(b)]
        if support >= least and set.intersection(*held) == set(p.split("|")):
            found[p] = support
    return found


@pytest.mark.parametrize("least", [1, 3, 9])
@pytest.mark.parametrize("split_rows", [X.SPLIT_ROWS, 12, 1])
def test_closed_patterns(spark, monkeypatch, least, split_rows):
    monkeypatch.setattr(X, "EQUAL_ROWS", 0)
    monkeypatch.setattr(L, "FEW_NAMES", 1_000 if least > 1 else 0)
    assert as_dict(L.closed_patterns(frame(spark, BASKETS), least, split_rows)) == closed(BASKETS, least)


def test_long_equal_baskets_have_one_closed_pattern(spark):
    long = [f"i{k:02d}" for k in range(40)]  # a million million subsets
    assert as_dict(L.closed_patterns(frame(spark, [long] * 3 + [["i00", "z"]]), 1)) == {"|".join(long): 3, "i00": 4, "i00|z": 1}
