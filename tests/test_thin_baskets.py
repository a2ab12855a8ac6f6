"""Miners look only at the items that are in a pair which can reach the bound, and find the same."""

import random

import pytest

from tests.test_worked_examples import as_dict, brute, frame
from topgrove.operators import distributed as D
from topgrove.operators import levelwise as L
from topgrove.operators import mining as X
from topgrove.operators import pairs as P

DRAW = random.Random(5)
#: Many items that hardly meet, and a few that often do.
ITEMS = [f"i{k:03d}" for k in range(150)]
BASKETS = [*([*DRAW.sample(ITEMS, DRAW.randint(1, 6)), *DRAW.sample(["w", "x", "y", "z"], DRAW.choice([0, 0, 0, 2, 3]))] for _ in range(300)), [], ["x"], ITEMS[:40]]


def top(n):
    every = brute([b for b in BASKETS if len(b) < 10])
    for k, a in enumerate(ITEMS[:40]):  # of the long basket, the pairs; longer patterns have support 1, if not more
        every[a] = every.get(a, 0) + 1
        for b in ITEMS[k + 1 : 40]:
            every[f"{a}|{b}"] = every.get(f"{a}|{b}", 0) + 1
    nth = sorted((s for p, s in every.items() if "|" in p), reverse=True)[n - 1]
    assert nth > 2
    return {p: s for p, s in every.items() if s >= nth}


@pytest.mark.parametrize("n", [3, 6])
def test_same_top_n_from_few_cells(spark, monkeypatch, n):
    monkeypatch.setattr(P, "LISTED", 50)
    monkeypatch.setattr(P, "COUNTED", 200)
    monkeypatch.setattr(P, "CELLS", 300)
    seen = []
    whole, mine = X.mine_classes, D.mine_coded
    monkeypatch.setattr(X, "mine_classes", lambda coded, *a, **o: seen.append(coded.cells) or whole(coded, *a, **o))
    tx = frame(spark, BASKETS)
    parts = tx.withColumn("part_id", (tx.tid % 3).cast("string"))
    assert as_dict(X.boundfirst_topn(tx, n)) == top(n)
    cells = sum(map(len, BASKETS))
    assert max(seen) < cells / 2
    rounds = []
    monkeypatch.setattr(D, "mine_coded", lambda coded, n, *a, **o: rounds.append((n, coded.cells)) or mine(coded, n, *a, **o))
    for how in ("slack", "equal", "relative"):
        assert as_dict(D.exact_two_round(parts, n, threshold=how, adaptive=False)) == top(n)
    second = [c for k, c in rounds if k is None]
    assert len(second) == 3 and max(second) < cells / 2


def test_pairs_of_each_part_with_their_numbers(spark, monkeypatch):
    monkeypatch.setattr(X, "EQUAL_ROWS", 0)
    monkeypatch.setattr(P, "LISTED", 3)
    tx = frame(spark, ["abc"] * 5 + ["ab", "cd", "d"] * 2)
    coded = X.encode(tx.withColumn("part_id", (tx.tid % 2).cast("string")))
    total = P.occurrences(coded.baskets)
    name = {r["id"]: r["item"] for r in coded.dictionary.collect()}
    found = {(r["part_id"], "".join(sorted((name[r["a"]], name[r["b"]])))): r["support"] for r in P.frequent_pairs(coded, coded.baskets, coded.starts(1), total).collect()}
    wanted = {}
    for tid, basket in ((r["tid"], r["items"]) for r in tx.groupBy("tid").agg({"item": "collect_list"}).toDF("tid", "items").collect()):
        for i, a in enumerate(sorted(basket)):
            for b in sorted(basket)[i + 1 :]:
                wanted[str(tid % 2), a + b] = wanted.get((str(tid % 2), a + b), 0) + 1
    assert found == wanted


def test_scans_read_the_baskets_of_their_candidates(spark, monkeypatch):
    counted, read = L.count_candidates, []
    monkeypatch.setattr(L, "count_candidates", lambda baskets, *a: read.append(baskets.count()) or counted(baskets, *a))
    assert as_dict(L.budgeted_topn(frame(spark, BASKETS), 3, 20)) == top(3)
    assert len(read) < 5 and max(read) < len(BASKETS) / 2
