"""Random small databases against brute force, and the edges of every operator."""

import random

import pytest

from tests.test_worked_examples import as_dict, brute, frame, top
from topgrove.operators import distributed as D
from topgrove.operators import levelwise as L
from topgrove.operators import mining as X
from topgrove.operators import premine as P
from topgrove.operators.measures import alpha_for_safe, basket_stats, quality, recursion_counts
from topgrove.operators.recount import PLANS, support_of
from topgrove.operators.rules import rules


def made(seed, rows=40, items=7, parts=3):
    r = random.Random(seed)
    letters = "abcdefghij"[:items]
    baskets = [[x for x in letters if r.random() < 0.25 + 0.4 * (x == "a")] or [r.choice(letters)] for _ in range(rows)]
    return baskets, [f"p{min(r.randrange(parts + 2), parts - 1)}" for _ in range(rows)]


@pytest.mark.parametrize("seed,n,min_len", [(1, 4, 2), (2, 9, 1), (3, 60, 2), (4, 1000, 2)])
def test_miners_agree(spark, seed, n, min_len):
    baskets, parts = made(seed)
    tx = frame(spark, baskets).cache()
    want = top(brute(baskets), n, min_len)
    assert as_dict(X.dfs_topn(tx, n, min_len)) == want
    assert as_dict(X.boundfirst_topn(tx, n, min_len, P.DepthLimit(3))) == want
    assert as_dict(X.bestfirst_topn(tx, n, min_len)) == want
    assert as_dict(L.budgeted_topn(tx, n, 5, min_len)) == want
    split = frame(spark, baskets, parts).cache()
    for how in ("relative", "equal", "slack"):
        assert as_dict(D.exact_two_round(split, n, min_len, threshold=how, adaptive=how == "slack")) == want


@pytest.mark.parametrize("seed,floor", [(11, 1), (12, 2), (13, 3)])
def test_guarantee_holds(spark, seed, floor):
    baskets, parts = made(seed)
    tx = frame(spark, baskets, parts).cache()
    every = brute(baskets)
    for n in (2, 6):
        rows = D.guarded_merge(tx, n, floor=floor, min_rows=8 if floor == 3 else 0).collect()
        found = {r["pattern"]: r["support"] for r in rows}
        bound = rows[0]["miss_bound"] if rows else 0
        assert all(every[p] == s for p, s in found.items())  # every support is exact
        best = top(every, n, 2)
        assert all(p in found for p, s in best.items() if s > bound)
        assert all(r["guaranteed"] == (r["support"] > bound) for r in rows)


def test_one_part_is_exact(spark):
    baskets, _ = made(5)
    tx = frame(spark, baskets, ["x"] * len(baskets))
    assert as_dict(D.guarded_merge(tx, 7)) == top(brute(baskets), 7, 2)


def test_frequent_sets_and_filters(spark):
    baskets, parts = made(6)
    tx = frame(spark, baskets).cache()
    want = {p: s for p, s in brute(baskets).items() if s >= 4}
    assert as_dict(X.eclat(tx, 4)) == as_dict(L.apriori(tx, 4)) == as_dict(L.fpgrowth(tx, 4)) == want
    sets = {p: set(p.split("|")) for p in want}
    closed = {p: s for p, s in want.items() if not any(sets[p] < sets[q] and want[q] == s for q in want)}
    largest = {p: s for p, s in want.items() if not any(sets[p] < sets[q] for q in want)}
    patterns = X.eclat(tx, 4).cache()
    assert as_dict(L.closed(patterns)) == closed and as_dict(L.maximal(patterns)) == largest
    split = frame(spark, baskets, parts)
    assert as_dict(D.partition_minsup(split, "0.1")) == want
    for r in rules(patterns, len(baskets), 0.0, single=False).collect():
        both = "|".join(sorted(r["antecedent"].split("|") + r["consequent"].split("|")))
        assert r["support"] == want[both] and abs(r["confidence"] - want[both] / want[r["antecedent"]]) < 1e-5


@pytest.mark.parametrize("plan", sorted(PLANS))
def test_recounts(spark, plan):
    baskets, parts = made(7)
    tx = frame(spark, baskets, parts)
    some = spark.createDataFrame([("a",), ("a|b",), ("b|c|d",), ("a|z",)], "pattern string")
    found = {(r["part_id"], r["pattern"]): r["support"] for r in support_of(tx, some, plan).collect()}
    for p in set(parts):
        counts = brute([b for b, q in zip(baskets, parts, strict=True) if q == p])
        for (pattern,) in [("a",), ("a|b",), ("b|c|d",), ("a|z",)]:
            assert found[p, pattern] == counts.get(pattern, 0)


def test_edges(spark):
    empty = frame(spark, [])
    for method in (X.dfs_topn, X.boundfirst_topn, X.bestfirst_topn):
        assert method(empty, 3).count() == 0
    same = frame(spark, [["x", "y"]] * 4)
    assert as_dict(X.dfs_topn(same, 1)) == {"x|y": 4, "x": 4, "y": 4}
    alone = frame(spark, [["x"], ["y"], ["x"]])
    assert as_dict(X.dfs_topn(alone, 5)) == {"x": 2, "y": 1}
    accents = frame(spark, [["é", "ß"], ["é", "ß"], ["é"]])
    assert as_dict(X.dfs_topn(accents, 1)) == {"ß|é": 2, "ß": 2, "é": 3}
    with pytest.raises(ValueError):
        X.dfs_topn(same, 0)
    with pytest.raises(ValueError):
        D.guarded_merge(same, 3, alpha="0.9")
    with pytest.raises(ValueError):
        D.guarded_merge(same, 3, floor=0)
    with pytest.raises(ValueError):
        X.dfs_topn(same.drop("item"), 3)


def test_measures(spark):
    baskets, parts = made(8, rows=80)
    tx = frame(spark, baskets, parts).cache()
    rows = {r["method"]: r for r in recursion_counts(tx, 6).collect()}
    assert rows["basic"]["saved"] == 0 and all(r["premine_lb"] <= rows["basic"]["nth"] == r["nth"] for r in rows.values())
    assert all(r["stored"] <= rows["basic"]["stored"] for r in rows.values())
    q = quality(tx, X.boundfirst_topn(tx, 6), 6).first()
    assert q["wrong"] == 0 or q["uncertain"] > 0
    alpha = alpha_for_safe(tx, 3, most="4", step="0.5")
    assert alpha is None or D.guarded_merge(tx, 3, alpha=alpha).where("not guaranteed").isEmpty()
    assert basket_stats(tx).first()["transactions"] == len(baskets)


def test_threshold_allocation():
    sizes = [("a", 2), ("b", 3), ("c", 5000), ("d", 4000)]
    for bound in (1, 2, 5, 40, 400):
        for how in ("relative", "equal", "slack"):
            found = D.round_two_thresholds(sizes, bound, how)
            assert sum(v - 1 for v in found.values()) < bound and min(found.values()) >= 1


def test_sums_in_three_phases(spark):
    r = random.Random(3)
    rows = [(r.choice("abcdefgh"), r.choice("xyz"), r.randrange(50)) for _ in range(300)]
    sums = {}
    for k, _, v in rows:
        sums[k] = sums.get(k, 0) + v
    edge = sorted(sums.values(), reverse=True)[2]
    found = D.threephase_topn_sums(spark.createDataFrame(rows, "k string, p string, v long"), "k", "v", "p", 3)
    assert {x["key"]: x["total"] for x in found.collect()} == {k: v for k, v in sums.items() if v >= edge}
