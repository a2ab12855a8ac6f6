"""The small worked examples, by hand and by brute force."""

from itertools import combinations

import pytest

from topgrove.model import ceil_share
from topgrove.operators import distributed as D
from topgrove.operators import kernel
from topgrove.operators import mining as X
from topgrove.operators import premine as P

TWELVE = ["abcd", "c", "d", "d", "d", "d", "bcd", "d", "abc", "abc", "abcd", "c"]
ALL = {"a": 4, "b": 5, "c": 7, "d": 8, "b|c": 5, "a|b": 4, "a|c": 4, "a|b|c": 4, "c|d": 3, "b|d": 3, "b|c|d": 3, "a|d": 2, "a|b|d": 2, "a|c|d": 2, "a|b|c|d": 2}
TOP5 = {k: v for k, v in ALL.items() if v >= 4}


def frame(spark, baskets, parts=None):
    rows = [((parts[i] if parts else ""), i + 1, x) for i, b in enumerate(baskets) for x in b]
    return spark.createDataFrame(rows, "part_id string, tid long, item string")


def as_dict(df):
    return {r["pattern"]: r["support"] for r in df.collect()}


def brute(baskets):
    found = {}
    for b in baskets:
        for k in range(1, len(set(b)) + 1):
            for c in combinations(sorted(set(b)), k):
                found["|".join(c)] = found.get("|".join(c), 0) + 1
    return found


def top(found, n, min_len):
    counted = sorted((s for p, s in found.items() if len(p.split("|")) >= min_len), reverse=True)
    edge = counted[n - 1] if len(counted) >= n else 0
    return {p: s for p, s in found.items() if s >= edge}


@pytest.fixture(scope="module")
def twelve(spark):
    return frame(spark, TWELVE).cache()


def test_all_patterns(twelve):
    assert brute(TWELVE) == ALL
    assert as_dict(X.eclat(twelve, 1)) == ALL


@pytest.mark.parametrize("rule", [None, P.DepthLimit(2), P.DepthLimit(3), P.SupportRatio(0.2), P.RankFraction(0.4)])
def test_top_five(twelve, rule):
    found = X.dfs_topn(twelve, 5, 1) if rule is None else X.boundfirst_topn(twelve, 5, 1, rule)
    assert as_dict(found) == TOP5


def test_best_first_and_split_classes(twelve):
    assert as_dict(X.bestfirst_topn(twelve, 5, 1)) == TOP5
    assert as_dict(X.dfs_topn(twelve, 5, 1, split_rows=2)) == TOP5
    assert as_dict(X.dfs_topn(twelve, 5, 1, waves=2)) == TOP5


def sequential(rule=None, start=1):
    order = "dcba"
    baskets = [sorted(order.index(x) for x in b) for b in TWELVE]
    supports = [8, 7, 5, 4]
    if rule is not None:
        return P.sequential_bound(baskets, supports, 5, 1, rule)
    return kernel.mine_whole(baskets, supports, 5, 1, start, trace=True)


def test_sequential_trace():
    board = sequential()
    names = ["".join(sorted("dcba"[i] for i in p)) for p, _ in board.stored]
    assert names == ["d", "c", "cd", "b", "bc", "bcd", "bd", "a", "ab", "abc", "ac"]
    assert board.trace == [1, 1, 1, 1, 3, 3, 3, 4, 4, 4, 4]
    assert board.evaluated == 15 and len(board.kept()) == 8


def test_premining_bounds():
    assert sequential(P.DepthLimit(2)) == (4, 10)
    assert sequential(P.DepthLimit(3)) == (4, 14)
    assert sequential(P.DepthLimit(1))[0] == 1  # four single items cannot fill five places
    assert len(sequential(start=4).stored) == 8


def test_guarded_merge(spark):
    tx = frame(spark, TWELVE, ["p1"] * 6 + ["p2"] * 6).cache()
    rows = {r["pattern"]: r for r in D.guarded_merge(tx, 2, min_len=1).collect()}
    assert {p: r["support"] for p, r in rows.items()} == {"d": 8, "c": 7}
    assert all(r["guaranteed"] and r["miss_bound"] == 4 for r in rows.values())
    one = D.guarded_merge(tx, 1, min_len=1).collect()
    assert [(r["pattern"], r["guaranteed"], r["miss_bound"]) for r in one] == [("d", False, 8)]
    three = D.guarded_merge(tx, 3, min_len=1).collect()
    assert {r["pattern"] for r in three} == {"d", "c", "b", "b|c"} and three[0]["miss_bound"] == 3
    assert as_dict(D.guarded_merge(tx, 5, min_len=1)) == TOP5
    assert as_dict(D.guarded_merge(tx, 2, alpha="1.5", min_len=1)) == {"d": 8, "c": 7}


def test_item_frequent_nowhere_first(spark):
    """Each season's own three items hide the item that is first overall."""
    baskets, parts = [], []
    for s in "wxyz":
        for i, n in enumerate((10, 9, 8)):
            baskets += [[f"{s}{i}"]] * n
            parts += [s] * n
        baskets += [["u"]] * 7
        parts += [s] * 7
    tx = frame(spark, baskets, parts).cache()
    found = D.guarded_merge(tx, 3, min_len=1).collect()
    assert "u" not in {r["pattern"] for r in found}
    assert found[0]["miss_bound"] == 28 and not any(r["guaranteed"] for r in found)
    assert "u" in as_dict(D.guarded_merge(tx, 4, min_len=1))
    assert as_dict(D.exact_two_round(tx, 3, min_len=1)) == top(brute(baskets), 3, 1)
    assert "u" not in as_dict(D.naive_local_merge(tx, 3, 1))


def test_shares_round_up():
    assert [ceil_share("0.10", 50), ceil_share("0.01", 50), ceil_share("0.01", 10000)] == [5, 1, 100]
    assert ceil_share("0.07", 100) == 7
