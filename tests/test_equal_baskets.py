"""Equal baskets as one row with their number, views with one row a transaction, and items that cannot matter."""

import random

import numpy as np
import pytest

from tests.test_engine_bounds import counts
from tests.test_worked_examples import as_dict, frame, top
from topgrove.operators import distributed as D
from topgrove.operators import kernel
from topgrove.operators import levelwise as L
from topgrove.operators import mining as X
from topgrove.operators import premine as P
from topgrove.operators.measures import quality, recursion_counts
from topgrove.operators.recount import PLANS, support_of
from topgrove.sources import baskets as S

KINDS = [["a", "b", "c"], ["a", "b"], ["b", "c", "d", "e"], ["a", "c", "e"], ["e"], ["a", "b", "d"]]
TIMES = [60, 13, 7, 40, 5, 22]
BASKETS = [b for b, k in zip(KINDS, TIMES, strict=True) for _ in range(k)]
PARTS = ["x" if k % 3 else "y" for k in range(len(BASKETS))]


@pytest.fixture
def merged(monkeypatch):
    monkeypatch.setattr(X, "EQUAL_ROWS", 0)


def test_equal_baskets_are_one_row(spark, merged):
    coded = X.encode(frame(spark, BASKETS, PARTS))
    assert coded.equal and coded.baskets.count() == 12
    assert {r["part_id"]: r["size"] for r in coded.sizes.collect()} == {p: PARTS.count(p) for p in "xy"}
    assert coded.cells == sum(len(b) for b in KINDS) * 2
    assert not X.encode(frame(spark, KINDS * 1)).equal


@pytest.mark.parametrize("split_rows", [X.SPLIT_ROWS, 1])
def test_miners_count_equal_baskets(spark, merged, split_rows):
    tx, want = frame(spark, BASKETS).cache(), counts(BASKETS)
    assert as_dict(X.dfs_topn(tx, 6, split_rows=split_rows)) == top(want, 6, 2)
    assert as_dict(X.eclat(tx, 20)) == {p: s for p, s in want.items() if s >= 20}
    if split_rows > 1:
        assert as_dict(X.bestfirst_topn(tx, 6)) == as_dict(X.dfs_topn(tx, 6, waves=2)) == as_dict(L.budgeted_topn(tx, 6, 4)) == top(want, 6, 2)
        for rule in (P.DepthLimit(3), P.SupportRatio(0.2), P.RankFraction(0.4)):
            assert as_dict(X.boundfirst_topn(tx, 6, premine=rule)) == top(want, 6, 2)
        assert as_dict(L.apriori(tx, 20)) == as_dict(L.fpgrowth(tx, 20)) == {p: s for p, s in want.items() if s >= 20}


def test_parts_of_equal_baskets(spark, monkeypatch):
    tx = frame(spark, BASKETS, PARTS).cache()
    runs = [lambda: D.guarded_merge(tx, 4), lambda: D.exact_two_round(tx, 7, adaptive=False), lambda: quality(tx, None, 5, floor=2), lambda: recursion_counts(tx, 6), lambda: D.partition_minsup(tx, "0.2")]
    plain = [sorted(map(tuple, f().collect())) for f in runs]
    monkeypatch.setattr(X, "EQUAL_ROWS", 0)
    assert [sorted(map(tuple, f().collect())) for f in runs] == plain


@pytest.mark.parametrize("plan", sorted(PLANS))
def test_recounts_of_equal_baskets(spark, merged, plan):
    want = counts(BASKETS)
    asked = spark.createDataFrame([(p,) for p in want] + [("a|zz",)], "pattern string")
    assert as_dict(support_of(frame(spark, BASKETS, PARTS), asked, plan, by_part=False)) == want | {"a|zz": 0}


@pytest.mark.parametrize("weight", [[1] * 9, [60] * 9, [60, 120] * 4 + [60], list(range(1, 10)), [10**6, 3, 1, 1, 2, 7, 7, 7, 1]])
def test_sets_of_rows_are_counted_by_weight(weight):
    count, draw = kernel.counter(np.array(weight)), random.Random(1)
    for _ in range(50):
        bits = draw.getrandbits(9)
        assert count(bits) == sum(w for k, w in enumerate(weight) if bits >> k & 1)


def test_views_of_baskets_are_those_of_rows(spark):
    for view, f in S.BASKETS.items():
        if view != "doc_line":
            rows = f(spark, "/root/testdata/sf0.001").selectExpr("part_id", "tid", "explode(items) as item")
            want = S.VIEWS[view](spark, "/root/testdata/sf0.001")
            assert rows.exceptAll(want).isEmpty() and want.exceptAll(rows).isEmpty()


@pytest.mark.parametrize("twice", [False, True])
def test_lines_need_no_shuffle(spark, tmp_path, twice):
    texts = [(1, "b a\n\nA a  c"), (2, " \nx"), (3, None), (None, "lost"), (1 if twice else 4, "d a\n\nq q")]
    spark.createDataFrame(texts, "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")
    rows = S.doc_line_baskets(spark, str(tmp_path))
    assert twice or "Exchange" not in rows._jdf.queryExecution().toString()
    found = sorted((r["tid"], *sorted(r["items"])) for r in rows.collect())
    if twice:
        assert found == [("1/0", "a", "b", "d"), ("1/2", "a", "c", "q"), ("2/1", "x")]
    else:
        assert found == [("1/0", "a", "b"), ("1/2", "a", "c"), ("2/1", "x"), ("4/0", "a", "d"), ("4/2", "q")]


def test_rare_items_of_a_long_list_are_left_out(spark, monkeypatch):
    monkeypatch.setattr(X, "MANY_ITEMS", 5)
    baskets = [["a", "b", "c", f"r{k}", f"s{k}"] for k in range(20)] + [["a", "d"]] * 8 + [["z"]]
    tx, want = frame(spark, baskets), counts(baskets)
    coded = X.encode(tx, n=3)
    assert coded.names == 3 and coded.sizes.first()["size"] == 29 and coded.baskets.count() == 28
    for n in (1, 3, 4, 5, 9, 1000):
        assert as_dict(X.boundfirst_topn(tx, n)) == as_dict(X.dfs_topn(tx, n)) == top(want, n, 2)
    assert as_dict(X.dfs_topn(tx, 2, 1)) == top(want, 2, 1)


def test_trees_hold_only_items_that_meet(spark, monkeypatch):
    from pyspark.ml import fpm

    plain, grown = fpm.FPGrowth.fit, []
    monkeypatch.setattr(fpm.FPGrowth, "fit", lambda self, part: grown.append(sorted(sorted(r["ids"]) for r in part.collect())) or plain(self, part))
    baskets = [["a", f"r{k}", f"s{k}"] for k in range(9)] + [["a", "b", "t"]] * 2
    assert as_dict(L.fpgrowth(frame(spark, baskets), 2)) == {p: s for p, s in counts(baskets).items() if s >= 2}
    assert as_dict(L.fpgrowth(frame(spark, baskets), 3)) == {"a": 11}
    assert len(grown) == 1 and len(grown[0]) == 2
