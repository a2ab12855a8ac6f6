"""What the engine promises about names, group sizes, reads of the source and files that it leaves."""

import os
import random
from itertools import combinations

import duckdb
import pytest

from tests.test_worked_examples import as_dict, frame
from topgrove.model import items_of, pattern_of, shared_dir
from topgrove.operators import distributed as D
from topgrove.operators import kernel
from topgrove.operators import levelwise as L
from topgrove.operators import mining as X
from topgrove.operators.recount import PLANS, support_of
from topgrove.operators.rules import rules
from topgrove.plans.workloads import QUERIES, SQL
from topgrove.sources import baskets as S

AWKWARD = [["a|b", "c"], ["a|b", "c", "50%"], ["a|b", "c"], ["a", "b"], ["a", "b", "%7C"], ["a|b", "50%"]]
PARTS = ["x", "x", "y", "y", "y", "x"]


def written(names):
    return "|".join(n.replace("%", "%25").replace("|", "%7C") for n in sorted(names))


def counts(baskets):
    found = {}
    for b in baskets:
        for k in range(1, len(b) + 1):
            for c in combinations(sorted(b), k):
                found[written(c)] = found.get(written(c), 0) + 1
    return found


def test_names_with_the_separator(spark):
    tx = frame(spark, AWKWARD, PARTS).cache()
    want = counts(AWKWARD)
    assert as_dict(X.eclat(tx, 1)) == want
    top = {p: s for p, s in want.items() if s >= 3}
    assert as_dict(D.guarded_merge(tx, 1)) == as_dict(D.exact_two_round(tx, 1, adaptive=False)) == top
    patterns = X.eclat(tx, 2).cache()
    known = {p: s for p, s in want.items() if s >= 2}
    sets = {p: set(p.split("|")) for p in known}
    assert as_dict(L.closed(patterns)) == {p: s for p, s in known.items() if not any(sets[p] < sets[q] and known[q] == s for q in known)}
    assert as_dict(L.maximal(patterns)) == {p: s for p, s in known.items() if not any(sets[p] < sets[q] for q in known)}
    pairs = {(r["antecedent"], r["consequent"]): r["support"] for r in rules(patterns, len(AWKWARD)).collect()}
    assert pairs["a%7Cb", "c"] == 3 and pairs["a", "b"] == 2
    assert [r["names"] for r in patterns.where("pattern = 'a%7Cb|c'").select(items_of("pattern").alias("names")).collect()] == [["a|b", "c"]]
    assert patterns.select(pattern_of(items_of("pattern")).alias("again"), "pattern").where("again <> pattern").count() == 0


@pytest.mark.parametrize("plan", sorted(PLANS))
def test_recounts_of_awkward_names(spark, plan):
    tx = frame(spark, AWKWARD, PARTS)
    asked = spark.createDataFrame([("a%7Cb|c",), ("50%25|a%7Cb",), ("a|b",), ("a|zz",)], "pattern string")
    assert as_dict(support_of(tx, asked, plan, by_part=False)) == {"a%7Cb|c": 3, "50%25|a%7Cb": 2, "a|b": 2, "a|zz": 0}


def test_no_kernel_call_exceeds_the_bound(spark):
    baskets = [["a", "b", "c"] + ["d"] * (i % 3 == 0) + ["e"] * (i % 7 == 0) for i in range(400)]
    tx = frame(spark, baskets)
    coded = X.encode(tx)
    rows, counted = X.class_rows(coded, coded.starts(1), 100)
    assert max((r["count"] for r in rows.groupBy(*X.GROUP).count().collect()), default=0) <= 100
    assert counted
    assert as_dict(X.dfs_topn(tx, 9, split_rows=100)) == {p: s for p, s in counts(baskets).items() if s >= 134}


def test_unbounded_results_come_in_chunks(monkeypatch):
    monkeypatch.setattr(kernel, "CHUNK", 20)
    baskets = kernel.Baskets(*_flat([list(range(9))] * 3))
    board = kernel.Board(None, 1, 2)
    chunks = [*kernel.mine_heads(baskets, 0, 8, board), board.drain()]
    assert len({p for c in chunks for p, _ in c}) == 2**9 - 1 - 9 and max(map(len, chunks)) < 60


def _flat(baskets):
    import numpy as np

    return np.concatenate([np.array(b, np.int32) for b in baskets]), np.cumsum([0, *map(len, baskets)])[:-1]


def test_the_source_is_read_once(spark):
    seen = spark.sparkContext.accumulator(0)

    def watch(batches):
        for b in batches:
            seen.add(b.num_rows)
            yield b

    baskets = [["a", "b"], ["a", "c"], ["a", "b", "c"], ["b", "c"]] * 5
    tx = frame(spark, baskets, ["x", "y"] * 10)
    D.guarded_merge(tx.mapInArrow(watch, tx.schema), 2).collect()
    assert seen.value == sum(map(len, baskets))


def test_rounds_are_deleted(spark):
    tx = frame(spark, [["a", "b"], ["b", "c"], ["a", "b"]], ["x", "y", "y"])
    folder = shared_dir(spark).removeprefix("file:")
    before = set(os.listdir(folder))
    found = D.exact_two_round(tx, 1)
    assert len(set(os.listdir(folder)) - before) == 1 and found.count() == 3
    with pytest.raises(ValueError):
        D.guarded_merge(tx, 1, miner="none")
    assert len(set(os.listdir(folder)) - before) == 1


def test_ids_of_pairs_do_not_meet(spark):
    rows = spark.createDataFrame([(1, 23, "x"), (12, 3, "y")], "a long, b long, item string")
    found = S.transactions(rows, S._both("a", "b"), "item")
    assert found.select("tid").distinct().count() == 2


def test_many_items_are_numbered_without_the_driver(spark, monkeypatch):
    baskets = [["a", "b", "c"], ["a", "b"], ["a", "d"], ["b", "c"]] * 3
    tx = frame(spark, baskets, ["x", "y", "y"] * 4)
    want = as_dict(D.guarded_merge(tx, 3))
    monkeypatch.setattr(X, "BROADCAST_ROWS", 2)
    assert as_dict(D.guarded_merge(tx, 3)) == want
    assert [r["id"] for r in X.encode(tx).dictionary.orderBy("id").collect()] == [0, 1, 2, 3]


@pytest.mark.parametrize("split_rows", [X.SPLIT_ROWS, 2])
def test_length_of_patterns_from_a_threshold(spark, monkeypatch, split_rows):
    monkeypatch.setattr(X.mine_coded, "__defaults__", tuple(split_rows if x == X.SPLIT_ROWS else x for x in X.mine_coded.__defaults__))
    baskets = [["a", "b", "c", "d"]] * 4 + [["a", "b", "e"]] * 2
    tx = frame(spark, baskets)
    for most in (1, 2, 3):
        assert as_dict(X.eclat(tx, 2, max_len=most)) == {p: s for p, s in counts(baskets).items() if s >= 2 and p.count("|") < most}
    assert as_dict(X.eclat(tx, 2)) == {p: s for p, s in counts(baskets).items() if s >= 2}


def test_rules_of_long_patterns(spark, tmp_path):
    """Baskets of four brands often enough: the query keeps to the lengths that its SQL has."""
    rows = [(o, b) for o in range(310) for b in range(4)]
    spark.createDataFrame([(o, b, b, 1, "A", "F", 1.0) for o, b in rows], "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_returnflag string, l_linestatus string, l_quantity double").write.parquet(f"{tmp_path}/lineitem.parquet")
    spark.createDataFrame([(b, f"Brand#{b}", "T") for b in range(4)], "p_partkey long, p_brand string, p_type string").write.parquet(f"{tmp_path}/part.parquet")
    found = QUERIES["rules_order_brand"](spark, str(tmp_path)).collect()
    con = duckdb.connect()
    for t in ("lineitem", "part"):
        con.execute(f"create view {t} as select * from '{tmp_path}/{t}.parquet/*.parquet'")
    assert sorted((r["antecedent"], r["consequent"], r["support"]) for r in found) == sorted(x[:3] for x in con.execute(SQL["rules_order_brand"]).fetchall())


def test_counted_classes_raise_the_start_before_kernels_run(spark):
    baskets = [["a", "b", f"r{i}"] for i in range(60)] + [["a", "c", f"r{i}"] for i in range(60)]
    coded = X.encode(frame(spark, baskets))
    loose, _ = X.class_rows(coded, coded.starts(1), 1)
    tight, counted = X.class_rows(coded, coded.starts(1), 1, n=2, min_len=2)
    assert loose.select("root").distinct().count() > 60 and tight.select("root").distinct().count() < 10 and counted
    assert as_dict(X.dfs_topn(frame(spark, baskets), 2, split_rows=1)) == {p: s for p, s in counts(baskets).items() if s >= 60}


def plain_run(baskets, many, n, min_len, start, stop):
    """The sequential run with every item looked at."""
    board = kernel.Board(n, min_len, start, ranks=[], trace=[])
    columns = kernel.bit_sets(baskets)

    def down(node, own):
        if board.offer(node, own.bit_count()) and not (stop is not None and stop(node, own.bit_count(), board)):
            for item in range(node[-1] - 1, -1, -1):
                down((*node, item), own & columns.get(item, 0))

    for head in range(many):
        down((head,), columns.get(head, 0))
    return board


@pytest.mark.parametrize("small", [1, 256])
def test_sequential_counts_are_those_of_the_plain_run(monkeypatch, small):
    monkeypatch.setattr(kernel, "SMALL", small)
    draw = random.Random(4)
    for turn in range(12):
        many = 14
        drawn = [sorted({min(many - 1, int(draw.expovariate(0.3))) for _ in range(draw.randint(1, 7))}) for _ in range(60)]
        order = {i: k for k, i in enumerate(sorted(range(many), key=lambda i: (-sum(i in b for b in drawn), i)))}
        baskets = [sorted(order[i] for i in b) for b in drawn]
        supports = [sum(i in b for b in baskets) for i in range(many)]
        for stop in (None, kernel.depth_limit(2), kernel.support_ratio(0.5, supports), kernel.rank_fraction(0.4)):
            a, b = plain_run(baskets, many, 9, 2, 1 + turn % 3, stop), kernel.mine_whole(baskets, supports, 9, 2, 1 + turn % 3, stop, trace=True)
            assert (a.evaluated, a.accepted, a.stored, a.trace, a.threshold) == (b.evaluated, b.accepted, b.stored, b.trace, b.threshold)


def test_sequential_runs_refuse_no_size(spark):
    """Every table is taken; items that never meet cost no look."""
    tx = spark.range(1_300_000).selectExpr("'' as part_id", "id as tid", "explode(array('a', 'b', 'c', concat('d', id % 9))) as item")
    assert [(r["method"], r["nth"], r["final"]) for r in X.sequential_counts(tx, 2, 2).collect()] == [("basic", 1_300_000, 7)]


def test_recounts_by_the_rarest_two_items(spark, monkeypatch):
    monkeypatch.setattr("topgrove.operators.recount.PER_ITEM", 0)
    monkeypatch.setattr("topgrove.operators.recount.BROADCAST_CANDIDATES", 5)
    baskets = [["a", "b", "c", "d"], ["a", "b", "c"], ["b", "d"], ["a", "c", "d", "e"], ["e"], ["a", "e", "d"]] * 2
    tx = frame(spark, baskets, ["x", "y", "y"] * 4)
    want = counts(baskets)
    asked = spark.createDataFrame([(p,) for p in want] + [("b|e",)], "pattern string")
    assert as_dict(support_of(tx, asked, by_part=False)) == want | {"b|e": 0}
    assert as_dict(D.exact_two_round(tx, 5, adaptive=False)) == as_dict(X.dfs_topn(tx, 5))


def test_second_level_lists_no_candidates(spark, monkeypatch):
    plain, seen = L.next_candidates, []

    def watched(level):
        seen.append(level.selectExpr("min(size(ids)) as k").first()["k"])
        return plain(level)

    monkeypatch.setattr(L, "next_candidates", watched)
    baskets = [[f"i{k:02}", f"i{k + 1:02}", f"i{k + 2:02}"] for k in range(30)] * 2
    assert as_dict(L.apriori(frame(spark, baskets), 2)) == {p: s for p, s in counts(baskets).items() if s >= 2}
    assert min(seen) == 2


def test_bounds_spare_scans(spark, monkeypatch):
    """435 pairs of items, scans of 30 candidates: pairs whose bound is below the risen threshold are not counted."""
    plain, scans = L.count_candidates, []
    monkeypatch.setattr(L, "count_candidates", lambda *a, **o: scans.append(1) or plain(*a, **o))
    draw = random.Random(8)
    baskets = [["i0", "i1", "i2"]] * 9 + [draw.sample([f"i{k}" for k in range(30)], 3) for _ in range(90)]
    want = counts(baskets)
    nth = sorted((s for p, s in want.items() if "|" in p), reverse=True)[3]
    assert as_dict(L.budgeted_topn(frame(spark, baskets), 4, 30)) == {p: s for p, s in want.items() if s >= nth}
    assert len(scans) < 5
