"""Sources, SQL surface, streaming, and what the entry module promises."""

import datetime as dt

import __spark_entry__ as entry
from tests.test_worked_examples import TWELVE, as_dict, brute, frame, top
from topgrove.functions.patterns import patterns_with_items, register, topn_view
from topgrove.operators import distributed as D
from topgrove.operators import mining as X
from topgrove.sources import baskets as S
from topgrove.streaming.windows import WindowedMiner, windowed_rows


def test_sources(spark, tmp_path):
    tx = frame(spark, TWELVE)
    S.to_baskets(tx).write.json(str(tmp_path / "j"))
    assert S.read_baskets(spark, str(tmp_path / "j"), "json", items="items").count() == tx.count()
    spark.createDataFrame([(1, "a;b"), (2, "b;;a")], "tid long, line string").write.csv(str(tmp_path / "c"), header=True)
    rows = S.read_baskets(spark, str(tmp_path / "c"), "csv", items="line", sep=";", header="true")
    assert {(r["tid"], r["item"]) for r in rows.collect()} == {(1, "a"), (1, "b"), (2, "a"), (2, "b")}
    dirty = spark.createDataFrame([(1, "a"), (1, "a"), (1, None), (None, "b"), (2, "")], "tid long, item string")
    assert [(r["tid"], r["item"]) for r in S.transactions(dirty, "tid", "item").collect()] == [(1, "a")]
    assert S.to_rows(S.to_baskets(tx)).count() == tx.count() and S.to_vertical(tx).count() == 4


def test_sql_surface(spark):
    register(spark)
    assert spark.sql("select * from subsets_of('a|b|c')").count() == 7
    frame(spark, TWELVE).createOrReplaceTempView("twelve")
    topn_view(spark, "twelve", 5, "top5", min_len=1)
    assert spark.sql("select max(support) as m from top5").first()["m"] == 8
    some = patterns_with_items(spark.table("top5"), include=["b"], exclude=["a"], min_len=2)
    assert [r["pattern"] for r in some.collect()] == ["b|c"]


def test_plans_hold_at_scale(spark):
    tx = frame(spark, TWELVE, ["x"] * 6 + ["y"] * 6)
    for df in (D.guarded_merge(tx, 3), X.dfs_topn(tx, 3)):
        plan = df._jdf.queryExecution().executedPlan().toString()
        assert "CartesianProduct" not in plan


def test_windows_are_parts(spark, tmp_path):
    start = dt.datetime(2024, 1, 1)
    events = [(start + dt.timedelta(hours=6 * i + u), u, x) for i in range(12) for u in range(4) for x in "abc" if (i + u + ord(x)) % 3 != 0 for _ in range(2)]
    spark.createDataFrame(events, "ts timestamp, user long, kind string").repartition(3).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("ts timestamp, user long, kind string").parquet(str(tmp_path / "in"))
    miner = WindowedMiner(spark, str(tmp_path / "out"), 3)
    miner.start(windowed_rows(stream, "ts", "user", "kind", "1 day", "1 hour"), str(tmp_path / "check")).awaitTermination()
    rows = miner.rows()
    closed = {r["part_id"] for r in rows.select("part_id").distinct().collect()}
    assert closed and "2024-01-01 00:00:00" in closed
    by = {}
    for r in rows.collect():
        by.setdefault((r["part_id"], r["tid"]), set()).add(r["item"])
    want = top(brute([sorted(b) for b in by.values()]), 3, 2)
    result = miner.result().cache()
    bound = result.first()["miss_bound"]
    assert all(as_dict(result).get(p) == s for p, s in want.items() if s > bound)


def test_entry():
    assert len(entry.queries()) >= 95 and set(entry.oracle_sql()) <= set(entry.queries())
