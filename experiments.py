"""The experiment workloads, one table each.  python experiments.py [W1 W2 ...]; tables of $BENCH_SF_DIR, seconds are medians of $BENCH_RUNS runs."""

from __future__ import annotations

import os
import sys
import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from topgrove.operators import distributed as D
from topgrove.operators import measures as M
from topgrove.operators import mining as X
from topgrove.operators import premine as P
from topgrove.plans.workloads import topagg
from topgrove.sources import baskets as S

DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.01")
RUNS = int(os.environ.get("BENCH_RUNS", "1"))


def seconds(make: Callable[[], DataFrame]) -> float:
    took = []
    for _ in range(RUNS):
        began = time.perf_counter()
        make().write.format("noop").mode("overwrite").save()
        took.append(time.perf_counter() - began)
    return round(sorted(took)[len(took) // 2], 2)


def show(title: str, rows: list[tuple]) -> None:
    print(f"\n## {title}")
    for row in rows:
        print(" | ".join(map(str, row)), flush=True)


def w1(s: SparkSession) -> None:
    """Runtime against n and premining level."""
    rows = [("view", "n", "basic", "depth 2", "depth 3")]
    for view in ("order_part", "order_brand", "cust_brand"):
        tx = S.VIEWS[view](s, DIR).cache()
        for n in (10, 100, 1000, 10000):
            rows.append((view, n, seconds(lambda: X.dfs_topn(tx, n)), *(seconds(lambda m=m: X.boundfirst_topn(tx, n, premine=P.DepthLimit(m))) for m in (2, 3))))
    show("W1 seconds by premining level", rows)


def w2(s: SparkSession) -> None:
    """Nodes evaluated, and saved by each stopping rule."""
    rows = [("view", "n", "method", "premine_lb", "nth", "bound_ratio", "evaluated", "premine_evaluated", "saved", "stored", "rejected")]
    for view in ("order_supp", "order_brand", "cust_brand", "line_attr"):
        tx = S.VIEWS[view](s, DIR)
        for n in (10, 100, 1000):
            rows += [(view, n, *r) for r in M.recursion_counts(tx, n).collect()]
    show("W2, W3 nodes", rows)


def tables(s: SparkSession, title: str, cases: list[tuple[str, str, int, int]]) -> None:
    rows = [("view", "split", "n", "floor", "miss_bound", "nth_support", "uncertain", "overall", "wrong", "missed", "candidates", "local_rows", "missing")]
    for view, split, n, floor in cases:
        tx = S.split(s, DIR, S.VIEWS[view](s, DIR), split).cache()
        rows += [(view, split, n, floor, *r) for r in M.quality(tx, None, n, floor=floor).collect()]
    show(title, rows)


def w4(s: SparkSession) -> None:
    tables(s, "W4, W8 even parts", [(v, f"mod{k}", n, 1) for v in ("order_brand",) for n in (100, 1000, 10000) for k in (1, 2, 4, 6, 8, 10, 40)])


def w5(s: SparkSession) -> None:
    tables(s, "W5 even parts, many items", [(v, f"mod{k}", n, 2) for v in ("order_supp",) for k in (2, 4, 10) for n in (100, 250, 1000, 5000, 10000)])
    rows = [("parts", "two-round exact s", "guarded s", "speed-up")]
    for k in (2, 4, 10):
        tx = S.split(s, DIR, S.order_supp(s, DIR), f"mod{k}").cache()
        f = M.speed_up(tx, 250, RUNS, slow=lambda t, n: D.exact_two_round(t, n, adaptive=False, threshold="relative"))
        rows.append((k, round(f["slow_s"], 2), round(f["quick_s"], 2), round(f["speed_up"], 2)))
    show("W5 speed-up, order_supp", rows)


def w6(s: SparkSession) -> None:
    tables(s, "W6 uneven parts, floor 2", [("order_brand", k, n, 2) for k in ("skew22", "skew5") for n in (100, 250, 1000, 5000, 10000)])


def w7(s: SparkSession) -> None:
    tx = S.split(s, DIR, S.order_brand(s, DIR), "len2").cache()
    show("W7 short and long baskets, seconds", [("n", "guarded", "naive two-round"), *((n, seconds(lambda n=n: D.guarded_merge(tx, n)), seconds(lambda n=n: D.naive_two_round(tx, n))) for n in (10, 100, 1000))])


def w9(s: SparkSession) -> None:
    tables(s, "W9 forty parts, floor 2", [("order_part", "mod40", 1000, 2)])


def w10(s: SparkSession) -> None:
    tx = S.split(s, DIR, S.order_brand(s, DIR), "skew22").cache()
    rows = [("share", "floor", "patterns", "s")]
    for share in ("0.005", "0.01", "0.02", "0.05", "0.10", "0.20"):
        for floor in (1, 2):
            rows.append((share, floor, D.partition_minsup(tx, share, floor).count(), seconds(lambda share=share, floor=floor: D.partition_minsup(tx, share, floor))))
    show("W10 min-support mining of uneven parts", rows)


def w11(s: SparkSession) -> None:
    show("W11 least over-fetch for a safe top n (order_brand)", [("split", "n", "alpha"), *((k, n, M.alpha_for_safe(S.split(s, DIR, S.order_brand(s, DIR), k).cache(), n, most="1.20")) for k in ("mod2", "mod4") for n in (100, 1000))])


def w12(s: SparkSession) -> None:
    show("W12 top-n sums", [("n", "rows", "s"), *((n, topagg(s, DIR, n).count(), seconds(lambda n=n: topagg(s, DIR, n))) for n in (10, 100))])


ALL = {"W1": w1, "W2": w2, "W4": w4, "W5": w5, "W6": w6, "W7": w7, "W9": w9, "W10": w10, "W11": w11, "W12": w12}


def main() -> None:
    s = SparkSession.builder.master("local[*]").config("spark.sql.shuffle.partitions", "8").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "7g").getOrCreate()
    s.sparkContext.setLogLevel("ERROR")
    for name in sys.argv[1:] or ALL:
        ALL[name](s)


if __name__ == "__main__":
    main()
