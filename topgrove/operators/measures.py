"""What the experiments measure."""

from __future__ import annotations

import time
from collections.abc import Callable
from decimal import Decimal

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topgrove.model import over_fetch, scoped, settle
from topgrove.operators.distributed import effective_thresholds, exact_two_round, local_patterns, miss_bound, partition_sizes, resolve
from topgrove.operators.mining import decode, encode, mine_coded, sequential_counts
from topgrove.operators.premine import DepthLimit, RankFraction, SupportRatio
from topgrove.operators.ranking import thresholds, topn_with_ties

STRATEGIES = {"basic": None, "depth2": DepthLimit(2), "depth3": DepthLimit(3), "ratio20": SupportRatio(0.20), "rank40": RankFraction(0.40)}


def recursion_counts(tx: DataFrame, n: int, min_len: int = 2) -> DataFrame:
    """Nodes evaluated and stored by each premining strategy, with those saved against the basic run."""
    found = settle(sequential_counts(tx, n, min_len, STRATEGIES))
    basic = found.where("method = 'basic'").select(F.col("evaluated").alias("basic"))
    out = found.crossJoin(F.broadcast(basic))
    return out.select("method", "premine_lb", "nth", F.round(F.col("premine_lb") / F.col("nth"), 6).alias("bound_ratio"), "evaluated", "premine_evaluated", (F.col("basic") - F.col("evaluated")).alias("saved"), "stored", (F.col("stored") - F.col("final")).alias("rejected"))


@scoped
def quality(tx: DataFrame, exact: DataFrame | None, n: int, min_len: int = 2, alpha: Decimal | str = 1, floor: int = 1) -> DataFrame:
    """One row: miss_bound, nth_support, uncertain, overall, wrong, missed, candidates, local_rows, missing (supports of
    candidates that no part had told) of a guarded merge.  `exact`: the true top n, mined centrally if not given."""
    wanted = over_fetch(n, alpha)
    coded = encode(tx)
    local = settle(local_patterns(coded, wanted, min_len, floor))
    bound = miss_bound(effective_thresholds(coded, local, wanted, min_len, floor, 0))
    merged = settle(resolve(coded, local))
    top = settle(topn_with_ties(merged, n, min_len))
    nth = thresholds(top, n, min_len, []).select(F.col("nth").cast("long").alias("nth_support"))
    if exact is None:
        whole = coded.merged()
        key, names, right = "ids", top.select("ids"), settle(mine_coded(whole, n, min_len, whole.starts(1), DepthLimit(2)).select("ids"))
    else:
        key, names, right = "pattern", decode(top.select("ids", "support"), coded).select("pattern"), exact.select("pattern")
    figures = [
        bound, nth,
        top.crossJoin(F.broadcast(bound)).agg(F.sum((F.col("support") <= F.col("miss_bound")).cast("long")).alias("uncertain"), F.count("*").alias("overall")),
        names.join(right, key, "left_anti").agg(F.count("*").alias("wrong")),
        right.join(names, key, "left_anti").agg(F.count("*").alias("missed")),
        merged.agg(F.count("*").alias("candidates"), F.sum(F.lit(coded.parts) - F.col("parts_seen")).cast("long").alias("missing")), local.agg(F.count("*").alias("local_rows")),
    ]
    out = figures[0]
    for f in figures[1:]:
        out = out.crossJoin(F.broadcast(f))  # one row each
    return out.select("miss_bound", "nth_support", "uncertain", "overall", "wrong", "missed", "candidates", "local_rows", "missing")


@scoped
def safe_factors(tx: DataFrame, n: int, min_len: int = 2, most: str = "1.20", step: str = "0.01", floor: int = 1) -> DataFrame:
    """alpha, wanted, miss_bound, nth_support, safe: for each over-fetch factor, whether no pattern of the top n is uncertain.

    Parts are mined once, at `most`; the bounds of smaller factors are read off the local supports.  With a bound under the
    true n-th support, the whole true top n is among the candidates; with any other, some returned pattern stays uncertain.
    So a factor is safe if its bound is below the n-th support found at `most`.
    """
    grid, a = [], Decimal(1)
    while a <= Decimal(most):
        grid.append((str(a), over_fetch(n, a)))
        a += Decimal(step)
    coded = encode(tx)
    local = settle(local_patterns(coded, grid[-1][1], min_len, floor))
    top = resolve(coded, local)
    nth = settle(thresholds(top, n, min_len, []).select(F.coalesce("nth", F.lit(0)).cast("long").alias("nth_support")))
    factors = tx.sparkSession.createDataFrame(grid, "alpha string, wanted int")  # a few steps
    hist = local.where(F.col("pattern_len") >= min_len).groupBy("part_id", "support").agg(F.count("*").alias("many"))
    upto = hist.withColumn("upto", F.sum("many").over(Window.partitionBy("part_id").orderBy(F.desc("support"))))
    reached = upto.join(F.broadcast(factors), F.col("upto") >= F.col("wanted")).groupBy("alpha", "wanted", "part_id").agg(F.max("support").alias("nth"))
    edges = coded.sizes.crossJoin(F.broadcast(factors)).join(reached, ["alpha", "wanted", "part_id"], "left")
    share = F.greatest(F.coalesce("nth", F.lit(floor)), F.lit(floor)) - 1
    bounds = edges.groupBy("alpha", "wanted").agg(F.sum(share).cast("long").alias("miss_bound"))
    return bounds.crossJoin(F.broadcast(nth)).select("alpha", "wanted", "miss_bound", "nth_support", (F.col("nth_support") > F.col("miss_bound")).alias("safe"))


def alpha_for_safe(tx: DataFrame, n: int, min_len: int = 2, most: str = "1.20", step: str = "0.01", floor: int = 1) -> Decimal | None:
    """The least over-fetch factor with no uncertain pattern among the top n; None if even `most` leaves some."""
    rows = safe_factors(tx, n, min_len, most, step, floor).where("safe").select(F.min(F.col("alpha").cast("decimal(10,4)")).alias("alpha")).first()
    return None if rows["alpha"] is None else Decimal(rows["alpha"]).normalize()


def speed_up(tx: DataFrame, n: int, runs: int = 3, slow: Callable[[DataFrame, int], DataFrame] = exact_two_round, quick: Callable[[DataFrame, int], DataFrame] | None = None) -> dict[str, float]:
    """Median seconds of two methods and their ratio."""
    from topgrove.operators.distributed import guarded_merge

    def seconds(f: Callable[[DataFrame, int], DataFrame]) -> float:
        found = []
        for _ in range(runs):
            began = time.perf_counter()
            f(tx, n).write.format("noop").mode("overwrite").save()
            found.append(time.perf_counter() - began)
        return sorted(found)[len(found) // 2]

    a, b = seconds(slow), seconds(quick or guarded_merge)
    return {"slow_s": a, "quick_s": b, "speed_up": a / b}


def partition_profile(tx: DataFrame) -> DataFrame:
    """part_id, size, items: how uneven the parts are."""
    return partition_sizes(tx).join(tx.groupBy("part_id").agg(F.count("*").alias("items")), "part_id")


def basket_stats(tx: DataFrame) -> DataFrame:
    """transactions, mean_len, max_len, items, top_single of a view."""
    size = tx.groupBy("part_id", "tid").agg(F.count("*").alias("n")).agg(F.count("*").alias("transactions"), F.round(F.avg("n"), 6).alias("mean_len"), F.max("n").alias("max_len"))
    item = tx.groupBy("item").agg(F.count("*").alias("n")).agg(F.count("*").alias("items"), F.max("n").alias("top_single"))
    return size.crossJoin(F.broadcast(item))
