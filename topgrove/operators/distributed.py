"""Top-n mining over semantic partitions whose transactions stay where they are."""

from __future__ import annotations

from decimal import Decimal

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topgrove.model import ceil_share_column, check_mining, hinted, over_fetch, scoped, settle, settle_counted
from topgrove.operators.mining import Encoded, boundfirst_topn, decode, encode, mine_coded
from topgrove.operators.pairs import frequent_pairs, occurrences, thinned
from topgrove.operators.premine import DepthLimit
from topgrove.operators.ranking import ranked, thresholds, topn_with_ties
from topgrove.operators.recount import PLANS, check_plan

#: "sql" is the level-wise miner, which is joins and aggregates only.
MINERS = ("boundfirst", "dfs", "best", "apriori", "sql", "fpgrowth")


def partition_sizes(tx: DataFrame) -> DataFrame:
    return tx.groupBy("part_id").agg(F.countDistinct("tid").alias("size"))


def local_patterns(coded: Encoded, n: int, min_len: int = 2, floor: int = 1, min_rows: int = 0, miner: str = "boundfirst") -> DataFrame:
    """part_id, ids, pattern_len, support: each part's own tie-inclusive top n, none below `floor`; parts of fewer than
    `min_rows` transactions return nothing."""
    if miner not in MINERS:
        raise ValueError(f"miner must be one of {MINERS}")
    if min_rows:
        coded = coded.only(coded.sizes.where(F.col("size") >= min_rows))
    if miner in ("boundfirst", "dfs", "best"):
        return mine_coded(coded, n, min_len, coded.starts(floor), DepthLimit(2) if miner == "boundfirst" else None, "best" if miner == "best" else "depth")
    from topgrove.operators.levelwise import fp_patterns, levels

    every = fp_patterns(coded, floor) if miner == "fpgrowth" else levels(coded, floor)
    return topn_with_ties(settle(every), n, min_len, ["part_id"], groups=coded.parts)


@scoped
def local_topn(tx: DataFrame, n: int, min_len: int = 2, floor: int = 1, min_rows: int = 0, miner: str = "boundfirst") -> DataFrame:
    """`local_patterns` with names: part_id, pattern, pattern_len, support."""
    check_mining(n, min_len, floor=floor)
    coded = encode(tx)
    return decode(local_patterns(coded, n, min_len, floor, min_rows, miner), coded)


def effective_thresholds(coded: Encoded, local: DataFrame, n: int, min_len: int, floor: int, min_rows: int) -> DataFrame:
    """part_id, size, edge: every pattern of local support `edge` or more is in the local result.

    A part that found n counted patterns has its n-th support as edge, one that did not has the floor; a skipped part can
    hide a pattern in all its transactions.
    """
    nth = thresholds(local, n, min_len, ["part_id"])
    rows = coded.sizes.join(coded.per_part(nth), "part_id", "left")
    edge = F.when(F.col("size") < min_rows, F.col("size") + 1).otherwise(F.greatest(F.coalesce("nth", F.lit(floor)), F.lit(floor)))
    return rows.select("part_id", "size", edge.cast("long").alias("edge"))


def miss_bound(edges: DataFrame) -> DataFrame:
    """The most that a pattern outside all local results can add up to."""
    return edges.agg(F.coalesce(F.sum(F.col("edge") - 1), F.lit(0)).cast("long").alias("miss_bound"))


def resolve(coded: Encoded, local: DataFrame, plan: str = "rarest") -> DataFrame:
    """ids, pattern_len, support, parts_seen: exact global supports of all local patterns; only supports that are not
    known yet are counted."""
    check_plan(plan)
    sums = local.groupBy("ids").agg(F.sum("support").alias("support"), F.collect_list("part_id").alias("seen"))
    known, figures = settle_counted(sums)
    asked = known.where(F.size("seen") < coded.parts).select("ids", "seen")
    filled = PLANS[plan](coded, asked, figures["rows"]).select("ids", "support", F.lit(0).alias("seen"))
    every = known.select("ids", "support", F.size("seen").alias("seen")).unionByName(filled)
    sums = every.groupBy("ids").agg(F.sum("support").alias("support"), F.sum("seen").cast("int").alias("parts_seen"))
    return sums.select("ids", F.size("ids").cast("int").alias("pattern_len"), "support", "parts_seen")


@scoped
def naive_local_merge(tx: DataFrame, n: int, min_len: int = 2) -> DataFrame:
    """Baseline: adds up local results as they are; supports may be too low and patterns missing."""
    check_mining(n, min_len)
    coded = encode(tx)
    sums = local_patterns(coded, n, min_len).groupBy("ids", "pattern_len").agg(F.sum("support").alias("support"))
    return decode(topn_with_ties(settle(sums), n, min_len), coded)


@scoped
def partition_minsup(tx: DataFrame, share: Decimal | str, floor: int = 1, min_rows: int = 0, plan: str = "rarest") -> DataFrame:
    """All patterns that reach a share of the transactions: locally frequent ones, recounted globally, then filtered.

    Local thresholds are the ceiling of the share of each part, raised to `floor`; a floor or skipped small parts can lose
    patterns that are frequent in no other part.
    """
    coded = encode(tx)
    kept = coded.sizes.where(F.col("size") >= min_rows)
    starts = settle(kept.select("part_id", F.greatest(ceil_share_column(share, F.col("size")), F.lit(floor)).cast("long").alias("start")))
    local = mine_coded(coded.only(kept), None, 1, starts)
    found = resolve(coded, local, plan)
    least = coded.sizes.agg(ceil_share_column(share, F.sum("size")).alias("least"))
    return decode(found.crossJoin(F.broadcast(least)).where("support >= least").select("ids", "support"), coded)


@scoped
def guarded_merge(tx: DataFrame, n: int, alpha: Decimal | str | float = 1, min_len: int = 2, floor: int = 1, min_rows: int = 0, miner: str = "boundfirst", plan: str = "rarest") -> DataFrame:
    """pattern, pattern_len, support, rank, guaranteed, miss_bound, parts_seen.

    Local top ceil(n * alpha) of every part, missing supports recounted, global tie-inclusive top n.  Patterns above
    miss_bound are certain to be complete and rightly ranked.
    """
    check_mining(n, min_len, alpha=alpha, floor=floor)
    wanted = over_fetch(n, alpha)
    coded = encode(tx)
    local = settle(local_patterns(coded, wanted, min_len, floor, min_rows, miner))
    edges = effective_thresholds(coded, local, wanted, min_len, floor, min_rows)
    return guard(coded, topn_with_ties(settle(resolve(coded, local, plan)), n, min_len), miss_bound(edges))


def guard(coded: Encoded, found: DataFrame, bound: DataFrame) -> DataFrame:
    out = decode(ranked(settle(found)), coded).crossJoin(F.broadcast(bound))  # one row
    return out.select("pattern", "pattern_len", "support", F.col("rank").cast("int").alias("rank"), (F.col("support") > F.col("miss_bound")).alias("guaranteed"), "miss_bound", "parts_seen")


def round_two_thresholds(sizes: list[tuple[str, int]], bound: int, how: str = "slack", floor: int = 1) -> dict[str, int]:
    """Local thresholds whose sum less one a part stays under `bound`: no pattern that reaches it can hide everywhere.

    relative: the ceiling of each part's share; equal: the same slack for all; slack: small parts get 2 first, so that
    they need not be mined whole, the rest in proportion to size.
    """
    total = sum(s for _, s in sizes)
    slack = max(0, bound - 1)
    if how == "relative":
        return {p: max(1, -(-bound * s // total)) for p, s in sizes}
    if how == "equal":
        return {p: 1 + slack // len(sizes) for p, _ in sizes}
    if how != "slack":
        raise ValueError("threshold must be relative, equal or slack")
    out = dict.fromkeys((p for p, _ in sizes), 1)
    left = slack
    for p, _ in sorted(sizes, key=lambda x: (x[1], x[0])):
        if left <= 0:
            break
        if slack >= 2 * len(sizes) or left > len(sizes) // 2:
            out[p] += 1
            left -= 1
    spare = left
    for p, s in sizes:
        more = spare * s // total
        out[p] += more
        left -= more
    return out


def _nth_support(found: DataFrame, n: int, min_len: int) -> int:
    nth = thresholds(found, n, min_len, []).first()
    return int(nth["nth"]) if nth is not None and nth["nth"] is not None else 1


def _within_pairs(coded: Encoded, bound: int) -> Encoded:
    """Baskets without the items that are in no pair there which reaches `bound` in the union; single items stay."""
    whole = coded.merged()
    total = occurrences(whole.baskets)
    return thinned(coded, frequent_pairs(whole, whole.baskets, whole.starts(bound), total), total, everywhere=True)


@scoped
def exact_two_round(tx: DataFrame, n: int, min_len: int = 2, floor: int = 1, threshold: str = "slack", adaptive: bool = True, reuse: bool = True, miner: str = "boundfirst", plan: str = "rarest") -> DataFrame:
    """pattern, pattern_len, support: the exact top n.

    Round one is a guarded merge; its n-th support bounds the final one.  If that already exceeds miss_bound the result is
    exact (`adaptive`).  Round two mines every part with thresholds that no pattern of that support can hide under, starting
    from what round one left certain (`reuse`), and recounts.
    """
    check_mining(n, min_len, floor=floor)
    coded = encode(tx)
    local = settle(local_patterns(coded, n, min_len, floor, 0, miner))
    edges = settle(effective_thresholds(coded, local, n, min_len, floor, 0))
    first = settle(topn_with_ties(settle(resolve(coded, local, plan)), n, min_len).select("ids", "pattern_len", "support"))
    bound = _nth_support(first, n, min_len)
    rows = edges.collect()  # a row a semantic part
    if adaptive and bound > sum(r["edge"] - 1 for r in rows):
        return decode(first, coded)
    wanted = round_two_thresholds([(r["part_id"], r["size"]) for r in rows], bound, threshold, floor)
    todo = {r["part_id"]: wanted[r["part_id"]] for r in rows if not reuse or wanted[r["part_id"]] < r["edge"]}
    searched = _within_pairs(coded, bound) if reuse and todo else coded
    known = local.limit(0)
    if reuse and len(todo) < len(wanted):  # a part whose edge is low enough already lists all it has to
        keep = tx.sparkSession.createDataFrame([(p,) for p in wanted if p not in todo], "part_id string")
        known = local.join(hinted(keep, coded.parts), "part_id", "left_semi")
    if todo:
        starts = tx.sparkSession.createDataFrame(list(todo.items()), "part_id string, start long")
        known = known.unionByName(mine_coded(searched.only(starts), None, 1, starts))
    # supports of patterns with another pair may come out too low, but these do not reach the bound anyway
    found = resolve(searched, known, plan).where(F.col("support") >= bound).select("ids", "pattern_len", "support")
    return decode(topn_with_ties(settle(found), n, min_len), coded)


@scoped
def round_two_minimum(tx: DataFrame, n: int, min_len: int = 2, floor: int = 1, threshold: str = "relative") -> DataFrame:
    """part_id, size, round1_lb, least: the minimum support that each part would be mined with in a second round."""
    check_mining(n, min_len, floor=floor)
    coded = encode(tx)
    local = settle(local_patterns(coded, n, min_len, floor))
    bound = _nth_support(settle(resolve(coded, local)), n, min_len)
    sizes = [(r["part_id"], r["size"]) for r in coded.sizes.collect()]  # a row a semantic part
    wanted = round_two_thresholds(sizes, bound, threshold, floor)
    return tx.sparkSession.createDataFrame([(p, s, bound, wanted[p]) for p, s in sizes], "part_id string, size long, round1_lb long, least long")


def naive_two_round(tx: DataFrame, n: int, min_len: int = 2) -> DataFrame:
    """The plain adaptation of distributed top-n sums to mining: two full minings, nothing reused, no early end."""
    return exact_two_round(tx, n, min_len, threshold="relative", adaptive=False, reuse=False, miner="dfs")


def centralise(tx: DataFrame, n: int, min_len: int = 2) -> DataFrame:
    """Baseline: forgets the parts and mines the union."""
    return boundfirst_topn(tx, n, min_len)


@scoped
def threephase_topn_sums(rows: DataFrame, key: str, value: str, part: str, n: int) -> DataFrame:
    """key, total: the n greatest sums (ties included) of non-negative values spread over parts.

    Local sums; a lower bound from the merged local top n; all local sums that could belong to a total that high, by the
    pigeonhole share of the bound; missing ones filled in.
    """
    sums = settle(rows.groupBy(F.col(part).alias("part"), F.col(key).alias("key")).agg(F.sum(value).alias("value")))
    parts = sums.select("part").distinct().count()
    top = topn_with_ties(sums.select("part", "key", F.col("value").alias("support"), F.lit(1).alias("pattern_len")), n, 1, ["part"], groups=parts)
    merged = sums.join(top.select("key").distinct(), "key", "left_semi").groupBy("key").agg(F.sum("value").alias("support")).withColumn("pattern_len", F.lit(1))
    bound = thresholds(merged, n, 1, []).select(F.coalesce("nth", F.lit(0)).alias("bound"))
    hopeful = sums.crossJoin(F.broadcast(bound)).where(F.col("value") * parts >= F.col("bound")).select("key").distinct()
    totals = sums.join(hopeful, "key", "left_semi").groupBy("key").agg(F.sum("value").alias("support")).withColumn("pattern_len", F.lit(1))
    return topn_with_ties(settle(totals), n, 1).select("key", F.col("support").alias("total"))


@scoped
def local_bounds(tx: DataFrame, n: int, min_len: int = 2, floor: int = 1) -> DataFrame:
    """part_id, size, edge, miss_bound share (edge - 1) of each part."""
    coded = encode(tx)
    local = settle(local_patterns(coded, n, min_len, floor))
    return effective_thresholds(coded, local, n, min_len, floor, 0).withColumn("share", F.col("edge") - 1)
