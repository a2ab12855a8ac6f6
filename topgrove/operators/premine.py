"""Premining: rough runs whose n-th support is a lower bound of the final one.

Supports of what is explored are exact, only the exploration is cut short; so any n exact supports bound the n-th from
below.  A run that finds fewer than n patterns leaves the start as it was.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topgrove.model import scoped, settle
from topgrove.operators import kernel
from topgrove.operators.ranking import thresholds


@dataclass(frozen=True)
class DepthLimit:
    """Patterns of at most `length` items ("auto": the least length that can hold n patterns, 3 at most).

    A repetition at the same depth counts the same patterns, so each of the `rounds` looks one item deeper than the one
    before, from the bound that this one gave.
    """

    length: int | str = 2
    rounds: int = 1

    def stop(self, supports: dict[int, int] | None) -> kernel.Stop:
        return kernel.depth_limit(self.length)


@dataclass(frozen=True)
class SupportRatio:
    share: float = 0.20
    rounds: int = 1

    def stop(self, supports: dict[int, int]) -> kernel.Stop:
        return kernel.support_ratio(self.share, supports)


@dataclass(frozen=True)
class RankFraction:
    share: float = 0.40
    rounds: int = 1

    def stop(self, supports: dict[int, int] | None) -> kernel.Stop:
        return kernel.rank_fraction(self.share)


def _raised(coded, starts: DataFrame, counted: DataFrame, n: int, min_len: int) -> DataFrame:
    nth = thresholds(counted, n, min_len, ["part_id"])
    return starts.join(coded.per_part(nth), "part_id", "left").select("part_id", F.greatest("start", F.coalesce("nth", "start")).cast("long").alias("start"))


def _within_reach(coded, starts: DataFrame) -> DataFrame:
    """part_id, many, ids: baskets without the items that stand behind the last one to reach its part's start."""
    last = coded.items.join(coded.per_part(starts), "part_id").where("support >= start").groupBy("part_id").agg(F.max("id").alias("last"))
    rows = coded.baskets.join(coded.per_part(last), "part_id")
    return rows.select("part_id", "many", F.expr("if(element_at(ids, -1) > last, filter(ids, x -> x <= last), ids)").alias("ids"))


def pair_supports(coded, starts: DataFrame) -> DataFrame:
    """Exact supports of all pairs, by array slices of sorted baskets: one shuffle, combined on the map side."""
    at = _within_reach(coded, starts).where(F.size("ids") > 1).select("part_id", "many", "ids", F.posexplode("ids").alias("place", "b")).where("place > 0")
    pairs = at.select("part_id", "many", "b", F.explode(F.expr("slice(ids, 1, place)")).alias("a"))
    return pairs.groupBy("part_id", "a", "b").agg(F.sum("many").alias("support"))


def triple_supports(coded, pairs: DataFrame, starts: DataFrame) -> DataFrame:
    """Supports of triples all of whose pairs survived; baskets are joined to surviving pairs by their less frequent two."""
    at = _within_reach(coded, starts).where(F.size("ids") > 2).select("part_id", "many", "ids", F.posexplode("ids").alias("place", "c")).where("place > 1")
    at = at.select("part_id", "many", "c", F.expr("slice(ids, 1, place)").alias("rest"))
    two = at.select("part_id", "many", "c", "rest", F.posexplode("rest").alias("place", "b")).where("place > 0")
    good = pairs.select("part_id", F.col("a").alias("b"), F.col("b").alias("c"))
    two = two.join(good, ["part_id", "b", "c"], "left_semi")
    triples = two.select("part_id", "many", "b", "c", F.explode(F.expr("slice(rest, 1, place)")).alias("a"))
    return triples.groupBy("part_id", "a", "b", "c").agg(F.sum("many").alias("support"))


def lower_bounds(coded, n: int, min_len: int, starts: DataFrame, rule, counted: list[tuple[DataFrame, int]] | None = None) -> DataFrame:
    """part_id, start: each part's lower bound.  `counted` takes up pairs that were counted for it, all that reach the bound
    among them, and how many pairs the baskets have."""
    from topgrove.operators.mining import mine_classes, smallest_depth

    if isinstance(rule, DepthLimit):
        length = rule.length if rule.length != "auto" else smallest_depth(coded.names, n)
        for depth in range(length, length + rule.rounds):
            if depth > length:
                starts = settle(starts)
            starts = _depth_bound(coded, n, min_len, starts, depth, counted)
        return starts
    alone = coded.items.select("part_id", F.lit(1).alias("pattern_len"), "support")
    for turn in range(rule.rounds):  # the two dynamic rules cut classes on their own
        if turn:
            starts = settle(starts)
        found = mine_classes(coded, n, min_len, starts, rule=rule).where("ids is not null")
        starts = _raised(coded, starts, found.select("part_id", F.size("ids").alias("pattern_len"), "support").unionByName(alone), n, min_len)
    return starts


def _depth_bound(coded, n: int, min_len: int, starts: DataFrame, length: int, seen: list[tuple[DataFrame, int]] | None = None) -> DataFrame:
    from topgrove.operators.mining import mine_classes
    from topgrove.operators.pairs import frequent_pairs, occurrences

    counted = coded.items.select("part_id", F.lit(1).alias("pattern_len"), "support")
    if length >= 2:
        total = occurrences(coded.baskets)
        # patterns of fewer than min_len items have no say in the bound, which then is no reason to leave pairs out
        pairs = settle(frequent_pairs(coded, _within_reach(coded, starts), starts, total, n if min_len <= 2 else None))
        if seen is not None:
            seen[:] = [(pairs, total)]
        counted = counted.unionByName(pairs.select("part_id", F.lit(2).alias("pattern_len"), "support"))
        if length >= 3:
            starts = settle(_raised(coded, starts, counted, n, min_len))  # pairs first: their bound thins out the triples
            kept = pairs.join(coded.per_part(starts), "part_id").where("support >= start")
            counted = counted.unionByName(triple_supports(coded, kept, starts).select("part_id", F.lit(3).alias("pattern_len"), "support"))
        if length >= 4:
            deep = mine_classes(coded, n, min_len, starts, rule=DepthLimit(length)).where("ids is not null")
            counted = deep.select("part_id", F.size("ids").alias("pattern_len"), "support")
    return _raised(coded, starts, counted, n, min_len)


def sequential_bound(baskets: list[list[int]] | kernel.Baskets, supports: list[int], n: int, min_len: int, rule) -> tuple[int, int]:
    """(lower bound, nodes evaluated) of a sequential premining run."""
    lb, spent = 1, 0
    for turn in range(rule.rounds):
        if isinstance(rule, DepthLimit):
            stop = kernel.depth_limit(rule.length + turn)
        else:
            stop = rule.stop(dict(enumerate(supports)))
        board = kernel.mine_whole(baskets, supports, n, min_len, lb, stop)
        spent += board.evaluated
        if len(board.counted) == n:
            lb = max(lb, board.counted[0])
    return lb, spent


@scoped
def premine_lb(tx: DataFrame, n: int, min_len: int = 2, rule=None) -> DataFrame:
    """part_id, start: what premining gives, for measuring."""
    from topgrove.operators.mining import encode

    coded = encode(tx)
    return lower_bounds(coded, n, min_len, settle(coded.starts(1)), rule or DepthLimit(2))
