"""Tie-inclusive top-n of counted patterns, by histograms of supports: no window ever sorts the patterns themselves."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from topgrove.model import hinted


def _places(counts: DataFrame, by: list[str]) -> DataFrame:
    """Adds upto: how many patterns have this support or a higher one (`counts`: by.., support, many)."""
    order = Window.partitionBy(*(by or [F.lit(0)])).orderBy(F.desc("support")).rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return counts.withColumn("upto", F.sum("many").over(order))


def thresholds(patterns: DataFrame, n: Column | int, min_len: int, by: list[str]) -> DataFrame:
    """by.., counted, nth: how many patterns of `min_len` items or more each group has, at most n and ties, and the n-th
    support among them (null where fewer than n exist)."""
    hist = patterns.where(F.col("pattern_len") >= min_len).groupBy(*by, "support").agg(F.count("*").alias("many"))
    reached = F.col("upto") >= n
    found = _places(hist, by).groupBy(*by).agg(F.min(F.when(reached, F.col("upto"))).alias("full"), F.max("upto").alias("all"), F.max(F.when(reached, F.col("support"))).alias("nth"))
    return found.select(*by, F.coalesce("full", "all").alias("counted"), "nth")


def topn_with_ties(patterns: DataFrame, n: int, min_len: int = 1, by: list[str] | None = None, strict_singles: bool = False, groups: int | None = None) -> DataFrame:
    """Patterns with at most n - 1 counted patterns strictly above them.

    Counted are patterns of `min_len` items or more; shorter ones join if they reach the n-th support (or, with
    `strict_singles`, exceed it).  A group with fewer than n counted patterns is returned whole.  `groups`: how many groups
    there are, if that is known.
    """
    by = by or []
    limits = thresholds(patterns, n, min_len, by)
    joined = patterns.join(hinted(limits, groups), by, "left") if by else patterns.crossJoin(F.broadcast(limits))  # one row
    enough = F.col("support") >= F.coalesce("nth", F.lit(0))
    if strict_singles:
        enough = enough & ((F.col("pattern_len") >= min_len) | (F.col("support") > F.coalesce("nth", F.lit(0))))
    return joined.where(enough).select(*patterns.columns)


def ranked(patterns: DataFrame, by: list[str] | None = None) -> DataFrame:
    """Patterns with their rank by support."""
    by = by or []
    hist = patterns.groupBy(*by, "support").agg(F.count("*").alias("many"))
    ranks = _places(hist, by).select(*by, "support", (F.col("upto") - F.col("many") + 1).cast("int").alias("rank"))
    return patterns.join(ranks, [*by, "support"]).select(*patterns.columns, "rank")
