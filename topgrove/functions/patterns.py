"""Pattern functions as SQL expressions, and top-n mining from SQL."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import combinations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from topgrove.model import SEPARATOR, items_of, pattern_of
from topgrove.operators.mining import boundfirst_topn
from topgrove.sources.baskets import transactions


def contains_all(basket: Column, pattern: Column) -> Column:
    """Does a sorted array of items hold every item of a pattern array?"""
    return F.size(F.array_except(pattern, basket)) == 0


class SubsetsOf:
    """All non-empty subsets of a pattern; a pattern of more than 20 items is refused."""

    def eval(self, pattern: str) -> Iterator[tuple[str, int]]:
        items = pattern.split(SEPARATOR) if pattern else []
        if len(items) > 20:
            raise ValueError("a pattern of more than 20 items has too many subsets")
        for k in range(1, len(items) + 1):
            for some in combinations(items, k):
                yield SEPARATOR.join(some), k


__all__ = ["SubsetsOf", "contains_all", "items_of", "pattern_of", "patterns_with_items", "register", "topn_view"]


def register(spark: SparkSession) -> None:
    """Makes subsets_of(pattern) callable from SQL."""
    spark.udtf.register("subsets_of", udtf(SubsetsOf, returnType="subset string, subset_len int"))


def topn_view(spark: SparkSession, source: str, n: int, name: str, tid: str = "tid", item: str = "item", min_len: int = 2) -> DataFrame:
    """Mines the table or view `source` and registers the result as the view `name`."""
    found = boundfirst_topn(transactions(spark.table(source), tid, item), n, min_len)
    found.createOrReplaceTempView(name)
    return found


def patterns_with_items(patterns: DataFrame, include: list[str] | None = None, exclude: list[str] | None = None, min_len: int = 1, max_len: int | None = None) -> DataFrame:
    """Patterns restricted by items they must or must not have and by length."""
    out = patterns.where(F.col("pattern_len") >= min_len)
    if max_len is not None:
        out = out.where(F.col("pattern_len") <= max_len)
    for x in include or []:
        out = out.where(F.array_contains(items_of(F.col("pattern")), x))
    for x in exclude or []:
        out = out.where(~F.array_contains(items_of(F.col("pattern")), x))
    return out
