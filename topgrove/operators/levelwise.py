"""Breadth-first miners and filters on pattern tables."""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import islice

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from topgrove.model import check_mining, hinted, items_of, pattern_of, scoped, settle, settle_counted
from topgrove.operators import kernel
from topgrove.operators.mining import SPLIT_ROWS, Encoded, boundfirst_topn, bundles, central, decode, encode
from topgrove.operators.pairs import frequent_pairs, having, occurrences
from topgrove.operators.premine import pair_supports
from topgrove.operators.ranking import thresholds, topn_with_ties


def _level_one(coded: Encoded) -> DataFrame:
    return coded.items.select("part_id", F.array("id").alias("ids"), "support")


def _subsets(ids: str) -> F.Column:
    """The array without each of its elements in turn."""
    return F.transform(F.sequence(F.lit(0), F.size(ids) - 1), lambda i: F.filter(ids, lambda x, j: j != i))


def next_candidates(level: DataFrame) -> DataFrame:
    """Joins patterns that differ in their last item only; keeps those all of whose parts are frequent.  bound: the lesser
    support of the two joined."""
    left = level.select("part_id", F.slice("ids", 1, F.size("ids") - 1).alias("stem"), F.element_at("ids", -1).alias("x"), "support")
    right = left.select("part_id", "stem", F.col("x").alias("y"), F.col("support").alias("other"))
    joined = left.join(right, ["part_id", "stem"]).where("x < y").select("part_id", F.concat("stem", F.array("x", "y")).alias("ids"), F.least("support", "other").alias("bound"))
    parts = joined.select("part_id", "ids", F.explode(_subsets("ids")).alias("sub"))
    known = level.select("part_id", F.col("ids").alias("sub"))
    lacking = parts.join(known, ["part_id", "sub"], "left_anti").select("part_id", "ids").distinct()
    return joined.join(lacking, ["part_id", "ids"], "left_anti")


def count_candidates(baskets: DataFrame, candidates: DataFrame, many: int | None = None) -> DataFrame:
    """Supports of candidate arrays of two items or more by their least frequent two (the last): only transactions of these
    are looked at.  `many`: how many candidates there are, if that is known."""
    probe = candidates.select("part_id", F.element_at("ids", -2).alias("a"), F.element_at("ids", -1).alias("b"), F.col("ids").alias("wanted"))
    at = baskets.where(F.size("ids") > 1).select("part_id", "many", "ids", F.posexplode("ids").alias("place", "b")).where("place > 0")
    at = at.select("part_id", "many", "ids", "b", F.explode(F.expr("slice(ids, 1, place)")).alias("a"))
    hits = at.join(hinted(probe, many), ["part_id", "a", "b"]).where(F.size(F.array_except("wanted", "ids")) == 0)
    return hits.groupBy("part_id", F.col("wanted").alias("ids")).agg(F.sum("many").alias("support"))


def levels(coded: Encoded, min_abs: int) -> DataFrame:
    """part_id, ids, pattern_len, support, level by level: candidates from the level before, one count each.  The candidates
    of the second level, all pairs of frequent items, are never listed: the pairs that occur are counted."""
    every = settle(_level_one(coded).where(F.col("support") >= min_abs))
    level = settle(pair_supports(coded, coded.starts(min_abs)).where(F.col("support") >= min_abs).select("part_id", F.array("a", "b").alias("ids"), "support"))
    every = every.unionByName(level)
    while not level.isEmpty():
        level = settle(count_candidates(coded.baskets, next_candidates(level)).where(F.col("support") >= min_abs))
        every = every.unionByName(level)
    return every.select("part_id", "ids", F.size("ids").cast("int").alias("pattern_len"), "support")


@scoped
def apriori(tx: DataFrame, min_abs: int) -> DataFrame:
    check_mining(start=min_abs)
    coded = encode(central(tx), min_abs)
    return decode(levels(coded, min_abs), coded).drop("part_id")


def fp_patterns(coded: Encoded, min_abs: int) -> DataFrame:
    """part_id, ids, pattern_len, support by Spark's own FP-growth, one fit a part; the relative support is set half a count
    low so that its ceiling is `min_abs`.

    Single items are counted already, and an item of a longer pattern is in a frequent pair: trees are grown from baskets
    without all other items, so that they do not hold a path for each basket of a table whose items hardly meet.
    """
    from pyspark.ml.fpm import FPGrowth

    every = _level_one(coded).where(F.col("support") >= min_abs).select("part_id", "ids", F.lit(1).cast("int").alias("pattern_len"), "support")
    pairs = pair_supports(coded, coded.starts(min_abs)).where(F.col("support") >= min_abs)
    meeting, seen = settle_counted(pairs.select("part_id", F.explode(F.array("a", "b")).alias("id")).distinct())
    if not seen["rows"]:
        return every
    at = coded.baskets.where("size(ids) > 1").select("part_id", "row", "many", F.explode("ids").alias("id"))
    rows = at.join(hinted(meeting, seen["rows"]), ["part_id", "id"]).groupBy("part_id", "row", "many").agg(F.sort_array(F.collect_list("id")).alias("ids"))
    grown = settle(rows.where("size(ids) > 1").select("part_id", "many", "ids"))
    for r in grown.groupBy("part_id").agg(F.sum("many").alias("size")).collect():  # a row a semantic part
        part = grown.where(F.col("part_id") == r["part_id"])
        if coded.equal:
            part = part.select("ids", F.explode(F.sequence(F.lit(1).cast("long"), "many")))
        model = FPGrowth(itemsCol="ids", minSupport=max(0.0, (min_abs - 0.5) / r["size"]), minConfidence=1.0).fit(part.select("ids"))
        found = model.freqItemsets.where((F.col("freq") >= min_abs) & (F.size("items") > 1))
        every = every.unionByName(found.select(F.lit(r["part_id"]).alias("part_id"), F.sort_array("items").alias("ids"), F.size("items").cast("int").alias("pattern_len"), F.col("freq").alias("support")))
    return every


@scoped
def fpgrowth(tx: DataFrame, min_abs: int) -> DataFrame:
    check_mining(start=min_abs)
    coded = encode(central(tx), min_abs)
    return decode(fp_patterns(coded, min_abs), coded).drop("part_id")


#: Hash buckets of pairs for each cell of the baskets: with few, chance sums give pairs high bounds, and scans many candidates.
BUCKETS = 64


def _bounded_pairs(coded: Encoded, threshold: int) -> DataFrame:
    """part_id, ids, bound: the pairs that occur, with the count of their hash bucket, which is no less than their support."""
    pairs = frequent_pairs(coded, coded.baskets, coded.starts(threshold), occurrences(coded.baskets), buckets=BUCKETS * coded.cells + 1)
    return pairs.select("part_id", F.array("a", "b").alias("ids"), F.col("support").alias("bound"))


def _of_candidates(coded: Encoded, candidates: DataFrame) -> DataFrame:
    """Baskets without the items that stand in no candidate beside another one that the basket has."""
    beside = F.explode(F.transform(F.slice("ids", 2, F.size("ids") - 1), lambda b, k: F.struct(F.get("ids", k).alias("a"), b.alias("b")))).alias("pair")
    return having(coded, coded.baskets, candidates.select("part_id", beside).select("part_id", "pair.*").distinct())


@scoped
def budgeted_topn(tx: DataFrame, n: int, max_candidates: int, min_len: int = 2) -> DataFrame:
    """Level-wise top n under a memory budget: a level's candidates are counted in scans of about `max_candidates`, those
    of the highest bounds first, and the threshold rises after each scan, which drops candidates of lower bounds uncounted.

    The bound of a pair is the count of its hash bucket, that of a longer candidate the least support of its known parts.
    """
    check_mining(n, min_len)
    if max_candidates < 1:
        raise ValueError("max_candidates must be 1 or more")
    coded = encode(central(tx))
    level = settle(_level_one(coded))
    every, threshold, length = level, 1, 1

    def raised(found: DataFrame, now: int) -> int:
        nth = thresholds(found.withColumn("pattern_len", F.size("ids")), n, min_len, []).first()["nth"]
        return max(now, nth or now)

    threshold = raised(every, threshold)
    while not level.isEmpty():
        length += 1
        candidates = settle(_bounded_pairs(coded, threshold) if length == 2 else next_candidates(level.where(F.col("support") >= threshold)))
        parts = []
        for chunk in _scans(candidates, max_candidates):
            least, some = chunk
            if least < threshold:
                some = some.where(F.col("bound") >= threshold)
                if some.isEmpty():
                    break  # bounds only fall from here on
            found = settle(count_candidates(_of_candidates(coded, some), some, max_candidates).where(F.col("support") >= threshold))
            parts.append(found)
            every = every.unionByName(found)
            threshold = raised(every, threshold)
        level = reduce(DataFrame.unionByName, parts, level.limit(0)).where(F.col("support") >= threshold)
    counted = every.where(F.col("support") >= threshold).withColumn("pattern_len", F.size("ids"))
    return decode(topn_with_ties(counted, n, min_len), coded).drop("part_id")


def _scans(candidates: DataFrame, most: int) -> Iterator[tuple[int, DataFrame]]:
    """(least bound, candidates) of about `most` candidates at a time, by falling bound."""
    held: list[tuple[int, int]] = []
    for r in candidates.groupBy("bound").agg(F.count("*").alias("many")).orderBy(F.desc("bound")).toLocalIterator():  # a row a bound
        if held and sum(m for _, m in held) + r["many"] > most:
            yield held[-1][0], candidates.where(F.col("bound").between(held[-1][0], held[0][0]))
            held = []
        if r["many"] > most:
            blocks = -(-r["many"] // most)
            equal = candidates.where(F.col("bound") == r["bound"])
            for k in range(blocks):
                yield r["bound"], equal.where(F.pmod(F.xxhash64("ids"), F.lit(blocks)) == k)
        else:
            held.append((r["bound"], r["many"]))
    if held:
        yield held[-1][0], candidates.where(F.col("bound").between(held[-1][0], held[0][0]))


def _smaller(patterns: DataFrame) -> DataFrame:
    """(pattern without one item, support of the longer one)."""
    items = patterns.where("pattern_len > 1").withColumn("ids", items_of("pattern"))
    return items.select(F.explode(_subsets("ids")).alias("sub"), "support").select(pattern_of(F.col("sub")).alias("pattern"), F.col("support").alias("longer"))


#: So few names are written into patterns without a join.
FEW_NAMES = 1_000


def _closed_rows(coded: Encoded, min_abs: int, split_rows: int) -> tuple[DataFrame, list[DataFrame]]:
    """(rows for the kernels: part_id, low, high, root, many and all ids of a transaction; closed patterns found on the way).

    Classes of more than `split_rows` rows are opened by their next item until all are below.
    """
    none = F.expr("cast(array() as array<int>)").alias("root")
    at = coded.baskets.select("part_id", "row", "many", "ids", F.explode("ids").alias("id"))
    dealt = at.join(hinted(bundles(coded, coded.starts(min_abs), split_rows), coded.rows), ["part_id", "id"])
    # a basket goes to a bundle once: with the last of its items there
    dealt = dealt.where(F.size(F.filter("ids", lambda x: (x > F.col("id")) & (x <= F.col("high")))) == 0)
    rows, counted = dealt.select("part_id", "low", "high", none, "many", "ids"), []
    if coded.most <= split_rows:
        return rows, counted
    heavy = coded.items.where(F.col("held") > split_rows).groupBy("part_id").agg(F.max("id").alias("heavy"))
    known = coded.items.join(coded.per_part(heavy), "part_id").where((F.col("id") <= F.col("heavy")) & (F.col("support") >= min_abs)).select("part_id", F.array("id").alias("root"), "support", "held")
    level = at.join(coded.per_part(heavy), "part_id").where("id <= heavy").select("part_id", F.array("id").alias("root"), "many", "ids")
    while True:
        known, seen = settle_counted(known)
        small = hinted(known.where(F.col("held") <= split_rows).select("part_id", "root"), seen["rows"])
        rows = rows.unionByName(level.join(small, ["part_id", "root"]).select("part_id", F.lit(-1).alias("low"), F.lit(-1).alias("high"), "root", "many", "ids"))
        large = known.where(F.col("held") > split_rows)
        if large.isEmpty():
            return rows, counted
        # roots ascend: the first item is the one that was added last
        level = level.join(hinted(large.select("part_id", "root"), seen["rows"]), ["part_id", "root"])
        beside = level.select("part_id", "root", "many", F.explode(F.array_except("ids", "root")).alias("id")).groupBy("part_id", "root", "id").agg(F.sum("many").alias("n"), F.count("*").alias("held"))
        beside = settle(beside.where(F.col("n") >= min_abs))
        met = large.select("part_id", "root", "support").join(beside, ["part_id", "root"], "left").groupBy("part_id", "root", "support")
        met = settle(met.agg(F.coalesce(F.max("n"), F.lit(0)).alias("any"), F.coalesce(F.max(F.when(F.col("id") > F.get("root", F.lit(0)), F.col("n"))), F.lit(0)).alias("before")))
        counted.append(met.where("any < support").select("part_id", F.col("root").alias("ids"), "support"))
        open_ = hinted(met.where("before < support").select("part_id", "root"), seen["rows"])
        longer = F.concat(F.array("id"), "root").alias("root")
        known = beside.join(open_, ["part_id", "root"]).where(F.col("id") < F.get("root", F.lit(0))).select("part_id", longer, F.col("n").alias("support"), "held")
        level = level.join(open_, ["part_id", "root"]).select("part_id", "root", "many", "ids", F.explode(F.filter("ids", lambda x: x < F.get("root", F.lit(0)))).alias("id")).select("part_id", longer, "many", "ids")


@scoped
def closed_patterns(tx: DataFrame, min_abs: int, split_rows: int = SPLIT_ROWS) -> DataFrame:
    """All closed patterns with a support of `min_abs` or more; no other patterns are visited."""
    check_mining(start=min_abs)
    coded = encode(central(tx), min_abs)

    def batch_of(part: str, some: list[kernel.Pattern]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array([part] * len(some), pa.string()), pa.array([sorted(p) for p, _ in some], pa.list_(pa.int32())), pa.array([s for _, s in some], pa.int64())], names=["part_id", "ids", "support"])

    def mine(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, low, high, root = (k.as_py() for k in key)
        held = pa.Table.from_batches(list(batches)).select(["many", "ids"]).combine_chunks()
        lists = held.column("ids").combine_chunks()
        size = pc.list_value_length(lists).to_numpy()
        at = np.cumsum(size) - size
        baskets = kernel.Baskets(lists.flatten().to_numpy(), at, held.column("many").to_numpy())
        found = kernel.closed_class(tuple(reversed(root)), baskets, at, at + size, min_abs) if root else kernel.closed_heads(baskets, low, high, min_abs)
        while some := list(islice(found, kernel.CHUNK)):
            yield batch_of(part, some)

    rows, counted = _closed_rows(coded, min_abs, split_rows)
    every = rows.groupBy("part_id", "low", "high", "root").applyInArrow(mine, "part_id string, ids array<int>, support long")
    every = reduce(DataFrame.unionByName, counted, every)
    if coded.names > FEW_NAMES:
        return decode(every, coded).select("pattern", "pattern_len", "support")
    names = F.array(*(F.lit(r["item"]) for r in coded.dictionary.orderBy("id").collect())) if coded.names else F.expr("cast(array() as array<string>)")
    written = every.select(F.transform("ids", lambda i: F.get(names, i)).alias("names"), "support")
    return written.select(pattern_of(F.col("names")).alias("pattern"), F.size("names").cast("int").alias("pattern_len"), "support")


def closed(patterns: DataFrame) -> DataFrame:
    """Patterns without a longer one of the same support; `patterns` must be complete above its threshold."""
    covers = _smaller(patterns).groupBy("pattern").agg(F.max("longer").alias("support"))
    return patterns.join(covers, ["pattern", "support"], "left_anti")


def maximal(patterns: DataFrame) -> DataFrame:
    """Patterns that no longer one of the table contains."""
    return patterns.join(_smaller(patterns).select("pattern").distinct(), "pattern", "left_anti")


def containing(patterns: DataFrame, item: str) -> DataFrame:
    return patterns.where(F.array_contains(items_of("pattern"), item))


def sampled_topn(tx: DataFrame, n: int, one_in: int, min_len: int = 2) -> DataFrame:
    """Supports estimated from every `one_in`-th transaction id (by a fingerprint of ids that are no numbers), scaled up: the
    alternative to exact counts."""
    number = F.col("tid") if tx.schema["tid"].dataType.simpleString() in ("bigint", "int") else F.xxhash64("tid")
    found = boundfirst_topn(tx.where(F.pmod(number, F.lit(one_in)) == 0), n, min_len)
    return found.withColumn("support", F.col("support") * one_in)


def place_in_class(patterns: DataFrame) -> DataFrame:
    """Patterns with their place among those of equal length."""
    return patterns.withColumn("place", F.row_number().over(Window.partitionBy("pattern_len").orderBy(F.desc("support"), "pattern")))
