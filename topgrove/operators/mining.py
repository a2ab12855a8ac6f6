"""Mining inside semantic partitions, distributed by prefix class.

Everything is keyed by part_id; a central run is one part.  The source is read once, into a settled table of baskets, equal ones
of a large table as one row with their number; items are numbered by falling support, and all later steps work on ascending
number arrays.  The heads of a part are dealt into bundles of neighbouring numbers with a bounded number of rows; a bundle is
mined by one kernel call under one rising threshold.  The class of a head with more rows than the bound is opened in SQL, item by item, until every class is below it: its
patterns so far are counted by aggregation, and only classes under the bound reach a kernel.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, replace
from functools import reduce
from typing import Any

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from topgrove.model import BROADCAST_ROWS, check_mining, check_transactions, combinations_upto, hinted, items_of, pattern_of, scoped, settle, settle_counted
from topgrove.operators import kernel
from topgrove.operators.ranking import thresholds, topn_with_ties

#: Classes of more rows are opened by their next item; bundles of classes hold about this many at most.
SPLIT_ROWS = 200_000
#: Dictionaries of more bytes are joined by shuffle, whatever their number of items.
BROADCAST_BYTES = 64 << 20
#: Cells that an encoding task looks up at a time.
CELLS = 1 << 20
#: Tables of so many baskets are looked through for equal ones, which become one row if that leaves half the rows at most.
EQUAL_ROWS = 100_000
#: With more items, a top-n run first counts pairs of the most frequent ones, for a bound under which items are of no use.
MANY_ITEMS = 10_000


@dataclass(frozen=True)
class Encoded:
    """dictionary: item, id (0 is the most frequent of all parts); items: part_id, id, support, held (in how many rows of
    `baskets`); baskets: part_id, row, many (equal ones that a row stands for), ids (ascending); sizes: part_id, size.  rows,
    cells, most: rows of `items`, the sum and the maximum of their `held`; equal: whether any row stands for more than one."""

    spark: SparkSession
    dictionary: DataFrame
    items: DataFrame
    baskets: DataFrame
    sizes: DataFrame
    parts: int
    names: int
    rows: int
    cells: int
    most: int
    equal: bool = False

    def starts(self, start: int) -> DataFrame:
        return self.sizes.select("part_id", F.lit(start).cast("long").alias("start"))

    def only(self, parts: DataFrame) -> Encoded:
        """The same numbers, with some of the parts."""
        kept = hinted(parts.select("part_id"), self.parts)
        return replace(self, **{c: getattr(self, c).join(kept, "part_id", "left_semi") for c in ("items", "baskets", "sizes")})

    def merged(self) -> Encoded:
        """All parts as one, under the same numbers."""
        one = F.lit("").alias("part_id")
        items = self.items.groupBy("id").agg(F.sum("support").alias("support"), F.sum("held").alias("held")).select(one, "id", "support", "held")
        sizes = self.sizes.groupBy().agg(F.sum("size").alias("size")).where("size is not null").select(one, "size")
        return replace(self, items=items, baskets=self.baskets.withColumn("part_id", one), sizes=sizes, parts=1, rows=self.names, most=min(self.cells, self.parts * self.most))

    def per_part(self, df: DataFrame) -> DataFrame:
        """Marks a table of one row a part for broadcast, if parts are few."""
        return hinted(df, self.parts)


def _base(tx: DataFrame) -> tuple[DataFrame, bool]:
    """(part_id, row, many, items; whether equal baskets of a part are one row) of a transaction table in either layout."""
    lists = tx if "items" in tx.columns else tx.groupBy("part_id", "tid").agg(F.collect_set("item").alias("items"))
    lists = lists.select("part_id", F.sort_array("items").alias("items"))
    numbered = ["part_id", F.monotonically_increasing_id().alias("row"), "many", "items"]
    base, seen = settle_counted(lists.withColumn("many", F.lit(1).cast("long")).select(*numbered), kinds=F.approx_count_distinct(F.xxhash64("part_id", "items")))
    if seen["rows"] < EQUAL_ROWS or 2 * seen["kinds"] > seen["rows"]:
        return base, False
    return settle(base.groupBy("part_id", "items").agg(F.sum("many").alias("many")).select(*numbered)), True


def encode(tx: DataFrame, least: int = 1, n: int | None = None, min_len: int = 2) -> Encoded:
    """Baskets and numbered items of a transaction table, which is read once.

    Items below `least` are of no use to the caller.  With `n`, the caller wants the top n of a table of one part: of many items,
    those are left out which occur less often than n pairs of frequent ones.
    """
    check_transactions(tx)
    spark = tx.sparkSession
    base, equal = _base(tx)
    # one more, nameless item a basket: its support is the part's size
    at = base.select("part_id", "many", F.explode(F.array_append("items", F.lit(None).cast("string"))).alias("item"))
    bytes_ = F.sum(F.coalesce(F.octet_length("item"), F.lit(0)))
    supports, seen = settle_counted(at.groupBy("part_id", "item").agg(F.sum("many").alias("support"), F.count("*").alias("held")), bytes=bytes_)
    sizes = supports.where("item is null").select("part_id", F.col("support").alias("size"))
    few = lambda x: x["rows"] <= BROADCAST_ROWS and x["bytes"] <= BROADCAST_BYTES
    if seen["rows"] > MANY_ITEMS and n is not None and min_len <= 2:
        least = max(least, _nth_of_pairs(base, supports, n))
    if least > 1:
        kept = supports.where((F.col("support") >= least) | F.col("item").isNull())
        supports, seen = (kept, seen) if few(seen) else settle_counted(kept, bytes=bytes_)
    if few(seen):
        return _encode_few(spark, base, supports.toArrow(), sizes, equal)
    named = supports.where("item is not null")
    total = named.groupBy("item").agg(F.sum("support").alias("support")).orderBy(F.desc("support"), "item")
    placed = settle(total.select("item", F.spark_partition_id().alias("task"), F.monotonically_increasing_id().alias("place")))
    tasks = sorted((r["task"], r["many"]) for r in placed.groupBy("task").agg(F.count("*").alias("many")).collect())  # one a task
    offsets, names = [], 0
    for task, many in tasks:
        offsets.append((task, names))
        names += many
    first = spark.createDataFrame(offsets, "task int, first int")
    dictionary = settle(placed.join(F.broadcast(first), "task").select("item", (F.col("first") + F.expr("place & 8589934591")).cast("int").alias("id")))
    items, figures = settle_counted(named.join(dictionary, "item").select("part_id", "id", "support", "held"), cells=F.sum("held"), most=F.max("held"))
    long = base.select("part_id", "row", "many", F.explode("items").alias("item")).join(dictionary, "item")
    baskets = settle(long.groupBy("part_id", "row", "many").agg(F.sort_array(F.collect_list("id")).alias("ids")))
    return Encoded(spark, dictionary, items, baskets, sizes, sizes.count(), names, **figures, equal=equal)


def _nth_of_pairs(base: DataFrame, supports: DataFrame, n: int) -> int:
    """A support that n pairs reach or exceed, found among pairs of the most frequent items; 1 if these have fewer pairs."""
    items = next(k for k in range(2, 4 * n + 3) if k * (k - 1) >= 8 * n)
    top = [r["item"] for r in supports.where("item is not null").orderBy(F.desc("support"), "item").limit(items).select("item").collect()]  # about 3 sqrt(n)
    if len(top) < 2:
        return 1
    met = base.select("many", F.array_intersect("items", F.array(*map(F.lit, top))).alias("x")).where("size(x) > 1")
    first = met.select("many", "x", F.posexplode("x").alias("place", "b")).where("place > 0")
    pairs = first.select("many", "b", F.explode(F.expr("slice(x, 1, place)")).alias("a"))
    found = pairs.groupBy(F.least("a", "b"), F.greatest("a", "b")).agg(F.sum("many").alias("support")).orderBy(F.desc("support")).limit(n).select("support").collect()
    return found[-1]["support"] if len(found) == n else 1


def _encode_few(spark: SparkSession, base: DataFrame, supports: pa.Table, sizes: DataFrame, equal: bool) -> Encoded:
    parts = pc.sum(pc.is_null(supports.column("item"))).as_py() or 0
    named = supports.filter(pc.is_valid(supports.column("item"))).combine_chunks()
    total = named.group_by("item").aggregate([("support", "sum")]).sort_by([("support_sum", "descending"), ("item", "ascending")])
    names = total.column("item").combine_chunks()
    dictionary = spark.createDataFrame(pa.table({"item": names, "id": pa.array(np.arange(len(names), dtype=np.int32))})) if len(names) else spark.createDataFrame([], "item string, id int")
    held = named.column("held").to_numpy()
    ids = pc.index_in(named.column("item"), value_set=names)
    items = spark.createDataFrame(pa.table({"part_id": named.column("part_id"), "id": ids, "support": named.column("support"), "held": named.column("held")})) if len(names) else spark.createDataFrame([], "part_id string, id int, support long, held long")
    shared = spark.sparkContext.broadcast(names)

    def numbered(batches: list[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = pa.Table.from_batches(batches).combine_chunks()
        if not held.num_rows:
            return
        lists = held.column("items").chunk(0)
        flat = pc.fill_null(pc.index_in(lists.flatten(), value_set=shared.value), -1).to_numpy(zero_copy_only=False).astype(np.int32)
        at = lists.offsets.to_numpy() - lists.offsets[0].as_py()
        row = np.repeat(np.arange(len(lists)), np.diff(at))
        known = flat >= 0  # rare items may have no number
        flat, row = flat[known], row[known]
        size = np.bincount(row, minlength=len(lists))
        sorted_ = pa.ListArray.from_arrays(pa.array(np.cumsum(np.r_[0, size]).astype(np.int32)), pa.array(flat[np.lexsort((flat, row))]))
        out = pa.table({"part_id": held.column("part_id"), "row": held.column("row"), "many": held.column("many"), "ids": sorted_})
        yield from (out if size.all() else out.filter(pa.array(size > 0))).combine_chunks().to_batches()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, cells = [], 0
        for b in batches:
            held.append(b)
            cells += len(b.column(3).flatten())
            if cells > CELLS:
                yield from numbered(held)
                held, cells = [], 0
        if held:
            yield from numbered(held)

    baskets = settle(base.mapInArrow(run, "part_id string, row long, many long, ids array<int>"))
    return Encoded(spark, dictionary, items, baskets, sizes, parts, len(names), len(held), int(held.sum()), int(held.max()) if len(held) else 0, equal)


def decode(found: DataFrame, coded: Encoded) -> DataFrame:
    """Replaces the number array `ids` by pattern and pattern_len."""
    others = [c for c in found.columns if c not in ("ids", "pattern_len")]
    rows = found.select(*others, "ids", F.explode("ids").alias("id")).join(hinted(coded.dictionary, coded.names), "id")
    named = rows.groupBy(*others, "ids").agg(F.collect_list("item").alias("names"))
    columns = {c: F.col(c) for c in others} | {"pattern": pattern_of(F.col("names")).alias("pattern"), "pattern_len": F.size("names").cast("int").alias("pattern_len")}
    order = [c for c in ("part_id", "pattern", "pattern_len", "support") if c in columns]
    return named.select(*(columns[c] for c in order), *(columns[c] for c in others if c not in order))


def encode_patterns(patterns: DataFrame, coded: Encoded) -> DataFrame:
    """Replaces `pattern` by the number array `ids`; null where an item never occurs."""
    others = [c for c in patterns.columns if c not in ("pattern", "pattern_len")]
    rows = patterns.select(*others, "pattern", F.explode(items_of("pattern")).alias("item")).join(hinted(coded.dictionary, coded.names), "item", "left")
    found = rows.groupBy(*others, "pattern").agg(F.sort_array(F.collect_list("id")).alias("ids"), F.count("*").alias("items"))
    return found.select(*others, "pattern", F.when(F.size("ids") == F.col("items"), F.col("ids")).alias("ids"))


def _open_ends(coded: Encoded) -> DataFrame:
    """part_id, many, ids, place, id: each item of a basket that has more frequent ones before it."""
    return coded.baskets.where(F.size("ids") > 1).select("part_id", "many", "ids", F.posexplode("ids").alias("place", "id")).where("place > 0")


def bundles(coded: Encoded, starts: DataFrame, split_rows: int, heads: tuple[int, int] | None = None) -> DataFrame:
    """part_id, id, low, high: the bundle of each head that is not heavy, up to the last one that reaches its part's start."""
    target = max(1_000, min(split_rows, coded.cells // (2 * coded.spark.sparkContext.defaultParallelism)))
    reach = F.max(F.when(F.col("support") >= F.col("start"), F.col("id"))).alias("last")
    edges = coded.items.join(coded.per_part(starts), "part_id").groupBy("part_id").agg(reach, F.max(F.when(F.col("held") > split_rows, F.col("id"))).alias("heavy"))
    light = coded.items.join(coded.per_part(edges), "part_id").where("id <= last and id > coalesce(heavy, -1)")
    if heads is not None:
        light = light.where((F.col("id") >= heads[0]) & (F.col("id") < heads[1]))
    before = F.sum("held").over(Window.partitionBy("part_id").orderBy("id")) - F.col("held")
    dealt = light.select("part_id", "id", F.floor(before / target).alias("bundle"))
    own = Window.partitionBy("part_id", "bundle")
    return dealt.select("part_id", "id", F.min("id").over(own).alias("low"), F.max("id").over(own).alias("high"))


GROUP = ("part_id", "low", "high", "root", "start")


def class_rows(coded: Encoded, starts: DataFrame, split_rows: int, heads: tuple[int, int] | None = None, n: int | None = None, min_len: int = 1) -> tuple[DataFrame, list[DataFrame]]:
    """(rows for the kernels: GROUP, many, ids, no group beyond the bound; part_id, ids, support of what was counted on the way).

    With `n`, the n-th support of what was counted on the way raises the starts before small classes are dealt.
    """
    at = _open_ends(coded)
    dealt = at.join(hinted(bundles(coded, starts, split_rows, heads), coded.rows), ["part_id", "id"])
    # a basket goes to a bundle once, with all its items up to the bundle's last
    dealt = dealt.where(F.coalesce(F.get("ids", F.col("place") + 1), F.lit(2**31 - 1)) > F.col("high"))
    rows = dealt.select("part_id", "low", "high", F.expr("cast(array() as array<int>)").alias("root"), "many", F.slice("ids", F.lit(1), F.col("place") + 1).alias("ids"))
    counted: list[DataFrame] = []
    if coded.most > split_rows:
        heavy = coded.items.where(F.col("held") > split_rows).groupBy("part_id").agg(F.max("id").alias("heavy"))
        known = coded.items.join(coded.per_part(heavy), "part_id").where("id <= heavy").join(coded.per_part(starts), "part_id").where("support >= start")
        if heads is not None:
            known = known.where((F.col("id") >= heads[0]) & (F.col("id") < heads[1]))
        known = known.select("part_id", F.array("id").alias("root"), "support", "held")
        level = at.join(coded.per_part(heavy), "part_id").where("id <= heavy").select("part_id", F.array("id").alias("root"), "many", F.expr("slice(ids, 1, place)").alias("ids"))
        level_len = 1
        while True:
            known, seen = settle_counted(known, most=F.max("held"))
            if not seen["rows"]:
                break
            if level_len > 1:
                if n is not None:
                    every = [*counted, known.select("part_id", F.col("root").alias("ids"), "support")]
                    nth = thresholds(reduce(DataFrame.unionByName, every).withColumn("pattern_len", F.size("ids")), n, min_len, ["part_id"])
                    starts = settle(starts.join(coded.per_part(nth), "part_id", "left").select("part_id", F.greatest("start", F.coalesce("nth", "start")).cast("long").alias("start")))
                    known, seen = settle_counted(known.join(coded.per_part(starts), "part_id").where("support >= start").drop("start"), most=F.max("held"))
                counted.append(known.select("part_id", F.col("root").alias("ids"), "support"))
            small = hinted(known.where(F.col("held") <= split_rows).select("part_id", "root"), seen["rows"])
            rows = rows.unionByName(level.join(small, ["part_id", "root"]).where(F.size("ids") > 0).select("part_id", F.lit(-1).alias("low"), F.lit(-1).alias("high"), "root", "many", "ids"))
            if seen["most"] <= split_rows:
                break
            large = hinted(known.where(F.col("held") > split_rows).select("part_id", "root"), seen["rows"])
            level = level.join(large, ["part_id", "root"]).select("part_id", "root", "many", "ids", F.posexplode("ids").alias("place", "id"))
            level = level.select("part_id", F.concat(F.array("id"), "root").alias("root"), "many", F.expr("slice(ids, 1, place)").alias("ids"))
            known = level.groupBy("part_id", "root").agg(F.sum("many").alias("support"), F.count("*").alias("held")).join(coded.per_part(starts), "part_id").where("support >= start").drop("start")
            level_len += 1
    return rows.join(coded.per_part(starts), "part_id"), counted


FOUND = "part_id string, ids array<int>, support long, evaluated long, stored long, open_bytes long"


def mine_classes(coded: Encoded, n: int | None, min_len: int, starts: DataFrame, order: str = "depth", split_rows: int = SPLIT_ROWS, heads: tuple[int, int] | None = None, rule: Any = None) -> DataFrame:
    """Patterns of two items or more, and a row of counters (ids null) for each kernel call.

    starts: part_id, start.  A kernel call keeps its own rising threshold; the union of their top n holds each part's.
    `rule` cuts branches short, for premining.
    """
    ratio = type(rule).__name__ == "SupportRatio"

    def mine(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, low, high, root, at_least = (k.as_py() for k in key)
        batches = list(batches)
        lists = [b.column(b.schema.get_field_index("ids")) for b in batches]
        many = np.concatenate([b.column(b.schema.get_field_index("many")).to_numpy() for b in batches])
        size = np.concatenate([pc.list_value_length(x).to_numpy() for x in lists])
        flat = np.concatenate([x.flatten().to_numpy() for x in lists])
        at = np.concatenate([[0], np.cumsum(size)])
        baskets = kernel.Baskets(flat, at[:-1], many)
        board = kernel.Board(n, min_len, at_least, ranks=[] if type(rule).__name__ == "RankFraction" else None)
        stop = None
        if rule is not None:
            stop = rule.stop(dict(enumerate(np.bincount(flat, np.repeat(many, size)).astype(np.int64).tolist())) if ratio else None)
        if root:
            # ids ascend, so the root's first item is its most frequent
            found = kernel.mine_class(tuple(reversed(root)), baskets, at[:-1], at[1:], board, order, stop) if many.sum() >= at_least else ()
        else:
            found = kernel.mine_heads(baskets, low, high, board, order, stop)
        for chunk in found:
            yield batch_of(part, chunk)
        last = board.drain()
        if last:
            yield batch_of(part, last)
        none = pa.nulls(1, pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array([part], pa.string()), pa.nulls(1, pa.list_(pa.int32())), none, pa.array([board.evaluated]), pa.array([board.accepted]), pa.array([board.open_bytes])], names=["part_id", "ids", "support", "evaluated", "stored", "open_bytes"])

    def batch_of(part: str, some: list[kernel.Pattern]) -> pa.RecordBatch:
        none = pa.nulls(len(some), pa.int64())
        ids = pa.array([p[::-1] for p, _ in some], pa.list_(pa.int32()))
        return pa.RecordBatch.from_arrays([pa.array([part] * len(some), pa.string()), ids, pa.array([s for _, s in some], pa.int64()), none, none, none], names=["part_id", "ids", "support", "evaluated", "stored", "open_bytes"])

    rows, counted = class_rows(coded, starts, split_rows, heads, n, min_len)
    out = rows.groupBy(*GROUP).applyInArrow(mine, FOUND)
    for c in counted:
        out = out.unionByName(c, allowMissingColumns=True)
    return out


def mine_coded(coded: Encoded, n: int | None, min_len: int, starts: DataFrame, premine: Any = None, order: str = "depth", waves: int = 1, split_rows: int = SPLIT_ROWS, strict_singles: bool = False, max_len: int | None = None) -> DataFrame:
    """part_id, ids, pattern_len, support: each part's tie-inclusive top n (n None: all patterns from `starts`, with
    `max_len` those of at most so many items).

    `premine` raises the starts by a cheap first run; if it counted pairs, classes are mined over baskets without the items that
    are in no pair that reaches its part's start.  `waves` > 1 mines classes in that many rounds of falling head support,
    each starting from the n-th support found so far.
    """
    from topgrove.operators import premine as p
    from topgrove.operators.pairs import thinned

    if max_len is not None and n is not None:
        raise ValueError("max_len is for runs from a support threshold")
    searched = coded
    if premine is not None and n is not None:
        counted: list[tuple[DataFrame, int]] = []
        starts = settle(p.lower_bounds(coded, n, min_len, starts, premine, counted))
        for pairs, total in counted:
            searched = thinned(coded, pairs.join(coded.per_part(starts), "part_id").where("support >= start").drop("start"), total)
    if waves > 1 and n is not None:
        found = _waves(searched, n, min_len, starts, order, waves, split_rows)
    else:
        found = mine_classes(searched, n, min_len, starts, order, split_rows, rule=p.DepthLimit(max_len) if max_len else None)
    if max_len:
        found = found.where(F.size("ids") <= max_len)
    patterns = found.where("ids is not null").select("part_id", "ids", "support")
    alone = coded.items.select("part_id", F.array("id").alias("ids"), "support").join(coded.per_part(starts), "part_id").where("support >= start").drop("start")
    every = patterns.unionByName(alone).select("part_id", "ids", F.size("ids").cast("int").alias("pattern_len"), "support")
    return every if n is None else topn_with_ties(settle(every), n, min_len, ["part_id"], strict_singles, coded.parts)


def _waves(coded: Encoded, n: int, min_len: int, starts: DataFrame, order: str, waves: int, split_rows: int) -> DataFrame:
    cuts = sorted({0, *(round(coded.names * (k / waves) ** 2) for k in range(1, waves)), coded.names})
    found = None
    for a, b in zip(cuts, cuts[1:], strict=False):
        fresh = settle(mine_classes(coded, n, min_len, starts, order, split_rows, heads=(a, b)))
        found = fresh if found is None else found.unionByName(fresh)
        nth = thresholds(found.where("ids is not null").withColumn("pattern_len", F.size("ids")), n, min_len, ["part_id"])
        starts = settle(starts.join(coded.per_part(nth), "part_id", "left").select("part_id", F.greatest("start", F.coalesce("nth", "start")).alias("start")))
    return found if found is not None else mine_classes(coded, n, min_len, starts, order, split_rows)


# -- central miners -------------------------------------------------------------------------------------------------


def central(tx: DataFrame) -> DataFrame:
    """The union of all parts."""
    check_transactions(tx)
    return tx.withColumn("part_id", F.lit(""))


def _central_run(tx: DataFrame, n: int | None, min_len: int, start: int = 1, **options: Any) -> DataFrame:
    check_mining(n, min_len, start)
    coded = encode(central(tx), start, n, min_len)
    found = mine_coded(coded, n, min_len, coded.starts(start), **options)
    return decode(found, coded).select("pattern", "pattern_len", "support")


@scoped
def dfs_topn(tx: DataFrame, n: int, min_len: int = 2, start: int = 1, waves: int = 1, split_rows: int = SPLIT_ROWS, strict_singles: bool = False) -> DataFrame:
    """Top-n depth-first mining with a threshold that rises inside each bundle of classes."""
    return _central_run(tx, n, min_len, start, waves=waves, split_rows=split_rows, strict_singles=strict_singles)


@scoped
def boundfirst_topn(tx: DataFrame, n: int, min_len: int = 2, premine: Any = None) -> DataFrame:
    """A cheap premining run gives a lower bound of the n-th support, from which the exact run starts."""
    from topgrove.operators.premine import DepthLimit

    return _central_run(tx, n, min_len, premine=premine or DepthLimit(2))


@scoped
def bestfirst_topn(tx: DataFrame, n: int, min_len: int = 2) -> DataFrame:
    """Expands the most frequent open node first, within each class."""
    return _central_run(tx, n, min_len, order="best")


@scoped
def eclat(tx: DataFrame, min_abs: int, max_len: int | None = None) -> DataFrame:
    """All patterns with a support of `min_abs` or more; with `max_len`, those of at most so many items."""
    if max_len is not None and max_len < 1:
        raise ValueError("max_len must be 1 or more")
    return _central_run(tx, None, 1, min_abs, max_len=max_len)


@scoped
def search_effort(tx: DataFrame, n: int, min_len: int = 2) -> DataFrame:
    """order, evaluated, stored, open_bytes: what depth-first and best-first runs evaluate and hold (bytes of transactions
    that open nodes keep, of the kernel call that holds most)."""
    coded = encode(central(tx))
    out = None
    for order in ("depth", "best"):
        found = mine_classes(coded, n, min_len, coded.starts(1), order).where("ids is null")
        row = found.agg(F.sum("evaluated").alias("evaluated"), F.sum("stored").alias("stored"), F.max("open_bytes").alias("open_bytes")).select(F.lit(order).alias("order"), "*")
        out = row if out is None else out.unionByName(row)
    return out


@scoped
def sequential_counts(tx: DataFrame, n: int, min_len: int = 2, rules: dict[str, Any] | None = None) -> DataFrame:
    """method, premine_lb, nth, evaluated, stored, final: the node counts of one-threshold sequential runs, in one task.

    For measuring only: the one rising threshold makes it a run in one task, which holds all item numbers of all baskets (about
    30 bytes each while it indexes them).  rules: method name -> premining rule (None: no premining).
    """
    from topgrove.operators.premine import sequential_bound

    coded = encode(central(tx))
    rules = rules if rules is not None else {"basic": None}
    names = coded.names

    def run(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        flat, size, many = [], [], []
        for b in batches:
            many.append(b.column(b.schema.get_field_index("many")).to_numpy())
            lists = b.column(b.schema.get_field_index("ids"))
            flat.append(lists.flatten().to_numpy())
            size.append(pc.list_value_length(lists).to_numpy())
        flat, size, many = np.concatenate(flat), np.concatenate(size), np.concatenate(many)
        baskets = kernel.Baskets(flat, np.cumsum(size) - size, many)
        sizes = np.bincount(flat, np.repeat(many, size), minlength=names).astype(np.int64).tolist()
        out = []
        for name, rule in rules.items():
            lb, spent = (1, 0) if rule is None else sequential_bound(baskets, sizes, n, min_len, rule)
            board = kernel.mine_whole(baskets, sizes, n, min_len, lb)
            nth = min(board.counted) if len(board.counted) == n else None
            out.append((name, lb, nth, board.evaluated + spent, spent, board.accepted, len(board.kept())))
        kinds = (pa.string(), *[pa.int64()] * 6)
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*out, strict=True), kinds, strict=True)], names=["method", "premine_lb", "nth", "evaluated", "premine_evaluated", "stored", "final"])

    return coded.baskets.select("part_id", "many", "ids").groupBy("part_id").applyInArrow(run, "method string, premine_lb long, nth long, evaluated long, premine_evaluated long, stored long, final long")


def smallest_depth(items: int, n: int, most: int = 3) -> int:
    """The least length whose patterns could number n."""
    return next((m for m in range(2, most + 1) if combinations_upto(items, m) >= n), most)
