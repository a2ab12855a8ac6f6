"""Pairs of items in packed columns of numbers: a shuffle of them moves few rows of many pairs, and tasks sort them by value."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import replace

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topgrove.model import BROADCAST_ROWS, hinted, settle_counted
from topgrove.operators.mining import CELLS, Encoded

#: Pairs that a task lists at a time.
LISTED = 1 << 22
#: Pairs that one task of a count has about, equal ones not taken together.
COUNTED = 1 << 21


def _blocks(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.Table]:
    """Tables of one part and about `CELLS` cells at most."""
    held, cells = [], 0

    def by_part() -> Iterator[pa.Table]:
        whole = pa.Table.from_batches(held).combine_chunks()
        parts = whole.column("part_id").combine_chunks().dictionary_encode()
        if len(parts.dictionary) < 2:
            yield whole
            return
        code = parts.indices.to_numpy()
        order = np.argsort(code, kind="stable")
        whole, cut = whole.take(pa.array(order)), np.cumsum(np.bincount(code))
        for a, z in zip([0, *cut.tolist()], cut.tolist(), strict=False):
            yield whole.slice(a, z - a).combine_chunks()

    for b in batches:
        if b.num_rows:
            held.append(b)
            cells += len(b.column(b.schema.get_field_index("ids")).flatten())
        if cells > CELLS:
            yield from by_part()
            held, cells = [], 0
    if held:
        yield from by_part()


def _lists(block: pa.Table) -> tuple[np.ndarray, np.ndarray]:
    """(item numbers of all baskets, size of each)."""
    lists = block.column("ids").combine_chunks()
    lists = lists.chunk(0) if isinstance(lists, pa.ChunkedArray) else lists
    return lists.flatten().to_numpy(), pc.list_value_length(lists).to_numpy().astype(np.int64)


def _pairs(flat: np.ndarray, size: np.ndarray, names: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(pair as one number, place of its more frequent item, place of the other), about `LISTED` at a time."""
    place = np.arange(len(flat)) - np.repeat(np.cumsum(size) - size, size)
    upto = np.cumsum(place)
    x = 0
    while x < len(flat):
        y = max(x + 1, int(np.searchsorted(upto, (upto[x - 1] if x else 0) + LISTED, side="right")))
        before = place[x:y]
        b = np.repeat(np.arange(x, y), before)
        if len(b):
            a = b - place[b] + np.arange(len(b)) - np.repeat(np.cumsum(before) - before, before)
            yield flat[a].astype(np.int64) * names + flat[b], a, b
        x = y


def _summed(keys: np.ndarray, many: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
    """Different keys, ascending, and the sum of `many` (None: one each) of each."""
    if many is None:
        keys = np.sort(keys)
    else:
        order = np.argsort(keys)
        keys, many = keys[order], many[order]
    at = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.zeros(0, np.int64)
    return keys[at], np.diff(np.r_[at, len(keys)]) if many is None else np.add.reduceat(many, at) if len(at) else many


def _spread(keys: np.ndarray) -> np.ndarray:
    return (keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(24)


def occurrences(baskets: DataFrame) -> int:
    """How many pairs all baskets have together."""
    size = F.size("ids").cast("long")
    return int(baskets.agg(F.coalesce(F.sum(size * (size - 1) / 2), F.lit(0))).first()[0])


def frequent_pairs(coded: Encoded, baskets: DataFrame, starts: DataFrame, total: int, n: int | None = None, buckets: int | None = None) -> DataFrame:
    """part_id, a, b, support: the pairs of `baskets` that reach their part's start; with `n`, at least those of each part's
    tie-inclusive top n.  `total`: the number of pairs of all baskets.

    With `n` a task leaves out what is below the n-th support of its own pairs, which is no more than that of all.  With `buckets`,
    support is the count of the pair's hash bucket, of so many in a part.
    """
    names = coded.names
    tasks = max(-(-total // COUNTED), min(coded.spark.sparkContext.defaultParallelism, -(-total // (1 << 16))), 1)

    def listed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block in _blocks(batches):
            part = block.column("part_id")[0].as_py()
            flat, size = _lists(block)
            many = block.column("many").to_numpy()
            many = None if (many == 1).all() else np.repeat(many, size)
            for keys, _, b in _pairs(flat, size, names):
                keys, sums = _summed(keys, None if many is None else many[b])
                task = _spread(keys) if buckets is None else _spread(keys) % np.uint64(buckets)
                task = (task % np.uint64(tasks)).astype(np.int32)
                order = np.argsort(task, kind="stable")
                keys, sums, task = keys[order], sums[order].astype(np.int64), task[order]
                at = np.flatnonzero(np.r_[True, task[1:] != task[:-1]])
                for a, z in zip(at.tolist(), [*at[1:].tolist(), len(task)], strict=True):
                    yield pa.RecordBatch.from_pylist([{"part_id": part, "task": int(task[a]), "pairs": keys[a:z].tobytes(), "sums": sums[a:z].tobytes()}], SHARE)

    def count(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, _, start = (k.as_py() for k in key)
        keys, sums = [], []
        for b in batches:
            keys += [np.frombuffer(x.as_buffer(), np.int64) for x in b.column(b.schema.get_field_index("pairs"))]
            sums += [np.frombuffer(x.as_buffer(), np.int64) for x in b.column(b.schema.get_field_index("sums"))]
        pairs, support = _summed(np.concatenate(keys), np.concatenate(sums))
        if buckets is not None:
            bucket = _spread(pairs) % np.uint64(buckets)
            known, sums = _summed(bucket, support)
            support = sums[np.searchsorted(known, bucket)]
        if n is not None and len(support) > n:
            start = max(start, int(np.partition(support, len(support) - n)[len(support) - n]))
        pairs, support = pairs[support >= start], support[support >= start]
        yield pa.RecordBatch.from_arrays([pa.array([part] * len(pairs), pa.string()), pa.array((pairs // names).astype(np.int32)), pa.array((pairs % names).astype(np.int32)), pa.array(support)], names=["part_id", "a", "b", "support"])

    shares = baskets.select("part_id", "many", "ids").mapInArrow(listed, "part_id string, task int, pairs binary, sums binary")
    return shares.join(coded.per_part(starts), "part_id").groupBy("part_id", "task", "start").applyInArrow(count, "part_id string, a int, b int, support long")


SHARE = pa.schema([("part_id", pa.string()), ("task", pa.int32()), ("pairs", pa.binary()), ("sums", pa.binary())])


def having(coded: Encoded, baskets: DataFrame, pairs: DataFrame, everywhere: bool = False) -> DataFrame:
    """part_id, row, many, ids: baskets without the items that have no partner there with which they are one of `pairs`
    (part_id, a, b; `everywhere`: pairs of all parts).  A basket with a pattern all of whose pairs are given keeps its items."""
    names = coded.names
    given = pairs.select(F.lit("").alias("part_id") if everywhere else "part_id", "a", "b").toArrow()
    keys = given.column("a").to_numpy().astype(np.int64) * names + given.column("b").to_numpy()
    known = {p: np.sort(keys[pc.equal(given.column("part_id"), p).to_numpy()]) for p in pc.unique(given.column("part_id")).to_pylist()}
    shared = coded.spark.sparkContext.broadcast(known)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for block in _blocks(batches):
            own = shared.value.get("" if everywhere else block.column("part_id")[0].as_py())
            if own is None:
                continue
            flat, size = _lists(block)
            meets = np.zeros(len(flat), bool)
            for keys, a, b in _pairs(flat, size, names):
                hit = own[np.minimum(np.searchsorted(own, keys), len(own) - 1)] == keys
                meets[a[hit]] = True
                meets[b[hit]] = True
            left = np.bincount(np.repeat(np.arange(len(size)), size)[meets], minlength=len(size))
            some = np.flatnonzero(left)
            out = block.select(["part_id", "row", "many"]).take(pa.array(some))
            lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(left[some])].astype(np.int32)), pa.array(flat[meets]))
            yield from out.append_column("ids", lists).combine_chunks().to_batches()

    return baskets.select("part_id", "row", "many", "ids").mapInArrow(run, "part_id string, row long, many long, ids array<int>")


def thinned(coded: Encoded, pairs: DataFrame, total: int, everywhere: bool = False) -> Encoded:
    """`coded` with the baskets of `having`, in which patterns all of whose pairs are in `pairs` (with support) have their
    supports; as it is if pairs are too many for a broadcast or make up more than half of `total`."""
    good, seen = settle_counted(pairs, sum=F.sum("support"))
    if seen["rows"] > BROADCAST_ROWS or 2 * seen["sum"] > total:
        return coded
    baskets, _ = settle_counted(having(coded, coded.baskets, good, everywhere))
    held = baskets.select("part_id", F.explode("ids").alias("id")).groupBy("part_id", "id").agg(F.count("*").alias("held"))
    # single items keep their supports
    items = coded.items.drop("held").join(hinted(held, 2 * seen["rows"] * (coded.parts if everywhere else 1)), ["part_id", "id"], "left").fillna(0, "held")
    items, figures = settle_counted(items, cells=F.sum("held"), most=F.max("held"))
    return replace(coded, items=items, baskets=baskets, **figures)
