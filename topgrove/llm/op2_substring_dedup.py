"""Removal of repeated word windows, found through recompression symbols.

Recompression renames a word sequence in rounds: a run of one word becomes one
symbol, then each round joins neighbours of which the left is in one half of
the name space and the right in the other.  Names are fingerprints of what they
stand for, so they agree everywhere without a dictionary, and whether two
neighbours join depends on these two alone: equal substrings get equal symbols
except near their ends.  After `ROUNDS` rounds, what is certain inside a window
is cut off by at most MARGIN runs at either end, however long a run is.

1. Documents with equal word sequences: all but the first are removed whole.
2. Every window gets a high-level anchor: the lowest name among the symbol
   pairs that lie wholly inside it (its own fingerprint where runs leave none).
   Equal windows have equal anchors; a shuffle of anchors finds the shared ones.
3. Only windows whose anchor is shared are compared, by 128 bits of fingerprint,
   and all but the first of equal windows are marked.
4. Marked windows of a document are merged into spans, and the words go.

Occurrences that one batch already shows to be repeated are passed on without
meeting in one task, so a passage that a third of all texts share stays spread.

Edge cases: null text has no words; texts shorter than a window keep all words;
repeated rows are one document and get one answer; a doc_id with several texts
is several documents, in the order of a fingerprint of the text; a row without
a doc_id takes no part and keeps its words; an empty table gives an empty
result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import compress

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.llm.common import buckets_for, only, release, settle, table, texts
from topgrove.llm.packed import pack, schema, unpack
from topgrove.llm.textkit import gram_hashes, grams_inside, mix, word_chunks

WINDOW, ROUNDS = 20, 2
#: Runs at either end of a window whose symbols may differ: a symbol of round r spans up to 2^r runs of equal words.
MARGIN = 2**ROUNDS - 1
#: Rows that a worker gathers before it packs and hands them on.
HELD = 200_000
TOP = np.iinfo(np.uint64).max


def run_starts(h: np.ndarray, heads: np.ndarray) -> np.ndarray:
    """Where each run of one word begins; `heads` marks first words of texts."""
    return np.flatnonzero(np.r_[True, (h[1:] != h[:-1]) | heads[1:]])


def recompress(h: np.ndarray, heads: np.ndarray, rounds: int = ROUNDS) -> tuple[np.ndarray, np.ndarray]:
    """(names, where each begins) after collapsing runs and `rounds` rounds of joining pairs; `heads` marks first words of texts."""
    begin = run_starts(h, heads)
    names = h[begin]
    for r in range(rounds):
        side = (mix(names ^ np.uint64(0x51 + r)) >> np.uint64(63)).astype(bool)
        joins = np.r_[~side[:-1] & side[1:] & ~heads[begin[1:]], False]  # left half before right half: no symbol is in two pairs
        first = np.flatnonzero(~np.r_[False, joins[:-1]])
        pair = joins[first]
        merged = names[first]
        merged[pair] = mix(merged[pair] * np.uint64(0x2127599BF4325C37) + names[first[pair] + 1] + np.uint64(r + 1))
        names, begin = merged, begin[first]
    return names, begin


def window_anchors(h: np.ndarray, at: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(window starts, anchor, place of the anchor) for all windows of texts laid end to end; equal windows have equal anchors.

    The anchor is the lowest name of two neighbouring symbols certain to be in the window, at its first place.
    """
    n = len(h)
    heads = np.zeros(n + 1, bool)
    heads[at] = True
    names, begin = recompress(h, heads[:n])
    end = np.r_[begin[1:], n]
    twins = mix(names[:-1] * np.uint64(0x9FB21C651E98DF25) + names[1:])
    lo, hi = begin[:-1], end[1:]
    inside = ~heads[begin[1:]]  # both symbols in one text
    twins, lo, hi = twins[inside], lo[inside], hi[inside]
    runs = run_starts(h, heads[:n])
    of = np.searchsorted(runs, np.r_[lo, hi - 1], side="right") - 1
    left, right = of[: len(lo)] - MARGIN, of[len(lo) :] + MARGIN  # the outermost runs that a window has to touch
    fits = (left >= 0) & (right < len(runs))
    twins, lo, left, right = twins[fits], lo[fits], left[fits], right[fits]
    best, place = np.full(n, TOP, np.uint64), np.arange(n)
    low_end, high_end = runs[right] - window + 1, runs[left + 1] - 1
    for d in range(window - 2 * MARGIN - 2, -1, -1):  # for one window, earlier places come first
        w = low_end + d
        ok = (w >= 0) & (w <= high_end)
        w, t, p = w[ok], twins[ok], lo[ok]
        less = t < best[w]
        best[w[less]], place[w[less]] = t[less], p[less]
    starts = np.flatnonzero(grams_inside(at, window))
    own = gram_hashes(h, window)
    best, place = best[starts], place[starts]
    bare = best == TOP
    best[bare] = mix(own[starts[bare]] ^ np.uint64(0xC0FFEE))
    return starts, best, place


def _binary(arrays: list[np.ndarray]) -> pa.Array:
    return pa.array([np.ascontiguousarray(x).tobytes() for x in arrays], pa.binary())


STRETCHES = {"doc_id": np.int64, "k1": np.int64, "start": np.int32, "count": np.int32}
MARKS = {"doc_id": np.int64, "k1": np.int64, "start": np.int32}


def _to_documents(t: dict[str, np.ndarray], kinds: dict[str, type], buckets: int) -> pa.RecordBatch:
    """Packed by document, so that what a task found moves as a row for each bucket and not for each document."""
    return pack((mix(t["doc_id"].view(np.uint64)) % np.uint64(buckets)).astype(np.int64), {c: t[c] for c in kinds})


def _gathered(found: DataFrame, kinds: dict[str, type], buckets: int) -> DataFrame:
    """One row for each document: doc_id, names (one for each of its texts), and the packed other columns for each name."""
    others = [c for c in kinds if c not in ("doc_id", "k1")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = unpack(batches, kinds)
        if not len(t["doc_id"]):
            return
        order = np.lexsort((t["k1"], t["doc_id"]))
        t = {c: x[order] for c, x in t.items()}
        doc, k1 = t["doc_id"], t["k1"]
        texts_ = np.flatnonzero(np.r_[True, (doc[1:] != doc[:-1]) | (k1[1:] != k1[:-1])])
        stops = np.r_[texts_[1:], len(doc)].tolist()
        docs = np.flatnonzero(np.r_[True, doc[texts_][1:] != doc[texts_][:-1]])
        cut = pa.array(np.r_[docs, len(texts_)].astype(np.int32))
        rows = [pa.array(doc[texts_][docs]), pa.ListArray.from_arrays(cut, pa.array(k1[texts_]))]
        for c in others:
            rows.append(pa.ListArray.from_arrays(cut, _binary([t[c][a:b] for a, b in zip(texts_.tolist(), stops, strict=True)])))
        yield pa.RecordBatch.from_arrays(rows, names=["doc_id", "names", *others])

    shape = "doc_id long, names array<long>, " + ", ".join(f"{c} array<binary>" for c in others)
    return found.repartition(buckets, "bucket").mapInArrow(run, shape)


def _sequence_keys(h: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """128 bits that name each text's word sequence."""
    place = np.arange(len(h)) - np.repeat(at[:-1], np.diff(at))
    place = place.astype(np.uint64)
    keys = []
    for x in (mix(h + place * np.uint64(0x9E3779B97F4A7C15)), mix(h ^ mix(place + np.uint64(77)))):
        total = np.concatenate([np.zeros(1, np.uint64), np.cumsum(x, dtype=np.uint64)])
        keys.append((total[at[1:]] - total[at[:-1]]).view(np.int64))
    return keys[0], keys[1]


def sequence_names(rows: DataFrame) -> DataFrame:
    """doc_id, n_words, k1, k2 of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            parts = [(w.counts(), *_sequence_keys(w.hashes, w.at)) for w in word_chunks(batch.column(1))]
            n, k1, k2 = (np.concatenate([np.zeros(0, np.int64), *x]) for x in zip(*parts, strict=True)) if parts else [np.zeros(0, np.int64)] * 3
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n), pa.array(k1), pa.array(k2)], names=["doc_id", "n_words", "k1", "k2"])

    return rows.mapInArrow(run, "doc_id long, n_words long, k1 long, k2 long")


ANCHORS = {"key": np.uint64, "doc_id": np.int64, "k1": np.int64, "start": np.int32, "count": np.int32, "known": np.int8}
WINDOWS = {"key": np.uint64, "check": np.uint64, "doc_id": np.int64, "k1": np.int64, "start": np.int32, "known": np.int8}


def anchor_runs(rows: DataFrame, window: int, buckets: int) -> DataFrame:
    """Stretches of windows with one anchor at one place, packed by anchor."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy()
            parts, held = [], 0
            for words in word_chunks(batch.column(1)):
                if len(words.hashes) < window:
                    continue
                starts, key, place = window_anchors(words.hashes, words.at, window)
                if not len(starts):
                    continue
                doc = np.searchsorted(words.at, starts, side="right") - 1
                fresh = np.flatnonzero(np.r_[True, (key[1:] != key[:-1]) | (place[1:] != place[:-1]) | (doc[1:] != doc[:-1])])
                k1, _ = _sequence_keys(words.hashes, words.at)
                d = doc[fresh]
                parts.append((key[fresh], ids[words.first + d], k1[d], (starts[fresh] - words.at[d]).astype(np.int32), np.diff(np.r_[fresh, len(starts)]).astype(np.int32)))
                held += len(fresh)
                if held >= HELD:
                    yield packed(parts)
                    parts, held = [], 0
            if parts:
                yield packed(parts)

    def packed(parts: list) -> pa.RecordBatch:
        key, doc, k1, start, count = (np.concatenate(x) for x in zip(*parts, strict=True))
        _, first, where, times = np.unique(key, return_index=True, return_inverse=True, return_counts=True)
        twice = times[where] > 1  # repeated within this batch: known to be shared
        known = twice.astype(np.int8)
        tell = first[times > 1]  # one row tells the other batches
        columns = [np.concatenate([x, x[tell]]) for x in (key, doc, k1, start, count)] + [np.concatenate([known, np.full(len(tell), 2, np.int8)])]
        spread = np.where(columns[5] == 1, mix(columns[1].view(np.uint64)), mix(columns[0]))
        return pack((spread % np.uint64(buckets)).astype(np.int64), dict(zip(ANCHORS, columns, strict=True)))

    return rows.mapInArrow(run, schema(ANCHORS))


def shared_stretches(runs: DataFrame, buckets: int) -> DataFrame:
    """doc_id, names, start, count of the stretches whose anchor occurs more than once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = unpack(batches, ANCHORS)
        if not len(t["key"]):
            return
        _, where = np.unique(t["key"], return_inverse=True)
        open_ = t["known"] != 1
        times = np.bincount(where[open_], minlength=where.max() + 1) + np.bincount(where[t["known"] == 2], minlength=where.max() + 1)
        out = (t["known"] == 1) | (t["known"] == 0) & (times[where] > 1)
        yield _to_documents({c: t[c][out] for c in STRETCHES}, STRETCHES, buckets)

    return _gathered(runs.repartition(buckets, "bucket").mapInArrow(run, schema(STRETCHES)), STRETCHES, buckets)


def shared_windows(rows: DataFrame, stretches: DataFrame, window: int, buckets: int) -> DataFrame:
    """The windows of shared stretches with 128 bits of fingerprint, packed by fingerprint."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy()
            names, starts, counts = (batch.column(i).to_pylist() for i in (2, 3, 4))
            parts, held = [], 0
            for words in word_chunks(batch.column(1)):
                if len(words.hashes) < window:
                    continue
                k1, _ = _sequence_keys(words.hashes, words.at)
                key = gram_hashes(words.hashes, window)
                check = gram_hashes(mix(words.hashes ^ np.uint64(0x6A09E667F3BCC909)), window)
                for i in range(words.n_docs):
                    row = words.first + i
                    mine = [j for j, x in enumerate(names[row]) if x == k1[i]]
                    if not mine:
                        continue
                    s = np.frombuffer(b"".join(starts[row][j] for j in mine), np.int32).astype(np.int64)
                    c = np.frombuffer(b"".join(counts[row][j] for j in mine), np.int32).astype(np.int64)
                    w = np.repeat(s - (np.cumsum(c) - c), c) + np.arange(c.sum())
                    w.sort()
                    g = w + words.at[i]
                    parts.append((key[g], check[g], np.full(len(w), ids[row]), np.full(len(w), k1[i]), w.astype(np.int32)))
                    held += len(w)
                if held >= HELD:
                    yield packed(parts)
                    parts, held = [], 0
            if parts:
                yield packed(parts)

    def packed(parts: list) -> pa.RecordBatch:
        key, check, doc, k1, start = (np.concatenate(x) for x in zip(*parts, strict=True))
        order = np.lexsort((start, k1, doc, check, key))
        known = np.zeros(len(key), np.int8)
        known[order] = _not_first(*(x[order] for x in (key, check, doc, k1, start)))  # an earlier one is in this batch
        spread = np.where(known == 1, mix(doc.view(np.uint64)), mix(key))
        return pack((spread % np.uint64(buckets)).astype(np.int64), dict(zip(WINDOWS, (key, check, doc, k1, start, known), strict=True)))

    joined = rows.join(stretches.hint("merge"), "doc_id").select("doc_id", "text", "names", "start", "count")
    return joined.mapInArrow(run, schema(WINDOWS))


def _not_first(key: np.ndarray, check: np.ndarray, doc: np.ndarray, k1: np.ndarray, start: np.ndarray) -> np.ndarray:
    """In sorted windows, those that differ in place from the first window of their words; rows of a repeated document share a place."""
    if not len(key):
        return np.zeros(0, bool)
    fresh = np.r_[True, (key[1:] != key[:-1]) | (check[1:] != check[:-1])]
    first = np.maximum.accumulate(np.where(fresh, np.arange(len(key)), 0))
    return (doc != doc[first]) | (k1 != k1[first]) | (start != start[first])


def repeated_windows(windows: DataFrame, buckets: int) -> DataFrame:
    """doc_id, names, start: the windows whose words also start earlier."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        t = unpack(batches, WINDOWS)
        if not len(t["key"]):
            return
        free = np.flatnonzero(t["known"] == 0)
        key, check, doc, k1, start = (t[c][free] for c in ("key", "check", "doc_id", "k1", "start"))
        order = np.lexsort((start, k1, doc, check, key))
        later = free[order[_not_first(*(x[order] for x in (key, check, doc, k1, start)))]]
        out = np.concatenate([np.flatnonzero(t["known"] == 1), later])
        yield _to_documents({c: t[c][out] for c in MARKS}, MARKS, buckets)

    return _gathered(windows.repartition(buckets, "bucket").mapInArrow(run, schema(MARKS)), MARKS, buckets)


def kept_words(raw: bytes, starts: np.ndarray | None, whole: bool, window: int) -> tuple[str, int, int]:
    """(kept words joined by one space, words, removed words)."""
    words = raw.split()
    if whole and len(words) >= window:
        return "", len(words), len(words)
    removed = 0
    n = len(words)
    if starts is not None and len(starts):
        edge = np.zeros(n + 1, np.int32)
        np.add.at(edge, starts, 1)
        np.add.at(edge, starts + window, -1)
        keep = np.cumsum(edge[:-1]) == 0
        removed = n - int(keep.sum())
        words = compress(words, keep.tolist())
    return b" ".join(words).decode("utf-8", "replace"), n, removed


def remove_repeats(docs: DataFrame, window: int = WINDOW, keep_layout: bool = False) -> DataFrame:
    """doc_id, text (the kept words), n_words, n_removed of every row of `docs`, then its other columns as a struct `rest`.

    `keep_layout` leaves the white space of texts that lose nothing as it is.
    """
    if window < 2 * MARGIN + 4:
        raise ValueError(f"a window must have {2 * MARGIN + 4} words at least")
    spark = docs.sparkSession
    buckets = buckets_for(docs)
    rows = texts(docs)
    keys = settle(sequence_names(rows))
    live = keys.where(F.col("doc_id").isNotNull() & (F.col("n_words") >= window))
    firsts = live.groupBy("k1", "k2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("times"))
    copies = settle(live.join(firsts.where("times > 1"), ["k1", "k2"]).where("doc_id > rep").select("doc_id", "k1").distinct())
    # an id all of whose texts are copies has nothing to compare
    several = live.groupBy("doc_id").agg(F.countDistinct("k1").alias("texts"))
    done = copies.groupBy("doc_id").agg(F.countDistinct("k1").alias("copied")).join(several, "doc_id").where("texts = copied").select("doc_id")
    active = only(rows.where(F.col("doc_id").isNotNull()), settle(done), how="left_anti")
    stretches = settle(shared_stretches(anchor_runs(active, window, buckets), buckets))
    release(spark)
    marked = settle(repeated_windows(shared_windows(active, stretches, window, buckets), buckets))
    release(spark)
    whole_copies = copies.groupBy("doc_id").agg(F.collect_list("k1").alias("copied"))
    per_doc = marked.join(whole_copies, "doc_id", "full")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            raw = batch.column(1).cast(pa.large_binary()).to_pylist()
            marked_names, marked_starts, copied, rest = (batch.column(c).to_pylist() if c < 5 else batch.column(c) for c in (2, 3, 4, 5))
            names: dict[int, int] = {}
            if any(marked_names) or any(copied):
                for words in word_chunks(batch.column(1)):
                    k1, _ = _sequence_keys(words.hashes, words.at)
                    names.update(zip(range(words.first, words.first + words.n_docs), k1.tolist(), strict=True))
            out = []
            for i, text in enumerate(raw):
                whole = bool(copied[i]) and names[i] in copied[i]
                starts = None
                if marked_names[i] and not whole and names[i] in marked_names[i]:
                    starts = np.unique(np.frombuffer(marked_starts[i][marked_names[i].index(names[i])], np.int32))
                out.append(kept_words(text or b"", starts, whole, window))
            text, n, removed = zip(*out, strict=True) if out else ((), (), ())
            if keep_layout:
                text = [raw[i].decode("utf-8", "replace") if not removed[i] and raw[i] is not None else x for i, x in enumerate(text)]
            found = [batch.column(0), pa.array(text, pa.string()), pa.array(n, pa.int64()), pa.array(removed, pa.int64())]
            yield pa.RecordBatch.from_arrays([*found, rest], names=["doc_id", "text", "n_words", "n_removed", "rest"])

    others = [F.col(f"`{c}`") for c in docs.columns if c.lower() not in ("doc_id", "text")]
    whole = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.struct(*others, F.lit(True).alias("_")).alias("rest"))
    kind = whole.schema["rest"].dataType.simpleString()
    joined = whole.join(per_doc.hint("merge"), "doc_id", "left").select("doc_id", "text", "names", "start", "copied", "rest")
    return joined.mapInArrow(run, f"doc_id long, text string, n_words long, n_removed long, rest {kind}")


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = remove_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_words", "n_removed", F.sha2("text", 256).alias("kept_sha256"))
