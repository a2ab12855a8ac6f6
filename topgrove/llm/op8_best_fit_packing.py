"""Best-fit packing of tokenised documents after a Martello-Toth style dominance reduction.

Tokenising is a narrow pass that keeps only a row per piece.  What packing
needs is the number of pieces of each length, at most `capacity` counts, so
the plan is made on that histogram: exact-filling pairs and every largest
piece that can take at most one companion are fixed for good because no other
choice can be better, then the rest is packed best-fit decreasing, all with
multiplicities.  Pieces then find their place from their rank among pieces of
the same length; ranks are taken inside range partitions, so a length that a
third of all pieces share is spread over many tasks.

Edge cases: null text is an empty text, one end token; repeated rows are
packed each; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from topgrove import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from topgrove.llm.common import WordMemo, settle, table, texts
from topgrove.llm.textkit import WHITE, Words, word_chunks

CAPACITY = 4096
END_ID = 1
TOKENIZER = "word_bpe_49k.json"

_memos: dict[str, WordMemo] = {}
#: What the tokenizer's own splitting does is known for runs of these; all other words go through the whole tokenizer.
SPECIAL = (b"<|startoftext|>", b"<|endoftext|>")
_PLAIN = re.compile(rb"(?:[a-z]|\xc3[\x9f-\xb6\xb8-\xbf])+|[!-&(-/:-@\[-`{-~]+|[0-9]")
_LETTER, _OTHER, _DIGIT, _ODD = 1, 2, 3, 4
_CLASS = np.full(256, _ODD, np.uint8)
_CLASS[33:127] = _OTHER
_CLASS[97:123] = _LETTER
_CLASS[48:58] = _DIGIT
_CLASS[39] = _ODD
_CLASS[WHITE] = 0


def _byte_letters() -> dict[int, int]:
    """The printable letter that byte-level vocabularies give each byte."""
    shown = [*range(33, 127), *range(161, 173), *range(174, 256)]
    hidden = [b for b in range(256) if b not in shown]
    return {b: b for b in shown} | {b: 256 + i for i, b in enumerate(hidden)}


def _memo(path: str) -> WordMemo:
    if path not in _memos:
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        whole, runs = Tokenizer.from_file(path), Tokenizer.from_file(path)
        runs.normalizer = None
        runs.pre_tokenizer = pre_tokenizers.WhitespaceSplit()
        ends = np.zeros(whole.get_vocab_size() + 1, bool)
        ends[[i for t, i in whole.get_vocab().items() if t.endswith("</w>")]] = True
        letters = _byte_letters()

        def fill(words: list[bytes]) -> list[bytes]:
            plain = [_PLAIN.fullmatch(w) is not None and w not in SPECIAL for w in words]
            found: list[bytes] = [b""] * len(words)
            if odd := [i for i, p in enumerate(plain) if not p]:
                for i, e in zip(odd, whole.encode_batch_fast([words[i].decode("utf-8", "replace") for i in odd], add_special_tokens=False), strict=True):
                    found[i] = np.array(e.ids, np.uint32).tobytes()
            if some := [i for i, p in enumerate(plain) if p]:
                line = " ".join([words[i].decode("latin-1") for i in some]).translate(letters)
                line = line.replace(chr(letters[32]), " ")
                ids = np.array(runs.encode_batch_fast([line], add_special_tokens=False)[0].ids, np.uint32)
                cut = (np.flatnonzero(ends[ids]) + 1) * 4
                raw, begin = ids.tobytes(), 0
                for i, stop in zip(some, cut.tolist(), strict=True):
                    found[i] = raw[begin:stop]
                    begin = stop
            return found

        _memos[path] = WordMemo(fill)
    return _memos[path]


def _split_runs(words: Words) -> None:
    """Cut plain words into runs of letters, single digits and runs of other signs, lower-cased; keep the others whole."""
    data = words.data
    kind = _CLASS[data]
    lead = np.flatnonzero(data[:-1] == 0xC3)
    after = data[lead + 1]
    lead = lead[(after >= 0x80) & (after <= 0xBF) & (after != 0x97) & (after != 0xB7)]
    kind[lead] = kind[lead + 1] = _LETTER
    upper = lead[data[lead + 1] < 0x9F] + 1
    if len(upper):
        words.data = data = data.copy()
        data[upper] += 32
    raw = words.raw.tobytes()
    for special in SPECIAL:  # the tokenizer takes these as one id wherever they stand
        at = raw.find(special)
        while at >= 0:
            kind[at] = _ODD
            at = raw.find(special, at + 1)
    odd = np.concatenate([[0], np.cumsum(kind == _ODD)])
    is_odd = odd[words.ends] > odd[words.starts]
    if is_odd.any():
        edge = np.zeros(len(data) + 1, np.int32)
        edge[words.starts[is_odd]] += 1
        edge[words.ends[is_odd]] -= 1
        whole = np.cumsum(edge[:-1]) > 0
        kind[whole] = _ODD
        words.data = data = np.where(whole, words.raw, data)
    inside = kind != 0
    change = np.ones(len(data) + 1, bool)
    change[1:-1] = (kind[1:] != kind[:-1]) | (kind[1:] == _DIGIT)
    change[words.offsets] = True
    words.starts = np.flatnonzero(inside & change[:-1])
    words.ends = np.flatnonzero(inside & change[1:]) + 1
    words.at = np.searchsorted(words.starts, words.offsets)
    words.hashes = words.hash_spans(words.starts, words.ends)


def encoded(column: pa.Array, path: str) -> Iterator[tuple[int, np.ndarray]]:
    """(row, ids) of every text.  White space always ends a token of this tokenizer, so a text's ids are its words' ids."""
    for words in word_chunks(column, lower=True, hashed=False):
        if len(words.data):
            _split_runs(words)
        else:
            words.hashes = np.zeros(0, np.uint64)
        values, where = _memo(path).of(words)
        size = np.fromiter(map(len, values), np.int64, len(values)) // 4
        flat = np.frombuffer(b"".join(values), np.uint32)
        begin = np.cumsum(size) - size
        per_word = size[where]
        total = np.concatenate([[0], np.cumsum(per_word)])
        ids = flat[np.repeat(begin[where] - total[:-1], per_word) + np.arange(total[-1])]
        cut = total[words.at]
        for i in range(words.n_docs):
            yield words.first + i, ids[cut[i] : cut[i + 1]]


def token_pieces(docs: DataFrame, path: str, capacity: int) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32: texts longer than `capacity` ids are cut, others are one piece."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, pieces, starts, lengths, sums = [], [], [], [], []
            for row, ids in encoded(batch.column(1), path):
                ids = np.append(ids, np.uint32(END_ID)).astype("<u4")
                for piece, start in enumerate(range(0, len(ids), capacity)):
                    part = ids[start : start + capacity]
                    rows.append(row)
                    pieces.append(piece)
                    starts.append(start)
                    lengths.append(len(part))
                    sums.append(zlib.crc32(part.tobytes()))
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(rows, pa.int64())), pa.array(pieces, pa.int32()), pa.array(starts, pa.int64()), pa.array(lengths, pa.int64()), pa.array(sums, pa.int64())], names=["doc_id", "piece", "start", "length", "ids_crc32"])

    return texts(docs).mapInArrow(run, "doc_id long, piece int, start long, length long, ids_crc32 long")


def reduce_by_dominance(counts: np.ndarray, capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Fix bins that no packing can improve on, taking their pieces out of `counts`; returns (lengths, how many bins)."""
    fixed = []

    def fix(lengths: tuple[int, ...], times: int) -> None:
        if times > 0:
            fixed.append((lengths, times))
            for x in lengths:
                counts[x] -= times

    fix((capacity,), int(counts[capacity]))
    for x in range(capacity - 1, capacity // 2, -1):  # two pieces that fill a bin exactly
        fix((x, capacity - x), int(min(counts[x], counts[capacity - x])))
    if capacity % 2 == 0:
        fix((capacity // 2, capacity // 2), int(counts[capacity // 2] // 2))
    while (left := np.flatnonzero(counts)).size:
        big, small = int(left[-1]), int(left[0])
        if big + small > capacity:  # nothing fits beside it
            fix((big,), int(counts[big]))
            continue
        single = left.size == 1 and counts[small] == 1
        second = small if counts[small] >= 2 else int(left[1]) if left.size > 1 else small
        if single:
            fix((big,), 1)
        elif big + small + second > capacity:  # one companion at most: the largest that fits is the best
            mate = int(left[np.searchsorted(left, capacity - big, side="right") - 1])
            if mate == big:
                pairs = int(counts[big] // 2)
                if not pairs:
                    others = left[left < big]
                    if not others.size:
                        fix((big,), 1)
                        continue
                    mate, pairs = int(others[-1]), 1
            else:
                pairs = int(min(counts[big], counts[mate]))
            fix((big, mate), pairs)
        else:
            break
    return fixed


def best_fit_decreasing(counts: np.ndarray, capacity: int) -> list[tuple[tuple[int, ...], int]]:
    """Best fit by falling length on a histogram: bins of like content are carried as one entry with a count."""
    open_bins: dict[int, list[tuple[tuple[int, ...], int]]] = {}
    room = np.zeros(capacity + 1, np.int64)

    def put(left: int, lengths: tuple[int, ...], times: int) -> None:
        if times:
            open_bins.setdefault(left, []).append((lengths, times))
            room[left] += times

    for x in np.flatnonzero(counts)[::-1].tolist():
        todo = int(counts[x])
        while todo:
            fits = np.flatnonzero(room[x:])
            if not fits.size:
                each = capacity // x
                put(capacity - each * x, (x,) * each, todo // each)
                if todo % each:
                    put(capacity - (todo % each) * x, (x,) * (todo % each), 1)
                break
            left = x + int(fits[0])
            lengths, times = open_bins[left].pop()
            room[left] -= times
            n = min(todo, times)
            put(left, lengths, times - n)
            put(left - x, (*lengths, x), n)
            todo -= n
    return [entry for entries in open_bins.values() for entry in entries]


def packing_plan(histogram: dict[int, int], capacity: int) -> np.ndarray:
    """Rows (length, first rank, sequence of that rank, offset), sorted; rank r of a length goes to sequence + (r - first rank)."""
    counts = np.zeros(capacity + 1, np.int64)
    for x, n in histogram.items():
        counts[x] = n
    bins = reduce_by_dominance(counts, capacity)
    bins += best_fit_decreasing(counts, capacity)
    ranks: dict[int, int] = {}
    rows, sequence = [], 0
    for lengths, times in bins:
        offset = 0
        for x in lengths:
            rows.append((x, ranks.get(x, 0), sequence, offset))
            ranks[x] = ranks.get(x, 0) + times
            offset += x
        sequence += times
    return np.array(sorted(rows), np.int64).reshape(-1, 4)


def best_fit_packing(docs: DataFrame, path: str | None = None, capacity: int = CAPACITY) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    path = path or _tokenizer_assets.path(TOKENIZER)
    spark = docs.sparkSession
    cut = settle(token_pieces(docs, path, capacity))  # tokenise once: range partitioning reads its input twice
    pieces = settle(cut.repartitionByRange("length", "doc_id", "piece").withColumn("part", F.spark_partition_id()))
    by_part = pieces.groupBy("length", "part").count()
    begin = by_part.withColumn("first", F.sum("count").over(Window.partitionBy("length").orderBy("part").rowsBetween(Window.unboundedPreceding, -1))).select("length", "part", F.coalesce("first", F.lit(0)).alias("first"))
    histogram = {r["length"]: r["n"] for r in by_part.groupBy("length").agg(F.sum("count").alias("n")).collect()}  # at most `capacity` rows
    plan = spark.sparkContext.broadcast(packing_plan(histogram, capacity))
    within = Window.partitionBy("length", "part").orderBy("doc_id", "piece")
    ranked = pieces.withColumn("in_part", F.row_number().over(within) - 1).join(begin, ["length", "part"]).withColumn("rank", F.col("first") + F.col("in_part"))

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows = plan.value
        keys = rows[:, 0] << 44 | rows[:, 1] if len(rows) else np.zeros(0, np.int64)
        for batch in batches:
            if not batch.num_rows:
                continue
            length, rank = (batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in ("length", "rank"))
            hit = rows[np.searchsorted(keys, length << 44 | rank, side="right") - 1]
            keep = [batch.column(batch.schema.get_field_index(c)) for c in ("doc_id", "piece", "start", "length", "ids_crc32")]
            yield pa.RecordBatch.from_arrays([*keep, pa.array(hit[:, 2] + rank - hit[:, 1]), pa.array(hit[:, 3])], names=["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked.mapInArrow(place, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def op8_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return best_fit_packing(table(spark, sf_dir, "documents"))
