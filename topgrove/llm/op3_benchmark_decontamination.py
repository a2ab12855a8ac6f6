"""Benchmark decontamination by latent semantic retrieval.

Passages are overlapping word windows.  They are weighted by tf-idf over the
benchmark's vocabulary (other words cannot bring a passage nearer to an item),
with document frequencies from all passages of the corpus.  A randomised SVD
finds the latent space: every task multiplies its passages with a random matrix
and back, the products are summed in a shuffle, and an orthonormal basis of the
sum spans the leading singular vectors.  Passages whose cosine with an item is
MIN_COSINE or more are candidates; a longest common subsequence of words, and
the share of the item's closing sentence (its answer) inside it, decide.

The benchmark is the stated query set and is broadcast.  Vocabulary, document
frequencies and basis are those of all items; only the comparison goes through
the items in blocks of MAX_ITEMS.  Texts are read once: the first pass leaves a
narrow table of vocabulary numbers, which the later ones read; words outside the
vocabulary can match no item, so the numbers are enough for the checks as well.

Edge cases: null or empty texts and items match nothing; items of fewer than
MIN_WORDS words must be found whole and in order; an item without an id is
reported with a null item_id; repeated rows are reported each; an empty table
gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.llm.common import settle, table, texts
from topgrove.llm.packed import restored, squeezed
from topgrove.llm.textkit import Words, give_back, index_in, sums_by, trimmed, word_chunks

PASSAGE, STRIDE = 48, 24
RANK, SEED = 96, 5
#: The inverse document frequency is raised to this power, so that rare words span the latent space.
SHARPNESS = 3
MIN_COSINE, MIN_SHARED = 0.4, 0.45
MIN_LCS, MIN_LCS_WITH_ANSWER, MIN_ANSWER, MIN_WORDS = 0.70, 0.55, 0.60, 8
MAX_ITEMS = 1_000


def _cores(words: Words) -> np.ndarray:
    return words.hash_spans(*trimmed(words)) if len(words.starts) else np.zeros(0, np.uint64)


class Benchmark:
    """Items as word fingerprints, and the vocabulary they share."""

    def __init__(self, ids: list[int], column: pa.Array):
        self.ids, self.items, self.answers = [], [], []
        for words in word_chunks(column, lower=True, hashed=False):
            cores = _cores(words)
            ends = np.isin(words.data[words.ends - 1], [33, 46, 63]) if len(words.ends) else np.zeros(0, bool)
            for i in range(words.n_docs):
                a, b = int(words.at[i]), int(words.at[i + 1])
                if a == b:
                    continue
                stops = np.flatnonzero(ends[a : b - 1])
                self.ids.append(ids[words.first + i])
                self.items.append(cores[a:b])
                self.answers.append(int(stops[-1]) + 1 if len(stops) else 0)  # where the closing sentence starts
        flat = np.concatenate([*self.items, np.zeros(0, np.uint64)])
        self.vocabulary = np.unique(flat)
        self.items = [index_in(self.vocabulary, item) for item in self.items]

    def vectors(self, basis: np.ndarray) -> np.ndarray:
        x = np.stack([basis[item].sum(0) for item in self.items])
        return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)


SPELT = "doc_id array<long>, at binary, ids binary"


def spelt(rows: DataFrame, bench) -> DataFrame:
    """Chunks of texts as vocabulary numbers: doc_id (one a text), at (where each text begins), ids (one a word, the
    vocabulary's size for words outside it), packed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        vocabulary = bench.value.vocabulary
        for batch in batches:
            for words in word_chunks(batch.column(1), lower=True, hashed=False):
                if not len(words.starts):
                    continue
                ids = index_in(vocabulary, _cores(words)).astype(np.int32)
                doc = batch.column(0).slice(words.first, words.n_docs)
                rows_ = [pa.ListArray.from_arrays(pa.array([0, len(doc)], pa.int32()), doc), pa.array([squeezed(words.at.astype(np.int32))], pa.binary()), pa.array([squeezed(ids)], pa.binary())]
                yield pa.RecordBatch.from_arrays(rows_, names=["doc_id", "at", "ids"])

    return rows.mapInArrow(run, SPELT)


def _read(batches: Iterator[pa.RecordBatch]) -> Iterator[tuple[pa.Array, np.ndarray, np.ndarray]]:
    """(doc_id, at, ids) of each chunk."""
    for batch in batches:
        for row in range(batch.num_rows):
            at, ids = (np.frombuffer(restored(batch.column(c)[row].as_py()), np.int32) for c in (1, 2))
            yield batch.column(0)[row].values, at.astype(np.int64), ids.astype(np.int64)
        give_back()


def windows(at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first word, end word) of the texts' passages, laid side by side."""
    n = np.diff(at)
    many = -(-n // PASSAGE)
    doc = np.repeat(np.arange(len(n)), many)
    step = np.arange(len(doc)) - np.repeat(np.cumsum(many) - many, many)
    first = at[doc] + step * PASSAGE
    return first, np.minimum(first + PASSAGE, at[doc + 1])


def _passages(text_at: np.ndarray, ids: np.ndarray, places: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(text, first word, end word, vector) of passages of two neighbouring cells; a cell is STRIDE words, and each word is looked up once."""
    n = np.diff(text_at)
    cells = -(-n // STRIDE)
    doc = np.repeat(np.arange(len(n)), cells)
    step = np.arange(len(doc)) - np.repeat(np.cumsum(cells) - cells, cells)
    begin = text_at[doc] + step * STRIDE
    known = np.flatnonzero(ids != len(places) - 1)
    x = sums_by(places[ids[known]], np.searchsorted(known, np.append(begin, len(ids))))
    two = np.r_[doc[1:] == doc[:-1], False] if len(doc) else np.zeros(0, bool)
    x[two] += x[np.flatnonzero(two) + 1]
    keep = two | (step == 0)
    return doc[keep], begin[keep], np.minimum(begin + PASSAGE, text_at[doc + 1])[keep], x[keep]


def _laid_out(ids: np.ndarray, first: np.ndarray, end: np.ndarray, absent: int) -> tuple[np.ndarray, np.ndarray]:
    """(vocabulary numbers of all passages' known words end to end, where each passage begins)."""
    known = np.flatnonzero(ids != absent)
    a, b = np.searchsorted(known, first), np.searchsorted(known, end)
    size = b - a
    at = np.concatenate([[0], np.cumsum(size)])
    return ids[known[np.repeat(a - at[:-1], size) + np.arange(at[-1])]], at


def _in_passages(flat: np.ndarray, at: np.ndarray, size: int) -> np.ndarray:
    """In how many passages each vocabulary word occurs."""
    of = np.repeat(np.arange(len(at) - 1), np.diff(at))
    if (len(at) - 1) * size <= 1 << 25:
        met = np.zeros((len(at) - 1, size), bool)
        met[of, flat] = True
        return met.sum(0)
    return np.bincount(np.unique(of * size + flat) % size, minlength=size)


def document_frequencies(chunks: DataFrame, size: int) -> tuple[np.ndarray, int]:
    """In how many passages of the corpus each vocabulary word occurs, and how many passages there are."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen, many = np.zeros(size, np.int64), 0
        for _, text_at, ids in _read(batches):
            first, end = windows(text_at)
            seen += _in_passages(*_laid_out(ids, first, end, size), size)
            many += len(first)
        full = np.flatnonzero(seen)
        yield pa.RecordBatch.from_arrays([pa.array(np.r_[full, -1].astype(np.int32)), pa.array(np.r_[seen[full], many])], names=["word", "n"])

    found = chunks.mapInArrow(run, "word int, n long").groupBy("word").agg(F.sum("n").alias("n")).toArrow()
    word, n = found.column("word").to_numpy(), found.column("n").to_numpy()
    seen = np.zeros(size, np.int64)
    seen[word[word >= 0]] = n[word >= 0]
    return seen, int(n[word < 0].sum())


def latent_basis(chunks: DataFrame, weights: np.ndarray, rank: int = RANK) -> np.ndarray:
    """Randomised SVD: an orthonormal basis of the range of A'A times a random matrix, A being all passages' tf-idf rows.

    Each task sends one row for each vocabulary word that it met; the sums have the vocabulary's size times `rank`.
    """
    size = len(weights)
    rank = min(rank, size)
    start = np.random.default_rng(SEED).normal(size=(size, rank)).astype(np.float32)
    shared = chunks.sparkSession.sparkContext.broadcast((weights[:, None] * start).astype(np.float32))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros((size, rank), np.float32)
        for _, text_at, ids in _read(batches):
            first, end = windows(text_at)
            flat, at = _laid_out(ids, first, end, size)
            if not len(flat):
                continue
            sketch = sums_by(shared.value[flat], at)  # A times the random matrix
            of = np.repeat(np.arange(len(first), dtype=np.int32), np.diff(at))
            order = np.argsort(flat, kind="stable")
            word, begin = np.unique(flat[order], return_index=True)
            total[word] += np.add.reduceat(sketch[of[order]], begin, axis=0)  # and back
        full = np.flatnonzero(np.abs(total).sum(1))
        if len(full):
            yield pa.RecordBatch.from_arrays([pa.array(full.astype(np.int32)), pa.array([x.tobytes() for x in total[full].astype(np.float32)], pa.binary())], names=["word", "row"])

    def add(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(rank)
        for batch in batches:
            for x in batch.column(1).to_pylist():
                total += np.frombuffer(x, np.float32)
        yield pa.RecordBatch.from_arrays([pa.array([key[0].as_py()], pa.int32()), pa.array([total.tobytes()], pa.binary())], names=["word", "row"])

    found = chunks.mapInArrow(run, "word int, row binary").groupBy("word").applyInArrow(add, "word int, row binary").toArrow()
    back = np.zeros((size, rank))
    for word, row in zip(found.column("word").to_pylist(), found.column("row").to_pylist(), strict=True):
        back[word] = np.frombuffer(row, np.float64)
    return np.linalg.qr(weights[:, None] * back)[0]


def common_subsequence(item: list[int], text: list[int]) -> tuple[int, int]:
    """(length, bits): bit i of `bits` is clear where item word i ends a longest common subsequence step (bit-parallel)."""
    place: dict[int, int] = {}
    for i, x in enumerate(item):
        place[x] = place.get(x, 0) | 1 << i
    all_ = (1 << len(item)) - 1
    row = all_
    for x in text:
        m = place.get(x)
        if m:
            u = row & m
            row = (row + u | row - u) & all_
    return len(item) - row.bit_count(), row


LEAKS = "doc_id long, item_id long, cosine double, lcs_words int, item_words int, lcs_share double, answer_share double"


def leaks(docs: DataFrame, items: DataFrame) -> DataFrame:
    """doc_id, item_id, cosine, lcs_words, item_words, lcs_share, answer_share: a row for each document and item it leaks."""
    spark = docs.sparkSession
    found = items.select(F.col("item_id").cast("long").alias("item_id"), F.col("text").cast("string").alias("text")).dropDuplicates(["item_id", "text"])
    table_ = found.toArrow().sort_by("item_id").combine_chunks()
    asked = Benchmark(table_.column("item_id").to_pylist(), table_.column("text"))
    if not asked.items:
        return spark.createDataFrame([], LEAKS)
    size = len(asked.vocabulary)
    chunks = settle(spelt(texts(docs), spark.sparkContext.broadcast(asked)))
    seen, many = document_frequencies(chunks, size)
    idf = (np.log((many + 1) / (seen + 1)) + 0.05) ** SHARPNESS
    basis = latent_basis(chunks, idf)
    # a word's place in the latent space, and a row of zeros for absent words
    places = np.concatenate([idf[:, None] * basis, np.zeros((1, basis.shape[1]))]).astype(np.float32)
    own = [np.unique(x) for x in asked.items]
    # item and word of all items' words, ascending: whether an item has a word is a search in here
    has = np.concatenate([k * (size + 1) + x for k, x in enumerate(own)])
    shared = spark.sparkContext.broadcast((places, asked.vectors(places).astype(np.float32), [x.tolist() for x in asked.items], has, np.array([len(x) for x in own]), asked.ids, asked.answers))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        places, item_vectors, item_words, has, distinct, item_ids, answers = shared.value
        for docs_, text_at, ids in _read(batches):
            doc, first, end, x = _passages(text_at, ids, places)
            x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
            best: dict[tuple[int, int], tuple] = {}
            for block in range(0, len(item_words), MAX_ITEMS):
                near = x @ item_vectors[block : block + MAX_ITEMS].T
                at_p, at_k = np.nonzero(near >= MIN_COSINE)
                cosine, at_k = near[at_p, at_k], at_k + block
                enough = _shared_words(ids, first, end, at_p, at_k, has, size) >= MIN_SHARED * np.minimum(distinct[at_k], PASSAGE - STRIDE)
                for p, k, c in zip(at_p[enough].tolist(), at_k[enough].tolist(), cosine[enough].tolist(), strict=True):
                    hit = _check(ids, int(text_at[doc[p]]), int(text_at[doc[p] + 1]), int(first[p]), int(end[p]), item_words[k], answers[k])
                    if hit is not None and ((int(doc[p]), k) not in best or best[int(doc[p]), k][1] < hit[0]):
                        best[int(doc[p]), k] = (c, *hit)
            if best:
                texts_, values = [d for d, _ in best], [(item_ids[k], *v) for (_, k), v in best.items()]
                kinds = (pa.int64(), pa.float64(), pa.int32(), pa.int32(), pa.float64(), pa.float64())
                columns = [pa.array([v[i] for v in values], t) for i, t in enumerate(kinds)]
                yield pa.RecordBatch.from_arrays([docs_.take(pa.array(texts_, pa.int64())), *columns], names=["doc_id", "item_id", "cosine", "lcs_words", "item_words", "lcs_share", "answer_share"])

    return chunks.mapInArrow(run, LEAKS)


def _shared_words(ids: np.ndarray, first: np.ndarray, end: np.ndarray, at_p: np.ndarray, at_k: np.ndarray, has: np.ndarray, size: int) -> np.ndarray:
    """How many distinct words of the item each passage has."""
    if not len(at_p):
        return np.zeros(0, np.int64)
    w = first[at_p][:, None] + np.arange(PASSAGE)
    words = np.where(w < end[at_p][:, None], ids[np.minimum(w, len(ids) - 1)], size)
    words.sort(axis=1)
    new = np.ones(words.shape, bool)
    new[:, 1:] = words[:, 1:] != words[:, :-1]
    new &= words < size
    pair, _ = np.nonzero(new)
    known = index_in(has, at_k[pair] * (size + 1) + words[new]) < len(has)
    return np.bincount(pair[known], minlength=len(at_p))


def _check(ids: np.ndarray, start: int, stop: int, first: int, end: int, item: list[int], answer_at: int) -> tuple[int, int, float, float] | None:
    """(common words, item words, their share, the answer's share) if the text around a passage holds the item."""
    text = ids[max(start, first - len(item)) : min(stop, end + len(item))].tolist()
    hit = _best_span(item, text)
    if hit is None:
        return None
    length, bits = hit
    share, answer = length / len(item), len(item) - answer_at
    answered = (answer - (bits >> answer_at).bit_count()) / answer
    enough = share >= MIN_LCS or share >= MIN_LCS_WITH_ANSWER and answered >= MIN_ANSWER
    if len(item) < MIN_WORDS:
        enough = share == 1
    return (length, len(item), share, answered) if enough else None


def _best_span(item: list[int], text: list[int]) -> tuple[int, int] | None:
    """The longest common subsequence inside a stretch of at most 1.5 times the item's length; scattered words do not add up."""
    reach = len(item) + len(item) // 2 + 2
    if len(text) <= reach:
        return common_subsequence(item, text)
    best = None
    step = max(1, len(item) // 4)
    for a in range(0, len(text) - reach + step, step):
        found = common_subsequence(item, text[a : a + reach])
        if best is None or found[0] > best[0]:
            best = found
    return best


def op3_benchmark_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
