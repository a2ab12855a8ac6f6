"""Language-model scoring: a hashed maximum-entropy model with a class-factored softmax.

P(word | history) = P(class | history) * P(word | class, word before).

The class factor is a maximum-entropy softmax over hashed n-gram and skip features of the three words before: the last
word's class, the groups of the second and third last (skips), and the last class with either group.  A class is one very
frequent word, a kind of word form, or the end of the text.  What it learns from is the exact table of (context, class)
counts of the whole corpus, a table of fixed size, on which rounds of distributed gradient updates run: every task sends the
gradient of the features its contexts have, the weights go out again.

The word factor (word_factor.py) has one hashed feature for each pair of neighbouring words in the training corpus, so it
grows with the corpus; its gradient updates run where the features of a context and class lie.  Its base are add-one counts
of the words in their class, one share being kept for unseen words.  Both factors are normalised, so scores are log
probabilities.

Scoring works in numpy batches of sparse index and value arrays.  Counts of the most frequent words and weights of the most
frequent features (HEAD of each) are broadcast; all other tokens meet their counts and weights in a shuffle, so neither
table is bounded.  A text is read once for its scores: what is known of it goes to the task that adds what it asked for.

Words are told apart by 64-bit fingerprints.  Edge cases: null or blank text is the end token alone; repeated rows are
scored each and, when they train, counted each; a null id belongs to the training folds; with no training text every
known-word count is 0; an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.llm import word_factor
from topgrove.llm.common import buckets_for, discard, fold_of, release, settle, small_batches, table, texts
from topgrove.llm.packed import pack, restored, schema, squeezed, unpack
from topgrove.llm.textkit import Places, Words, mix, order_of, sums_by, sums_of_equal, word_chunks

FOLDS, HELD_OUT = 7, 2
HEAD = 65_536
OWN, FORMS = 48, 48
END, START = OWN + FORMS, OWN + FORMS + 1
CLASSES, CODES = END + 1, START + 1
GROUPS = 12
FEATURES, ROUNDS, RATE, SHARDS = 4096, 24, 0.15, 8
PORTION = 500_000
#: Texts ask for their weights in so many turns, so that the asks of one turn alone are on disk at a time.
TURNS = 4
_SIGNS = np.zeros(256, bool)
_SIGNS[[ord(c) for c in "#*$%&|<>!"]] = True


def forms(words: Words, some: np.ndarray | slice = slice(None)) -> np.ndarray:
    """The kind of each word's form (or of some words'): by its first two bytes, or, if it ends in a sign, by its first byte."""
    d, s, e = words.data, words.starts[some], words.ends[some]
    two = d[s].astype(np.uint64) * np.uint64(256) + np.where(e - s > 1, d[np.minimum(s + 1, len(d) - 1)], 0).astype(np.uint64)
    plain = (mix(two) % np.uint64(FORMS - 8)).astype(np.uint8)
    return np.where(_SIGNS[d[e - 1]], FORMS - 8 + (d[s] % 8), plain).astype(np.uint8)


COUNTS = {"key": np.uint64, "form": np.uint8, "n": np.int64}


def _summed(t: dict[str, np.ndarray]) -> dict[str, np.ndarray]:
    first, n = sums_of_equal(t["key"], t["n"])
    return {"key": t["key"][first], "form": t["form"][first], "n": n}


def word_counts(train: DataFrame, buckets: int) -> DataFrame:
    """Counts of all words of the training texts: one packed row a bucket of words."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, held = [], 0
        for batch in batches:
            for words in word_chunks(batch.column(1), lower=True):
                if not len(words.starts):
                    continue
                first, n = sums_of_equal(words.hashes)
                parts.append({"key": words.hashes[first], "form": forms(words, first), "n": n})
                held += len(parts[-1]["key"])
                if held > PORTION:
                    yield portion(parts)
                    parts, held = [], 0
        if parts:
            yield portion(parts)

    def portion(parts: list) -> pa.RecordBatch:
        t = _summed({c: np.concatenate([p[c] for p in parts]) for c in COUNTS})
        return pack(word_factor.bucket_of(t["key"], buckets), t)

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept = list(batches)
        t = _summed(unpack(kept, COUNTS))
        if len(t["key"]):
            yield pack(word_factor.bucket_of(t["key"], buckets), t)

    return train.mapInArrow(count, schema(COUNTS)).repartition(buckets, "bucket").mapInArrow(total, schema(COUNTS))


class Vocabulary:
    """The frequent words, their classes and counts, and the totals of every class."""

    def __init__(self, head: np.ndarray, head_n: np.ndarray, own: np.ndarray, class_n: np.ndarray, class_v: np.ndarray):
        self.head, self.head_n, own_order = head, head_n, np.argsort(own, kind="stable")
        self.places, self.own, self.own_order = Places(head), Places(own[own_order]), np.append(own_order, 0)
        self.head_logs = np.log10(np.append(head_n, 0) + 1.0)
        self.class_n, self.class_v = class_n, class_v
        self.tokens, self.types = int(class_n.sum()), int(class_v.sum())

    def classes(self, words: Words) -> np.ndarray:
        at = self.own.of(words.hashes)
        return np.where(at < self.own.n, self.own_order[at], OWN + forms(words).astype(np.int64))


def vocabulary(counts: DataFrame, n_texts: int, buckets: int) -> Vocabulary:
    each = 4 * HEAD // buckets + 64

    def top(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for row in range(batch.num_rows):
                t = unpack([batch.slice(row, 1)], COUNTS)
                i = np.argsort(-t["n"], kind="stable")[:each]
                yield pa.RecordBatch.from_arrays([pa.array(t["key"][i].view(np.int64)), pa.array(t["form"][i].astype(np.int32)), pa.array(t["n"][i])], names=["key", "form", "n"])

    def by_form(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            t = unpack([batch], COUNTS)
            n, v = np.bincount(t["form"], t["n"], FORMS).astype(np.int64), np.bincount(t["form"], minlength=FORMS)
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(FORMS, dtype=np.int32)), pa.array(n), pa.array(v)], names=["form", "n", "v"])

    head = counts.mapInArrow(top, "key long, form int, n long").orderBy(F.desc("n"), "key").limit(HEAD).toArrow()
    key, form, n = (head.column(c).to_numpy() for c in ("key", "form", "n"))
    key = key.view(np.uint64)
    sums = counts.mapInArrow(by_form, "form int, n long, v long").groupBy("form").agg(F.sum("n").alias("n"), F.sum("v").alias("v")).toArrow()
    class_n, class_v = np.zeros(CLASSES, np.int64), np.zeros(CLASSES, np.int64)
    at = OWN + sums.column("form").to_numpy()
    class_n[at], class_v[at] = sums.column("n").to_numpy(), sums.column("v").to_numpy()
    for i in range(min(OWN, len(key))):
        class_n[i], class_v[i] = n[i], 1
        class_n[OWN + form[i]] -= n[i]
        class_v[OWN + form[i]] -= 1
    class_n[END], class_v[END] = n_texts, int(n_texts > 0)
    order = np.argsort(key)
    return Vocabulary(key[order], n[order], key[:OWN], class_n, class_v)


def histories(classes: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """For each token of the texts, ends included: its class, the class before, and the two before that (START before a text)."""
    n_docs, n = len(at) - 1, len(classes)
    place = np.arange(n) + np.repeat(np.arange(n_docs), np.diff(at))
    tokens = np.full(n + n_docs, END)
    tokens[place] = classes
    head = at[:-1] + np.arange(n_docs)
    before = [tokens]
    for d in (1, 2, 3):
        prior = np.full(len(tokens), START)
        prior[d:] = tokens[:-d]
        for k in range(d):
            inside = head[head + k < np.append(head[1:], len(tokens))] + k
            prior[inside] = START
        before.append(prior)
    return tokens, before[1], np.stack(before[2:], 1)


def class_pairs(train: DataFrame, vocab) -> np.ndarray:
    """How often each class follows each code, over all training texts."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(CODES * CLASSES, np.int64)
        for batch in batches:
            for words in word_chunks(batch.column(1), lower=True):
                token, one, _ = histories(_classes(vocab.value, words), words.at)
                cells += np.bincount(one * CLASSES + token, minlength=len(cells))
        full = np.flatnonzero(cells)
        yield pa.RecordBatch.from_arrays([pa.array(full.astype(np.int32)), pa.array(cells[full])], names=["cell", "n"])

    found = train.mapInArrow(run, "cell int, n long").groupBy("cell").agg(F.sum("n").alias("n")).toArrow()
    cells = np.zeros(CODES * CLASSES, np.int64)
    cells[found.column("cell").to_numpy()] = found.column("n").to_numpy()
    return cells.reshape(CODES, CLASSES)


def _classes(vocab: Vocabulary, words: Words) -> np.ndarray:
    return vocab.classes(words) if len(words.starts) else np.zeros(0, np.int64)


def code_groups(pairs: np.ndarray) -> np.ndarray:
    """Codes with like successors in one group (k-means on square-rooted profiles); START has a group of its own."""
    x = np.sqrt((pairs[:END] + 0.1) / (pairs[:END] + 0.1).sum(1, keepdims=True))
    weight = pairs[:END].sum(1) + 1.0
    centres = [x[int(np.argmax(weight))]]
    while len(centres) < GROUPS:  # farthest first, by weight
        gap = np.min([((x - c) ** 2).sum(1) for c in centres], axis=0)
        centres.append(x[int(np.argmax(gap * np.sqrt(weight)))])
    c = np.array(centres)
    for _ in range(25):
        label = np.argmin(((x[:, None] - c[None]) ** 2).sum(2), axis=1)
        for g in range(GROUPS):
            if (label == g).any():
                c[g] = np.average(x[label == g], axis=0, weights=weight[label == g])
    return np.concatenate([label, [0, GROUPS]])


def contexts(one: np.ndarray, two: np.ndarray, groups: np.ndarray) -> np.ndarray:
    k = GROUPS + 1
    return (one * k + groups[two[:, 0]]) * k + groups[two[:, 1]]


CELLS = {"context": np.int32, "token": np.uint8, "n": np.int64}


def context_counts(train: DataFrame, vocab, groups: np.ndarray) -> DataFrame:
    """(context, counts of every class after it) over all training texts."""
    k = GROUPS + 1
    size = CODES * k * k

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        cells = np.zeros(size * CLASSES, np.int64)
        for batch in batches:
            for words in word_chunks(batch.column(1), lower=True):
                token, one, two = histories(_classes(vocab.value, words), words.at)
                found, n = np.unique(contexts(one, two, groups) * CLASSES + token, return_counts=True)
                cells[found] += n
        full = np.flatnonzero(cells)
        yield pack(full // CLASSES % SHARDS, {"context": (full // CLASSES).astype(np.int32), "token": (full % CLASSES).astype(np.uint8), "n": cells[full]})

    def total(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        shard: dict[int, np.ndarray] = {}
        for batch in batches:
            for row in range(batch.num_rows):
                t = unpack([batch.slice(row, 1)], CELLS)
                b = batch.column(0)[row].as_py()
                cells = shard.setdefault(b, np.zeros((size // SHARDS + 1) * CLASSES, np.int64))
                np.add.at(cells, (t["context"].astype(np.int64) // SHARDS) * CLASSES + t["token"], t["n"])
        for b, cells in shard.items():
            rows = cells.reshape(-1, CLASSES)
            full = np.flatnonzero(rows.sum(1))
            yield pa.RecordBatch.from_arrays([pa.array([b], pa.int32()), pa.array([(full * SHARDS + b).astype(np.int32).tobytes()], pa.binary()), pa.array([rows[full].tobytes()], pa.binary())], names=["shard", "context", "n"])

    return train.mapInArrow(count, schema(CELLS)).repartition(SHARDS, "bucket").mapInArrow(total, "shard int, context binary, n binary")


def feature_rows(context: np.ndarray) -> np.ndarray:
    """Hashed feature numbers of contexts: bias, last class, either skip group, last class with either group."""
    k = np.uint64(GROUPS + 1)
    c = context.astype(np.uint64)
    one, two, three = c // (k * k), c // k % k, c % k
    kinds = [np.zeros_like(c), one, two, three, one * k + two, one * k + three, two * k + three]
    rows = [(mix(x + np.uint64(i << 32)) % np.uint64(FEATURES)).astype(np.int64) for i, x in enumerate(kinds)]
    return np.stack(rows, 1)


def log_classes(weights: np.ndarray, context: np.ndarray) -> np.ndarray:
    """Log probabilities of all classes after each context."""
    z = weights[feature_rows(context)].sum(1)
    z -= z.max(1, keepdims=True)
    return z - np.log(np.exp(z).sum(1, keepdims=True))


def train_classes(stats: DataFrame, pairs: np.ndarray) -> np.ndarray:
    """Weights by rounds of distributed gradients with adaptive steps, from a start at the bigram profile."""
    spark = stats.sparkSession
    prior = np.log((pairs.sum(0) + 0.5) / (pairs.sum() + 0.5 * CLASSES))
    w = np.zeros((FEATURES, CLASSES))
    k = GROUPS + 1
    rows = feature_rows(np.arange(CODES) * k * k)
    w[rows[0, 0]] += prior
    rate = np.log((pairs + 20 * np.exp(prior)) / (pairs.sum(1, keepdims=True) + 20)) - prior
    np.add.at(w, rows[:, 1], rate)
    m, v = np.zeros_like(w), np.zeros_like(w)
    total = max(1.0, float(pairs.sum()))
    for step in range(1, ROUNDS + 1):
        shared = spark.sparkContext.broadcast(w.astype(np.float32))

        def gradient(batches: Iterator[pa.RecordBatch], shared=shared) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for row in range(batch.num_rows):
                    context = np.frombuffer(batch.column(1)[row].as_py(), np.int32)
                    n = np.frombuffer(batch.column(2)[row].as_py(), np.int64).reshape(-1, CLASSES)
                    g = np.zeros((FEATURES, CLASSES), np.float32)
                    for a in range(0, len(context), 2048):
                        c, seen = context[a : a + 2048], n[a : a + 2048]
                        miss = np.exp(log_classes(shared.value, c)) * seen.sum(1, keepdims=True) - seen
                        for f in feature_rows(c).T:
                            order = np.argsort(f, kind="stable")
                            starts = np.flatnonzero(np.r_[True, f[order][1:] != f[order][:-1]])
                            g[f[order][starts]] += np.add.reduceat(miss[order], starts, axis=0)
                    touched = np.unique(feature_rows(context)).astype(np.int32)
                    yield pa.RecordBatch.from_arrays([pa.array([touched.tobytes()], pa.binary()), pa.array([g[touched].tobytes()], pa.binary())], names=["feature", "g"])

        parts = stats.mapInArrow(gradient, "feature binary, g binary").toArrow()  # SHARDS rows of bounded size
        shared.destroy()
        g = np.zeros_like(w)
        for feature, x in zip(*(parts.column(c).to_pylist() for c in ("feature", "g")), strict=True):
            g[np.frombuffer(feature, np.int32)] += np.frombuffer(x, np.float32).reshape(-1, CLASSES)
        g /= total
        m = 0.8 * m + 0.2 * g
        v = 0.95 * v + 0.05 * g**2
        w -= RATE * step**-0.5 * (m / (1 - 0.8**step)) / (np.sqrt(v / (1 - 0.95**step)) + 1e-7)
    return w.astype(np.float32)


#: Kinds of rows that meet in a task, and what their packed columns hold.
WORD_ASKS, FEATURE_ASKS, WORD_COUNTS, WEIGHTS, ROWS = 0, 1, 2, 3, 4
MET = {WORD_ASKS: (np.uint64,), FEATURE_ASKS: (np.uint64, np.uint32), WORD_COUNTS: (np.uint64, np.int64), WEIGHTS: (np.uint64, np.uint32, np.float16)}
#: The rows that ask are the last two columns: their distinct names, and for each ask the place of its row among them.
MEETING = "bucket int, kind int, a binary, b binary, c binary, names binary, places binary"
PARTS = {"row": np.uint64, "logs": np.float64, "known": np.int64, "weights": np.float32}
#: What is known of a row before anything is asked.  It is bytes in column a, and goes to where the answers for its row are added.
BEFORE = {"row": np.uint64, "doc_id": np.int64, "flags": np.uint8, "n_tokens": np.int64, "known": np.int64, "logs": np.float64, "class_logs": np.float64}
_BEFORE = np.dtype(list(BEFORE.items()))


def _row_names(ids: np.ndarray, words: Words) -> np.ndarray:
    """A fingerprint of each row: its id and its words."""
    place = np.arange(len(words.hashes)) - np.repeat(words.at[:-1], words.counts())
    return mix(sums_by(mix(words.hashes + place.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)), words.at) ^ mix(ids.view(np.uint64)))


def _ids(column: pa.Array) -> np.ndarray:
    return column.fill_null(np.iinfo(np.int64).min).to_numpy()


def score_texts(docs: DataFrame, prior: float = word_factor.PRIOR) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row."""
    spark = docs.sparkSession
    buckets = buckets_for(docs)
    rows = texts(docs).withColumn("held_out", fold_of(F.col("doc_id"), FOLDS) == HELD_OUT)
    train = rows.where(~F.col("held_out")).select("doc_id", "text")
    counts = settle(word_counts(train, buckets))
    release(spark)
    model = vocabulary(counts, train.count(), buckets)
    vocab = spark.sparkContext.broadcast(model)
    pairs = class_pairs(train, vocab)
    groups = code_groups(pairs)
    seen_contexts = settle(context_counts(train, vocab, groups))
    k = GROUPS + 1
    of_classes = (log_classes(train_classes(seen_contexts, pairs), np.arange(CODES * k * k)) / np.log(10)).astype(np.float32)
    class_logs = spark.sparkContext.broadcast(of_classes)
    discard(seen_contexts)
    release(spark)
    sizes = model.class_n + model.class_v + 1.0
    inside = np.log10(sizes)
    found = settle(word_factor.feature_counts(train, vocab, OWN, buckets))
    release(spark)
    every = word_factor.known_words(found).union(word_factor.with_word_counts(found, counts, buckets))
    with small_batches(spark, 64):  # packed rows are large
        features = settle(word_factor.train_weights(every, sizes, buckets, prior))
    discard(found)
    del found, every
    release(spark)
    head = spark.sparkContext.broadcast(word_factor.HeadFeatures(features, buckets))
    release(spark)

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """What is known of each row here, and what its rare words ask for."""
        parts, held = {WORD_ASKS: [], FEATURE_ASKS: [], ROWS: []}, 0
        for batch in batches:
            ids, no_id = _ids(batch.column(0)), batch.column(0).is_null().to_numpy(zero_copy_only=False)
            flags = batch.column(2).to_numpy(zero_copy_only=False).astype(np.uint8) | no_id.astype(np.uint8) << 1
            for words in word_chunks(batch.column(1), lower=True):
                at = slice(words.first, words.first + words.n_docs)
                t = np.zeros(words.n_docs, _BEFORE)
                t["row"], t["doc_id"], t["flags"], t["n_tokens"] = _row_names(ids[at], words), ids[at], flags[at], words.counts() + 1
                where = vocab.value.places.of(words.hashes)
                rare = where == vocab.value.places.n
                t["known"] = sums_by((~rare).astype(np.int64), words.at)
                t["logs"] = sums_by(vocab.value.head_logs[where], words.at)
                classes = _classes(vocab.value, words)
                token, one, two = histories(classes, words.at)
                per = class_logs.value[contexts(one, two, groups), token] - inside[token]
                t["class_logs"] = sums_by(per, words.at + np.arange(words.n_docs + 1))
                before = sum(len(x) for x in parts[ROWS])
                if len(classes):
                    asks, here = word_factor.ask(words, classes, OWN, head.value)
                    t["class_logs"] += here / np.log(10)
                    parts[WORD_ASKS].append((words.hashes[rare], before + words.doc_of()[rare]))
                    parts[FEATURE_ASKS].append((*asks[:-1], before + asks[-1]))
                    held += sum(len(parts[kind][-1][0]) for kind in (WORD_ASKS, FEATURE_ASKS))
                parts[ROWS].append(t)
                if held + before > 2 * PORTION:
                    yield from portions(parts)
                    parts, held = {WORD_ASKS: [], FEATURE_ASKS: [], ROWS: []}, 0
        yield from portions(parts)

    def portions(parts: dict[int, list]) -> Iterator[pa.RecordBatch]:
        if not parts[ROWS]:
            return
        t = np.concatenate(parts[ROWS])
        t, of = t[(order := order_of(t["row"]))], np.empty(len(t), np.int64)
        of[order] = np.arange(len(t))  # rows are numbered in the order of their names
        bucket = word_factor.bucket_of(t["row"], buckets)
        yield met([(int(b), ROWS, t[a:z].tobytes(), None, None, None, None) for b, a, z in stretches(bucket)])
        for kind in (WORD_ASKS, FEATURE_ASKS):
            columns = [np.concatenate(x) for x in zip(*parts[kind], strict=True)]
            if not columns or not len(columns[0]):
                continue
            order = order_of(columns[0])
            columns = [x[order] for x in columns]
            row, number, out = of[columns[-1]], np.zeros(len(t), np.uint32), []
            for b, a, z in stretches(word_factor.bucket_of(columns[0], buckets)):
                asking = distinct(row[a:z], len(t))
                number[asking] = np.arange(len(asking))
                packed = [squeezed(x[a:z]) for x in columns[:-1]] + [None] * (4 - len(columns))
                out.append((int(b), kind, *packed, squeezed(t["row"][asking]), squeezed(number[row[a:z]])))
            yield met(out)

    def distinct(numbers: np.ndarray, below: int) -> np.ndarray:
        if below > 16 * len(numbers):
            return np.unique(numbers)
        there = np.zeros(below, bool)
        there[numbers] = True
        return np.flatnonzero(there)

    def stretches(bucket: np.ndarray) -> Iterator[tuple[int, int, int]]:
        cuts = np.flatnonzero(np.r_[True, bucket[1:] != bucket[:-1]])
        return zip(bucket[cuts].tolist(), cuts.tolist(), [*cuts[1:].tolist(), len(bucket)], strict=True)

    def met(rows_: list[tuple]) -> pa.RecordBatch:
        kinds = (pa.int32(), pa.int32(), *[pa.binary()] * 5)
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows_, strict=True), kinds, strict=True)], names=["bucket", "kind", "a", "b", "c", "names", "places"])

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        raw: dict[int, dict[int, list]] = {}  # by bucket, as a bucket's counts and weights are sorted
        for batch in batches:
            before = batch.filter(pc.equal(batch.column(1), ROWS))
            if before.num_rows:
                yield pa.RecordBatch.from_arrays([before.column(0), *[pa.nulls(before.num_rows, pa.binary())] * len(PARTS), before.column(2)], names=["bucket", *PARTS, "before"])
            for i, (bucket, kind) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                if kind != ROWS:
                    columns = (0, 1, 2)[: len(MET[kind])] + ((3, 4) if kind in (WORD_ASKS, FEATURE_ASKS) else ())
                    raw.setdefault(bucket, {k: [] for k in MET})[kind].append([batch.column(2 + c)[i].as_py() for c in columns])
        names, sums = [np.zeros(0, np.uint64)], {"logs": [np.zeros(0)], "known": [np.zeros(0, np.int64)], "weights": [np.zeros(0)]}
        while raw:
            _, some = raw.popitem()
            if some[WORD_ASKS] or some[FEATURE_ASKS]:
                answers(some, names, sums)
        whole, of = np.unique(np.concatenate(names), return_inverse=True)
        if len(whole):
            t = {c: np.bincount(of, np.concatenate(x), len(whole)).astype(PARTS[c]) for c, x in sums.items()}
            packed = pack(word_factor.bucket_of(whole, buckets), {"row": whole} | t)
            yield pa.RecordBatch.from_arrays([*packed.columns, pa.nulls(packed.num_rows, pa.binary())], names=["bucket", *PARTS, "before"])

    def answers(some: dict[int, list], names: list, sums: dict[str, list]) -> None:
        """Adds to `names` the rows that ask in one bucket and to `sums` what they get."""
        t = {k: [np.concatenate([np.zeros(0, x), *(np.frombuffer(restored(p[c]), x) for p in some[k])]) for c, x in enumerate(kinds)] for k, kinds in MET.items()}
        rows_, n = [], 0
        places = {WORD_ASKS: [np.zeros(0, np.int64)], FEATURE_ASKS: [np.zeros(0, np.int64)]}
        for kind, of in places.items():
            for p in some.pop(kind):
                rows_.append(np.frombuffer(restored(p[-2]), np.uint64))
                of.append(np.frombuffer(restored(p[-1]), np.uint32) + np.int64(n))
                n += len(rows_[-1])
        some.clear()
        of_word, of_feature = (np.concatenate(x) for x in places.values())
        order = order_of(t[WORD_COUNTS][0])
        c = np.append(t[WORD_COUNTS][1][order], 0)[Places(t[WORD_COUNTS][0][order]).of(t[WORD_ASKS][0])]
        names += rows_
        sums["logs"].append(np.bincount(of_word, np.log10(c + 1.0), n))
        sums["known"].append(np.bincount(of_word[c > 0], minlength=n))
        sums["weights"].append(np.bincount(of_feature, word_factor.answer(*t[WEIGHTS], *t[FEATURE_ASKS]) / np.log(10), n))

    def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """One row for each text: what was known of it, and its part of the answers, as equal rows have asked together."""
        kept = list(batches)
        given = [x for b in kept for x in b.column("before").drop_null().to_pylist()]
        if not given:
            return
        known_before = np.frombuffer(b"".join(given), _BEFORE)
        before = {c: np.ascontiguousarray(known_before[c]) for c in BEFORE}
        t = unpack([b.filter(b.column("row").is_valid()) for b in kept], PARTS)
        row, of, times = np.unique(before["row"], return_inverse=True, return_counts=True)
        at = Places(row).of(t["row"])
        logs, known, weights = (np.bincount(at, t[c], len(row))[of] for c in ("logs", "known", "weights"))
        times = times[of]
        columns = [
            pa.array(before["doc_id"], pa.int64(), mask=before["flags"] & 2 > 0), pa.array(before["flags"] & 1 > 0), pa.array(before["n_tokens"]),
            pa.array(before["known"] + known.astype(np.int64) // times), pa.array(before["logs"] + logs / times), pa.array(before["class_logs"] + weights / times),
        ]
        yield pa.RecordBatch.from_arrays(columns, names=["doc_id", "held_out", "n_tokens", "known", "logs", "inner"])

    none = F.lit(None).cast("binary")
    told = counts.select("bucket", F.lit(WORD_COUNTS).alias("kind"), F.col("key").alias("a"), F.col("n").alias("b"), none.alias("c"), none.alias("names"), none.alias("places"))
    weighed = features.select("bucket", F.lit(WEIGHTS).alias("kind"), F.col("context").alias("a"), F.col("feature").alias("b"), F.col("weight").alias("c"), none.alias("names"), none.alias("places"))
    turns = []
    for turn in range(TURNS):  # equal ids ask in the same turn
        some = rows.where(F.pmod(F.xxhash64(F.coalesce("doc_id", F.lit(-(2**63)))), F.lit(TURNS)) == turn)
        asked = some.mapInArrow(ask, MEETING).union(told).union(weighed)
        answered = asked.repartition(buckets, "bucket").mapInArrow(meet, f"{schema(PARTS)}, before binary").repartition(buckets, "bucket")
        with small_batches(spark, 64):
            turns.append(settle(answered.mapInArrow(add, "doc_id long, held_out boolean, n_tokens long, known long, logs double, inner double")))
        del some, asked, answered
        release(spark)
    end = float(np.log10(model.class_n[END] + 1.0))
    seen = F.col("logs") + F.lit(end)
    return reduce(DataFrame.union, turns).select(
        "doc_id", "held_out", "n_tokens", (F.col("known") + F.lit(int(model.class_n[END] > 0))).cast("long").alias("n_known"), F.lit(model.tokens).cast("long").alias("train_tokens"),
        (seen - F.col("n_tokens") * F.lit(float(np.log10(model.tokens + model.types + 1)))).alias("base_score"),
        (seen + F.col("inner")).alias("score"),
    )


def op4_language_model(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_texts(table(spark, sf_dir, "documents"))
