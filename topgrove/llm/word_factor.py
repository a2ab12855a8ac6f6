"""The word factor of the language model: P(word | class, word before) by hashed bigram features.

Inside a class, P(w | c, h) = b(w) exp(lambda[h, w]) / Z(h, c), where b(w) are the class's add-one counts and lambda is
the weight of the hashed feature (word before, word); features never seen in training weigh 0.  As the b(w) of a class
sum to 1, Z needs the seen features of a context alone: Z(h, c) = 1 + sum of b(w) (exp(lambda) - 1), so the softmax over
the whole class is exact without ever listing its words.

The features of one context and class are coupled by Z and by nothing else.  They are dealt to tasks by (context, class),
where gradient updates with a Gaussian prior run on the counts of the whole training corpus; a context with a third of
all tokens is spread over its classes.  The table of features grows with the corpus.  Weights of the most frequent
features (HEAD of them) are broadcast; all others meet the tokens that ask for them in a shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from topgrove.llm.packed import pack, restored, schema, unpack
from topgrove.llm.textkit import Places, Words, mix, order_of, sums_of_equal, word_chunks

#: Precision of the Gaussian prior of every weight, gradient steps, and the greatest change of a weight in one of them.
PRIOR, STEPS, LONGEST = 0.1, 15, 1.0
#: Features whose weights are broadcast, and tokens that a worker gathers before it packs them.
HEAD, PORTION = 65_536, 1_000_000

START_WORD = np.uint64(0x5354415254)
#: Features of words in the broadcast vocabulary, on their way to their context; those of other words, on their way to the word.
FOUND = {"context": np.uint64, "feature": np.uint32, "of_word": np.int64, "n": np.int32}
LATE = {"word": np.uint64, "before": np.uint64, "inside": np.uint8, "n": np.int32}
#: A context has one row with feature 0: its weight is what unseen features of the context have.
WEIGHTS = {"context": np.uint64, "feature": np.uint32, "weight": np.float16, "n": np.int32}


def words_before(words: Words) -> np.ndarray:
    """The fingerprint of the word before each word, START_WORD at the head of a text."""
    before = np.empty(len(words.hashes), np.uint64)
    before[1:] = words.hashes[:-1]
    heads = words.at[:-1]
    before[heads[heads < len(before)]] = START_WORD
    return before


def feature_names(before: np.ndarray, word: np.ndarray, inside: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(41-bit hash of the context in the first bits, its class in the last 7; 24-bit hash of the feature inside it).  No feature is 0.

    Contexts or features that collide share weights, as hashed features do; contexts of two classes never do.
    """
    context = mix(before * np.uint64(0x9E3779B97F4A7C15) + inside.astype(np.uint64) + np.uint64(1)) >> np.uint64(23) << np.uint64(23)
    feature = mix(before ^ mix(word + np.uint64(0x2545F4914F6CDD1D))) >> np.uint64(40)
    return context | inside.astype(np.uint64), np.maximum(feature, np.uint64(1)).astype(np.uint32)


def pair_names(context: np.ndarray, feature: np.ndarray) -> np.ndarray:
    return mix(context + feature.astype(np.uint64) * np.uint64(0x9FB21C651E98DF25))


def bucket_of(name: np.ndarray, buckets: int) -> np.ndarray:
    """By the first bits of a fingerprint, so that sorted names have sorted buckets."""
    return ((name >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)).view(np.int64)


def _by_context(t: dict[str, np.ndarray], buckets: int) -> pa.RecordBatch:
    """Packed by context; equal contexts stand together, which packs far smaller."""
    order = order_of(t["context"])
    return pack(bucket_of(t["context"][order], buckets), {c: t[c][order] for c in FOUND})


def feature_counts(train: DataFrame, vocab, own: int, buckets: int) -> DataFrame:
    """Counts of all features of the training texts, packed: kind 0 as FOUND, kind 1 as LATE."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts, held = [], 0
        for batch in batches:
            for words in word_chunks(batch.column(1), lower=True):
                if not len(words.hashes):
                    continue
                inside = vocab.value.classes(words)
                open_ = inside >= own  # a class of one word leaves nothing to be told
                parts.append({"word": words.hashes[open_], "before": words_before(words)[open_], "inside": inside[open_].astype(np.uint8)})
                held += len(parts[-1]["word"])
                if held > PORTION:
                    yield from portion(parts)
                    parts, held = [], 0
        if parts:
            yield from portion(parts)

    def portion(parts: list) -> Iterator[pa.RecordBatch]:
        t = {c: np.concatenate([p[c] for p in parts]) for c in LATE if c != "n"}
        first, n = sums_of_equal(mix(t["before"]) ^ t["word"])
        t = {c: x[first] for c, x in t.items()} | {"n": n.astype(np.int32)}
        where = vocab.value.places.of(t["word"])
        late = where == len(vocab.value.head)
        if not late.all():
            context, feature = feature_names(t["before"][~late], t["word"][~late], t["inside"][~late])
            packed = _by_context({"context": context, "feature": feature, "of_word": vocab.value.head_n[where[~late]], "n": t["n"][~late]}, buckets)
            yield tagged(0, packed)
        if late.any():
            t = {c: x[late] for c, x in t.items()}
            order = order_of(t["word"])
            some = {c: t[c][order] for c in LATE}
            yield tagged(1, pack(bucket_of(some["word"], buckets), some))

    def tagged(kind: int, packed: pa.RecordBatch) -> pa.RecordBatch:
        columns = [packed.column(c) for c in range(1, packed.num_columns)] + [pa.nulls(packed.num_rows, pa.binary())] * (5 - packed.num_columns)
        return pa.RecordBatch.from_arrays([packed.column(0), pa.array([kind] * packed.num_rows, pa.int32()), *columns], names=["bucket", "kind", *"abcd"])

    return train.mapInArrow(run, "bucket int, kind int, a binary, b binary, c binary, d binary")


def known_words(found: DataFrame) -> DataFrame:
    return found.where("kind = 0").select("bucket", *(F.col(x).alias(c) for x, c in zip("abcd", FOUND, strict=True)))


def with_word_counts(found: DataFrame, counts: DataFrame, buckets: int) -> DataFrame:
    """The features of other words with their words' counts, packed by context.  `counts`: packed key and n by word."""

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        told, asks = [], []
        for batch in batches:
            for row, kind in enumerate(batch.column(1).to_pylist()):
                into, kinds = (told, {"key": np.uint64, "n": np.int64}) if kind == 2 else (asks, LATE)
                into.append({c: np.frombuffer(restored(batch.column(2 + i)[row].as_py()), k) for i, (c, k) in enumerate(kinds.items())})
        if not asks:
            return
        t = {c: np.concatenate([x[c] for x in asks]) for c in LATE}
        key, n = (np.concatenate([np.zeros(0, k), *(x[c] for x in told)]) for c, k in (("key", np.uint64), ("n", np.int64)))
        first, n_asked = sums_of_equal(mix(t["before"]) ^ t["word"], t["n"])
        t = {c: x[first] for c, x in t.items()}
        order = order_of(key)
        of_word = np.append(n[order], 0)[Places(key[order]).of(t["word"])]
        context, feature = feature_names(t["before"], t["word"], t["inside"])
        yield _by_context({"context": context, "feature": feature, "of_word": of_word, "n": n_asked.astype(np.int32)}, buckets)

    none = F.lit(None).cast("binary")
    late = found.where("kind = 1").select("bucket", "kind", "a", "b", "c", "d")
    told = counts.select("bucket", F.lit(2).alias("kind"), F.col("key").alias("a"), F.col("n").alias("b"), none.alias("c"), none.alias("d"))
    return late.union(told).repartition(buckets, "bucket").mapInArrow(meet, schema(FOUND))


def fit(group: np.ndarray, n: np.ndarray, base: np.ndarray, prior: float = PRIOR, steps: int = STEPS) -> tuple[np.ndarray, np.ndarray]:
    """(weight of each feature, log Z of each group) after gradient steps; `group` ascends from 0 without gaps."""
    starts = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
    total = np.add.reduceat(n, starts).astype(np.float64)[group]
    rest = np.maximum(1.0 - np.add.reduceat(base, starts), 1e-12)
    weight = np.maximum(np.log(0.5 * n / (total * base)), 0.0)
    for _ in range(steps):
        mass = base * np.exp(weight)
        p = mass / (rest + np.add.reduceat(mass, starts))[group]
        expected = total * p
        weight += np.clip((n - expected - prior * weight) / (expected + prior), -LONGEST, LONGEST)
    return weight, np.log(rest + np.add.reduceat(base * np.exp(weight), starts))


def train_weights(found: DataFrame, class_sizes: np.ndarray, buckets: int, prior: float = PRIOR) -> DataFrame:
    """Packed weights by context and feature, each less its context's log Z.  class_sizes: tokens + words + 1 of each class."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        by_bucket: dict[int, list[pa.RecordBatch]] = {}
        for batch in batches:
            for row in range(batch.num_rows):
                by_bucket.setdefault(batch.column(0)[row].as_py(), []).append(batch.slice(row, 1))
        for bucket, rows in by_bucket.items():
            t = unpack(rows, FOUND)
            order = order_of(t["context"])
            t = {c: x[order] for c, x in t.items()}
            group = np.r_[0, np.cumsum(t["context"][1:] != t["context"][:-1])]
            first, n = sums_of_equal(group.astype(np.uint64) << np.uint64(24) | t["feature"], t["n"])
            t, group = {c: t[c][first] for c in ("context", "feature", "of_word")}, group[first]
            weight, log_z = fit(group, n.astype(np.float64), (t["of_word"] + 1.0) / class_sizes[(t["context"] & np.uint64(127)).astype(np.int64)], prior)
            fresh = np.flatnonzero(np.r_[True, group[1:] != group[:-1]])
            whole, own = fresh + np.arange(len(fresh)), np.arange(len(group)) + group + 1  # a context's row stands before those of its features
            columns = {c: np.zeros(len(whole) + len(own), k) for c, k in WEIGHTS.items()}
            for c, of_context, of_feature in (("context", t["context"][fresh], t["context"]), ("feature", 0, t["feature"]), ("weight", -log_z, weight - log_z[group]), ("n", 0, n)):
                columns[c][whole], columns[c][own] = of_context, of_feature
            yield pack(np.full(len(columns["n"]), bucket), columns)

    return found.repartition(buckets, "bucket").mapInArrow(run, schema(WEIGHTS))


class HeadFeatures:
    """The weights of the most frequent features."""

    def __init__(self, weights: DataFrame, buckets: int):
        each = 4 * HEAD // buckets + 64

        def top(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                for row in range(batch.num_rows):
                    t = unpack([batch.slice(row, 1)], WEIGHTS)
                    i = np.argpartition(-t["n"], each)[:each] if len(t["n"]) > each else np.arange(len(t["n"]))
                    i = i[t["feature"][i] > 0]
                    yield pa.RecordBatch.from_arrays([pa.array(pair_names(t["context"][i], t["feature"][i]).view(np.int64)), pa.array(t["weight"][i].astype(np.float32)), pa.array(t["n"][i])], names=["pair", "weight", "n"])

        head = weights.mapInArrow(top, "pair long, weight float, n int").orderBy(F.desc("n"), "pair").limit(HEAD).toArrow()
        pair = head.column("pair").to_numpy().view(np.uint64)
        order = np.argsort(pair)
        self.places, self.weight = Places(pair[order]), head.column("weight").to_numpy()[order].astype(np.float64)


def ask(words: Words, inside: np.ndarray, own: int, head: HeadFeatures) -> tuple[tuple[np.ndarray, ...], np.ndarray]:
    """((context, feature, place of the text) of the words whose weights are not at hand, the sum of those at hand for each text)."""
    open_ = inside >= own
    doc = words.doc_of()[open_]
    context, feature = feature_names(words_before(words)[open_], words.hashes[open_], inside[open_].astype(np.uint8))
    where = head.places.of(pair_names(context, feature))
    here = where < head.places.n
    sums = np.bincount(doc[here], head.weight[where[here]], words.n_docs)
    return (context[~here], feature[~here], doc[~here]), sums


def answer(context: np.ndarray, feature: np.ndarray, weight: np.ndarray, of_context: np.ndarray, of_feature: np.ndarray) -> np.ndarray:
    """The weight of each asked feature: its own if it was seen, else its context's, else 0."""
    if not len(context):
        return np.zeros(len(of_context))
    order = order_of(context)
    context, feature, weight = context[order], feature[order], weight[order]
    fresh = np.r_[True, context[1:] != context[:-1]]
    key = np.cumsum(fresh).astype(np.uint64) - np.uint64(1) << np.uint64(24) | feature
    order = order_of(key)
    key, weight = key[order], np.append(weight[order], np.float16(0)).astype(np.float64)
    contexts = Places(context[fresh])
    rank = contexts.of(of_context).astype(np.uint64) << np.uint64(24)
    places = [np.searchsorted(key, x) for x in (rank | of_feature, rank)]
    found = [np.append(key, np.uint64(2**64 - 1))[at] == x for at, x in zip(places, (rank | of_feature, rank), strict=True)]
    return np.where(found[0], weight[places[0]], np.where(found[1], weight[places[1]], 0.0))
