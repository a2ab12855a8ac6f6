"""Operators with one right answer, against brute force."""

import math
import random
import zlib
from collections import Counter, defaultdict

import numpy as np
from topgrove import _tokenizer_assets
import pytest

from tests.llm.helpers import corpus, documents, lower, words
from topgrove.llm import op2_substring_dedup as op2
from topgrove.llm import op4_language_model as op4
from topgrove.llm import op5_minhash_near_dedup as op5
from topgrove.llm import op6_token_counts as op6
from topgrove.llm import op8_best_fit_packing as op8
from topgrove.llm import op9_quality_rules as op9
from topgrove.llm.components import components


@pytest.fixture(scope="module")
def docs(spark):
    return documents(spark).cache()


def test_windows_removed(docs):
    rows = sorted({x for x in corpus()}, key=lambda x: x[0])
    seen, want = set(), {}
    for i, text in rows:
        w, keep = words(text), [True] * len(words(text))
        for k in range(len(w) - 19):
            gram = tuple(w[k : k + 20])
            if gram in seen:
                keep[k : k + 20] = [False] * 20
            seen.add(gram)
        want[i] = (" ".join(x for x, y in zip(w, keep, strict=True) if y), len(w), keep.count(False))
    found = op2.remove_repeats(docs).collect()
    assert len(found) == len(corpus())
    assert all((r["text"], r["n_words"], r["n_removed"]) == want[r["doc_id"]] for r in found)
    assert sum(v[2] for v in want.values()) > 200
    assert found[0]["rest"]["rest"] == "z"  # other columns come along under their names
    assert op2.remove_repeats(docs.limit(0)).count() == 0


def test_windows_by_shuffle_joins(docs, monkeypatch):
    from topgrove.llm import common

    monkeypatch.setattr(common.only, "__defaults__", ("doc_id", 0, "left_semi"))
    a = {(r["doc_id"], r["text"]) for r in op2.remove_repeats(docs).collect()}
    monkeypatch.undo()
    assert a == {(r["doc_id"], r["text"]) for r in op2.remove_repeats(docs).collect()}


def components_of(rows, width, percent):
    sets = {}
    for i, text in rows:
        w = words(lower(text))
        sets[i] = {tuple(w[k : k + width]) for k in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set()
    up = {i: i for i in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for x in ids:
        for y in ids:
            both = len(sets[x] & sets[y])
            if x < y and both and 100 * both >= percent * len(sets[x] | sets[y]):
                a, b = sorted((find(x), find(y)))
                up[b] = a
    return {i: (len(sets[i]), find(i)) for i in sets}


@pytest.mark.parametrize("width,percent,many,long", [(3, 85, 24, 48), (5, 80, 24, 48), (3, 85, 1, 48), (3, 85, 24, 1)])
def test_near_duplicates(docs, monkeypatch, width, percent, many, long):
    monkeypatch.setattr(op5, "MANY_CLASSES", many)  # 1: lists are set aside and sketches refilled
    monkeypatch.setattr(op5, "LONG", long)  # 1: lists are compared in blocks
    monkeypatch.setattr(op5, "BLOCK", 3)
    want = components_of(corpus(), width, percent)
    found = op5.near_duplicates(docs, width, percent).collect()
    assert len(found) == len(corpus())
    assert all((r["n_shingles"], r["component_id"]) == want[r["doc_id"]] and r["kept"] == (r["doc_id"] == r["component_id"]) for r in found)
    if long == 48 and width == 5:
        assert op5.near_duplicates(docs.limit(0), width, percent).count() == 0


def test_links_do_not_depend_on_short_fingerprints(spark):
    r = random.Random(3)
    rows = []
    for i in range(30):
        w = [f"w{r.randrange(10**6)}" for _ in range(300)]
        rows.append((2 * i, " ".join(w)))
        for place in r.sample(range(len(w)), i % 15 + 1):  # from clearly alike to clearly not
            w[place] = "other"
        rows.append((2 * i + 1, " ".join(w)))
    sets = {i: {tuple(t.split()[j : j + 3]) for j in range(298)} for i, t in rows}
    pairs = [(2 * i, 2 * i + 1) for i in range(30)] + [(2 * i, 2 * i + 2) for i in range(29)]
    want = {(a, b) for a, b in pairs if 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b])}
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for size in (2, 5):  # of two bytes, dozens are equal by chance
        found = op5.verified(spark.createDataFrame(pairs, "a long, b long"), docs, 3, 85, size).collect()
        assert sorted((x["a"], x["b"]) for x in found) == sorted(want)
    assert 0 < len(want) < 30


def test_near_duplicates_without_ids(spark):
    rows = documents(spark, [(None, "a b c d e f"), (1, "a b c d e f"), (2, "a b c d e f")])
    found = sorted(((r["doc_id"], r["component_id"]) for r in op5.near_duplicates(rows).collect()), key=str)
    assert found[:2] == [(1, 1), (2, 1)] and found[2][0] is None


def test_components(spark):
    chain = [(i, i + 1) for i in range(200)] + [(1000, 999), (999, 1001), (5, 5)]
    found = {r["node"]: r["root"] for r in components(spark.createDataFrame(chain, "a long, b long")).collect()}
    assert found == {i: 0 for i in range(201)} | {999: 999, 1000: 999, 1001: 999}


def test_language_model(docs):
    rows, counts = corpus(), Counter()
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i, _ in rows}
    texts = [[*words(lower(t)), None] for _, t in rows]
    for (i, _), t in zip(rows, texts, strict=True):
        if not held[i]:
            counts.update(t)
    n, v = sum(counts.values()), len(counts)
    want = defaultdict(list)
    for (i, _), t in zip(rows, texts, strict=True):
        want[i].append((held[i], len(t), sum(counts[x] > 0 for x in t), n, round(sum(math.log10((counts[x] + 1) / (n + v + 1)) for x in t), 6)))
    found = op4.score_texts(docs).collect()
    got = defaultdict(list)
    for r in found:
        got[r["doc_id"]].append((r["held_out"], r["n_tokens"], r["n_known"], r["train_tokens"], round(r["base_score"], 6)))
        assert r["score"] < 0
    assert got == want
    assert op4.score_texts(docs.limit(0)).count() == 0
    seen = [r for r in found if not r["held_out"] and r["n_tokens"] > 20]
    assert sum(r["score"] for r in seen) > sum(r["base_score"] for r in seen)


def test_class_probabilities_sum_to_one():
    weights = np.random.default_rng(1).normal(size=(op4.FEATURES, op4.CLASSES))
    p = np.exp(op4.log_classes(weights, np.arange(0, op4.CODES * (op4.GROUPS + 1) ** 2, 97)))
    assert np.allclose(p.sum(1), 1)


def test_token_counts(docs):
    vocabulary = set(op6.read_vocabulary(_tokenizer_assets.path(op6.VOCABULARY))) | {bytes([b]) for b in range(256)}
    longest = max(map(len, vocabulary))

    def greedy(word):
        n = i = 0
        while i < len(word):
            i = next(j for j in range(min(len(word), i + longest), i, -1) if word[i:j] in vocabulary)
            n += 1
        return n

    want = {i: (len(words(t)), sum(greedy(b" " + w.encode()) for w in words(t))) for i, t in corpus()}
    found = op6.token_counts(docs).collect()
    assert len(found) == len(corpus()) and all((r["n_words"], r["n_tokens"]) == want[r["doc_id"]] for r in found)
    small = op6.PieceCounter([b"ab", b"abc", b"bcd", b"de", b"abcdex"])
    assert [small.count(w) for w in (b"abcde", b"abcdex", b"bcdab", b"q", b"")] == [2, 1, 2, 1, 0]


def test_packing(docs):
    from tokenizers import Tokenizer

    tok = Tokenizer.from_file(_tokenizer_assets.path(op8.TOKENIZER))
    for capacity in (4096, 64):
        found = op8.best_fit_packing(docs, capacity=capacity).collect()
        want = []
        for i, text in corpus():
            ids = np.array([*tok.encode(text or "", add_special_tokens=False).ids, 1], "<u4")
            for p, s in enumerate(range(0, len(ids), capacity)):
                part = ids[s : s + capacity]
                want.append((i, p, s, len(part), zlib.crc32(part.tobytes())))
        assert sorted((r["doc_id"], r["piece"], r["start"], r["length"], r["ids_crc32"]) for r in found) == sorted(want)
        bins = defaultdict(list)
        for r in found:
            bins[r["sequence_id"]].append((r["offset"], r["length"]))
        for pieces in bins.values():
            end = 0
            for offset, length in sorted(pieces):
                assert offset == end
                end += length
            assert end <= capacity
        assert len(bins) <= math.ceil(sum(x[3] for x in want) / capacity) * 1.15 + 1
    assert op8.best_fit_packing(docs.limit(0)).count() == 0


def fewest(lengths, capacity):
    best = [len(lengths)]

    def place(i, bins):
        if len(bins) >= best[0]:
            return
        if i == len(lengths):
            best[0] = len(bins)
            return
        for k in range(len(bins)):
            if bins[k] + lengths[i] <= capacity and bins[k] not in bins[:k]:
                place(i + 1, [*bins[:k], bins[k] + lengths[i], *bins[k + 1 :]])
        place(i + 1, [*bins, lengths[i]])

    place(0, [])
    return best[0]


def test_plans_are_near_the_fewest():
    rng = np.random.default_rng(4)
    for _ in range(60):
        lengths = sorted(rng.integers(1, 21, rng.integers(1, 10)).tolist(), reverse=True)
        plan = op8.packing_plan(Counter(lengths), 20)
        used = set()
        for x, times in Counter(lengths).items():
            rows = [r for r in plan.tolist() if r[0] == x]
            for rank in range(times):
                r = max((r for r in rows if r[1] <= rank), key=lambda r: r[1])
                used.add(r[2] + rank - r[1])
        assert len(used) <= fewest(lengths, 20) + (len(lengths) > 6)


def test_quality_rules(docs):
    want = {}
    for i, text in corpus():
        t, w = text or "", words(text)
        lines = [x for x in t.split("\n") if words(x)]
        grams = [tuple(w[k : k + 5]) for k in range(len(w) - 4)]
        times, covered = Counter(grams), set()
        for k, g in enumerate(grams):
            if times[g] > 1:
                covered |= set(range(k, k + 5))
        failed = len(w) < 10 or 100 * len(covered) > 20 * len(w)
        want[i] = (len(w), sum(map(len, w)), sum(t.count(c) for c in "#*$%&|<>"), len(lines) - len(set(lines)), len(covered), failed)
    found = op9.quality_rules(docs).collect()
    assert len(found) == len(corpus())
    for r in found:
        assert (r["n_words"], r["word_chars"], r["n_symbols"], r["n_dup_lines"], r["n_repeat_words"], r["base_failed"]) == want[r["doc_id"]]
        assert not (r["kept"] and r["base_failed"])
    plan = op9.features(docs)._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan
    assert op9.quality_rules(docs.limit(0)).count() == 0
