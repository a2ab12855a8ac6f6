"""The language model's word factor against plain loops: counts, weights, normalisation and scores."""

import math
import random
import zlib
from collections import Counter

import numpy as np
import pytest

from tests.llm.helpers import documents
from topgrove.llm import op4_language_model as op4
from topgrove.llm import word_factor


def test_fit_reaches_the_optimum():
    r = np.random.default_rng(1)
    group = np.repeat(np.arange(40), r.integers(1, 9, 40))
    base = r.dirichlet(np.ones(12), 40)[:, :8].ravel()[: len(group)] * 0.9
    n = r.integers(1, 30, len(group)).astype(float)
    weight, log_z = word_factor.fit(group, n, base, steps=5000)

    def posterior(at, w):
        mass = base[at] * np.exp(w)
        return (n[at] * np.log(mass / (1 - base[at].sum() + mass.sum()))).sum() - word_factor.PRIOR / 2 * (w**2).sum()

    near, _ = word_factor.fit(group, n, base)
    for g in range(40):
        at = group == g
        mass = base[at] * np.exp(weight[at])
        assert abs(math.log(1 - base[at].sum() + mass.sum()) - log_z[g]) < 1e-9
        best = posterior(at, weight[at])
        for _ in range(20):
            assert posterior(at, weight[at] + r.normal(0, 0.2, at.sum())) <= best + 1e-3
        assert posterior(at, near[at]) > best - 0.05 * n[at].sum()


def test_answers():
    context, feature = np.array([5, 5, 9, 5, 9], np.uint64), np.array([1, 3, 7, 0, 0], np.uint32)
    weight = np.array([0.5, 0.25, 2.0, -1.0, -2.0], np.float16)
    got = word_factor.answer(context, feature, weight, np.array([5, 5, 9, 11], np.uint64), np.array([3, 99, 7, 1], np.uint32))
    assert got.tolist() == [0.25, -1.0, 2.0, 0.0]


def made(rows=60):
    r = random.Random(8)
    vocabulary = [f"{r.choice('abcdefgh')}{r.choice('aeiou')}{i}" for i in range(90)]
    docs = []
    for i in range(rows):
        text, w = [], r.randrange(90)
        for _ in range(r.randint(5, 60)):
            w = (w * 7 + r.randrange(3)) % 90  # words depend on the one before
            text.append(vocabulary[w])
        docs.append((i, " ".join(text)))
    return [*docs, (900, None), (901, "  "), (902, "new " + docs[0][1])]


@pytest.mark.parametrize("head", [65_536, 50])
def test_scores_by_plain_loops(spark, monkeypatch, head):
    """The word factor, and its absence, taken from plain dictionaries; the class factor is that of the model itself."""
    monkeypatch.setattr(op4, "HEAD", head)
    monkeypatch.setattr(word_factor, "HEAD", head)
    docs = made()
    seen = {}
    keep = word_factor.train_weights

    def with_weights(*args):
        seen["with"] = True
        return keep(*args)

    monkeypatch.setattr(word_factor, "train_weights", with_weights)
    rows = {r["doc_id"]: r for r in op4.score_texts(documents(spark, docs)).collect()}
    monkeypatch.setattr(word_factor, "train_weights", lambda *a: keep(*a).limit(0))
    bare = {r["doc_id"]: r for r in op4.score_texts(documents(spark, docs)).collect()}
    assert seen and len(rows) == len(docs)

    texts = {i: (t or "").lower().split() for i, t in docs}
    train = [t for i, t in texts.items() if zlib.crc32(str(i).encode()) % 7 != 2]
    word_n = Counter(w for t in train for w in t)
    ends = len(train)
    frequent = sorted(word_n, key=lambda w: (-word_n[w], w))
    # the 48 words that are classes of their own: by count, ties by fingerprint
    from topgrove.llm.textkit import word_chunks
    import pyarrow as pa

    chunk = next(word_chunks(pa.array([" ".join(frequent)]), lower=True))
    print_of = dict(zip(frequent, chunk.hashes.view(np.int64).tolist(), strict=True))
    own = set(sorted(word_n, key=lambda w: (-word_n[w], print_of[w]))[: op4.OWN])
    everything = sorted({w for t in texts.values() for w in t})
    kinds = next(word_chunks(pa.array([" ".join(everything)]), lower=True))
    form = dict(zip(everything, op4.forms(kinds).tolist(), strict=True))
    open_n, open_v = Counter(), Counter()
    for w in word_n:
        if w not in own:
            open_n[form[w]] += word_n[w]
            open_v[form[w]] += 1
    size = {c: open_n[c] + open_v[c] + 1.0 for c in set(form.values())}
    pairs = Counter((h, w) for t in train for h, w in zip(["<s>", *t], t, strict=False) if w not in own)
    context = Counter()
    for (h, w), n in pairs.items():
        context[h, form[w]] += n
    weight = dict.fromkeys(pairs, 0.0)
    for (h, c), total in context.items():
        active = [w for x, w in pairs if x == h and form[w] == c]
        base = {w: (word_n[w] + 1) / size[c] for w in active}
        own_w = {w: max(math.log(0.5 * pairs[h, w] / (total * base[w])), 0.0) for w in active}
        for _ in range(word_factor.STEPS):
            z = 1 + sum(base[w] * (math.exp(own_w[w]) - 1) for w in active)
            expected = {w: total * base[w] * math.exp(own_w[w]) / z for w in active}
            own_w = {w: x + max(-1.0, min(1.0, (pairs[h, w] - expected[w] - word_factor.PRIOR * x) / (expected[w] + word_factor.PRIOR))) for w, x in own_w.items()}
        z = 1 + sum(base[w] * (math.exp(own_w[w]) - 1) for w in active)
        for w in active:
            weight[h, w] = own_w[w] - math.log(z)
        context[h, c] = -math.log(z)
        # all words of the class and one unseen word share the whole probability
        members = [w for w in word_n if w not in own and form[w] == c]
        whole = sum((word_n[w] + 1) / size[c] * math.exp(weight.get((h, w), context[h, c])) for w in members) + math.exp(context[h, c]) / size[c]
        assert abs(whole - 1) < 1e-9
    tokens = sum(word_n.values()) + ends
    for i, t in texts.items():
        told = sum(weight.get((h, w), context.get((h, form[w]), 0.0)) for h, w in zip(["<s>", *t], t, strict=False) if w not in own)
        assert abs(rows[i]["score"] - bare[i]["score"] - told / math.log(10)) < 0.005 + 0.001 * len(t), i
        base = sum(math.log10((word_n[w] + 1) / (tokens + len(word_n) + 2)) for w in t) + math.log10((ends + 1) / (tokens + len(word_n) + 2))
        assert abs(rows[i]["base_score"] - base) < 1e-6 and rows[i]["n_tokens"] == len(t) + 1
    held = [i for i in texts if zlib.crc32(str(i).encode()) % 7 == 2]
    assert sum(rows[i]["score"] for i in held) > sum(bare[i]["score"] for i in held)
