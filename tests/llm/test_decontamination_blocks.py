"""Decontamination does not depend on how many items a block has, and its shared-word counts agree with plain ones."""

import random

import numpy as np

from tests.llm.helpers import documents
from topgrove.llm import op3_benchmark_decontamination as op3


def made(seed=4):
    r = random.Random(seed)
    rare = ["".join(r.choice("bcdfgklmnprst") for _ in range(5)) for _ in range(800)]
    items = [(i, " ".join(r.choice(rare) for _ in range(r.randint(9, 60))) + ".") for i in range(12)] + [(None, " ".join(rare[:20]))]
    docs = [(i, " ".join([*(r.choice(rare) for _ in range(90)), *(items[i % 13][1].split() if i % 3 == 0 else []), *(r.choice(rare) for _ in range(40))])) for i in range(78)]
    return items, docs


def test_blocks_change_nothing(spark, monkeypatch):
    items, docs = made()
    bench = spark.createDataFrame(items, "item_id long, text string")
    found = []
    for most in (1_000, 3):
        monkeypatch.setattr(op3, "MAX_ITEMS", most)
        rows = op3.leaks(documents(spark, docs), bench).collect()
        found.append(sorted((r["doc_id"], -1 if r["item_id"] is None else r["item_id"], round(r["cosine"], 4), r["lcs_words"], r["item_words"], r["lcs_share"], r["answer_share"]) for r in rows))
    assert found[0] == found[1]
    want = {(i, -1 if items[i % 13][0] is None else items[i % 13][0]) for i in range(0, 78, 3)}
    assert {x[:2] for x in found[0]} == want and all(x[5] == 1 for x in found[0])


def test_shared_words():
    r = np.random.default_rng(3)
    size = 30
    ids = r.integers(0, size + 1, 300)
    first = np.arange(0, 280, 24)
    end = np.minimum(first + op3.PASSAGE, 300)
    items = [np.unique(r.integers(0, size, 12)) for _ in range(5)]
    has = np.concatenate([k * (size + 1) + x for k, x in enumerate(items)])
    at_p, at_k = (x.ravel() for x in np.meshgrid(np.arange(len(first)), np.arange(5)))
    got = op3._shared_words(ids, first, end, at_p, at_k, has, size)
    assert got.tolist() == [len(set(ids[first[p] : end[p]].tolist()) & set(items[k].tolist())) for p, k in zip(at_p, at_k, strict=True)]
