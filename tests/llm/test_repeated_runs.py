"""Passages of one window that begin and end with runs of equal words, in different surroundings."""

import random

import numpy as np

from tests.llm.helpers import documents, words
from topgrove.llm import op2_substring_dedup as op2
from topgrove.llm.op4_language_model import score_texts


def passages(r, n):
    """(passage of 20 words, words around it in one text, words around it in another)."""
    for i in range(n):
        filler = ["-", "|", "*", "#", "="]
        a, b = r.randint(1, 6), r.randint(1, 6)
        middle = [f"w{r.randrange(50)}" if r.random() < 0.8 else r.choice(filler) for _ in range(20 - a - b)]
        passage = [r.choice(filler)] * a + middle + [r.choice(filler)] * b
        around = [[[r.choice([*filler, f"q{i}", f"v{i}"]) for _ in range(4)] for _ in range(2)] for _ in range(2)]
        yield passage, around[0], around[1]


def test_equal_windows_have_equal_anchors_whatever_is_around():
    number = {}
    for passage, *surroundings in passages(random.Random(5), 4000):
        anchors = []
        for before, after in surroundings:
            text = [*before, *passage, *after]
            h = op2.mix(np.array([number.setdefault(w, len(number)) for w in text], np.uint64) + np.uint64(99))
            starts, anchor, _ = op2.window_anchors(h, np.array([0, len(h)]), 20)
            anchors.append(int(anchor[starts == len(before)][0]))
        assert anchors[0] == anchors[1], (passage, surroundings)


def test_passages_between_runs_are_removed(spark):
    rows = []
    for i, (passage, *surroundings) in enumerate(passages(random.Random(6), 300)):
        for j, (before, after) in enumerate(surroundings):
            rows.append((2 * i + j, " ".join([f"s{i}", *before, *passage, *after, f"t{i}{j}"])))
    seen, expected = set(), {}
    for doc_id, text in rows:
        w, gone = words(text), set()
        for s in range(len(w) - 19):
            key = tuple(w[s : s + 20])
            if key in seen:
                gone |= set(range(s, s + 20))
            seen.add(key)
        expected[doc_id] = len(gone)
    found = {r.doc_id: r.n_removed for r in op2.remove_repeats(documents(spark, rows)).collect()}
    assert found == expected


def test_scores_do_not_depend_on_the_turns_of_asking(spark, monkeypatch):
    rows = [(i if i % 9 else None, f"w{i % 7} w{i % 5} rare{i} w{i % 3} v{i % 11}") for i in range(60)] + [(4, "w4 w4 rare4 w1 v4"), (-(2**63), "w0 w0 rare0 w0 v0")] * 2
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = []
    for turns in (1, 3):
        monkeypatch.setattr("topgrove.llm.op4_language_model.TURNS", turns)
        found.append(sorted((str(r["doc_id"]), r["n_known"], round(r["base_score"], 6), round(r["score"], 4)) for r in score_texts(docs).collect()))
    assert found[0] == found[1] and len(found[0]) == len(rows)
