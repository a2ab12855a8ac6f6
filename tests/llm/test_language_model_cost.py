"""The language model reads every text once for its scores, and its sorts and look-ups agree with plain ones."""

import numpy as np
import pytest
from pyspark.sql.classic.dataframe import DataFrame

from tests.llm.helpers import documents
from topgrove.llm import op4_language_model as op4
from topgrove.llm import packed, textkit, word_factor


def test_scores_take_one_reading_of_the_texts(spark, monkeypatch):
    keep, readings = DataFrame.mapInArrow, []
    monkeypatch.setattr(DataFrame, "mapInArrow", lambda self, f, *a, **b: readings.append("text" in self.columns) or keep(self, f, *a, **b))
    monkeypatch.setattr(op4, "TURNS", 2)
    rows = [(None, "a b c"), (None, "a b c"), (1, None), (1, "a b d"), (2, " "), (-(2**63), "a b c")]
    found = op4.score_texts(documents(spark, rows)).collect()
    assert sum(readings) == 4 + 2  # words, pairs of classes, contexts, features; and each text in one of two turns
    assert sorted(str(r["doc_id"]) for r in found) == sorted(str(i) for i, _ in rows)
    assert len({r["score"] for r in found if r["doc_id"] is None}) == 1


KEYS = {
    "even": lambda r, n: r.integers(0, 2**64, n, dtype=np.uint64),
    "few": lambda r, n: r.integers(0, 9, n, dtype=np.uint64) << np.uint64(60),
    "close": lambda r, n: r.integers(0, 2, n, dtype=np.uint64) << np.uint64(63) | r.integers(0, 2**9, n, dtype=np.uint64),
    "ends": lambda r, n: np.array([2**64 - 1, 0, 5, 2**64 - 1], np.uint64)[r.integers(0, 4, n)],
}


@pytest.mark.parametrize("kind", KEYS)
@pytest.mark.parametrize("n", [0, 1, 9, 60_000])
def test_orders_and_places(kind, n):
    r = np.random.default_rng(n)
    key = KEYS[kind](r, n)
    order = textkit.order_of(key)
    assert (np.sort(order) == np.arange(n)).all() and (key[order] == np.sort(key)).all()
    first, times = textkit.sums_of_equal(key)
    want, counts = np.unique(key, return_counts=True)
    assert (key[first] == want).all() and (times == counts).all()
    keys = want[::2]
    wanted = np.r_[key, keys + np.uint64(1), KEYS["ends"](r, 50)]
    place = {k: i for i, k in enumerate(keys.tolist())}
    assert textkit.Places(keys).of(wanted).tolist() == [place.get(x, len(keys)) for x in wanted.tolist()]


def test_nothing_is_packed_to_no_rows():
    """A partition may hold texts of the held-out fold alone."""
    assert packed.pack(np.zeros(0, np.int64), {"n": np.zeros(0, np.int64)}).num_rows == 0


def test_answers_of_many_features():
    r = np.random.default_rng(4)
    told = {(c, f): w / 64 for c, f, w in zip(r.integers(0, 400, 5000).tolist(), r.integers(0, 90, 5000).tolist(), range(5000), strict=True)}
    pairs = np.array(list(told), np.uint64)
    weight = np.array(list(told.values())).astype(np.float16)
    told = dict(zip(told, weight.tolist(), strict=True))
    c, f = r.integers(0, 500, 3000), r.integers(1, 120, 3000)
    high = np.uint64(23)
    got = word_factor.answer(pairs[:, 0] << high, pairs[:, 1].astype(np.uint32), weight, c.astype(np.uint64) << high, f.astype(np.uint32))
    assert got.tolist() == [told.get((a, b), told.get((a, 0), 0.0)) for a, b in zip(c.tolist(), f.tolist(), strict=True)]
