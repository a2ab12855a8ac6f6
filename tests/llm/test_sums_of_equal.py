"""Equal keys are summed and keys are looked up as plain numpy does it, in order or not."""

import numpy as np
import pytest

from topgrove.llm import textkit


@pytest.mark.parametrize("n", [0, 1, 7, 30_000])
def test_sums_of_equal_keys(n):
    key, times = np.random.default_rng(n).integers(0, 2**64, (2, n), dtype=np.uint64) % np.uint64(n // 2 + 1)
    key *= np.uint64(2**40 + 1)
    first, found = textkit.sums_of_equal(key, times.astype(np.int32))
    want, where = np.unique(key, return_inverse=True)
    assert (key[first] == want).all() and (found == np.bincount(where, times, len(want))).all()


@pytest.mark.parametrize("n", [10, 50_000])
def test_keys_are_found_in_order_or_not(n):
    drawn = np.random.default_rng(n).integers(0, 4 * n, (2, n)).astype(np.uint64)
    keys, wanted = np.unique(drawn[0]), drawn[1]
    place = {k: i for i, k in enumerate(keys.tolist())}
    assert textkit.index_in(keys, wanted).tolist() == [place.get(x, len(keys)) for x in wanted.tolist()]
