"""The block classifier on unseen made sites, and pages that would hold up a task."""

import time

import pytest

from topgrove.llm import op10_html_extraction as op10
from topgrove.llm.made_pages import Page

UNSEEN = range(100_000, 100_150)


def test_made_pages_and_blocks_agree():
    for seed in (*range(40), *UNSEEN[:40]):
        page = Page(seed)
        assert len(op10.blocks_of(page.text)) == len(page.labels)


def test_unseen_sites():
    right = found = want = 0
    for seed in UNSEEN:
        page = Page(seed)
        blocks = op10.blocks_of(page.text)
        size = [len(b.text) for b in blocks]
        kept = op10.label_blocks(blocks, op10.fitted_weights())
        right += sum(n for n, k, y in zip(size, kept, page.labels, strict=True) if k and y)
        found += sum(n for n, k in zip(size, kept, strict=True) if k)
        want += sum(n for n, y in zip(size, page.labels, strict=True) if y)
    print("precision", right / found, "recall", right / want)
    assert right / found > 0.95 and right / want > 0.95


@pytest.mark.parametrize("make", [
    lambda n: "".join(f"<p>A paragraph of some length that belongs to the article {i}.</p><nav><a href=/{i}>go</a></nav>" for i in range(n)),
    lambda n: "<a " * (4 * n), lambda n: "<!" * (4 * n), lambda n: "<![CDATA[" * (2 * n), lambda n: "<b>" * n + "x<hr>" * n, lambda n: "<div>" * n + "</x>" * n, lambda n: '<a "' * (4 * n),
])
def test_time_is_about_linear(make):
    def seconds(n):
        began = time.perf_counter()
        op10.main_text(make(n))
        return time.perf_counter() - began

    op10.fitted_weights()
    assert min(seconds(4000), seconds(4000)) < max(0.5, 10 * min(seconds(1000), seconds(1000)))
