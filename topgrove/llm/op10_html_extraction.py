"""Main-text extraction by a minimum cut over a page's blocks.

A linear tokeniser turns the html into blocks in page order.  A linear
classifier gives each block a cost for either label; the costs become terminal
capacities.  Neighbouring blocks and blocks under one parent are joined by
smoothness edges, and a maximum flow separates content from boilerplate at
least total cost.

The classifier is a linear model over structural cues.  The tables have no
labelled pages, so it is fitted on made ones (made_pages.py), whose article
blocks are known: logistic regression with a Gaussian prior around PRIOR_WEIGHTS,
which hold what the made pages are too few to tell.  Blocks inside elements that
never show article text (script, style, form controls, templates) are not blocks
at all.  Scanning, blocks and the cut take time about linear in the page.

Edge cases: null or empty html, or a page without content, gives an empty text;
unclosed elements end with their parent; broken tags are read as text; repeated
rows are extracted each; an empty table gives an empty result; other columns
are ignored.
"""

from __future__ import annotations

import html as entities
import math
import re
from collections import Counter
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from topgrove.llm.common import table
from topgrove.llm.cut import min_cut
from topgrove.llm.made_pages import Page

#: A tag ends at the next "<" outside quotes, so a broken one is given up there and not at the end of the page.
_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^<>]*+>|<(/?)([a-zA-Z][^\s/<>]*+)((?:\"[^\"]*+\"|'[^']*+'|[^<>\"'])*+)>", re.S)
_ATTR = re.compile(r"\b(class|id|role|hidden|aria-hidden|style)\b(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+))?", re.I)
_SPACE = re.compile(r"\s+")

SILENT = frozenset("script style template noscript svg math iframe object embed canvas audio video select option textarea button head title datalist".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i img input ins kbd label mark q ruby rp rt s samp small span strike strong sub sup time tt u var wbr br nobr".split())
BREAKS_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
BOILER_TAGS = frozenset("nav footer aside form menu dialog fieldset".split())
CONTENT_TAGS = frozenset("article main".split())
_BOILER = re.compile(r"(?:^|[^a-z])(?:ads?|advert\w*|sponsor\w*|promo\w*|banner|nav\w*|menu\w*|breadcrumbs?|side-?bar|widget|footer|header|masthead|cookies?|consent|notice|popup|modal|overlay|newsletter|subscribe|share|social|related|recommend\w*|comments?|comment-\w+|disqus|replies|reply|login|search|toolbar|pagination|pager|copyright|legal|disclaimer|tags?|alert|teaser)(?:$|[^a-z])")
_CONTENT = re.compile(r"(?:^|[^a-z])(?:article|content|main|post|entry|story|body|text)(?:$|[^a-z])")
_COMMENTS = re.compile(r"(?:^|[^a-z])(?:comments?|comment-\w+|disqus|replies|reply)(?:$|[^a-z])")

#: Means of the weights' prior: positive speaks for content.
PRIOR_WEIGHTS = {"bias": -0.6, "in_content": 2.6, "in_boiler": -5.0, "named_boiler": -5.0, "named_content": 0.8, "p": 1.0, "heading": 0.6, "item": -0.4, "length": 0.35, "links": -2.5, "header": -2.5}
NEIGHBOUR, SIBLING = 0.45, 0.55
#: Made pages that the classifier is fitted on, the precision of the prior, and gradient steps.
MADE, PRECISION, STEPS = 400, 40.0, 300


class Block:
    __slots__ = ("text", "tag", "parent", "linked", "content", "boiler", "named_boiler", "named_content", "header")


class _Node:
    __slots__ = ("tag", "key", "content", "boiler", "named_boiler", "named_content", "silent", "header", "holder")


def blocks_of(html: str) -> list[Block]:
    """The page's text blocks in page order."""
    root = _Node()
    root.tag, root.key, root.content, root.boiler, root.named_boiler, root.named_content, root.silent, root.header = "", 0, False, False, False, False, False, False
    root.holder = 0
    open_tags: Counter[str] = Counter()
    stack, blocks, buffer, serial, anchors = [root], [], [], 0, 0
    linked = 0

    def flush() -> None:
        nonlocal linked
        if buffer:
            text = _SPACE.sub(" ", entities.unescape("".join(buffer))).strip()
            if text:
                # the element that holds the block, below any inline elements
                k = stack[-1].holder
                at, b = stack[k], Block()
                b.text, b.tag, b.linked = text, at.tag, linked
                b.parent = stack[k - 1].key if k else 0
                b.content, b.boiler, b.named_boiler, b.named_content, b.header = at.content, at.boiler, at.named_boiler, at.named_content, at.header
                blocks.append(b)
            buffer.clear()
        linked = 0

    def pop() -> None:
        nonlocal anchors
        tag = stack.pop().tag
        open_tags[tag] -= 1
        if tag == "a":
            anchors -= 1

    at, skip_to = 0, None
    for m in _TAG.finditer(html):
        start, end = m.span()
        if start < at:
            continue
        top = stack[-1]
        if start > at and not top.silent:
            piece = html[at:start]
            buffer.append(piece)
            if anchors:
                linked += len(piece)
        at = end
        name = m[2]
        if name is None:
            if m[0].startswith("<![CDATA["):
                buffer.append(entities.escape(m[0][9:].removesuffix("]]>")))
            continue
        tag = name.lower()
        if m[1]:
            if tag not in INLINE:
                flush()
            if not open_tags[tag]:
                continue
            for k in range(len(stack) - 1, 0, -1):
                if stack[k].tag == tag:
                    while len(stack) > k:
                        pop()
                    break
                if tag in INLINE and stack[k].tag not in INLINE:
                    break
            continue
        if tag == "br" or tag == "wbr":
            if tag == "br":
                buffer.append(" ")
            continue
        if tag not in INLINE:
            flush()
            if tag in BREAKS_P or tag in ("li", "dd", "dt", "tr", "td", "th", "option"):
                k = stack[-1].holder
                other = stack[k].tag
                if k and (other == "p" and tag in BREAKS_P or tag not in BREAKS_P and other == tag):
                    while len(stack) > k:
                        pop()
        if tag in VOID:
            continue
        attrs = m[3]
        if tag in ("script", "style", "textarea", "title"):  # raw text up to the closing tag
            close = re.compile(rf"</{tag}\b[^>]*>", re.I).search(html, end)
            at = close.end() if close else len(html)
            continue
        if attrs.endswith("/") and tag in ("svg", "math"):
            continue
        serial += 1
        node = _Node()
        node.tag, node.key = tag, serial
        node.content = top.content or tag in CONTENT_TAGS
        node.boiler = top.boiler or tag in BOILER_TAGS
        node.header = top.header or tag == "header"
        node.named_boiler, node.named_content, node.silent = top.named_boiler, top.named_content, top.silent or tag in SILENT
        if attrs:
            for k, v in _ATTR.findall(attrs):
                k, v = k.lower(), v.strip("\"'").lower()
                if k in ("class", "id", "role"):
                    if tag not in ("html", "body", "article", "main") and _BOILER.search(v):
                        node.named_boiler = True
                    elif _COMMENTS.search(v):
                        node.named_boiler = True
                    elif _CONTENT.search(v):
                        node.named_content = True
                elif k == "hidden" or k == "aria-hidden" and v == "true" or k == "style" and re.search(r"display\s*:\s*none", v):
                    node.silent = True
        node.holder = stack[-1].holder if tag in INLINE else len(stack)
        stack.append(node)
        open_tags[tag] += 1
        if tag == "a":
            anchors += 1
    if at < len(html) and not stack[-1].silent:
        buffer.append(html[at:])
    flush()
    return blocks


CUES = tuple(PRIOR_WEIGHTS)


def cues(b: Block) -> dict[str, float]:
    """What the classifier sees of a block."""
    return {
        "bias": 1.0, "in_content": b.content, "in_boiler": b.boiler, "named_boiler": b.named_boiler, "named_content": b.named_content,
        "p": b.tag == "p", "heading": b.tag in ("h1", "h2", "h3", "h4", "h5", "h6"), "item": b.tag in ("li", "td", "dt", "dd"), "length": min(math.log1p(len(b.text)), 6.0),
        "links": min(1.0, b.linked / max(1, len(b.text))) * (not b.content), "header": b.header and not b.content,
    }


def content_cost(b: Block, weights: dict[str, float]) -> float:
    """The classifier's score: above 0 for content, below 0 for boilerplate."""
    return sum(weights[c] * x for c, x in cues(b).items() if x)


def made_blocks(seeds: range) -> tuple[list[Block], list[bool]]:
    """Blocks of made pages and whether each is part of the article."""
    blocks, labels = [], []
    for seed in seeds:
        page = Page(seed)
        blocks += blocks_of(page.text)
        labels += page.labels
    return blocks, labels


@lru_cache(maxsize=1)
def fitted_weights(pages: int = MADE) -> dict[str, float]:
    """Logistic regression on the blocks of made pages, each page's seed being a site of its own."""
    blocks, labels = made_blocks(range(pages))
    x = np.array([[float(v) for v in cues(b).values()] for b in blocks])
    y = np.array(labels, float)
    prior = np.array([PRIOR_WEIGHTS[c] for c in CUES])
    w = prior.copy()
    for _ in range(STEPS):  # Newton's bound: the curvature of the logistic loss is 1/4 at most
        p = 1 / (1 + np.exp(-(x @ w)))
        gradient = x.T @ (p - y) + PRECISION * (w - prior)
        w -= np.linalg.solve(x.T @ x / 4 + PRECISION * np.eye(len(w)), gradient)
    return dict(zip(CUES, w.tolist(), strict=True))


def label_blocks(blocks: list[Block], weights: dict[str, float]) -> list[bool]:
    """Content or not, by minimum cut.  Runs of like-minded blocks under one parent are merged first: the cut is the same,
    since no minimum cut parts nodes that agree in sign and are joined to each other."""
    costs = [content_cost(b, weights) for b in blocks]
    group, merged, parents, signs = [], [], [], []
    for b, c in zip(blocks, costs, strict=True):
        key = (b.parent, c > 0)
        if group and signs[-1] == key:
            merged[-1] += c
        else:
            merged.append(c)
            parents.append(b.parent)
            signs.append(key)
        group.append(len(merged) - 1)
    edges, last = [], {}
    for g, parent in enumerate(parents):
        if g:
            edges.append((g - 1, g, NEIGHBOUR))
        if parent in last and last[parent] != g - 1:
            edges.append((last[parent], g, SIBLING))
        elif parent in last:
            edges.append((g - 1, g, SIBLING))
        last[parent] = g
    side = min_cut(merged, edges) if merged else []
    return [side[g] for g in group]


def main_text(html: str | None, weights: dict[str, float] | None = None) -> str:
    if not html:
        return ""
    blocks = blocks_of(html)
    return "\n\n".join(b.text for b, keep in zip(blocks, label_blocks(blocks, weights or fitted_weights()), strict=True) if keep)


def extract_pages(pages: DataFrame) -> DataFrame:
    """page_id, url, text, n_chars of every page; one narrow pass."""

    weights = fitted_weights()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = [main_text(x, weights) for x in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(found, pa.string()), pa.array(list(map(len, found)), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    columns = [F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")]
    return pages.select(*columns).mapInArrow(run, "page_id long, url string, text string, n_chars long")


def op10_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract_pages(table(spark, sf_dir, "pages"))
