"""Pages made from templates, with their article blocks marked: what the block classifier is fitted on and tested with.

A page is a handful of parts in a common order.  Names of classes, elements, block lengths, link shares and nesting are drawn
anew for each page; a site style gives every page of a seed its own habits, so that held-out seeds are unseen sites.
"""

from __future__ import annotations

import random

SYLLABLES = "ka lo mi ne ru sta ver ton al dis pre com in ter na ly".split()
ARTICLE_WRAPS = [("article", ""), ("main", ""), ("div", "article-body"), ("div", "post-content"), ("div", "entry"), ("div", "story"), ("section", "content"), ("div", "page"), ("div", "c-7"), ("td", "")]
BOILER = {
    "nav": [("nav", ""), ("div", "navbar"), ("ul", "menu"), ("div", "topnav"), ("div", "breadcrumbs"), ("div", "nav-main")],
    "header": [("header", ""), ("div", "site-header"), ("div", "masthead"), ("div", "banner")],
    "footer": [("footer", ""), ("div", "footer"), ("div", "site-footer"), ("div", "copyright")],
    "side": [("aside", ""), ("div", "sidebar"), ("div", "widget"), ("div", "related"), ("section", "recommended")],
    "notice": [("div", "cookie-banner"), ("div", "cookie-notice"), ("div", "consent"), ("div", "alert"), ("div", "notice"), ("div", "popup")],
    "advert": [("div", "ad"), ("div", "advert"), ("div", "sponsored"), ("div", "promo"), ("aside", "ads")],
    "form": [("form", ""), ("form", "newsletter"), ("div", "subscribe"), ("form", "search")],
    "comments": [("section", "comments"), ("div", "comments"), ("ol", "comment-list"), ("div", "replies"), ("div", "disqus")],
}


def _words(r: random.Random, n: int) -> str:
    return " ".join("".join(r.choice(SYLLABLES) for _ in range(r.randint(1, 3))) for _ in range(n))


def _sentence(r: random.Random, low: int, high: int) -> str:
    return _words(r, r.randint(low, high)).capitalize() + r.choice("..?!")


def _linked(r: random.Random, text: str) -> str:
    return f'<a href="/{r.randrange(999)}">{text}</a>'


class Page:
    """html and, for each text block in page order, whether it belongs to the article."""

    def __init__(self, seed: int):
        r = self.r = random.Random(seed)
        self.html: list[str] = []
        self.labels: list[bool] = []
        self.plain = r.random() < 0.3  # a site whose class names say nothing
        self.wrap = r.choice(ARTICLE_WRAPS)
        front = [k for k in ("notice", "header", "nav", "advert") if r.random() < 0.75]
        back = [k for k in ("side", "comments", "form", "advert", "nav", "footer") if r.random() < 0.7]
        r.shuffle(front)
        body = [*front, "article", *back]
        for part in body:
            self._article() if part == "article" else self._boiler(part)
        self.text = "<!DOCTYPE html><html><head><title>x</title></head><body>" + "".join(self.html) + "</body></html>"

    def _block(self, tag: str, text: str, article: bool) -> str:
        self.labels.append(article)
        return f"<{tag}>{text}</{tag}>"

    def _article(self) -> None:
        r, (tag, name) = self.r, self.wrap
        out = [self._block("h1", _words(r, r.randint(3, 8)).capitalize(), True)]
        for _ in range(r.randint(3, 12)):
            kind = r.random()
            if kind < 0.72:
                text = _sentence(r, 8, 30) + " " + " ".join(_sentence(r, 6, 20) for _ in range(r.randint(0, 4)))
                out.append(self._block("p", text if r.random() < 0.8 else text + " " + _linked(r, _words(r, 2)), True))
            elif kind < 0.82:
                out.append(self._block("p", _sentence(r, 1, 5), True))
            elif kind < 0.9:
                out.append(self._block(r.choice(["h2", "h3"]), _words(r, r.randint(2, 6)).capitalize(), True))
            else:
                out.append("<ul>" + "".join(self._block("li", _sentence(r, 2, 12), True) for _ in range(r.randint(2, 5))) + "</ul>")
        if r.random() < 0.25:
            out.append("<blockquote>" + self._block("p", _sentence(r, 5, 20), True) + "</blockquote>")
        inner = "".join(out)
        if tag == "td":
            inner = f"<table><tr><td>{inner}</td></tr></table>"
        else:
            inner = f'<{tag}{f" class={chr(34)}{name}{chr(34)}" if name else ""}>{inner}</{tag}>'
        self.html.append(inner)

    def _boiler(self, part: str) -> None:
        r = self.r
        tag, name = r.choice(BOILER[part])
        if self.plain and part not in ("comments", "notice", "advert"):
            name = f"b{r.randrange(20)}"
            tag = "div" if r.random() < 0.5 else tag
        out = []
        if part in ("nav", "footer") or part == "side" and r.random() < 0.6:
            out.append("<ul>" + "".join(self._block("li", _linked(r, _words(r, r.randint(1, 3))), False) for _ in range(r.randint(3, 8))) + "</ul>")
        if part == "header":
            out.append(self._block(r.choice(["p", "div"]), _words(r, r.randint(2, 8)), False))
        if part in ("notice", "advert", "form") or part in ("footer", "side") and r.random() < 0.7:
            out.append(self._block("p", _sentence(r, 4, 24), False))
        if part == "side" and r.random() < 0.5:
            out.append(self._block("h3", _words(r, 2), False))
        if part == "comments":
            for _ in range(r.randint(1, 5)):
                out.append(f"<div>{self._block('p', _sentence(r, 4, 30), False)}</div>")
        inner = "".join(out)
        close = f' class="{name}"' if name else ""
        self.html.append(f"<{tag}{close}>{inner}</{tag}>")
