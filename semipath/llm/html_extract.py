"""Main text of web pages: boosted trees over DOM nodes and a hierarchical decoding.

Every node is content (all its text is main text), boilerplate (none is) or a mixed container. Two
boosted models, fitted on pages made here from a grammar of layouts whose parts are known, give the
probabilities. Decoding finds the best joint assignment by dynamic programming over the tree: below
content there is content or boilerplate, below boilerplate only boilerplate, below a container
anything. So no node can contradict an ancestor or a descendant.

Defined cases: a null or empty page gives an empty text; tags left open or closed twice are taken as
browsers do in the common cases; rows are independent, so repeated rows repeat; other columns are
ignored; an empty table stays empty.
"""

from __future__ import annotations

import random

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .boosting import Boosted
from .common import by_batch, pick
from .dom import Page, features

CONTENT, BOILER, MIXED = 0, 1, 2

# Names of page parts that layouts are made from.
MAIN_NAMES = ("content", "article", "post", "entry-content", "main-content", "story", "post-body", "article-text", "")
PARTS = {
    "nav": ("nav", ("menu", "navigation", "navbar", "breadcrumb", "")), "header": ("header", ("header", "masthead", "top-banner", "")), "footer": ("footer", ("footer", "site-footer", "copyright", "")),
    "aside": ("aside", ("sidebar", "related", "widget", "")), "ad": ("div", ("ad", "advert", "ads-box", "sponsored", "promo")), "notice": ("div", ("cookie-notice", "consent", "notice", "alert")),
    "comments": ("section", ("comments", "comment-list", "discussion", "replies")), "form": ("form", ("newsletter", "search-form", "login", "")), "share": ("div", ("share", "social", "follow")),
}


def made_page(rng: random.Random) -> str:
    """A page of a random layout; what belongs to the main text is marked ``data-m``."""
    syllables = "an ber con der en fer gi ho in ka lo men nor on per qui ra sch tion ul ver wa".split()
    word = lambda: "".join(rng.choice(syllables) for _ in range(rng.randint(1, 4)))

    def sentence(low: int = 4, high: int = 22) -> str:
        return " ".join(word() for _ in range(rng.randint(low, high))).capitalize() + rng.choice((".", ".", ".", "?", "", "&amp;&amp;"))

    def prose(low: int = 1, high: int = 7) -> str:
        return " ".join(sentence() for _ in range(rng.randint(low, high)))

    def attrs(names: tuple, mark: str = "") -> str:
        name = rng.choice(names)
        return (f' {rng.choice(("class", "id"))}="{name}"' if name else "") + mark

    def links(n: int) -> str:
        return "<ul>" + "".join(f'<li><a href="/{word()}">{word()}</a></li>' for _ in range(n)) + "</ul>"

    def part(kind: str) -> str:
        tag, names = PARTS[kind]
        if not rng.random() < 0.75 and kind not in ("ad", "notice", "share", "comments"):
            tag, names = "div", tuple(n for n in names if n)
        inner = {
            "nav": lambda: links(rng.randint(3, 9)), "header": lambda: f"<div>{word()}</div>" + links(rng.randint(0, 4)) if rng.random() < 0.7 else f"<h1>{sentence(1, 4)}</h1>",
            "footer": lambda: rng.choice((f"&copy; {word()}.example &middot; {prose(1, 2)}", f"<p>&copy; {prose(1, 2)}</p>", links(4))),
            "aside": lambda: f"<h3>{sentence(1, 4)}</h3>" + rng.choice((links(rng.randint(2, 6)), f"<p>{prose(1, 3)}</p>")),
            "ad": lambda: rng.choice((prose(1, 2), f"<p>{prose(1, 2)}</p>", f'<a href="/x">{sentence()}</a>')), "notice": lambda: rng.choice((prose(1, 2), f"<p>{prose(1, 2)}</p><button>ok</button>")),
            "comments": lambda: "".join(f'<div class="comment"><p>{prose(1, 3)}</p></div>' for _ in range(rng.randint(1, 5))),
            "form": lambda: f"<p>{sentence(2, 8)}</p><input><button>go</button>", "share": lambda: links(3),
        }[kind]()
        return f"<{tag}{attrs(names)}>{inner}</{tag}>"

    def paragraph() -> str:
        kind = rng.random()
        mark = " data-m"
        if kind < 0.08:
            extra = rng.choice((f"<button>{sentence(1, 3)}</button>", f"<svg><text>{word()}</text></svg>", f"<select><option>{word()}<option>{word()}</select>", f"<math{mark}>{word()} = {word()}</math>", f"<object{mark}>{prose(1, 2)}</object>", f"<noscript{mark}>{prose(1, 2)}</noscript>"))
            return f"<p{mark}>{prose(1, 3)} {extra} {prose(1, 2)}</p>"
        if kind < 0.62:
            return f"<p{mark}>{prose()}</p>"
        if kind < 0.72:
            return f"<p{mark}><b>{prose(1, 3)}<br>"
        if kind < 0.8:
            return f"<h2{mark}>{sentence(2, 8)}</h2>"
        if kind < 0.86:
            return f"<ul{mark}>" + "".join(f"<li{mark}>{sentence()}</li>" for _ in range(rng.randint(2, 5))) + "</ul>"
        if kind < 0.9:
            return f"<blockquote{mark}>{prose(1, 3)}</blockquote>"
        if kind < 0.94:
            return f"<table{mark}><tr{mark}><td{mark}>{sentence()}</td><td{mark}>{sentence()}</td></tr></table>"
        return f"<p{mark}>{sentence(1, 3)}</p>"

    body = [paragraph() for _ in range(rng.randint(1, 14))]
    brief = rng.random() < 0.15
    if brief:  # an article of a few words
        body = [f"<p data-m>{sentence(1, 3)}</p>" for _ in range(rng.randint(1, 2))]
    if rng.random() < 0.3:
        body.insert(rng.randint(0, len(body)), part(rng.choice(("ad", "share", "aside", "form"))))
    dirty = any(f"<{PARTS[k][0]}" in b and "data-m" not in b for b in body for k in PARTS)
    title = f"<h1 data-m>{sentence(1, 3) if brief else sentence(2, 14)}</h1>" if rng.random() < 0.85 else ""
    tag = rng.choice(("article", "article", "article", "main", "div", "section"))
    names = MAIN_NAMES if tag in ("article", "main") else MAIN_NAMES[:-1]
    article = f"<{tag}{attrs(names, '' if dirty else ' data-m')}>{title}{''.join(body)}</{tag}>"
    if rng.random() < 0.35:
        article = f'<div class="{rng.choice(("wrap", "container", "page", "layout", "row"))}">{article}{part("aside") if rng.random() < 0.6 else ""}</div>'
    before = [part(k) for k in ("notice", "header", "nav", "ad") if rng.random() < 0.55]
    after = [part(k) for k in ("share", "comments", "aside", "form", "footer") if rng.random() < 0.5]
    head = f"<head><title>{sentence(2, 8)}</title><script>var t='</p>';</script></head>"
    return f"<!DOCTYPE html><html>{head}<body>{''.join(before)}{article}{''.join(after)}" + ("</body></html>" if rng.random() < 0.9 else "")


def node_labels(page: Page) -> list[int]:
    """Labels of a made page's nodes from their marks."""
    marks = ["data-m" in node.attributes for node in page.nodes]
    held = list(marks)
    for node in reversed(page.nodes):
        if node.parent and held[node.at]:
            held[node.parent.at] = True
    return [CONTENT if m else MIXED if h else BOILER for m, h in zip(marks, held)]


class Extractor:
    def __init__(self, content: Boosted, boiler: Boosted):
        self.content, self.boiler = content, boiler

    @classmethod
    def train(cls, pages: int = 500, seed: int = 11) -> Extractor:
        rng = random.Random(seed)
        x, y = [], []
        for _ in range(pages):
            html = made_page(rng)
            page = Page(html)
            x += features(page)
            y += node_labels(page)
        xs, ys = np.array(x), np.array(y)
        return cls(Boosted.fit(xs, (ys == CONTENT).astype(float)), Boosted.fit(xs, (ys == BOILER).astype(float)))

    def log_scores(self, x: np.ndarray) -> np.ndarray:
        c, b = self.content.probability(x), self.boiler.probability(x)
        m = np.maximum(1 - c - b, 0.02)
        p = np.stack([np.maximum(c, 1e-6), np.maximum(b, 1e-6), m], axis=1)
        return np.log(p / p.sum(axis=1, keepdims=True))

    def extract(self, htmls: list[str]) -> list[str]:
        pages = [Page(h) for h in htmls]
        rows = [features(p) for p in pages]
        scores = self.log_scores(np.array([r for part in rows for r in part])).tolist() if rows else []
        out, at = [], 0
        for page, part in zip(pages, rows):
            out.append(page.blocks(decode(page, scores[at : at + len(part)])))
            at += len(part)
        return out


def decode(page: Page, scores: list[list[float]]) -> set[int]:
    """Content nodes of the best joint assignment."""
    n = len(page.nodes)
    best = [s[:] for s in scores]
    for node in reversed(page.nodes):
        if node.parent:
            own, up = best[node.at], best[node.parent.at]
            up[CONTENT] += max(own[CONTENT], own[BOILER])
            up[BOILER] += own[BOILER]
            up[MIXED] += max(own)
    state = [MIXED] * n
    for node in page.nodes:
        own = best[node.at]
        if node.parent is None:
            state[0] = max((CONTENT, BOILER, MIXED), key=own.__getitem__)
            continue
        allowed = {CONTENT: (CONTENT, BOILER), BOILER: (BOILER,), MIXED: (CONTENT, BOILER, MIXED)}[state[node.parent.at]]
        state[node.at] = max(allowed, key=own.__getitem__)
    return {k for k in range(n) if state[k] == CONTENT}


def main_text(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", model: Extractor | None = None) -> DataFrame:
    """(page_id, url, text, n_chars) of every page."""
    fitted = pages.sparkSession.sparkContext.broadcast(model or Extractor.train())  # two models of fixed size

    def work(ids: list, urls: list, htmls: list) -> dict:
        out: list[str] = []
        for at in range(0, len(htmls), 256):
            out += fitted.value.extract([h or "" for h in htmls[at : at + 256]])
        return {"page_id": ids, "url": urls, "text": out}

    found = by_batch(pick(pages, page_id=id_col, url=url_col, html=html_col), "page_id long, url string, text string", work, "page_id", "url", "html")
    return found.withColumn("n_chars", F.length("text").cast("long"))
