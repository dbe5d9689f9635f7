"""A small tolerant HTML tree: block elements and widgets as nodes, text in order, features of every node.

Inline elements do not make nodes; links only mark their text. ``p``, ``li``, ``dt``, ``dd``, table
cells and rows end a like element that is still open; an end tag without an open element is dropped;
raw-text elements run to their own end tag. Widgets (``button``, ``svg``, ``math``, ...) are nodes inside a
line; one that is never closed ends at the next block. Character references are decoded in text.
A tag ends at the first ``>`` outside of quoted attribute values; a quote that nothing closes is an
ordinary character. Reading takes time in proportion to the page, whatever stands open in it.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from html import unescape

# Element groups of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title".split())
WIDGET = frozenset("button select svg canvas video audio iframe template object math noscript".split())
BLOCK = frozenset(
    "html head body article main section div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd nav header footer aside form table tbody thead tfoot tr td th caption blockquote pre figure figcaption address fieldset details summary center dialog menu hgroup search".split()
)
CLOSES = {
    "li": ("li", frozenset({"ul", "ol", "menu"})), "dt": ("dt dd", frozenset({"dl"})), "dd": ("dt dd", frozenset({"dl"})),
    "tr": ("tr td th", frozenset({"table"})), "td": ("td th", frozenset({"tr", "table"})), "th": ("td th", frozenset({"tr", "table"})),
}
TAG_GROUPS = (
    {"article", "main"}, {"div", "section"}, {"p", "blockquote", "pre"}, {"h1", "h2", "h3", "h4", "h5", "h6"}, {"ul", "ol", "li", "dl", "dt", "dd", "menu"},
    {"nav"}, {"header"}, {"footer", "address"}, {"aside"}, {"form", "fieldset"}, {"table", "tbody", "thead", "tr", "td", "th"},
    {"button", "select", "svg", "canvas", "video", "audio", "iframe", "template"}, {"object", "math", "noscript"},
)
#: Attribute words that name a part of a page.
TOKEN_GROUPS = (
    "content article post entry main story text body".split(),
    "nav navbar navigation menu breadcrumb breadcrumbs pager pagination tabs toc".split(),
    "footer foot bottom copyright legal colophon".split(),
    "header head masthead top banner logo brand".split(),
    "sidebar side aside related recommended widget rail trending".split(),
    "ad ads advert advertisement sponsor sponsored promo adbox adslot".split(),
    "cookie cookies consent notice gdpr alert popup modal overlay".split(),
    "comment comments reply replies discussion disqus respond thread".split(),
    "form search login signup subscribe newsletter contact".split(),
    "share social follow tags meta byline author date".split(),
)
GROUP_OF = {w: k for k, words in enumerate(TOKEN_GROUPS) for w in words}

NAME = re.compile(r"[a-zA-Z][^\s/>]*")
MARK = re.compile("[>\"']")
RAW_END = {name: re.compile(rf"</{name}(?=[\s/>])[^>]*>?", re.I) for name in RAW}
WIDGET_TAG = {name: re.compile(rf"<(/?){name}(?=[\s/>])", re.I) for name in WIDGET}
#: Blocks that a paragraph before them may stay open around.
HOLDS = frozenset("td th li div section article main table blockquote form aside".split())
ATTRIBUTE = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>"']+))""", re.I)
PART = re.compile(r"[a-z]+")


class Node:
    __slots__ = ("tag", "parent", "children", "tokens", "pieces", "chars", "link_chars", "inner", "begin", "depth", "at", "attributes", "loose")

    def __init__(self, tag: str, parent: Node | None, attributes: str, begin: int):
        self.tag, self.parent, self.attributes, self.begin = tag, parent, attributes, begin
        self.tokens: tuple[int, ...] = ()
        if "=" in attributes:
            self.tokens = tuple({GROUP_OF[w] for a in ATTRIBUTE.findall(attributes) for w in PART.findall((a[0] or a[1] or a[2]).lower()) if w in GROUP_OF})
        self.children: list[Node] = []
        self.pieces: list[int] = []  # numbers of its own text pieces
        self.chars = self.link_chars = self.inner = 0
        self.depth = parent.depth + 1 if parent else 0
        self.at = 0
        self.loose = False  # a widget that nothing closes


class Scanner:
    """Tags of a page in order as (text before from, text before to, closing, name, attributes); one pass."""

    def __init__(self, html: str):
        self.html = html
        self.last = {c: html.rfind(c) for c in ">\"'"}
        self.quotes = True

    def end_of_tag(self, at: int) -> int:
        """Where the ``>`` of a tag stands that is open at ``at``, or -1."""
        html, begin = self.html, at
        if at > self.last[">"]:
            return -1
        while self.quotes:
            m = MARK.search(html, at)
            if m is None:
                self.quotes = False  # all that follows pairs up wrongly: quotes no longer count
                break
            at = m.end()
            if m[0] == ">":
                return at - 1
            before = m.start() - 1
            while before >= begin and html[before].isspace():
                before -= 1
            if html[before] == "=" and at <= self.last[m[0]]:
                at = html.index(m[0], at) + 1
        return html.find(">", begin)

    def raw_end(self, name: str, at: int) -> int:
        m = RAW_END[name].search(self.html, at)
        return m.end() if m else len(self.html)

    def closed(self, name: str, at: int, seen: dict) -> bool:
        """Whether the next tag of this name after ``at`` is an end tag."""
        known = seen.get(name)
        if known is None or known[0] < at:
            m = WIDGET_TAG[name].search(self.html, at)
            known = seen[name] = (m.start(), bool(m[1])) if m else (len(self.html) + 1, False)
        return known[1]

    def __iter__(self):
        html, at, text_from, end = self.html, 0, 0, len(self.html)
        while True:
            at = html.find("<", at)
            if at < 0:
                yield text_from, end, False, "", "", end
                return
            after = html[at + 1 : at + 2]
            if after in ("!", "?"):
                if html.startswith("<!--", at):
                    stop = html.find("-->", at + 2)
                    stop = stop + 3 if stop >= 0 else end
                else:
                    stop = html.find(">", at) + 1 if at < self.last[">"] else 0
                if not stop:
                    at += 1
                    continue
                yield text_from, at, False, "", "", stop
                at = text_from = stop
                continue
            closing = after == "/"
            m = NAME.match(html, at + 1 + closing) if at < self.last[">"] else None
            stop = self.end_of_tag(m.end()) if m else -1
            if stop < 0:
                at += 1
                continue
            name = m[0].lower()
            told = yield text_from, at, closing, name, html[m.end() : stop], stop + 1
            at = text_from = stop + 1 if told is None else told


class Page:
    """Nodes in page order (the root first) and text pieces as (node, text, block number)."""

    def __init__(self, html: str):
        self.nodes: list[Node] = []
        self.pieces: list[tuple[int, str, int]] = []
        self.breaks = 0
        self._parse(html)

    def _open(self, tag: str, parent: Node | None, attributes: str, begin: int) -> Node:
        node = Node(tag, parent, attributes, begin)
        node.at = len(self.nodes)
        self.nodes.append(node)
        if parent:
            parent.children.append(node)
        return node

    def _parse(self, html: str) -> None:
        top = self._open("html", None, "", 0)
        links, chars = 0, 0
        standing: Counter = Counter()
        widgets: dict = {}
        scanner = Scanner(html)
        tags = iter(scanner)
        skip_to = None

        def close(node: Node) -> Node:
            """Close ``node`` and all that stands open in it; returns what is open then."""
            at = top
            while at is not node.parent:
                standing[at.tag] -= 1
                at = at.parent
            return at

        while True:
            try:
                begin, stop, closing, name, attributes, after = tags.send(skip_to) if skip_to is not None else next(tags)
            except StopIteration:
                break
            skip_to = None
            if stop > begin:
                text = html[begin:stop]
                if "&" in text:
                    text = unescape(text)
                n = len(text) - text.count(" ")
                self.pieces.append((top.at, text, self.breaks))
                top.pieces.append(len(self.pieces) - 1)
                top.chars += n
                chars += n
                if links:
                    top.link_chars += n
            if not name:
                continue
            if closing:
                if name == "a":
                    links = max(0, links - 1)
                elif (name in BLOCK and name != "html" and name != "body") or name in WIDGET:
                    if name in BLOCK:
                        self.breaks += 1
                    if standing[name]:
                        node = top
                        while node.tag != name:
                            node = node.parent
                        top = close(node)
                        links = 0
                continue
            if name in RAW:
                skip_to = scanner.raw_end(name, after)
                continue
            if name == "br":
                self.pieces.append((top.at, " ", self.breaks))
                continue
            if name == "a":
                links = 1
                continue
            if name in WIDGET:
                if not attributes.endswith("/"):
                    top = self._open(name, top, attributes, chars)
                    standing[name] += 1
                    top.loose = not scanner.closed(name, after, widgets)
                continue
            if name not in BLOCK:
                if name == "hr":
                    self.breaks += 1
                continue
            if name in ("html", "body"):
                continue
            self.breaks += 1
            while top.loose:  # a block ends a widget that nothing closes
                top = close(top)
            if standing["p"]:  # and an open paragraph
                node = top
                while node.parent and node.tag != "p" and node.tag not in HOLDS and node.tag not in WIDGET and not (len(node.tag) == 2 and node.tag[0] == "h"):
                    node = node.parent
                if node.tag == "p":
                    top = close(node)
            if name in CLOSES:  # list items and cells end their like
                likes, bounds = CLOSES[name]
                if any(standing[like] for like in likes.split()):
                    node, found = top, None
                    while node.parent and node.tag not in bounds:
                        if node.tag in likes.split():
                            found = node
                        node = node.parent
                    if found:
                        top = close(found)
            top = self._open(name, top, attributes, chars)
            standing[name] += 1
            links = 0
        for node in reversed(self.nodes):
            if node.parent:
                node.parent.chars += node.chars
                node.parent.link_chars += node.link_chars
                node.parent.inner += node.inner + 1

    def blocks(self, chosen: set[int]) -> str:
        """Text of the chosen nodes' own pieces: a line a block, white space as one space."""
        lines: list[str] = []
        block, parts = None, []
        for at, text, number in self.pieces:
            if at not in chosen:
                continue
            if number != block and parts:
                lines.append(" ".join("".join(parts).split()))
                parts = []
            block = number
            parts.append(text)
        if parts:
            lines.append(" ".join("".join(parts).split()))
        return "\n".join(x for x in lines if x)


TAG_OF = {t: k for k, group in enumerate(TAG_GROUPS) for t in group}
N_TAGS, N_TOKENS = len(TAG_GROUPS), len(TOKEN_GROUPS)
N_FEATURES = 2 * N_TAGS + 2 * N_TOKENS + 14


def features(page: Page) -> list[list[float]]:
    """Features of every node: tags and attribute words of its own and above, densities, place, siblings."""
    whole = max(1, page.nodes[0].chars)
    like = [Counter(c.tag for c in node.children) for node in page.nodes]
    above: list[tuple[list[float], list[float]]] = []
    rows = []
    for node in page.nodes:
        parent = node.parent
        tags, tokens = ([0.0] * N_TAGS, [0.0] * N_TOKENS) if parent is None else (above[parent.at][0][:], above[parent.at][1][:])
        own_tags, own_tokens = [0.0] * N_TAGS, [0.0] * N_TOKENS
        group = TAG_OF.get(node.tag)
        for k in node.tokens:
            own_tokens[k] = 1.0
        row = [0.0] * 14
        n = len(parent.children) if parent else 1
        own_text = "".join(page.pieces[k][1] for k in node.pieces)
        chars = node.chars
        row[0], row[1], row[2] = math.log1p(chars), node.link_chars / max(1, chars), math.log1p(node.inner)
        row[3], row[4] = node.inner / max(1, chars), float(node.depth)
        row[5], row[6], row[7] = node.begin / whole, chars / whole, (parent.chars / whole if parent else 1.0)
        row[8], row[9] = float(n), chars / max(1, parent.chars if parent else chars)
        row[10] = like[parent.at][node.tag] / n if parent else 1.0
        ends = own_text.count(". ") + own_text.endswith(".")
        row[11], row[12] = ends / max(1, len(own_text)) * 100, math.log1p(len(own_text))
        row[13] = math.log1p(max((len(c.pieces) and c.chars for c in node.children), default=0))
        if group is not None:
            own_tags[group] = 1.0
        rows.append(own_tags + tags + own_tokens + tokens + row)
        if group is not None:
            tags[group] = 1.0
        for k in node.tokens:
            tokens[k] = 1.0
        above.append((tags, tokens))
    return rows
