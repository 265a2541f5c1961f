"""Main text of web pages: boosted trees over DOM nodes, decoded along the tree.

A page becomes a tree of its block elements, with each run of text between block borders as a
leaf. Features of all nodes of a batch are computed at once (subtree sums level by level).
Decoding maximises the likelihood among labellings where a dropped node has only dropped
descendants, so an ancestor and a descendant never contradict each other.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_batches

#: Elements within a line; all others are blocks.
_INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr nobr".split())
_VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
#: Elements whose content is no text of the page.
_RAW = frozenset("script style noscript template svg iframe object textarea title math canvas audio video".split())
#: Those of them that run to the end of the page if nothing closes them, as in browsers.
_ENDLESS = frozenset("script style iframe textarea title".split())
#: Elements that leave an open head open.
_IN_HEAD = frozenset("title meta link base basefont bgsound style script noscript template".split())
#: Longest attributes whose groups are remembered.
_MEMO_CHARS = 400
_CLOSES = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",), "p": ("p",)}
_SCOPES = frozenset("ul ol dl table div section article main body aside nav header footer form select blockquote".split())
_KINDS = ["nav", "header", "footer", "aside", "form", "button", "article", "main", "section", "div", "p", "heading", "list", "li", "table", "quote", "pre", "figure", "body", "other", "text"]
_KIND = {k: i for i, k in enumerate(_KINDS)} | {f"h{i}": 11 for i in range(1, 7)} | {"ul": 12, "ol": 12, "dl": 12, "dd": 13, "dt": 13, "tr": 14, "td": 14, "th": 14, "tbody": 14, "thead": 14, "blockquote": 15, "figcaption": 17, "html": 18, "select": 4, "label": 4, "fieldset": 4, "input": 4, "option": 4, "dialog": 5, "menu": 0}
#: Words of class, id and role attributes, by what they tell.
_TOKENS = [
    {"nav", "menu", "navbar", "navigation", "topnav", "breadcrumb", "breadcrumbs", "pagination", "pager", "tabs", "toc"},
    {"header", "masthead", "banner", "topbar", "top", "logo", "branding"},
    {"footer", "colophon", "copyright", "legal", "bottom", "contentinfo"},
    {"sidebar", "side", "widget", "widgets", "related", "recommended", "recommendations", "trending", "rail", "complementary", "popular", "more"},
    {"ad", "ads", "advert", "adverts", "advertisement", "sponsored", "sponsor", "promo", "promotion", "adsense", "dfp"},
    {"comment", "comments", "commentlist", "reply", "replies", "discussion", "disqus", "responses", "response", "respond"},
    {"cookie", "cookies", "consent", "notice", "gdpr", "alert", "newsletter", "popup", "modal", "subscribe", "subscription", "signup", "paywall", "overlay", "warning"},
    {"share", "social", "sharing", "tags", "tag", "meta", "byline", "author"},
    {"search", "login", "contact", "form", "signin", "register"},
    {"article", "content", "post", "entry", "story", "main", "body", "text"},
]
#: Where markup begins, and the rest of a tag; no part of it can match in two ways, so a failure costs one pass.
_OPEN = re.compile(r"<(?:(!--)|([!?])|(/?)([a-zA-Z][a-zA-Z0-9:-]*))")
_REST = re.compile(r"""((?>[^>"'=]+|=\s*+(?>"[^"]*"|'[^']*')?+|["'])*+)>""")
_ATTR = re.compile(r"""(?:^|\s)(class|id|role)\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+)""", re.I)
_WORD = re.compile(r"[a-z]+")
_END_OF_RAW = {t: re.compile(rf"</{t}\s*>", re.I) for t in _RAW}


def _groups(attributes: str) -> int:
    words = {w for _, value in _ATTR.findall(attributes) for w in _WORD.findall(value.lower())}
    return sum(1 << i for i, tokens in enumerate(_TOKENS) if words & tokens)


class Forest:
    """Block trees of many pages in flat lists; parents come before children."""

    def __init__(self):
        self.parent, self.kind, self.groups, self.depth, self.page = [], [], [], [], []
        self.text: list[list[str] | None] = []
        self.linked: list[int] = []
        self.pages = 0
        self._memo: dict[str, int] = {}

    def _node(self, parent: int, kind: int, groups: int, text: list[str] | None) -> int:
        self.parent.append(parent)
        self.kind.append(kind)
        self.groups.append(groups)
        self.depth.append(self.depth[parent] + 1 if parent >= 0 else 0)
        self.page.append(self.pages)
        self.text.append(text)
        self.linked.append(0)
        return len(self.parent) - 1

    def add(self, source: str | None) -> None:
        """Parses one page in linear time; broken nesting is mended as browsers do for the common cases.

        A tag that the page's end cuts off is markup, and goes; a head without an end closes at the
        first text or element that belongs to the body.
        """
        source = source or ""
        root = self._node(-1, _KIND["body"], 0, None)
        names, nodes = ["html"], [root]  # the open elements; inline ones carry their block's node
        blocks = [0]  # how many of the open elements up to each are blocks
        where: dict[str, list[int]] = {}  # an element's places among the open ones
        scopes = [0]
        leaf, place, end = -1, 0, len(source)
        head, unclosed = False, set()

        def put(piece: str) -> None:
            nonlocal leaf, head
            if head:
                if not piece.strip():
                    return
                head = False
            if leaf < 0:
                if not piece.strip():
                    return
                leaf = self._node(nodes[-1], _KIND["text"], 0, [])
            self.text[leaf].append(piece)
            if where.get("a"):
                self.linked[leaf] += len(piece)

        def push(tag: str, node: int) -> None:
            where.setdefault(tag, []).append(len(names))
            if tag in _SCOPES:
                scopes.append(len(names))
            blocks.append(blocks[-1] + (tag not in _INLINE))
            names.append(tag)
            nodes.append(node)

        def cut(at: int) -> None:
            while len(names) > at:
                tag = names.pop()
                where[tag].pop()
                if scopes[-1] == len(names):
                    scopes.pop()
            del nodes[at:], blocks[at:]

        while place < end:
            m = _OPEN.search(source, place)
            start = m.start() if m else end
            if start > place:
                put(source[place:start])
            if m is None:
                break
            if m.group(1):
                close = source.find("-->", start + 2)
                place = close + 3 if close >= 0 else end
                continue
            if m.group(2):
                close = source.find(">", start)
                place = close + 1 if close >= 0 else end
                continue
            rest = _REST.match(source, m.end())
            if rest is None:
                break
            place, tag, closing, attributes = rest.end(), m.group(4).lower(), m.group(3), rest.group(1)
            if tag == "head":
                head = not closing
                continue
            if tag == "body":
                head = False
                if not closing:
                    self.groups[root] |= self._group(attributes)
                continue
            if tag == "html":
                continue
            if head and tag not in _IN_HEAD:
                head = False
            if closing:
                at = where[tag][-1] if where.get(tag) else 0
                if tag == "br":
                    put(" ")
                elif at and not (tag in _INLINE and blocks[-1] > blocks[at]):
                    if blocks[-1] > blocks[at - 1]:
                        leaf = -1
                    cut(at)
                continue
            if tag in _RAW:
                if not attributes.endswith("/"):
                    close = _END_OF_RAW[tag].search(source, place) if tag not in unclosed else None
                    if close:
                        place = close.end()
                    elif tag in _ENDLESS:
                        place = end
                    else:
                        unclosed.add(tag)
                continue
            if tag == "br":
                put(" ")
                continue
            if tag in _VOID:
                if tag == "hr":
                    leaf = -1
                continue
            if tag in _INLINE:
                push(tag, nodes[-1])
                continue
            ended = ("p", *_CLOSES.get(tag, ()))
            while (last := max([where[t][-1] for t in ended if where.get(t)], default=0)) > scopes[-1]:
                name = names[last]
                cut(last)
                if name != "p" or tag == "p":
                    break
            leaf = -1
            push(tag, self._node(nodes[-1], _KIND.get(tag, _KIND["other"]), self._group(attributes), None))
        self.pages += 1

    def _group(self, attributes: str) -> int:
        if not attributes or attributes.isspace():
            return 0
        if len(attributes) > _MEMO_CHARS:
            return _groups(attributes)
        found = self._memo.get(attributes)
        if found is None:
            if len(self._memo) > 50_000:
                self._memo.clear()
            self._memo[attributes] = found = _groups(attributes)
        return found

    def raw_texts(self) -> list[str]:
        return ["".join(t) if t else "" for t in self.text]

    def clean_texts(self) -> list[str]:
        """Text of each leaf: references decoded, white space turned into single spaces, trimmed."""
        out = []
        for t in self.text:
            s = "".join(t) if t else ""
            out.append(" ".join((html.unescape(s) if "&" in s else s).split()))
        return out

    def arrays(self) -> dict[str, np.ndarray]:
        a = {k: np.array(getattr(self, k), np.int64) for k in ("parent", "kind", "groups", "depth", "page", "linked")}
        a["levels"] = np.argsort(a["depth"], kind="stable")
        a["starts"] = np.r_[0, np.cumsum(np.bincount(a["depth"]))] if len(a["depth"]) else np.zeros(1, np.int64)
        return a

    @staticmethod
    def bottom_up(a: dict[str, np.ndarray]):
        """(nodes, their parents) for each depth from the deepest, roots left out."""
        for d in range(len(a["starts"]) - 2, 0, -1):
            own = a["levels"][a["starts"][d] : a["starts"][d + 1]]
            yield own, a["parent"][own]

    @staticmethod
    def top_down(a: dict[str, np.ndarray]):
        for d in range(1, len(a["starts"]) - 1):
            own = a["levels"][a["starts"][d] : a["starts"][d + 1]]
            yield own, a["parent"][own]

    def features(self, a: dict[str, np.ndarray]) -> np.ndarray:
        n, parent, kind = len(a["parent"]), a["parent"], a["kind"]
        raw = self.raw_texts()
        chars = np.array([len(t) for t in raw], float)
        words = np.array([t.count(" ") + 1 if t else 0 for t in raw], float)
        stops = np.array([t.count(".") + t.count("!") + t.count("?") + t.count(",") for t in raw], float)
        is_leaf, is_p = (kind == _KIND["text"]).astype(float), (kind == _KIND["p"]).astype(float)
        sums = np.stack([chars, a["linked"].astype(float), words, stops, is_leaf, is_p, np.ones(n)], 1)
        for own, above in self.bottom_up(a):
            np.add.at(sums, above, sums[own])
        up = np.maximum(parent, 0)
        kids = np.bincount(up[parent >= 0], minlength=n).astype(float)
        # place among siblings
        order = np.lexsort((np.arange(n), parent))
        first = np.r_[True, np.diff(parent[order]) != 0]
        place = np.arange(n) - np.maximum.accumulate(np.where(first, np.arange(n), 0))
        index = np.empty(n)
        index[order] = place
        root = np.flatnonzero(parent < 0)[a["page"]]
        # marks of all ancestors
        mark = a["groups"] | (1 << (16 + kind))
        above = np.zeros(n, np.int64)
        for own, up_ in self.top_down(a):
            above[own] = above[up_] | mark[up_]
        page_chars, own_chars = np.maximum(sums[root, 0], 1), sums[:, 0]
        per_leaf = own_chars / np.maximum(sums[:, 4], 1)
        siblings = np.where(parent >= 0, kids[up], 1)
        cols = [
            *((kind == k) for k in range(len(_KINDS))),
            *((kind[up] == k) for k in (9, 10, 11, 12, 13, 14, 18)),
            *((a["groups"] >> g & 1) for g in range(len(_TOKENS))),
            *((above >> g & 1) for g in range(len(_TOKENS))),
            *((above >> (16 + k) & 1) for k in (0, 1, 2, 3, 4, 5, 6, 7, 8, 12)),
            a["depth"],
            np.log1p(own_chars),
            sums[:, 1] / np.maximum(own_chars, 1),
            np.log1p(sums[:, 2]),
            sums[:, 3] / np.maximum(sums[:, 2], 1),
            np.log1p(own_chars / sums[:, 6]),
            np.log1p(per_leaf),
            sums[:, 5],
            kids,
            siblings,
            index / np.maximum(siblings, 1),
            own_chars / np.maximum(sums[up, 0], 1),
            own_chars / page_chars,
            np.log1p(np.maximum(sums[up, 0] - own_chars, 0) / np.maximum(siblings - 1, 1)),
            (np.arange(n) - root) / np.maximum(sums[root, 6], 1),
            sums[up, 1] / np.maximum(sums[up, 0], 1),
            np.log1p(sums[up, 5]),
        ]
        return np.stack([np.asarray(c, np.float32) for c in cols], 1)

    def decode(self, logits: np.ndarray, a: dict[str, np.ndarray]) -> np.ndarray:
        """The likeliest labelling in which nothing is kept below what is dropped; roots are kept."""
        keep = -np.logaddexp(0, -logits)
        drop = -np.logaddexp(0, logits)
        below_drop, best_below = drop.copy(), np.zeros(len(logits))
        for own, above in self.bottom_up(a):
            np.add.at(below_drop, above, below_drop[own])
            np.add.at(best_below, above, np.maximum(below_drop[own], keep[own] + best_below[own]))
        kept = a["parent"] < 0
        for own, above in self.top_down(a):
            kept[own] = kept[above] & (keep[own] + best_below[own] >= below_drop[own])
        return kept


def extract_batch(pages: list[str | None], model) -> list[str]:
    forest = Forest()
    for p in pages:
        forest.add(p)
    a = forest.arrays()
    kept = forest.decode(model.logits(forest.features(a)), a)
    blocks: list[list[str]] = [[] for _ in pages]
    texts = forest.clean_texts()
    for i in np.flatnonzero(kept & (a["kind"] == _KIND["text"])).tolist():
        if texts[i]:
            blocks[forest.page[i]].append(texts[i])
    return [" ".join(b) for b in blocks]


def extract_text(pages: DataFrame) -> DataFrame:
    """Per row: page_id, url, text, n_chars (code points); no shuffle.

    Null, empty and markup-free pages: the first two give an empty text, plain text is judged like any
    block. Rows are independent, so repeated rows and null ids come through; extra columns are ignored.
    The model is learned once on the driver from made-up pages, and broadcast.
    """
    from .page_model import train

    shared = pages.sparkSession.sparkContext.broadcast(train())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, 200):
                part = batch.slice(lo, 200)
                text = extract_batch(part.column(2).to_pylist(), shared.value)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return bounded_batches(pages).select(F.col("page_id").cast("long"), "url", "html").mapInArrow(run, "page_id long, url string, text string, n_chars long")
