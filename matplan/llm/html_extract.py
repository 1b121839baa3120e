r"""Main text of web pages by minimum cut.

A page is cut into text blocks. A linear classifier gives each block its log odds of being content: what its ancestors'
element and class names say (fixed values), and a part learned from the pages themselves, on length, punctuation, kind and
place of the text. The odds become the capacities of the block's terminal edges. Smoothness edges join neighbours in page
order, and every block to its container and that to the next outer one (containers have no odds of their own). A maximum
flow finds the cheapest separation of content from boilerplate.

Learning takes at most FIT_PAGES pages that name their main element; blocks within it are content. How strong the edges
are is chosen on the same pages with all names hidden, where the cut has the most to do. Every step is linear in the page
but for the flow, whose graph has a node per run of like blocks.
"""

from __future__ import annotations

import re
from collections import Counter, deque
from dataclasses import dataclass
from html import unescape

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import text_or_empty

FIT_PAGES, FIT_CHARS = 300, 200_000
_TAG = re.compile(r"</?([a-zA-Z][a-zA-Z0-9:-]*)")
_STOP = re.compile(r"[>\"']")
_NAMES = re.compile(r"(?:^|\s)(?:class|id|role)\s*=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s>\"']+))", re.I)
_WORDS = re.compile(r"[a-z]+")
_SPACE = re.compile(r"\s+")
_END = re.compile(r"[.!?…][\"')\]]{0,4}\Z")
# Elements of HTML by how they show.
RAW = frozenset("script style noscript template iframe object svg math canvas audio video textarea select title".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
LEAF = frozenset("p li h1 h2 h3 h4 h5 h6 blockquote pre td th dt dd".split())
LIKE = frozenset("li dt dd td th tr option".split())
# Element and class names and what they say of the text below (log odds for content).
TAG_ODDS = {"article": 4.0, "main": 3.0, "nav": -6.0, "footer": -6.0, "aside": -6.0, "form": -6.0, "button": -6.0, "menu": -6.0, "dialog": -6.0, "header": -3.5, "p": 0.5, "blockquote": 0.5, "pre": 0.5, "head": -20.0}
NAME_ODDS = {
    **dict.fromkeys("article content post entry story main body text".split(), 1.5),
    **dict.fromkeys("ad ads advert adverts advertisement advertisements sponsor sponsored promo promotion banner".split(), -9.0),
    **dict.fromkeys("nav navbar navigation menu breadcrumb breadcrumbs footer sidebar sidebars aside widget related share sharing social toolbar pagination pager".split(), -9.0),
    **dict.fromkeys("comment comments reply replies discussion disqus respond".split(), -9.0),
    **dict.fromkeys("notice notices cookie cookies consent alert popup modal overlay newsletter subscribe signup login copyright disclaimer gdpr".split(), -9.0),
    **dict.fromkeys("header masthead topbar".split(), -3.5),
}
LINKED = -4.0  # a block that is mostly links
TEXT_LIMIT = 2.5  # what the learned part may say for or against a block
NEXT, CROSS, HOLD, OUTER = 0.6, 0.15, 0.8, 0.15  # edges: neighbours of one container, of two; block to container, container to outer
STRENGTHS = (0.25, 0.5, 1.0, 1.5)
#: Features of a text: constant, length, sentence end, heading, marks by word, words, distance from the page's middle, list or cell, very short.
PRIOR = np.array([-0.3, 1.0, 0.8, 0.5, 0.0, 0.0, 0.0, 0.0, 0.0])


@dataclass(slots=True)
class Block:
    text: str
    container: int
    tag: str
    odds: float  # of the names of all ancestors
    linked: int
    main: bool  # within the page's main element, and in nothing there that says otherwise


@dataclass(slots=True)
class _Open:
    name: str
    number: int
    odds: float
    block: bool
    below: int  # place of the next block element below in the stack, -1 for none
    main: bool


@dataclass(frozen=True)
class Model:
    weights: np.ndarray
    strength: float


DEFAULT = Model(PRIOR, 1.0)


def tokens(html: str):
    """(markup, whether it is a tag) in page order, in one pass: comments and declarations go; an unclosed quote makes
    every later tag end at its first ">", and a "<" after the last ">" is text."""
    at, n, last, quoted = 0, len(html), html.rfind(">"), True
    while at < n:
        lt = html.find("<", at)
        if lt < 0 or lt > last:
            break
        if lt > at:
            yield html[at:lt], False
        c = html[lt + 1 : lt + 2]
        if html.startswith("<!--", lt):
            end = html.find("-->", lt + 4)
            if end < 0:
                return
            at = end + 3
        elif c in ("!", "?"):
            at = html.find(">", lt) + 1
        elif c == "/" or c.isascii() and c.isalpha():
            end = _tag_end(html, lt) if quoted else -1
            if end < 0:
                quoted, end = False, html.find(">", lt)
            skip = yield html[lt : end + 1], True
            at = end + 1
            if skip is not None:  # the reader jumps over raw content
                at = skip(at)
                yield "", False
        else:
            yield "<", False
            at = lt + 1
    if at < n:
        yield html[at:], False


def _tag_end(html: str, at: int) -> int:
    """Place of the ">" that ends a tag, quoted ones aside; -1 if a quote stays open."""
    while True:
        m = _STOP.search(html, at)
        if m is None:
            return -1
        if m.group() == ">":
            return m.start()
        at = html.find(m.group(), m.end()) + 1
        if not at:
            return -1


class _Reader:
    """Blocks of one page. The stack's frames know their sums over all ancestors, so a block costs no walk up."""

    def __init__(self, html: str):
        self.html, self.blocks, self.parents = html, [], [0]
        self.stack: list[_Open] = []
        self.open: Counter = Counter()
        self.buffer: list[str] = []
        self.linked = 0
        self.absent: set[str] = set()
        self.mains = 0
        self._run()

    def _flush(self) -> None:
        if self.buffer:
            text = _SPACE.sub(" ", unescape("".join(self.buffer))).strip()
            if text:
                inner = self._inner()
                frame = self.stack[inner] if inner >= 0 else None
                top = self.stack[-1] if self.stack else None
                number, tag = (frame.number, frame.name) if frame else (0, "")
                self.blocks.append(Block(text, self.parents[number] if tag in LEAF else number, tag, top.odds if top else 0.0, self.linked, top.main if top else False))
            self.buffer.clear()
        self.linked = 0

    def _inner(self) -> int:
        """Place of the innermost block element."""
        if not self.stack:
            return -1
        return len(self.stack) - 1 if self.stack[-1].block else self.stack[-1].below

    def _pop_to(self, i: int) -> None:
        for f in self.stack[i:]:
            self.open[f.name] -= 1
        del self.stack[i:]

    def _close(self, name: str) -> None:
        if self.open[name]:
            for i in range(len(self.stack) - 1, -1, -1):
                if self.stack[i].name == name:
                    return self._pop_to(i)

    def _push(self, name: str, tag: str, block: bool) -> None:
        below, top = self._inner(), self.stack[-1] if self.stack else None
        odds, says, main = TAG_ODDS.get(name, 0.0), 0.0, name in ("article", "main")
        for groups in _NAMES.findall(tag):
            words = _WORDS.findall("".join(groups).lower())
            main = main or "main" in words
            found = [NAME_ODDS[w] for w in words if w in NAME_ODDS]
            if found:
                says += min(found) if min(found) < 0 else max(found)
        number = 0
        if block:
            number = len(self.parents)
            self.parents.append(self.stack[below].number if below >= 0 else 0)
        inside = bool(top and top.main)
        self.mains += main and not inside
        self.stack.append(_Open(name, number, odds + says + (top.odds if top else 0.0), block, below, (inside or main) and odds + says > -3.0))
        self.open[name] += 1

    def _raw_end(self, name: str, at: int) -> int:
        """Where the content of a raw element ends: after its closing tag; `at` for one that never closes, unless it is code."""
        if name not in self.absent:
            m = re.compile(rf"</{name}(?=[\s/>])[^>]*>", re.I).search(self.html, at)
            if m:
                return m.end()
            self.absent.add(name)
        return len(self.html) if name in ("script", "style") else at

    def _run(self) -> None:
        source = tokens(self.html)
        for t, is_tag in source:
            if not is_tag:
                if t:
                    self.buffer.append(t)
                    if self.open["a"]:
                        self.linked += len(t)
                continue
            m = _TAG.match(t)
            if not m:
                continue
            name, closing = m.group(1).lower(), t[1] == "/"
            if name in RAW:
                self._flush()
                if not closing and not t.endswith("/>"):
                    source.send(lambda at, name=name: self._raw_end(name, at))
                continue
            block = name not in INLINE
            if block:
                self._flush()
            elif name == "br":
                self.buffer.append(" ")
            if closing:
                self._close(name)
                continue
            if name in VOID:
                continue
            if name == "body":
                self._close("head")
            if block:  # a block ends an open paragraph; items and cells end their like
                i = self._inner()
                while i >= 0:
                    f = self.stack[i]
                    if f.name == "p" or f.name == name and name in LIKE:
                        self._pop_to(i)
                        break
                    if f.name != "p" and f.name not in LIKE:
                        break
                    i = f.below
            self._push(name, t, block)
        self._flush()


def text_features(found: list[Block]) -> np.ndarray:
    """A row per block; names of elements and classes have no part in it, but for headings and items."""
    n = max(1, len(found) - 1)
    rows = []
    for i, b in enumerate(found):
        length, words = len(b.text), b.text.count(" ") + 1
        marks = sum(b.text.count(c) for c in ".,;:")
        rows.append((1.0, min(length, 400) / 200, _END.search(b.text[-8:]) is not None, b.tag in ("h1", "h2", "h3"), min(1.0, 4 * marks / words), np.log1p(words) / 3, abs(2 * i / n - 1), b.tag in LIKE, length < 25))
    return np.array(rows, float).reshape(-1, len(PRIOR))


def log_odds(found: list[Block], model: Model, named: bool = True) -> np.ndarray:
    learned = np.clip(text_features(found) @ model.weights, -TEXT_LIMIT, TEXT_LIMIT)
    return learned + np.array([(b.odds if named else 0.0) + LINKED * (2 * b.linked > len(b.text)) for b in found])


def cut(found: list[Block], parents: list[int], odds: np.ndarray, strength: float) -> np.ndarray:
    """Which blocks are content. Successive blocks of one container and kind whose odds agree in sign are one node."""
    run, last = [], None
    for b, o in zip(found, odds.tolist()):
        key = (b.container, b.tag, o > 0)
        run.append(run[-1] + (key != last) if run else 0)
        last = key
    k = run[-1] + 1
    score = np.bincount(run, odds, k)
    if (score > 0).all() or (score <= 0).all():  # nothing to separate
        return np.full(len(found), bool((score > 0).all()))
    first = [0] * k
    for i in range(len(run) - 1, -1, -1):
        first[run[i]] = i
    container = [found[i].container for i in first]
    edges = [(i, i + 1, strength * (NEXT if container[i] == container[i + 1] else CROSS)) for i in range(k - 1)]
    node: dict[int, int] = {}  # containers, outwards as far as any block has them
    for i, c in enumerate(container):
        inner, weight = i, HOLD
        while c not in node:
            node[c] = k + len(node)
            edges.append((inner, node[c], strength * weight))
            inner, weight = node[c], OUTER
            if not c:
                break
            c = parents[c]
        else:
            edges.append((inner, node[c], strength * weight))
    keep = max_flow_cut(k + len(node), {i: float(s) for i, s in enumerate(score) if s > 0}, {i: -float(s) for i, s in enumerate(score) if s < 0}, edges)
    return np.array([r in keep for r in run])


def max_flow_cut(n: int, source: dict[int, float], sink: dict[int, float], edges: list[tuple[int, int, float]]) -> set[int]:
    """Nodes on the source side of a minimum cut, by level graphs and blocking flows. Ties go to the sink side."""
    s, t = n, n + 1
    to: list[int] = []
    cap: list[float] = []
    out: list[list[int]] = [[] for _ in range(n + 2)]

    def add(a: int, b: int, forward: float, back: float) -> None:
        out[a].append(len(to)), to.append(b), cap.append(forward)
        out[b].append(len(to)), to.append(a), cap.append(back)

    for i, c in source.items():
        add(s, i, c, 0.0)
    for i, c in sink.items():
        add(i, t, c, 0.0)
    for a, b, c in edges:
        add(a, b, c, c)
    eps = 1e-9
    while True:
        level = [-1] * (n + 2)
        level[s], queue = 0, deque([s])
        while queue and level[t] < 0:
            u = queue.popleft()
            for e in out[u]:
                if cap[e] > eps and level[to[e]] < 0:
                    level[to[e]] = level[u] + 1
                    queue.append(to[e])
        if level[t] < 0:
            return {i for i in range(n) if level[i] >= 0}
        at = [0] * (n + 2)
        path: list[int] = []
        u = s
        while True:
            if u == t:
                f = min(cap[e] for e in path)
                for e in path:
                    cap[e] -= f
                    cap[e ^ 1] += f
                k = next(j for j, e in enumerate(path) if cap[e] <= eps)
                u = to[path[k] ^ 1]
                del path[k:]
                continue
            while at[u] < len(out[u]):
                e = out[u][at[u]]
                if cap[e] > eps and level[to[e]] == level[u] + 1:
                    break
                at[u] += 1
            if at[u] < len(out[u]):
                path.append(e)
                u = to[e]
            elif u == s:
                break
            else:
                level[u] = -1
                u = to[path.pop() ^ 1]


def extract(html: str | None, model: Model = DEFAULT) -> str:
    """The main text; empty for null, empty or textless pages. Long and malformed pages are read to their end."""
    page = _Reader(html or "")
    if not page.blocks:
        return ""
    keep = cut(page.blocks, page.parents, log_odds(page.blocks, model), model.strength)
    return "\n".join(b.text for b, k in zip(page.blocks, keep) if k)


def fit(htmls: list[str], steps: int = 25, weight: float = 200.0, pull: float = 2.0) -> Model:
    """Learn from pages that name exactly one main element: a logistic regression drawn towards PRIOR (as if the pages held
    `weight` blocks in all), on the features alone; then the edges' strength that labels most text right with names hidden.
    Without such pages, or with blocks of one kind only: DEFAULT."""
    pages = [p for p in (_Reader(h) for h in htmls) if p.mains == 1 and p.blocks]
    if not pages:
        return DEFAULT
    x = np.concatenate([text_features(p.blocks) for p in pages])
    y = np.array([b.main for p in pages for b in p.blocks], float)
    linked = np.array([LINKED * (2 * b.linked > len(b.text)) for p in pages for b in p.blocks])
    if y.min() == y.max():
        return DEFAULT
    each = np.where(y > 0, 0.5 / y.sum(), 0.5 / (1 - y).sum()) * weight  # both kinds weigh the same
    w = PRIOR.copy()
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(x @ w + linked, -30, 30)))
        gradient = x.T @ (each * (p - y)) + pull * (w - PRIOR)
        curve = (x * (each * p * (1 - p))[:, None]).T @ x + pull * np.eye(len(w))
        move = np.linalg.solve(curve, gradient)
        w = w - move * min(1.0, 2.0 / max(1e-9, float(np.abs(move).max())))
    right = {s: 0.0 for s in STRENGTHS}
    for p in pages:
        odds = log_odds(p.blocks, Model(w, 1.0), named=False)
        size, truth = np.array([len(b.text) for b in p.blocks]), np.array([b.main for b in p.blocks])
        for s in STRENGTHS:
            right[s] += float(size[cut(p.blocks, p.parents, odds, s) == truth].sum()) / float(size.sum())
    best = max(STRENGTHS, key=lambda s: (round(right[s] / len(pages), 4), -abs(s - 1.0)))
    return Model(w, best)


def fit_pages(pages: DataFrame, id_col: str = "page_id", html_col: str = "html", most: int = FIT_PAGES) -> Model:
    """`fit` on at most `most` pages of at most FIT_CHARS characters: those whose ids have the least hashes (then texts, of
    repeated ids), whatever the order of the rows."""
    ids = [r[0] for r in pages.select(id_col).where(F.col(id_col).isNotNull()).distinct().orderBy(F.xxhash64(id_col), id_col).limit(most).collect()]
    html = F.col(html_col)
    rows = pages.where(F.col(id_col).isin(ids) & (F.length(html) <= FIT_CHARS)).select(html.alias("h"), F.xxhash64(id_col).alias("k"), F.xxhash64(html).alias("t"))
    return fit([r.h for r in rows.orderBy("k", "t").limit(most).collect()]) if ids else DEFAULT


def extract_pages(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html", model: Model | None = None) -> DataFrame:
    """page_id, url, text, n_chars for every row, with the costs of `model` (learned from the pages if none is given).

    Null html is empty and gives an empty text; null ids and urls stay. Repeated rows each have their text. Pages of any
    length are read whole; an empty table gives an empty one; columns beyond the three named are left out."""
    learned = model or fit_pages(pages, id_col, html_col)
    rows = pages.select(F.col(id_col).cast("long").alias("page_id"), F.col(url_col).cast("string").alias("url"), text_or_empty(html_col).alias("html"))

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 256):
                part = batch.slice(i, 256)
                texts = [extract(h, learned) for h in part.column("html").to_pylist()]
                yield pa.RecordBatch.from_arrays([part.column("page_id"), part.column("url"), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return rows.mapInArrow(run, "page_id long, url string, text string, n_chars long")
