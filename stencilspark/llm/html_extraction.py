"""Main-text extraction by minimum-cut labelling.

A page's tags are read once into text blocks.  A classifier of tag, class and text signs gives each block the log-odds of content against
boilerplate; these become the capacities to the source (content) and the sink (boilerplate).  Edges between blocks
next to each other, and between blocks of the same parent element, make it cost something to label neighbours
differently; they are of the size of the text's log-odds, so that a short or linked line of an article stays with it and a lone line
among links goes with them.  Between two regions (elements that say article, menu, advert and the like) edges are weak, as signs of
regions are stronger than closeness.  The maximum flow's residual graph separates content from boilerplate.

Defined cases: null html is empty and gives an empty text; broken and cut-off markup is read as far as it goes (a tag that
never ends is dropped); repeated page_ids are pages like any other, as are null ones; long pages count whole, in time that grows with their
length; blocks between which the cut is tied are boilerplate; an empty table gives an empty result; only page_id, url and the html
are read, so other columns may have any names.
"""

from __future__ import annotations

import html as entities
import math
import re
from collections import deque

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .bpe import batches_of_strings
from .common import lean, small_batches

_PIECE = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(>|\Z)|<(?=/?[a-zA-Z])[^>]*(?:>|\Z)|[^<]+|<", re.S)
_SIGN = re.compile(r"""(?:^|\s)(class|id|role|hidden|style|aria-hidden)(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
_SPACE = re.compile(r"\s+")
_WORDS = re.compile(r"[a-z]+")
#: Elements whose inside is no markup, or no text.
RAW = frozenset("script style noscript template textarea title svg math iframe object select option datalist canvas head".split())
VERBATIM = frozenset("script style textarea title iframe noscript".split())
VOID = frozenset("area base br col embed hr img input link meta source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr img".split())
BOILERPLATE = frozenset("nav footer aside form header menu dialog button fieldset".split())
CONTENT = frozenset("article main".split())
BAD_WORDS = frozenset("ad ads adv advert adverts advertisement advertising banner sponsor sponsored promo promotion nav navbar navigation menu breadcrumb breadcrumbs sidebar side aside footer foot header masthead topbar cookie cookies consent notice gdpr popup modal overlay newsletter subscribe subscription signup login share sharing social related recommended recommendations comment comments reply replies disqus respond pagination pager widget toolbar copyright legal disclaimer hidden skip".split())
GOOD_WORDS = frozenset("article articles content main story post entry body text page".split())
_CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul li".split())
_SAME = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr"}, "td": {"td", "th"}, "th": {"td", "th"}, "option": {"option"}}
#: Log-odds of regions: hidden or not text, marked as boilerplate, marked as article, outside the article that a page marks.
HARD, MARKED, ARTICLE, OUTSIDE = 60.0, 9.0, 1.6, -5.0


class Element:
    __slots__ = ("cost", "depth", "name", "parent", "raw", "region")

    def __init__(self, name: str, parent: Element | None, cost: float, raw: bool):
        self.name, self.parent, self.cost, self.raw = name, parent, cost, raw
        self.depth = parent.depth + 1 if parent else 0
        self.region = parent.region if parent and cost == parent.cost else self


def element_cost(name: str, signs: str, within: float) -> float:
    """Log-odds of content that an element passes on to what it holds.

    The innermost article or main element starts anew; anything that says boilerplate inside it counts again.
    """
    out = within
    if name in BOILERPLATE:
        out = min(within, -MARKED) if name != "header" or within <= 0 else within
    elif name in CONTENT:
        out = ARTICLE if within > -MARKED else within
    if signs:
        words: set[str] = set()
        hidden = False
        for key, value in _SIGN.findall(signs):
            key, value = key.lower(), value.strip("\"'").lower()
            hidden |= key == "hidden" or (key == "aria-hidden" and value == "true") or (key == "style" and "display:none" in value.replace(" ", ""))
            if key in ("class", "id", "role"):
                words.update(_WORDS.findall(value))
        if hidden:
            out = -HARD
        elif words & BAD_WORDS and name not in ("body", "html", "article", "main"):
            out = min(out, -MARKED)
        elif words & GOOD_WORDS and -MARKED < out < ARTICLE:
            out = min(ARTICLE, out + 0.8)
    return out


class Blocks:
    """Text blocks of a page in order: text, element, characters inside links."""

    def __init__(self, page: str):
        self.text: list[str] = []
        self.element: list[Element] = []
        self.linked: list[int] = []
        self.has_article = False
        self._parts: list[str] = []
        self._link_chars = 0
        self._read(page)

    def _flush(self, element: Element) -> None:
        if self._parts:
            text = _SPACE.sub(" ", "".join(self._parts)).strip()
            if text:
                self.text.append(text)
                self.element.append(element)
                self.linked.append(self._link_chars)
            self._parts, self._link_chars = [], 0

    def _read(self, page: str) -> None:
        root = Element("", None, 0.0, False)
        stack, links, verbatim = [root], 0, ""
        at: dict[str, list[int]] = {}  # places of open elements in the stack, by name
        solid = [0]  # places of those that are not inline
        block = root
        pos, size = 0, len(page)

        def close(k: int) -> None:
            nonlocal links
            while len(stack) > k:
                e = stack.pop()
                at[e.name].pop()
                if solid[-1] == len(stack):
                    solid.pop()
                links -= e.name == "a"

        def last(names) -> int:
            return max((at[x][-1] for x in names if at.get(x)), default=0)

        while pos < size:
            if verbatim:
                end = re.compile(rf"</{verbatim}(?=[\s/>]|\Z)", re.I).search(page, pos)
                pos = end.start() if end else size
                verbatim = ""
                continue
            m = _PIECE.match(page, pos)
            pos = m.end()
            piece = m.group()
            if piece[0] != "<" or piece == "<":
                if not stack[-1].raw:
                    shown = entities.unescape(piece)
                    self._parts.append(shown)
                    if links:
                        self._link_chars += len(shown)
                continue
            name = (m.group(2) or "").lower()
            if not name or m.group(4) != ">":
                continue  # a comment, a declaration, or a tag that never ends
            inline = name in INLINE
            if not inline:
                self._flush(block)
            if m.group(1):
                k = last((name,))
                if name == "p" and not k:
                    continue
                if k and not (inline and solid[-1] > k):  # an inline end tag doesn't close blocks
                    close(k)
            elif name not in VOID:
                if name in _CLOSES_P and stack[solid[-1]].name == "p":
                    close(solid[-1])
                if name in _SAME:
                    k = last(_SAME[name])
                    if k > last(("ul", "ol", "table", "dl", "div", "select")):
                        close(k)
                if not m.group(3).endswith("/") or name not in ("svg", "math"):
                    up = stack[-1]
                    e = Element(name, up, element_cost(name, m.group(3), up.cost), up.raw or name in RAW)
                    self.has_article |= name in CONTENT
                    if name == "body":
                        e.raw = False
                    if not inline:
                        solid.append(len(stack))
                    at.setdefault(name, []).append(len(stack))
                    stack.append(e)
                    links += name == "a"
                    if name in VERBATIM:
                        verbatim = name
            if not inline:
                block = stack[solid[-1]]
        self._flush(block)


def text_odds(text: str, name: str, linked: int, link_weight: float) -> float:
    """Log-odds of a block by its text alone: long, unlinked, punctuated text and headings are more likely content."""
    words = text.count(" ") + 1
    out = min(2.5, 0.9 * math.log1p(words) - 2.4)
    out -= link_weight * linked / max(1, len(text))
    return out + 1.0 * (name[:1] == "h" and name[1:].isdigit()) + 0.7 * (text[-1] in ".!?…\"”")


def costs(b: Blocks) -> tuple[list[float], list[float]]:
    """(capacity from the source, capacity to the sink) of each block: what it costs to call it boilerplate, or content."""
    source, sink = [], []
    for text, e, linked in zip(b.text, b.element, b.linked, strict=True):
        own = e.cost
        if own > -MARKED:
            if b.has_article and own < ARTICLE:
                own = OUTSIDE  # what a page has outside the article that it marks
                own += min(0.0, text_odds(text, e.name, linked, 4.0))
            else:
                own += text_odds(text, e.name, linked, 1.5 if b.has_article else 4.0) + (0.0 if b.has_article else 2.0)
        source.append(max(own, 0.0))
        sink.append(max(-own, 0.0))
    return source, sink


class Flow:
    """Maximum flow by shortest augmenting levels, for undirected smoothness edges and two terminals."""

    def __init__(self, source: list[float], sink: list[float]):
        # flow along source - block - sink needs no search
        self.left = [max(0.0, a - min(a, b)) for a, b in zip(source, sink, strict=True)]
        self.right = [max(0.0, b - min(a, b)) for a, b in zip(source, sink, strict=True)]
        self.edges: list[list[int]] = [[] for _ in source]
        self.to: list[int] = []
        self.cap: list[float] = []

    def join(self, u: int, v: int, capacity: float) -> None:
        for x, y in ((u, v), (v, u)):
            self.edges[x].append(len(self.to))
            self.to.append(y)
            self.cap.append(capacity)

    def _levels(self) -> list[int]:
        level = [-1] * len(self.edges)
        todo = deque(k for k, c in enumerate(self.left) if c > 1e-9)
        for k in todo:
            level[k] = 0
        while todo:
            u = todo.popleft()
            for e in self.edges[u]:
                v = self.to[e]
                if self.cap[e] > 1e-9 and level[v] < 0:
                    level[v] = level[u] + 1
                    todo.append(v)
        return level

    def run(self) -> list[bool]:
        """Which blocks stay on the source's side."""
        while True:
            level = self._levels()
            if not any(level[k] >= 0 and c > 1e-9 for k, c in enumerate(self.right)):
                return [x >= 0 for x in level]
            nxt = [0] * len(self.edges)
            for s in range(len(self.edges)):
                while self.left[s] > 1e-9 and level[s] == 0:
                    path: list[int] = []
                    u = s
                    while self.right[u] <= 1e-9:
                        for k in range(nxt[u], len(self.edges[u])):
                            e = self.edges[u][k]
                            if self.cap[e] > 1e-9 and level[self.to[e]] == level[u] + 1:
                                nxt[u] = k
                                path.append(e)
                                u = self.to[e]
                                break
                        else:
                            nxt[u] = len(self.edges[u])
                            level[u] = -2
                            if not path:
                                break
                            u = self.to[path.pop() ^ 1]
                    if level[s] != 0 or self.right[u] <= 1e-9:
                        break
                    pushed = min([self.left[s], self.right[u], *(self.cap[e] for e in path)])
                    self.left[s] -= pushed
                    self.right[u] -= pushed
                    for e in path:
                        self.cap[e] -= pushed
                        self.cap[e ^ 1] += pushed


def labels(b: Blocks, near: float = 1.2, same_parent: float = 1.0, across: float = 0.05) -> list[bool]:
    """True for content.

    near: capacity between blocks in a row, the less the more levels the tree has between them; same_parent: between blocks in a row
    under one parent; across: share of it that is left between two regions.
    """
    source, sink = costs(b)
    flow = Flow(source, sink)
    last: dict[int, int] = {}
    for k, e in enumerate(b.element):
        if k:
            before = b.element[k - 1]
            flow.join(k - 1, k, near / (1 + abs(e.depth - before.depth)) * (1.0 if e.region is before.region else across))
        parent = id(e.parent)
        if parent in last:
            flow.join(last[parent], k, same_parent * (1.0 if e.region is b.element[last[parent]].region else across))
        last[parent] = k
    return flow.run()


def decided_by_cut(b: Blocks) -> int:
    """Blocks whose label differs from what their own log-odds say."""
    source, sink = costs(b)
    return sum((a > z) != keep for a, z, keep in zip(source, sink, labels(b), strict=True))


def main_text(page: str) -> str:
    b = Blocks(page)
    return " ".join(t for t, keep in zip(b.text, labels(b), strict=True) if keep)


def extract(pages: DataFrame, html: str = "html") -> DataFrame:
    """page_id, url, text, n_chars, n_blocks (kept) - a row for each page."""
    small_batches(pages.sparkSession)

    def run(batches):
        for batch, texts in batches_of_strings(batches):
            out, kept = [], []
            for t in texts:
                b = Blocks(t)
                keep = labels(b)
                out.append(" ".join(x for x, k in zip(b.text, keep, strict=True) if k))
                kept.append(sum(keep))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(out, pa.string()), pa.array([len(x) for x in out], pa.int64()), pa.array(kept, pa.int64())], ["page_id", "url", "text", "n_chars", "n_blocks"])

    return pages.select("page_id", "url", F.col(html).alias("html")).mapInArrow(lean(run), "page_id long, url string, text string, n_chars long, n_blocks long")
