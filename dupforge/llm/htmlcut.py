"""Main text of web pages by a minimum cut.

A page is read into blocks of text. A linear classifier over what a block looks like gives each block a cost for being called
content and one for being called boilerplate; these are the capacities to the two terminals. Smoothness edges join
neighbours in page order, blocks with a close common ancestor, and each block with the nearest element above it whose
tag or name says what it holds (a node of its own, bound to its terminal). The minimum cut is the cheapest labelling:
looks alone would take an advert in whole sentences for text and a short line of an article for boilerplate; the edges
turn both.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter, deque
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# Possessive, so that reading is linear in the page; a tag or comment that is never closed lasts to the end of the page.
_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<[!?][^>]*+(?:>|\Z)|</(?![A-Za-z])[^>]*+(?:>|\Z)|<(/?)([A-Za-z][^\s/>]*+)((?:[^>\"'=]++|=\s*+(?:\"[^\"]*+\"|'[^']*+')?+|[\"'])*+)(?:>|\Z)", re.S)
_ATTRIBUTE = re.compile(r"(class|id|role|aria-label|hidden|style)\s*(?:=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+)))?", re.I)
_NAME = re.compile(r"[A-Za-z]+")
_SPACE = re.compile(r"\s+")

#: Element classes of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style noscript template textarea title iframe noembed noframes xmp".split())
FOREIGN = {"svg": "foreignobject desc", "math": "mi mn mo ms mtext annotation-xml"}
FALLBACK = frozenset("audio canvas select video".split())
BLOCK = frozenset("address article aside audio blockquote body br button canvas center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html li legend main menu nav ol option p pre section select summary table tbody td tfoot th thead tr ul video".split())
CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul".split())
OWN_KIND = {"li": "ul ol menu", "dt": "dl", "dd": "dl", "tr": "table", "td": "tr table", "th": "tr table", "option": "select"}

#: Tags, roles and names that speak for or against content.
BAD_TAGS = frozenset("nav footer aside form header button fieldset legend dialog menu".split()) | FALLBACK
GOOD_TAGS = frozenset("article main".split())
BAD_NAMES = frozenset(
    "ad ads advert adverts advertisement advertising alert banner breadcrumb breadcrumbs comment comments commentlist complementary consent contentinfo cookie cookies dialog disqus footer gdpr header login masthead menu modal nav navbar navigation newsletter notice notices outbrain pager pagination popup promo promoted promotion reply replies related respond search share sharing sidebar signup skip social sponsor sponsored subscribe subscription taboola toolbar topbar widget widgets".split()
)
GOOD_NAMES = frozenset("article body content entry main post story text".split())


@dataclass
class Node:
    tag: str
    parent: Node | None
    depth: int
    bad: int
    good: int
    hidden: bool
    names: frozenset


@dataclass
class Block:
    """text: white space folded. raw: as read. part_of: number of the block that the page itself makes of it and its neighbours;
    they differ where a marked element stands within a line."""

    node: Node
    text: str
    linked: int
    raw: str
    part_of: int


@dataclass(frozen=True)
class CutSpec:
    """Weights of the classifier (positive: content) and of the smoothness edges.

    look: weights of ``looks``, as ``fit_looks`` learns them; together they move a cost by at most ``most_from_looks``.
    good_name: within an element whose name speaks for content. hold: edge between a block and its nearest telling element; it
    exceeds looks and all other edges that leave the element, so that an advert within an article doesn't pass for
    text. neighbour, sibling: edges between blocks at most ``window`` apart; ``across``: their share where they leave an element.
    """

    look: tuple[float, ...] = (1.2, -3.0, 0.4, 0.6, 0.8, -0.4)
    most_from_looks: float = 2.5
    good_name: float = 1.0
    hold: float = 6.0
    neighbour: float = 0.8
    sibling: float = 0.8
    across: float = 0.25
    window: int = 3


def _marks(attributes: str) -> tuple[frozenset, bool]:
    names, hidden = [], False
    for key, a, b, c in _ATTRIBUTE.findall(attributes):
        key, value = key.lower(), (a or b or c).lower()
        if key == "hidden":
            hidden = True
        elif key == "style":
            hidden = hidden or "display:none" in value.replace(" ", "")
        else:
            names += _NAME.findall(value)
    return frozenset(names), hidden


def _opened(tag: str, attributes: str, parent: Node | None) -> Node:
    names, hidden = _marks(attributes) if attributes else (frozenset(), False)
    named = names & BAD_NAMES
    if parent is not None and parent.good >= 2:  # an article's own heading is not the page's
        named, tag_bad = named - {"header"}, tag in BAD_TAGS and tag != "header"
    else:
        tag_bad = tag in BAD_TAGS
    bad = int(tag_bad or bool(named and tag not in ("html", "body", "article", "main")))
    good = 2 if tag in GOOD_TAGS else int(bool(names & GOOD_NAMES))
    if parent is None:
        return Node(tag, None, 0, bad, good, hidden, names)
    return Node(tag, parent, parent.depth + 1, parent.bad + bad, max(parent.good, good), parent.hidden or hidden, names)


@dataclass
class _Reader:
    root: Node = field(default_factory=lambda: Node("", None, 0, 0, 0, False, frozenset()))
    blocks: list[Block] = field(default_factory=list)
    pieces: list[str] = field(default_factory=list)
    linked: int = 0
    links: int = 0
    lines: int = 0

    def __post_init__(self) -> None:
        self.at, self.opened, self.has_main = self.root, Counter(), False

    def text(self, raw: str) -> None:
        if raw:
            piece = html.unescape(raw) if "&" in raw else raw
            self.pieces.append(piece)
            if self.links:
                self.linked += len(piece)

    def cut(self) -> None:
        """What was read so far is a block, or a part of one."""
        if self.pieces:
            raw = "".join(self.pieces)
            text = _SPACE.sub(" ", raw).strip()
            if text:
                self.blocks.append(Block(self.at, text, min(self.linked, len(text)), raw, self.lines))
            elif self.blocks and self.blocks[-1].part_of == self.lines:
                self.blocks[-1].raw += raw
            self.pieces, self.linked = [], 0

    def flush(self) -> None:
        self.cut()
        self.lines += 1

    def open(self, tag: str, attributes: str) -> None:
        if tag in BLOCK:
            self.flush()
        if tag == "br":
            return
        if tag in CLOSES_P:
            self._close_inside("p", "")
            if tag != "hr":  # what has no end tag ends here, so that the rest of the page doesn't count as part of it
                for kind in FALLBACK:
                    self._close_inside(kind, "table html")
                for kind, walls in FOREIGN.items():
                    self._close_inside(kind, walls)
        if tag in OWN_KIND:
            for kind in ("dt", "dd") if tag in ("dt", "dd") else ("td", "th") if tag in ("td", "th") else (tag,):
                self._close_inside(kind, OWN_KIND[tag])
        if tag not in VOID and not attributes.endswith("/"):
            node = _opened(tag, attributes, self.at)
            if node.bad > self.at.bad or node.hidden > self.at.hidden:
                self.cut()
            self.at = node
            self.opened[tag] += 1
            self.links += tag == "a"
            self.has_main |= tag in GOOD_TAGS

    def _close_inside(self, tag: str, walls: str) -> None:
        """Ends an open ``tag`` whose end the standard lets pages leave out, unless a wall stands in between."""
        if not self.opened[tag]:
            return
        node = self.at
        while node.parent is not None and node.tag != tag:
            if node.tag in walls.split() or (not walls and node.tag in BLOCK):
                return
            node = node.parent
        if node.parent is not None:
            self._leave(node)

    def close(self, tag: str) -> None:
        if tag in BLOCK:
            self.flush()
        if not self.opened[tag]:
            return
        node = self.at
        while node.parent is not None and node.tag != tag:
            if tag not in BLOCK and node.tag in BLOCK:
                return  # an inline end tag doesn't close the blocks it stands in
            node = node.parent
        if node.parent is not None:
            self._leave(node)

    def _leave(self, node: Node) -> None:
        now = self.at
        if now.bad > node.parent.bad or now.hidden > node.parent.hidden:
            self.cut()
        while now is not node.parent:
            self.links -= now.tag == "a"
            self.opened[now.tag] -= 1
            now = now.parent
        self.at = node.parent


def read_blocks(page: str) -> tuple[list[Block], bool]:
    """Blocks of text in page order, white space folded and references decoded, and whether the page marks its main part.

    Malformed markup is read on: missing end tags are supplied, stray ones ignored.
    """
    r, at, end = _Reader(), 0, len(page)
    while m := _TAG.search(page, at):
        r.text(page[at : m.start()])
        at, tag = m.end(), (m.group(2) or "").lower()
        if not tag:
            continue
        if m.group(1):
            r.close(tag)
        elif tag in RAW and m.group(3).endswith("/") and any(r.opened[kind] for kind in FOREIGN):
            continue  # within drawings and formulae a slash ends an element
        elif tag in RAW:
            stop = re.compile(rf"</{re.escape(tag)}[\s/>]", re.I).search(page, at)
            at = page.find(">", stop.start()) + 1 or end if stop else end
        else:
            r.open(tag, m.group(3).strip())
    r.text(page[at:])
    r.flush()
    return r.blocks, r.has_main


def looks(block: Block) -> list[float]:
    """What a block looks like whatever its marks: constant, share of linked text, length, closing mark, heading, list item."""
    n = len(block.text)
    return [1.0, block.linked / n, math.log(n / 60), float(block.text[-1] in ".!?…\"”»"), float(block.node.tag in ("h1", "h2", "h3", "h4", "h5", "h6")), float(block.node.tag == "li")]


def content_cost(block: Block, spec: CutSpec) -> float:
    """How much the block looks like content (positive) or boilerplate (negative)."""
    seen = sum(w * x for w, x in zip(spec.look, looks(block), strict=True))
    return max(-spec.most_from_looks, min(spec.most_from_looks, seen)) + spec.good_name * (block.node.good == 1)


def _telling(node: Node, has_main: bool) -> tuple[int, bool] | None:
    """The nearest element at or above ``node`` that says what it holds, and whether that is content. On pages with an article or
    main element all that stands outside of one is held by the page itself, as boilerplate."""
    while node.parent is not None:
        if node.bad > node.parent.bad or node.hidden > node.parent.hidden:
            return id(node), False
        if node.tag in GOOD_TAGS and not (node.bad or node.hidden):
            return id(node), True
        node = node.parent
    return (id(node), False) if has_main else None


def min_cut(costs: list[float], edges: list[tuple[int, int, float]]) -> list[bool]:
    """Labels (True: on the source's side) of a minimum cut; costs > 0 bind to the source, < 0 to the sink.

    Shortest augmenting paths by levels (Dinic); nodes that can still be reached from the source are on its side.
    """
    n = len(costs)
    s, t, to, cap, out = n, n + 1, [], [], [[] for _ in range(n + 2)]

    def join(a: int, b: int, there: float, back: float) -> None:
        out[a].append(len(to))
        to.append(b)
        cap.append(there)
        out[b].append(len(to))
        to.append(a)
        cap.append(back)

    for i, c in enumerate(costs):
        if c > 0:
            join(s, i, c, 0.0)
        elif c < 0:
            join(i, t, -c, 0.0)
    for a, b, w in edges:
        join(a, b, w, w)
    while True:
        level, queue = [-1] * (n + 2), deque([s])
        level[s] = 0
        while queue:
            a = queue.popleft()
            for e in out[a]:
                if cap[e] > 1e-9 and level[to[e]] < 0:
                    level[to[e]] = level[a] + 1
                    queue.append(to[e])
        if level[t] < 0:
            return [x >= 0 for x in level[:n]]
        place, path, a = [0] * (n + 2), [], s
        while True:
            if a == t:
                flow = min(cap[e] for e in path)
                for e in path:
                    cap[e] -= flow
                    cap[e ^ 1] += flow
                first = next(i for i, e in enumerate(path) if cap[e] <= 1e-9)
                a = to[path[first] ^ 1]
                del path[first:]
                continue
            while place[a] < len(out[a]):
                e = out[a][place[a]]
                if cap[e] > 1e-9 and level[to[e]] == level[a] + 1:
                    break
                place[a] += 1
            if place[a] < len(out[a]):
                path.append(out[a][place[a]])
                a = to[path[-1]]
            elif path:
                a = to[path.pop() ^ 1]
                place[a] += 1
            else:
                break


def _tree_distance(a: Node, b: Node, most: int) -> int:
    d = 0
    while a is not b and d <= most:
        if a.depth >= b.depth:
            a = a.parent
        else:
            b = b.parent
        d += 1
    return d


def label_blocks(blocks: list[Block], has_main: bool, spec: CutSpec = CutSpec()) -> list[bool]:
    """True for content. Nodes of the graph are the blocks and, behind them, the telling elements that hold blocks."""
    n, costs, edges = len(blocks), [content_cost(b, spec) for b in blocks], []
    holders: dict[int, int] = {}
    held: list[int | None] = []
    for i, b in enumerate(blocks):
        told = _telling(b.node, has_main)
        if told is None:
            held.append(None)
            continue
        if (at := holders.get(told[0])) is None:
            at = holders[told[0]] = len(costs)
            costs.append(0.0)
        costs[at] += (spec.hold + 1) * (1 if told[1] else -1)  # more than all its blocks can pull
        edges.append((i, at, spec.hold))
        held.append(at)
    if all(c > 0 for c in costs) or all(c <= 0 for c in costs):
        return [c > 0 for c in costs[:n]]
    for i in range(n):
        for j in range(i + 1, min(i + 1 + spec.window, n)):
            d = _tree_distance(blocks[i].node, blocks[j].node, 4)
            weight = spec.neighbour * (j == i + 1 and d <= 4) + (spec.sibling / max(1, d) if d <= 4 else 0)
            if weight:
                edges.append((i, j, weight * (1 if held[i] == held[j] else spec.across)))
    return min_cut(costs, edges)[:n]


def flipped_by_edges(page: str | None, spec: CutSpec = CutSpec()) -> tuple[int, int]:
    """(labels in which the cut differs from the sign of the classifier's cost alone, blocks)."""
    blocks, has_main = read_blocks(page) if page else ([], False)
    labels = label_blocks(blocks, has_main, spec)
    return sum((content_cost(b, spec) > 0) != x for b, x in zip(blocks, labels, strict=True)), len(blocks)


def main_text(page: str | None, spec: CutSpec = CutSpec()) -> str:
    """The blocks of a page that the cut calls content, joined by newlines; empty for null, empty or bare pages."""
    blocks, has_main = read_blocks(page) if page else ([], False)
    lines: dict[int, list[str]] = {}
    for b, keep in zip(blocks, label_blocks(blocks, has_main, spec), strict=True):
        if keep:
            lines.setdefault(b.part_of, []).append(b.raw)
    return "\n".join(_SPACE.sub(" ", "".join(parts)).strip() for parts in lines.values())


def fit_looks(pages: DataFrame, sample: int = 400, blocks_per_page: int = 100) -> CutSpec:
    """Learns the weights of ``looks`` from blocks whose marks leave no doubt, on a bounded sample of pages.

    The ``sample`` pages with the smallest hash of page_id give at most ``blocks_per_page`` blocks each, evenly spread. Content:
    inside an article or main element without bad marks; boilerplate: below a bad mark or hidden. Logistic
    regression with a pull towards the default weights, which also stand where a kind of block is missing.
    """
    h = F.xxhash64("page_id")
    last = pages.select(h.alias("h")).orderBy("h").limit(sample).agg(F.max("h")).first()[0]
    if last is None:
        return CutSpec()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = [], []
            for page in batch.column(0):
                blocks, has_main = read_blocks(page.as_py() or "")
                sure = [b for b in blocks if b.node.bad or b.node.hidden or (has_main and b.node.good >= 2)]
                for b in sure[:: max(1, -(-len(sure) // blocks_per_page))]:
                    x.append(looks(b))
                    y.append(not (b.node.bad or b.node.hidden))
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.list_(pa.float64())), pa.array(y, pa.bool_())], ["x", "y"])

    got = pages.where(h <= last).select(F.col("html").cast("string").alias("html")).limit(sample).mapInArrow(run, "x array<double>, y boolean").toPandas()
    start = np.array(CutSpec().look)
    if got["y"].nunique() < 2:
        return CutSpec()
    x, y, w = np.array(got["x"].tolist()), got["y"].to_numpy(float), start.copy()
    share = np.where(y > 0, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
    for _ in range(25):
        p = 1 / (1 + np.exp(-np.clip(x @ w, -30, 30)))
        gradient = x.T @ (share * (y - p)) / len(y) - 0.05 * (w - start)
        w += np.linalg.solve((x * (share * p * (1 - p))[:, None]).T @ x / len(y) + 0.05 * np.eye(len(w)), gradient)
    return CutSpec(look=tuple(map(float, w)))


def extract_pages(pages: DataFrame, spec: CutSpec = CutSpec()) -> DataFrame:
    """Per row of ``pages`` (page_id, url, html): page_id, url, text, n_chars.

    Null and empty pages give an empty text; rows that repeat an id are read each by itself; other columns are ignored;
    an empty table gives an empty result. A narrow step: nothing is shuffled.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, len(batch), 500):
                part = batch.slice(at, 500)
                text = [main_text(h.as_py(), spec) for h in part.column(2)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(text, pa.string()), pa.array([len(t) for t in text], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")).mapInArrow(run, "page_id bigint, url string, text string, n_chars bigint")
