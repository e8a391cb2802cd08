"""Main text of HTML pages by minimum-cut labelling of their text blocks.

A page is cut into blocks at block-level tags.  A linear classifier over the nearest telling elements around a block, its link
share and its wording gives the log-odds of its being boilerplate; these are the capacities from
and to the terminals of a graph.  Blocks next to each other in page order, and consecutive blocks under one DOM parent,
are joined by smoothness edges.  The minimum cut of that graph is the labelling of least total cost; the blocks on the source's side are the text.

What is boilerplate by its element - navigation, footers, forms, asides, hidden parts, threads of comments - is tied to the sink whatever
stands around it, however deep it lies.  An element or a class word that speaks for boilerplate says nothing if it wraps the page: if two fifths of the
page's sentences and its main, article or first-level heading are inside.  The classifier's weights are learnt by ``html_training``
from generated pages.

Defined cases: null and empty pages, and pages of markup only, give the empty text; unclosed and stray tags are
repaired as browsers do for paragraphs and list items and otherwise ignored; text without any tag is one block; columns other than the
three named are never read; repeated rows are extracted each; an empty table gives an empty result.  Work per tag is bounded, whatever the depth.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter, deque
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from pairjoin.llm import words
from pairjoin.llm.scratch import column

# Element names and attribute words by the role they speak for.
BLOCK_TAGS = frozenset("address article aside blockquote body button caption center dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hr html legend li main menu nav ol optgroup option p pre section select summary table tbody td tfoot th thead tr ul".split())
LEAF_TAGS = frozenset("p h1 h2 h3 h4 h5 h6 li dt dd td th pre figcaption caption legend".split())
RAW_TAGS = frozenset("script style title textarea iframe noframes".split())
UNREAD_TAGS = frozenset("noscript template svg math object audio video canvas".split())
VOID_TAGS = frozenset("area base br col embed hr img input link meta param source track wbr".split())
HARD_TAGS = frozenset("nav footer aside form button select menu dialog fieldset option optgroup".split())
HARD_ROLES = frozenset("navigation banner contentinfo complementary search dialog alertdialog alert menu menubar toolbar form".split())
THREAD_WORDS = frozenset("comment comments commentlist respond replies reply disqus".split())
CHROME_WORDS = frozenset("ad ads adv advert adverts advertisement advertising sponsor sponsored promo promotion banner nav navbar navigation menu menubar sidebar aside rail footer foot cookie cookies consent gdpr notice notices alert warning popup modal overlay newsletter subscribe subscription signup login social share sharing sharebar related recommended recommendations breadcrumb breadcrumbs pagination pager widget toolbar search copyright legal masthead topbar skip hidden".split())
MIDDLE_WORDS = frozenset("header head".split())
TEXT_WORDS = frozenset("article content post entry story body text main".split())
STATE_WORDS = frozenset("has with without no not is js hide show closed open enabled disabled active".split())

FEATURES = ("bias", "chrome 1", "content 1", "chrome 2", "content 2", "chrome 3", "content 3", "links", "sentence", "stub", "heading", "item", "length", "bare", "bare, told page", "links, bare")
#: Log-odds of boilerplate, learnt by ``html_training``.
WEIGHTS = np.array([0.77, 3.74, -1.59, 2.78, 0.08, 1.06, 0.44, 2.23, 1.37, -0.60, 0.57, -0.03, -1.06, -1.38, 1.37, 1.56])
MOST = 8.0  # of a capacity learnt
HARD = 1000.0
NEXT_EDGE, SIBLING_EDGE = 0.5, 0.6
WIDE_SHARE = 0.4
_UNIT = 1000

_TOKEN = re.compile(r"""<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>|<(/?)([a-zA-Z][^\s/>]*)((?:"[^"]*"|'[^']*'|[^>"'])*+)>|<(/?)([a-zA-Z][^\s/>]*)([^>]*)>""", re.S)
_ATTR = re.compile(r"""(class|id|role|hidden|aria-hidden|style)\s*(?:=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
_WORDS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+|[0-9]+")
_HIDDEN = re.compile(r"display\s*:\s*none", re.I)


@dataclass
class Block:
    text: str
    node: int  # innermost element
    parent: int  # innermost container
    linked: float
    heading: bool
    item: bool


@dataclass
class Node:
    """An element: its parent, what it says of the text in it, and what lies in it."""

    parent: int
    tag: str
    hard: bool = False  # boilerplate unless it wraps the page
    thread: bool = False  # of comments
    chrome: bool = False
    content: bool = False
    inside: bool = False  # in an article or main element, or in one called so
    mass: int = 0  # letters of sentences
    title: bool = False  # holds a main or first-level heading
    article: bool = False  # holds an article


def _read_attributes(node: Node, attrs: str) -> None:
    for name, value in _ATTR.findall(attrs):
        name, value = name.lower(), value.strip("\"'")
        if name in ("class", "id"):
            for token in value.split():
                own = {w.lower() for w in _WORDS.findall(token)}
                if not own.isdisjoint(STATE_WORDS):
                    continue  # of a state, not of a part
                node.thread |= not own.isdisjoint(THREAD_WORDS)
                node.chrome |= not own.isdisjoint(CHROME_WORDS) or (not node.inside and not own.isdisjoint(MIDDLE_WORDS))
                node.content |= not own.isdisjoint(TEXT_WORDS)
        elif name == "role":
            node.hard |= value.lower() in HARD_ROLES
            node.content |= value.lower() in ("main", "article")
        elif name == "hidden" or (name == "aria-hidden" and value.lower() == "true") or (name == "style" and _HIDDEN.search(value)):
            node.hard = True


def _node(tag: str, attrs: str, parent: int, around: Node) -> Node:
    out = Node(parent, tag, inside=around.inside)
    out.hard = tag in HARD_TAGS or (tag == "header" and not around.inside)
    out.content = tag in ("article", "main")
    if attrs and tag not in ("html", "body"):
        _read_attributes(out, attrs)
    out.title, out.article = tag in ("main", "h1"), tag == "article" and not out.thread
    if out.thread or out.hard:
        out.chrome = True
    out.content &= not out.chrome or tag in ("article", "main")
    out.inside |= out.content
    return out


@dataclass
class _Open:
    tag: str
    node: int
    block: int  # place on the stack of the innermost block element, itself included
    container: int  # node of the innermost block element that is not a leaf


def blocks_of(page: str) -> tuple[list[Block], list[Node]]:
    """Text blocks in page order, and the elements."""
    out: list[Block] = []
    nodes = [Node(-1, "")]
    stack = [_Open("", 0, 0, 0)]
    count: Counter[str] = Counter()  # of open elements
    parts: list[str] = []
    linked = total = at = 0
    heading = False

    def flush() -> None:
        nonlocal parts, linked, total, heading
        text = " ".join("".join(parts).split())
        if text:
            out.append(Block(text, stack[-1].node, stack[-1].container, linked / max(total, 1), heading, stack[stack[-1].block].tag == "li"))
        parts, linked, total, heading = [], 0, 0, False

    def add(raw: str) -> None:
        nonlocal linked, total
        if raw:
            text = html.unescape(raw) if "&" in raw else raw
            parts.append(text)
            size = len(text)
            total += size
            if count["a"]:
                linked += size

    def cut(k: int) -> None:
        for x in stack[k:]:
            count[x.tag] -= 1
        del stack[k:]

    last = page.rfind(">")
    while at <= last and (m := _TOKEN.search(page, at)) is not None:
        add(page[at : m.start()])
        at = m.end()
        tag = (m[2] or m[5] or "").lower()
        if not tag:
            if m[0].startswith("<![CDATA["):
                parts.append(m[0][9:].removesuffix("]]>"))
            continue
        ending, attrs = bool(m[1] or m[4]), m[3] or m[6] or ""
        block = tag in BLOCK_TAGS
        if block:
            flush()
        if ending:
            if tag not in VOID_TAGS and count[tag]:
                k = len(stack) - 1
                while stack[k].tag != tag:
                    k -= 1
                cut(k)
            continue
        if tag == "br":
            parts.append(" ")
            continue
        if tag in VOID_TAGS:
            continue
        if tag in RAW_TAGS or tag in UNREAD_TAGS:
            if not attrs.endswith("/"):
                end = re.compile(f"</{re.escape(tag)}\\s*>", re.I).search(page, at)
                at = end.end() if end else len(page) if tag in RAW_TAGS else at
            continue
        if block:
            for implied in ("p",) if tag not in ("li", "dt", "dd", "tr", "td", "th", "option") else ("p", tag):
                if stack[stack[-1].block].tag == implied:
                    cut(stack[-1].block)
        around = stack[-1]
        nodes.append(_node(tag, attrs, around.node, nodes[around.node]))
        own = len(nodes) - 1
        stack.append(_Open(tag, own, len(stack) if block else around.block, own if block and tag not in LEAF_TAGS else around.container))
        count[tag] += 1
        if tag in ("h1", "h2", "h3", "h4", "h5", "h6"):
            heading = True
    add(page[at:])
    flush()
    return out, nodes


def _is_sentence(text: str) -> bool:
    return text.count(" ") >= 7 and any(c in text for c in ".,;:!?\u3002\uff0c")


def features(blocks: list[Block], nodes: list[Node]) -> tuple[np.ndarray, np.ndarray]:
    """Blocks x ``FEATURES``, and which blocks are boilerplate by their elements."""
    sentences = [_is_sentence(b.text) for b in blocks]
    for b, yes in zip(blocks, sentences, strict=True):
        if yes:
            nodes[b.node].mass += round(len(b.text) * (1 - b.linked))
    for x in reversed(nodes[1:]):  # parents come before their children
        up = nodes[x.parent]
        up.mass += x.mass
        up.title |= x.title
        up.article |= x.article
    least = WIDE_SHARE * nodes[0].mass
    hard = [False] * len(nodes)
    near: list[tuple[bool, ...]] = [()] * len(nodes)  # what the three nearest telling elements say: chrome or not
    for i, x in enumerate(nodes[1:], 1):
        wraps = x.mass > 0 and x.mass >= least and (x.title or (x.article and not x.thread))
        hard[i] = hard[x.parent] or ((x.hard or x.thread) and not wraps)
        says = (x.chrome and not wraps, x.content)
        near[i] = ((says[0],) + near[x.parent])[:3] if any(says) else near[x.parent]
    tells = any(x.content and not hard[i] for i, x in enumerate(nodes))  # some element calls itself the text
    rows = np.zeros((len(blocks), len(FEATURES)))
    for r, (b, sentence) in enumerate(zip(blocks, sentences, strict=True)):
        told = near[b.node]
        for k, chrome in enumerate(told):
            rows[r, 1 + 2 * k + (not chrome)] = 1
        size = b.text.count(" ") + 1
        rows[r, [0, 7, 8, 9, 10, 11, 12]] = (1, b.linked, sentence, size < 4, b.heading, b.item, math.log1p(min(size, 24)))
        if not told:
            rows[r, 13:16] = (1, tells, b.linked)
    return rows, np.array([hard[b.node] for b in blocks], bool)


def minimum_cut(cost: list[float], edges: list[tuple[int, int, float]]) -> list[bool]:
    """Labelling of least cost: True (content) adds ``cost`` where positive, False adds ``-cost`` where negative,
    and an edge adds its weight if its ends differ. Ties go to content."""
    n = len(cost)
    graph: list[dict[int, int]] = [{} for _ in range(n)]
    for a, b, w in edges:
        graph[a][b] = graph[a].get(b, 0) + round(w * _UNIT)
        graph[b][a] = graph[b].get(a, 0) + round(w * _UNIT)
    # Positive excess can still come from the source, negative can still go to the sink.
    excess = [-round(c * _UNIT) for c in cost]
    if all(x >= 0 for x in excess) or all(x < 0 for x in excess):
        return [x >= 0 for x in excess]
    while True:
        # One breadth-first layering from all nodes the source still reaches, then a blocking flow over it.
        level = {i: 0 for i in range(n) if excess[i] > 0}
        queue = deque(level)
        reached = False
        while queue:
            i = queue.popleft()
            for j, room in graph[i].items():
                if room > 0 and j not in level:
                    level[j] = level[i] + 1
                    reached |= excess[j] < 0
                    queue.append(j)
        if not reached:
            break
        untried = [list(graph[i]) for i in range(n)]
        for s in [i for i in level if level[i] == 0]:
            path = [s]
            while path and excess[s] > 0:
                i = path[-1]
                if excess[i] < 0:
                    flow = min(excess[s], -excess[i], *(graph[a][b] for a, b in zip(path, path[1:], strict=False)))
                    excess[s] -= flow
                    excess[i] += flow
                    for a, b in zip(path, path[1:], strict=False):
                        graph[a][b] -= flow
                        graph[b][a] += flow
                    path = [s]
                elif untried[i]:
                    j = untried[i][-1]
                    if graph[i][j] > 0 and level.get(j, -1) == level[i] + 1:
                        path.append(j)
                    else:
                        untried[i].pop()
                else:
                    path.pop()
                    if path:
                        untried[path[-1]].pop()
    # Boilerplate is what can still reach the sink.
    back: set[int] = {i for i in range(n) if excess[i] < 0}
    queue = deque(back)
    while queue:
        j = queue.popleft()
        for i in graph[j]:
            if i not in back and graph[i][j] > 0:
                back.add(i)
                queue.append(i)
    return [i not in back for i in range(n)]


def main_text(page: str | None, weights: np.ndarray = WEIGHTS) -> str:
    blocks, nodes = blocks_of(page) if page else ([], [])
    if not blocks:
        return ""
    edges, last = [], {}
    for i, b in enumerate(blocks):
        if i:
            edges.append((i - 1, i, NEXT_EDGE))
        if b.parent in last:
            edges.append((last[b.parent], i, SIBLING_EDGE))
        last[b.parent] = i
    rows, hard = features(blocks, nodes)
    cost = np.where(hard, HARD, np.clip(rows @ weights, -MOST, MOST))
    content = minimum_cut(cost.tolist(), edges)
    return " ".join(b.text for b, keep in zip(blocks, content, strict=True) if keep)


def _extract(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = [main_text(page) for page in batch.column(2).to_pylist()]
        sizes = np.array([len(t) for t in texts], np.int64)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(sizes)], names=["page_id", "url", "text", "n_chars"])


def page_texts(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """``page_id, url, text, n_chars`` of each row."""
    rows = pages.select(column(id_col).cast("long").alias("page_id"), column(url_col).alias("url"), column(html_col).alias("html"))
    return rows.mapInArrow(words.released(_extract), "page_id long, url string, text string, n_chars long")
