"""Main text of HTML pages by minimum cut.

A page is cut into blocks: runs of text between block-level tags (any other element, known or
not, is inline). A linear classifier over what a block is inside of, how its ancestors are
named, its length, its links and its sentences gives two costs, of calling it content and of
calling it boilerplate. They become the capacities of its edges to the two terminals; each
block is joined to the next, and to the nearest earlier one under the same parent, by
smoothness edges that weigh more the nearer the two are in the tree. The minimum cut, found
by augmenting paths, is the labelling of least total cost.

All costs are on one scale, in rough log-odds: a sidebar element or an unambiguous name
weighs more than length and neighbours can, an ambiguous name (``share``, ``legal``, or a
listed word inside a longer name, ``related-work``) less than an article around long prose.
Where a block's own costs are near each other (a short line, a lone link, an unmarked
``div``), those of its neighbours decide through the cut.

Defined cases: a null or empty page has no text; text outside any tag is a block; comments,
scripts, styles, templates, drawings, heads and hidden elements never are; fallback text of
embedded media and the text of formulas count as text; unclosed tags end with their parent
or the page; a quotation mark inside an unquoted value, or one that is never closed, is an
ordinary character; character references are decoded as HTML 5 says, also without a
semicolon; whole pages of any length are read; each row keeps its own output row; an empty
table gives an empty one; further columns of the pages are ignored.
"""

from __future__ import annotations

import html
import re
from collections import deque

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import pieces

#: Element names of HTML. What is in none of the sets is inline.
BLOCKS = frozenset("address article aside blockquote body button caption center col colgroup dd details dialog dir div dl dt fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 head header hgroup hr html legend li main menu nav ol optgroup option p pre search section select summary table tbody td tfoot th thead tr ul".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
SILENT = frozenset("head script style noscript template iframe svg select textarea title annotation annotation-xml rp datalist".split())
RAW = frozenset("script style textarea title iframe noscript xmp".split())
CLOSES_P = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre search section table ul".split())
#: Costs of calling a block boilerplate that stands inside these: of an area (the largest counts) and of its own element.
AREA = {"article": 3.0, "main": 2.0}
OWN = {"p": 0.5, "h1": 0.8, "h2": 0.5, "h3": 0.5, "h4": 0.5, "blockquote": 0.5, "pre": 0.8, "figcaption": 0.5, "td": 0.2, "dd": 0.2, "li": 0.1}
#: Costs of calling it content (the largest counts). A header within an article holds its title.
ASIDE = {"nav": 9.0, "footer": 9.0, "aside": 9.0, "form": 9.0, "menu": 9.0, "dialog": 9.0, "button": 9.0, "search": 9.0, "header": 6.0}
HEADER_IN_ARTICLE = 1.0
ROLES = {"navigation": 9.0, "banner": 6.0, "contentinfo": 9.0, "complementary": 9.0, "search": 9.0, "form": 9.0, "dialog": 9.0, "menu": 9.0, "alert": 4.0}
#: Words in names of classes and ids: plain ones, and ones that an article's own parts may bear.
PLAIN, AMBIGUOUS, VAGUE = 7.0, 2.5, 0.3
_PLAIN = re.compile(r"ads?|adverts?|advertis\w*|sponsor\w*|promos?|promoted|promotion|cookies?|consent|gdpr|popup|modal|overlay|sidebar|breadcrumbs?|comments?|disqus|repl(?:y|ies)|respond|newsletters?|subscribe|subscription|signup|login|masthead|pagination|pager|toolbar|nav|navbar|navigation|menu|footer|copyright|banner|widgets?|notices?")
_AMBIGUOUS = re.compile(r"share|sharing|social|related|recommend\w*|legal|header|tags|disclaimer|byline|meta|skip|trending|popular")
_GENERIC = re.compile(r"\d*|site|page|post|posts|article|articles|story|stories|entry|main|top|bottom|left|right|global|primary|secondary|user|users|reader|readers|list|item|items|box|block|wrap|wrapper|container|area|section|content|contents|inner|outer|body|links|link|buttons|bar|form|text|label|unit|slot|group|panel|row|column|col|thread|count|header|title|the|js|is|has|id|widget|module|view|policy|message|info")
_GOOD = re.compile(r"article|content|entry|main|post|story|body|text")
#: What a block without any evidence costs as content, and as boilerplate: a little more, as what nothing marks is kept.
BIAS, BASE = 0.3, 0.35
#: What links, prose and whole sentences add, at most.
LINKED, PROSE, SENTENCE = 1.6, 2.0, 0.4
PROSE_WORDS = 40
#: The weight of a smoothness edge between two blocks of one element; it falls with the steps between them.
SMOOTH = 2.4
_TOKEN = re.compile(
    r"<!--(?:-?>|.*?(?:--!?>|$))|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|</[^A-Za-z>][^>]*(?:>|$)|</>"
    r"|<(/?)([A-Za-z][^\s/>]*+)((?:[\s/]++|[^\s/>][^\s/>=]*+(?:\s*+=\s*+(?:\"[^\"]*\"|'[^']*'|[^\s>]*+))?+)*+)(?:>|$)", re.S)
_ATTR = re.compile(r"([^\s/>=][^\s/>=]*+)(?:\s*+=\s*+(\"[^\"]*\"|'[^']*'|[^\s>]*+))?")
_NAMED = re.compile(r"class|id|role|hidden|style", re.I)
_HIDDEN = re.compile(r"display\s*:\s*none", re.I)
_SPACE = re.compile(r"\s+")
_PART = re.compile(r"[\s_-]+|(?<=[a-z])(?=[A-Z])")


def named(name: str) -> float:
    """What one name of a class or id says against content: full weight if its other words say nothing."""
    parts = [x.lower() for x in _PART.split(name)]
    found = [PLAIN if _PLAIN.fullmatch(x) else AMBIGUOUS if _AMBIGUOUS.fullmatch(x) else 0.0 for x in parts]
    most = max(found, default=0.0)
    if not most:
        return 0.0
    return most if all(f or _GENERIC.fullmatch(x) for x, f in zip(parts, found, strict=True)) else most * VAGUE


class Node:
    """An element: its parent, depth, and what it and its ancestors add to the costs of blocks inside."""

    __slots__ = ("name", "parent", "depth", "against", "area", "good", "silent")

    def __init__(self, name: str, parent: Node | None, attrs: str = ""):
        self.name, self.parent, self.depth = name, parent, parent.depth + 1 if parent else 0
        above = (parent.against, parent.area, parent.good, parent.silent) if parent else (0.0, 0.0, 0.0, False)
        against = HEADER_IN_ARTICLE if name == "header" and above[1] >= AREA["article"] else ASIDE.get(name, 0.0)
        self.area, self.good, self.silent = max(above[1], AREA.get(name, 0.0)), above[2], above[3] or name in SILENT
        if attrs and _NAMED.search(attrs):
            for key, value in _ATTR.findall(attrs):
                key, value = key.lower(), value.strip("\"'")
                if key in ("class", "id") and name not in ("html", "body", "article", "main"):
                    for one in value.split():
                        against = max(against, named(one))
                        self.good = 1.0 if _GOOD.fullmatch(one.lower()) else self.good
                elif key == "role":
                    against = max(against, ROLES.get(value.lower(), 0.0))
                elif key == "hidden" or key == "style" and _HIDDEN.search(value):
                    self.silent = True
        self.against = max(above[0], against)


class Block:
    __slots__ = ("text", "node", "linked")

    def __init__(self, text: str, node: Node, linked: int):
        self.text, self.node, self.linked = text, node, linked


def blocks(page: str) -> list[Block]:
    """The page's blocks in order, with white space collapsed; blank ones are left out."""
    root = Node("", None)
    at, here, links, out, parts, linked, quiet = 0, root, 0, [], [], 0, []

    def flush() -> None:
        nonlocal linked
        if parts:
            text = _SPACE.sub(" ", html.unescape("".join(parts))).strip()
            if text:
                out.append(Block(text, here, linked))
            parts.clear()
            linked = 0

    def say(text: str) -> None:
        nonlocal linked
        if text and not quiet and not here.silent:
            parts.append(text)
            linked += len(text) if links else 0

    def leave(node: Node) -> None:
        nonlocal here
        flush()
        here = node.parent or root

    while at < len(page):
        m = _TOKEN.search(page, at)
        if m is None:
            say(page[at:])
            break
        say(page[at : m.start()])
        at = m.end()
        name = (m[2] or "").lower()
        if not name:
            if m[0].startswith("<![CDATA["):
                say(html.escape(m[0][9:].removesuffix("]]>"), quote=False))
            continue
        if name in RAW and not m[1]:
            if name in BLOCKS:
                flush()
            end = re.compile(rf"</{name}(?=[\s/>])[^>]*(?:>|$)", re.I).search(page, at)
            if name == "xmp":
                say(html.escape(page[at : end.start() if end else len(page)], quote=False))
            at = end.end() if end else len(page)
            continue
        if name not in BLOCKS:
            empty = name in VOID or m[3].rstrip().endswith("/")
            if quiet:  # inside a silent or hidden inline element, which ends with its block
                if name == quiet[0][0] and here is quiet[0][1]:
                    quiet[0][2] += -1 if m[1] else 0 if empty else 1
                    if not quiet[0][2]:
                        quiet.clear()
            elif not m[1] and not empty and (name in SILENT or m[3] and Node(name, None, m[3]).silent):
                quiet.append([name, here, 1])
            elif name == "a":
                links = 0 if m[1] else 1
            elif name == "br":
                say(" ")
            continue
        if m[1]:
            node = here
            while node.parent is not None and node.name != name:
                node = node.parent
            if node.parent is not None:
                leave(node)
            else:
                flush()  # an end tag without its start still ends a block
            links = 0
            quiet.clear()
            continue
        flush()
        quiet.clear()
        if name in CLOSES_P and here.name == "p" or name == here.name and name in ("li", "p", "td", "th", "tr", "dt", "dd", "option"):
            leave(here)
        if name == "body" and here.name == "head":
            leave(here)
        if name not in VOID:
            here = Node(name, here, m[3])
    flush()
    return out


def costs(b: Block) -> tuple[float, float]:
    """(cost of calling it content, cost of calling it boilerplate)."""
    share = min(b.linked / len(b.text), 1.0)
    words = b.text.count(" ") + 1
    prose = PROSE * min(words / PROSE_WORDS, 1.0) * (1 - share)
    sentence = SENTENCE if words > 3 and b.text.rstrip("\"')]\u201d\u2019\u00bb")[-1:] in ".!?\u2026\u3002\uff01\uff1f\u061f\u0964" else 0.0
    return BIAS + b.node.against + LINKED * share, BASE + b.node.area + b.node.good + OWN.get(b.node.name, 0.0) + prose + sentence


def _distance(a: Node, b: Node) -> int:
    steps = 0
    while a is not b:
        if a.depth >= b.depth:
            a = a.parent  # type: ignore[assignment]
        else:
            b = b.parent  # type: ignore[assignment]
        steps += 1
    return steps


def label(found: list[Block]) -> list[bool]:
    """True for content: the side of the source in a minimum cut.

    A block's own cheaper cost is paid in any case, so only the difference is a capacity.
    """
    n = len(found)
    source, sink = n, n + 1
    edges: list[list[list]] = [[] for _ in range(n + 2)]

    def join(a: int, b: int, there: float, back: float) -> None:
        forward, reverse = [b, there, None], [a, back, None]
        forward[2], reverse[2] = reverse, forward
        edges[a].append(forward)
        edges[b].append(reverse)

    last: dict[int, int] = {}
    for i, b in enumerate(found):
        content, boiler = costs(b)
        join(source, i, max(boiler - content, 0.0), 0.0)
        join(i, sink, max(content - boiler, 0.0), 0.0)
        near = {i - 1} if i else set()
        if (twin := last.get(id(b.node.parent))) is not None:
            near.add(twin)
        last[id(b.node.parent)] = i
        for j in near:
            w = SMOOTH / (1 + _distance(b.node, found[j].node))
            join(i, j, w, w)
    while True:  # shortest augmenting paths, level by level
        level, queue = {source: 0}, deque([source])
        while queue:
            v = queue.popleft()
            for to, room, _ in edges[v]:
                if room > 1e-9 and to not in level:
                    level[to] = level[v] + 1
                    queue.append(to)
        if sink not in level:
            return [i in level for i in range(n)]
        next_edge = [0] * (n + 2)
        while True:
            path, v = [], source
            while v != sink:
                while next_edge[v] < len(edges[v]):
                    e = edges[v][next_edge[v]]
                    if e[1] > 1e-9 and level.get(e[0], -1) == level[v] + 1:
                        break
                    next_edge[v] += 1
                else:
                    if not path:
                        break
                    path.pop()
                    v = path[-1][0] if path else source
                    next_edge[v] += 1
                    continue
                path.append(e)
                v = e[0]
            if v != sink:
                break
            room = min(e[1] for e in path)
            for e in path:
                e[1] -= room
                e[2][1] += room


def extract(page: str | None) -> str:
    """The blocks that the cut calls content, one a line."""
    if not page:
        return ""
    found = blocks(page)
    return "\n".join(b.text for b, keep in zip(found, label(found), strict=True) if keep)


def _extracting(batches):
    for batch in pieces(batches, 500):
        texts = [extract(p) for p in batch.column(2).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"])


def main_text(pages: DataFrame) -> DataFrame:
    """(page_id, url, text, n_chars) for each row of ``pages`` (page_id, url, html)."""
    cols = [F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.col("html").cast("string").alias("html")]
    return pages.select(*cols).mapInArrow(_extracting, "page_id long, url string, text string, n_chars long")
