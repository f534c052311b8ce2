"""Main text of web pages by tree scoring.

A page becomes a tree of blocks. Every paragraph passes points for its length and commas to
its ancestors (all to the parent, half to the grandparent, less further up); a container's
points are discounted by the share of its text inside links, and by boiler-plate roles. The
best container stands for the nearest article around it, or else the nearest main, which is kept
whole, with siblings that score near it or read like paragraphs; where there is neither, all
siblings of the best container are kept, loose text too, but for boiler-plate and those that are
mostly links. Within what is kept, menus, headers, footers, asides, forms, adverts, notices, scripts, styles and
comments are left out.

Defined results: null, empty or textless html gives an empty text; broken markup is read as
far as it goes (unclosed paragraphs end at the next block, unclosed containers at the end of
their parent); a page without any container falls back to its body; repeated rows give
repeated results; nothing is capped.
"""

from __future__ import annotations

import html as html_lib
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from keyweave.llm._shared import map_arrow

#: Element names by role.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
SKIP = frozenset("script style noscript template svg math iframe object canvas head title select option textarea button datalist".split())
RAW = frozenset("script style textarea title noscript iframe".split())
BOILER = frozenset("nav header footer aside form menu dialog".split())
BLOCK = frozenset(
    "html body article section main div p h1 h2 h3 h4 h5 h6 ul ol li dl dt dd table caption thead tbody tfoot tr td th pre blockquote figure figcaption address details summary fieldset legend center hr nav header footer aside form menu dialog".split()
)
CONTAINER = frozenset("html body article section main div td blockquote details figure center".split())
CLOSES_P = BLOCK
#: An open element of the key ends where one of the values begins (within the same list or table).
IMPLIED = {"li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr"}, "td": {"td", "th", "tr"}, "th": {"td", "th", "tr"}, "option": {"option"}, "p": CLOSES_P}
SCOPE = frozenset("ul ol dl table body html article section main div".split())
#: Class, id and role words of parts that are not the article.
NEGATIVE = re.compile(
    r"(?:^|[\s_-])(?:ad|ads|advert\w*|banner|promo\w*|sponsor\w*|nav\w*|menu\w*|breadcrumb\w*|sidebar|side|aside|footer|foot|header|masthead|comment\w*|disqus|reply|replies|respond|cookie\w*|consent|notice\w*|alert|popup|modal|newsletter|subscribe|signup|login|share\w*|social\w*|related|recommend\w*|widget|toolbar|pagination|pager|search|skip)(?:$|[\s_-])",
    re.I,
)
POSITIVE = re.compile(r"(?:^|[\s_-])(?:article\w*|content|entry|post|story|main|text|body|hentry)(?:$|[\s_-])", re.I)
BASE_SCORE = {"article": 25.0, "main": 15.0, "section": 3.0, "div": 5.0, "td": 3.0, "blockquote": 3.0, "body": 0.0, "html": -5.0}

_TAG = re.compile(r"<!--.*?(?:-->|$)|<!\[CDATA\[.*?(?:\]\]>|$)|<[!?][^>]*(?:>|$)|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)(?:>|$)", re.S)
#: One attribute after another, each value taken with its name, so no name is found inside a value or another name.
_ATTR = re.compile(r"([^\s=/>\"']+)(?:\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s>]+))?")
_SPACE = re.compile(r"\s+")


class Node:
    __slots__ = ("tag", "parent", "items", "points", "length", "linked", "bad", "weight")

    def __init__(self, tag: str, parent: "Node | None", bad: bool = False, weight: float = 0.0):
        self.tag, self.parent, self.bad, self.weight = tag, parent, bad, weight
        self.items: list[Node | str] = []
        self.points = self.length = self.linked = 0.0


def _roles(tag: str, attrs: str) -> tuple[bool, float]:
    """(is it boiler-plate, what its names add to its points)"""
    bad, weight = tag in BOILER, 0.0
    if attrs:
        for name, value in _ATTR.findall(attrs):
            name, value = name.lower(), value.strip("\"'")
            if name in ("class", "id", "role"):
                if tag not in ("html", "body", "article", "main"):
                    if NEGATIVE.search(value) or name == "role" and value.lower() in ("navigation", "banner", "contentinfo", "complementary", "search", "alert", "dialog"):
                        bad = True
                    elif POSITIVE.search(value):
                        weight += 25
            elif name == "hidden" or name == "aria-hidden" and value.lower() == "true" or name == "style" and re.search(r"display\s*:\s*none", value, re.I):
                bad = True
    return bad, weight


def parse(page: str) -> Node:
    root = Node("html", None)
    at, node, pos, end = root, root, 0, len(page)
    while pos < end:
        m = _TAG.search(page, pos)
        if m is None:
            at.items.append(page[pos:])
            break
        if m.start() > pos:
            at.items.append(page[pos : m.start()])
        pos = m.end()
        if m[2] is None:
            if m[0].startswith("<![CDATA["):
                at.items.append(m[0][9:].removesuffix("]]>"))
            continue
        tag = m[2].lower()
        if m[1]:
            node = at
            while node is not root and node.tag != tag:
                if node.tag in SCOPE and tag not in BLOCK:
                    node = root
                    break
                node = node.parent
            if node is not root:
                at = node.parent
            continue
        if tag in ("html", "body") and (tag == "html" or any(isinstance(x, Node) and x.tag == "body" for x in root.items)):
            continue
        if tag in BLOCK or tag in IMPLIED:
            node = at
            # an open paragraph (with what is open inside it) ends before a block; list items and cells before their like
            while node is not root:
                if tag in IMPLIED.get(node.tag, ()):
                    at = node.parent
                elif node.tag in SCOPE:
                    break
                node = node.parent
        if tag in RAW:
            close = re.compile(f"</{tag}\\s*(?:>|$)", re.I).search(page, pos)
            pos = close.end() if close else end
            continue
        if tag == "br":
            at.items.append(" ")
            continue
        bad, weight = _roles(tag, m[3])
        child = Node(tag, at, bad, weight)
        at.items.append(child)
        if tag not in VOID and not m[3].endswith("/"):
            at = child
    return root


def _blocks(node: Node, out: list[list[str]], skip_bad: bool = True) -> None:
    """Append the block texts under ``node`` in page order; a block is the run of text between block borders."""
    stack: list[Node | str | None] = [node]
    while stack:
        x = stack.pop()
        if x is None:
            out.append([])
        elif isinstance(x, str):
            out[-1].append(x)
        elif x.tag not in SKIP and not (skip_bad and x.bad and x is not node):
            border = x.tag in BLOCK
            if border:
                out.append([])
                stack.append(None)
            stack.extend(reversed(x.items))


def _lines(nodes: list[Node], skip_bad: bool = True) -> list[str]:
    out: list[list[str]] = [[]]
    for n in nodes:
        _blocks(n, out, skip_bad)
        out.append([])
    lines = (_SPACE.sub(" ", html_lib.unescape("".join(b))).strip() for b in out if b)
    return [x for x in lines if x]


def _measure(node: Node) -> None:
    """Text lengths, lengths inside links, and points passed up from paragraphs, without recursion."""
    order, stack = [], [node]
    while stack:
        x = stack.pop()
        if x.tag in SKIP or x.bad:
            continue
        order.append(x)
        stack.extend(c for c in x.items if isinstance(c, Node))
    for x in reversed(order):
        own = sum(len(s.strip()) for s in x.items if isinstance(s, str))
        x.length += own
        if x.tag == "a":
            x.linked = x.length
        direct = own
        for c in x.items:
            if isinstance(c, Node) and c.tag not in BLOCK and not c.bad and c.tag not in SKIP:
                direct += c.length
        if direct and (x.tag in ("p", "pre", "blockquote", "li", "td", "dd") or x.tag in CONTAINER or x.tag[0] == "h" and x.tag[1:].isdigit()):
            commas = sum(s.count(",") + s.count("、") + s.count("，") for s in _texts(x))
            points = (1 + commas + min(direct / 100, 30)) * (1 - x.linked / max(1.0, x.length))
            share, up = 1.0, x if x.tag in CONTAINER else x.parent
            level = 0
            while up is not None and level < 5:
                if up.tag in CONTAINER or up.tag in BLOCK:
                    up.points += points * share
                    level += 1
                    share = 0.5 if level == 1 else 1 / (3 * level)
                up = up.parent
        if x.parent is not None:
            x.parent.length += x.length
            x.parent.linked += x.linked


def _texts(node: Node) -> Iterator[str]:
    """Strings of a block itself: its own and those of inline elements in it."""
    stack: list[Node | str] = list(node.items)
    while stack:
        x = stack.pop()
        if isinstance(x, str):
            yield x
        elif x.tag not in BLOCK and x.tag not in SKIP and not x.bad:
            stack.extend(x.items)


def _score(node: Node) -> float:
    return (node.points + (BASE_SCORE.get(node.tag, 0.0) + node.weight if node.points else 0.0)) * (1 - node.linked / max(1.0, node.length))


def _beside(best: Node) -> list[Node]:
    """``best`` and its siblings but for boiler-plate and mostly links; text and inline elements between blocks are one sibling."""
    siblings: list[Node] = []
    loose = None
    for c in best.parent.items:
        if isinstance(c, Node) and (c.tag in BLOCK or c.tag in SKIP or c.bad):
            siblings.append(c)
            loose = None
            continue
        if loose is None:
            loose = Node("span", best.parent, False, 0.0)
            siblings.append(loose)
        loose.items.append(c)
        loose.length += len(c.strip()) if isinstance(c, str) else c.length
        loose.linked += 0 if isinstance(c, str) else c.linked
    return [c for c in siblings if c is best or not c.bad and c.tag not in SKIP and c.linked / max(1.0, c.length) < 0.3]


def main_text(page: str | None) -> str:
    """The article's blocks, one a line."""
    if not page:
        return ""
    root = parse(page)
    _measure(root)
    best, stack = None, [root]
    while stack:
        x = stack.pop()
        if x.bad or x.tag in SKIP:
            continue
        if x.tag in CONTAINER and x.points and (best is None or _score(x) > _score(best)):
            best = x
        stack.extend(c for c in reversed(x.items) if isinstance(c, Node))
    if best is None:
        return "\n".join(_lines([root]))
    around, x = {}, best
    while x is not None:
        around.setdefault(x.tag, x)
        x = x.parent
    named = around.get("article") or around.get("main")
    if named is None and best.parent is not None and best.tag not in ("body", "html"):
        return "\n".join(_lines(_beside(best)))
    best = named or best
    kept = [best]
    if best.parent is not None and best.tag not in ("body", "html"):
        least = max(10.0, 0.2 * _score(best))
        kept = []
        for c in best.parent.items:
            if not isinstance(c, Node) or c.bad or c.tag in SKIP:
                continue
            density = c.linked / max(1.0, c.length)
            if c is best or c.tag in CONTAINER and _score(c) >= least and density < 0.3 or c.tag in ("p", "pre", "h1", "h2", "h3", "blockquote") and density < 0.25 and (c.length > 80 or c.tag[0] == "h"):
                kept.append(c)
    return "\n".join(_lines(kept))


def extract(pages: DataFrame, html: str = "html", page_id: str = "page_id", url: str = "url") -> DataFrame:
    """(page_id, url, text, n_chars) of every page, in one pass without a shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for start in range(0, b.num_rows, 500):
                part = b.slice(start, 500)
                texts = [main_text(x.as_py()) for x in part.column(2)]
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return map_arrow(pages.select(F.col(page_id).alias("page_id"), F.col(url).alias("url"), F.col(html).alias("html")), run, "page_id long, url string, text string, n_chars long")
