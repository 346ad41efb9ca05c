"""Main-text extraction from HTML by minimum cut.

A page is cut into blocks of text at block-level tags. A small classifier of fixed odds (there are no labelled blocks to fit one on) turns each block's surroundings and wording into two
costs, of calling it content and of calling it boilerplate; they become capacities to two terminals. Edges between
neighbouring blocks and between blocks of one parent element carry smoothness capacities that shrink with the distance in
the element tree. The minimum cut is the labelling of least total cost. A block whose own preference outweighs all its edges
is settled beforehand (its label is the same in a minimum cut), so that the flow runs on the unsettled rest only.

Parsing is one left-to-right pass that tolerates unclosed and stray tags, and closes paragraphs, list items and cells as
browsers do. Scripts, styles, templates, comments and form controls give no text. Pages are independent: no shuffle.

Defined results: a null or empty page has the empty text and 0 characters; a page without tags is one block of content;
repeated rows give equal rows; an empty table gives an empty table; extra columns are ignored by ``report`` and carried by
``extract`` (new names: text and n_chars, or text_2 and so on).
"""

from __future__ import annotations

import re
from collections import deque
from collections.abc import Iterator
from html import unescape

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import fresh, table

#: Fixed values of the language: elements whose text is not shown or is not prose.
SILENT = frozenset("script style noscript template svg math iframe object embed canvas select option button textarea input head title datalist map audio video applet frameset".split())
RAW = frozenset("script style textarea title noscript template iframe".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd label mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr nobr".split())
#: A start tag closes an open element of these kinds, as far up as the second set.
CLOSES = {"p": ("p",), "li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
SCOPE = frozenset("ul ol dl table article section main div body td th tr blockquote nav aside header footer form figure".split())
PARAGRAPH_ENDS = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
#: What an element says about the text below it: log-odds of content.
ELEMENT = {"article": 4.0, "main": 4.0, "nav": -9.0, "footer": -9.0, "aside": -8.0, "form": -7.0, "header": -3.0, "menu": -8.0, "dialog": -8.0, "fieldset": -6.0, "address": -3.0, "figcaption": -0.5, "blockquote": 0.5, "p": 0.8, "h1": 1.5, "h2": 1.0, "h3": 0.8, "pre": 0.5, "li": -0.3, "td": -0.3}
_NAMED = lambda words: re.compile(rf"(?:^|[\s_-])(?:{words})(?:$|[\s_-])", re.I)
#: Names of what is never part of an article, even where it holds article elements of its own.
BAD_NAME = _NAMED(r"ads?|advert\w*|banner|promo\w*|sponsor\w*|nav\w*|menu|breadcrumbs?|crumbs|sidebar|footer|masthead|comments?|comment-?list|disqus|respond|repl(?:y|ies)|cookie\w*|consent|gdpr|popup|modal|overlay|newsletter|signup|login|social|sharing|related|recommend\w*|teasers?|pagination|pager|toolbar")
#: Names that mostly mean furniture; an article or main element, or one inside, overrules them.
DOUBTFUL = _NAMED(r"side|header|notice|alert|subscribe|share|more|widget|tags?|legal|copyright|skip")
#: Names by which an article element says that it is a reader's comment or an advert.
NOT_MAIN = _NAMED(r"ads?|advert\w*|promo\w*|sponsor\w*|comments?|repl(?:y|ies)|related|recommend\w*|teasers?")
GOOD_NAME = re.compile(r"(?:^|[\s_-])(?:article|content|entry|post|story|body|text|main|prose)(?:$|[\s_-])", re.I)
FURNITURE = re.compile(r"©|\ball rights reserved\b|\bcookies?\b|\bprivacy policy\b|\bterms of (?:use|service)\b|\bsubscribe\b|\bsign (?:in|up)\b|\blog in\b|\bshare (?:this|on)\b|\bread more\b|\badvertisement\b|\bsponsored\b", re.I)
#: Quotes count after an equals sign only; an apostrophe elsewhere in a tag is a character like any other.
TOKEN = re.compile(r"""<!--.*?(?:-->|$)|<(/?)([A-Za-z][^\s/>]*)((?>=\s*(?:"[^"]*"|'[^']*')|[^>])*+)>|<[!?][^>]*>|[^<]+|<""", re.S)
NAMES = re.compile(r"""\b(?:class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>]+))""", re.I)
HIDDEN = re.compile(r"""\bhidden\b|display\s*:\s*none|aria-hidden\s*=\s*["']?true""", re.I)
WHITE = re.compile(r"\s+")
#: Smoothness between neighbours, and how it falls with each step in the element tree.
SMOOTH, FALL = 1.2, 0.5


class Element:
    __slots__ = ("tag", "odds", "silent", "parent", "depth", "strict", "doubt")

    def __init__(self, tag: str, odds: float, silent: bool, parent: Element | None, strict: bool, doubt: float = 0.0):
        self.tag, self.odds, self.silent, self.parent, self.strict, self.doubt = tag, odds, silent, parent, strict, doubt
        self.depth = parent.depth + 1 if parent else 0


class Block:
    __slots__ = ("text", "element", "linked")

    def __init__(self, text: str, element: Element, linked: int):
        self.text, self.element, self.linked = text, element, linked


def blocks_of(html: str) -> list[Block]:
    """The blocks of a page in order, with the element that holds each and the characters inside links."""
    root = Element("", 0.0, False, None, False)
    stack, out, parts = [root], [], []
    linked, links, holder = 0, 0, root

    def end() -> None:
        nonlocal parts, linked
        if parts:
            text = WHITE.sub(" ", "".join(parts)).strip()
            if text:
                out.append(Block(text, holder, linked))
            parts, linked = [], 0

    at = 0
    while m := TOKEN.match(html, at):
        at = m.end()
        tag = m[2]
        if tag is None:
            piece = m[0]
            if piece[0] != "<" or piece == "<":
                if not stack[-1].silent:
                    if not parts:
                        holder = next(e for e in reversed(stack) if e.tag not in INLINE)
                    piece = unescape(piece)
                    parts.append(piece)
                    if links:
                        linked += len(piece.strip())
            continue
        tag = tag.lower()
        if m[1]:
            if tag == "a" and links:
                links -= 1
            for i in range(len(stack) - 1, 0, -1):
                if stack[i].tag == tag:
                    if tag not in INLINE:
                        end()
                    del stack[i:]
                    break
                if tag in INLINE and stack[i].tag not in INLINE:
                    break
            else:
                if tag == "p":
                    end()
            continue
        if tag not in INLINE:
            end()
            if tag in PARAGRAPH_ENDS:  # a block ends an open paragraph, with the inline elements left open in it
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i].tag == "p":
                        del stack[i:]
                        break
                    if stack[i].tag in SCOPE:
                        break
            for kind in CLOSES.get(tag, ()):
                for i in range(len(stack) - 1, 0, -1):
                    if stack[i].tag == kind:
                        del stack[i:]
                        break
                    if stack[i].tag in SCOPE and stack[i].tag not in ("td", "th", "tr"):
                        break
        elif tag == "br":
            parts.append(" ")
        if tag in VOID:
            continue
        attrs, up = m[3], stack[-1]
        odds, strict, doubt = up.odds + ELEMENT.get(tag, 0.0), up.strict, up.doubt
        names = " ".join(x for g in NAMES.findall(attrs) for x in g if x) if attrs else ""
        if tag in ("article", "main"):
            doubt = 0.0  # what doubtful names around it took away is given back
            if NOT_MAIN.search(names):
                odds, strict = odds - 9.0, True
        elif names and tag not in ("body", "html"):
            if BAD_NAME.search(names):
                odds, strict = odds - 9.0, True
            elif DOUBTFUL.search(names):
                doubt += 1.0 if any(e.tag in ("article", "main") for e in stack) else 9.0
            elif GOOD_NAME.search(names):
                odds += 1.5
        hidden = bool(attrs) and bool(HIDDEN.search(attrs))
        silent = up.silent or tag in SILENT or hidden
        if tag in ("nav", "footer", "aside", "form", "menu", "dialog"):
            strict = True
        if tag in RAW:
            close = re.compile(f"</{re.escape(tag)}\\s*>", re.I).search(html, at)
            at = close.end() if close else len(html)
            continue
        if tag == "a":
            links += 1
        stack.append(Element(tag, odds, silent, up, strict, doubt))
    end()
    return out


def preference(block: Block, any_main: bool) -> float:
    """Log-odds that a block is content."""
    text, e = block.text, block.element
    words = text.count(" ") + 1
    score = e.odds - e.doubt + (min(words, 60) - 6) / 15.0 - (0 if any_main else -1.0)
    score -= 5.0 * min(1.0, block.linked / len(text))
    if text[-1] in ".!?…:;\"”»":
        score += 0.8
    if words < 60 and FURNITURE.search(text):
        score -= 3.0
    if e.strict:  # inside an element that says what it is, wording decides nothing
        score = min(score, -6.0)
    return score


def distance(a: Element, b: Element) -> int:
    """Steps between two elements in the tree, at most 8."""
    steps = 0
    while a is not b and steps < 8:
        if a.depth >= b.depth:
            a = a.parent
        else:
            b = b.parent
        steps += 1
    return steps


def edges_of(blocks: list[Block]) -> list[tuple[int, int, float]]:
    """Smoothness edges: to the next block, and to the next block with the same parent element."""
    out, last = [], {}
    for i, b in enumerate(blocks):
        if i:
            out.append((i - 1, i, SMOOTH * FALL ** max(0, distance(blocks[i - 1].element, b.element) - 2)))
        up = id(b.element.parent or b.element)
        j = last.get(up)
        if j is not None and j < i - 1:
            out.append((j, i, SMOOTH * FALL))
        last[up] = i
    return out


def minimum_cut(odds: list[float], edges: list[tuple[int, int, float]]) -> list[bool]:
    """The labels (True: content) of least cost, where a label against ``odds`` costs their size and a cut edge its weight."""
    n = len(odds)
    near: list[list[tuple[int, float]]] = [[] for _ in range(n)]
    for a, b, w in edges:
        near[a].append((b, w))
        near[b].append((a, w))
    pull, label = list(odds), [None] * n
    todo = deque(range(n))
    while todo:  # settle what no neighbour can turn, and pass its pull on
        i = todo.popleft()
        if label[i] is None and abs(pull[i]) >= sum(w for j, w in near[i] if label[j] is None):
            label[i] = pull[i] >= 0
            for j, w in near[i]:
                if label[j] is None:
                    pull[j] += w if label[i] else -w
                    todo.append(j)
    rest = [i for i in range(n) if label[i] is None]
    if rest:
        for i, x in zip(rest, _max_flow(rest, pull, [(a, b, w) for a, b, w in edges if label[a] is None and label[b] is None]), strict=True):
            label[i] = x
    return label


def _max_flow(nodes: list[int], pull: list[float], edges: list[tuple[int, int, float]]) -> list[bool]:
    """Augmenting flow by levels; True for the nodes on the source's side."""
    place = {x: k for k, x in enumerate(nodes)}
    source, sink = len(nodes), len(nodes) + 1
    to: list[int] = []
    room: list[float] = []
    out: list[list[int]] = [[] for _ in range(len(nodes) + 2)]

    def join(a: int, b: int, there: float, back: float) -> None:
        out[a].append(len(to))
        to.append(b)
        room.append(there)
        out[b].append(len(to))
        to.append(a)
        room.append(back)

    for x in nodes:
        if pull[x] > 0:
            join(source, place[x], pull[x], 0.0)
        else:
            join(place[x], sink, -pull[x], 0.0)
    for a, b, w in edges:
        join(place[a], place[b], w, w)
    tiny = 1e-9
    while True:
        level = [-1] * len(out)
        level[source] = 0
        queue = deque([source])
        while queue:
            a = queue.popleft()
            for e in out[a]:
                if room[e] > tiny and level[to[e]] < 0:
                    level[to[e]] = level[a] + 1
                    queue.append(to[e])
        if level[sink] < 0:
            return [level[k] >= 0 for k in range(len(nodes))]
        at = [0] * len(out)
        path: list[int] = []
        a = source
        while True:  # one path after the other along the levels, without recursion
            if a == sink:
                least = min(room[e] for e in path)
                for e in path:
                    room[e] -= least
                    room[e ^ 1] += least
                path, a = [], source
                continue
            while at[a] < len(out[a]):
                e = out[a][at[a]]
                if room[e] > tiny and level[to[e]] == level[a] + 1:
                    break
                at[a] += 1
            else:
                if a == source:
                    break
                level[a] = -1
                a = to[path.pop() ^ 1]
                continue
            path.append(e)
            a = to[e]


def main_text(html: str | None) -> str:
    blocks = blocks_of(html) if html else []
    if not blocks:
        return ""
    any_main = any(_inside(b.element, ("article", "main")) for b in blocks)
    labels = minimum_cut([preference(b, any_main) for b in blocks], edges_of(blocks))
    return "\n\n".join(b.text for b, x in zip(blocks, labels, strict=True) if x)


def _inside(e: Element | None, tags: tuple[str, ...]) -> bool:
    while e is not None:
        if e.tag in tags:
            return True
        e = e.parent
    return False


def extract(pages: DataFrame) -> DataFrame:
    """``pages`` with text and n_chars added."""

    @F.pandas_udf("string")
    def run(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
        for part in parts:
            yield part.map(main_text, na_action=None)

    text, n_chars = fresh(pages.columns, "text", "n_chars")
    return pages.withColumn(text, run(F.col("html"))).withColumn(n_chars, F.length(text).cast("long"))


def report(spark, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages").select("page_id", "url", "html")).select("page_id", "url", "text", "n_chars")
