"""Main text of web pages by a minimum cut.

The nodes are a page's text blocks and the elements around them. A block's own words (how many, how they end, how many
are links, what kind of block it is) say how likely it is content; an element's name, classes and role say the same of what is
in it, once for each block below. These log-odds are the capacities from one terminal and to the other. Smoothness edges
join blocks that follow each other, each block with its element and each element with the one around it, so what
an element says reaches its blocks through the graph alone. The cut of least capacity, found by maximum flow, labels
blocks and elements at least total cost.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Element names and name parts of classes and ids; fixed lists.
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd mark q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style title textarea noscript iframe template svg math select button object canvas audio video noembed noframes xmp".split())
BAD_TAGS = frozenset("nav footer aside form menu dialog fieldset button select label input address".split())
GOOD_TAGS = frozenset(["article", "main"])
BAD_WORDS = frozenset(
    "ad ads adv advert advertisement adverts advertising adsense sponsor sponsored promo promotion banner nav navbar navigation menu menubar breadcrumb breadcrumbs header masthead topbar footer foot"
    " bottombar sidebar aside rail related recommended recommendations trending popular cookie cookies consent gdpr notice notification alert popup modal overlay dialog comment comments commentlist"
    " respond reply replies disqus share sharing social follow subscribe subscription newsletter signup login search widget toolbar tags pagination pager copyright disclaimer legal skip hidden form".split()
)
GOOD_WORDS = frozenset("article articlebody content main post entry story body text".split())
BAD_ROLES = frozenset("navigation banner contentinfo complementary search form alert dialog menu menubar".split())
#: A block's log-odds: number of words, sentence end, links, paragraph-like element.
WORDS_FULL, LONG, SHORT, SENTENCE, LINKS, PARAGRAPH = 15, 1.5, -0.8, 0.6, -3.0, 0.5
#: An element's log-odds for each block below: says content, says boilerplate, is a header.
GOOD, BAD, PLAIN_HEADER = 2.5, -9.0, -6.0
#: Smoothness, each block below: of a boilerplate part inside content surroundings, of a content part inside boilerplate surroundings,
#: of the other way round in both, of parts of neutral surroundings; and of blocks that follow each other.
LEAVES_GOOD, LEAVES_BAD, OTHERWISE, NEUTRAL, NEXT = 2.0, 6.0, 0.2, 0.5, 0.3

_TAG = re.compile(r"<!--.*?(?:-->|\Z)|<!\[CDATA\[.*?(?:\]\]>|\Z)|<[!?][^>]*>?|<(/?)([a-zA-Z][^\s/>]*)((?:[^>\"']|\"[^\"]*\"|'[^']*')*)>?", re.S)
_RAW_ENDS = {name: re.compile("</" + name, re.I) for name in RAW}
_ATTR = re.compile(r"""\b(class|id|role|hidden|style|aria-hidden)\b(?:\s*=\s*("[^"]*"|'[^']*'|[^\s"'>]+))?""", re.I)
_PART = re.compile(r"[A-Z]+(?![a-z])|[A-Z]?[a-z]+|[0-9]+")
_P_ENDS = frozenset("address article aside blockquote details div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hr main menu nav ol p pre section table ul li dd dt".split())


class Block:
    """A run of text without a block element's border in it; ``element`` is the number of the element around it."""

    __slots__ = ("parts", "linked", "element", "tag")

    def __init__(self, element: int, tag: str) -> None:
        self.parts: list[str] = []
        self.linked = 0
        self.element, self.tag = element, tag

    def text(self) -> str:
        return " ".join(entities.unescape("".join(self.parts)).split())


class Element:
    """An element that can part blocks: the one around it, and whether it says content, says boilerplate, or is a header."""

    __slots__ = ("above", "good", "bad", "header")

    def __init__(self, above: int, good: int = 0, bad: int = 0, header: int = 0) -> None:
        self.above, self.good, self.bad, self.header = above, good, bad, header


def _surroundings(name: str, attributes: str) -> tuple[int, int]:
    """Whether an element itself says content, and boilerplate."""
    good, bad = int(name in GOOD_TAGS), int(name in BAD_TAGS)
    if attributes and name not in ("html", "body"):
        for m in _ATTR.finditer(attributes):
            key, value = m[1].lower(), (m[2] or "").strip("\"'")
            if key == "role":
                good, bad = good | (value == "main"), bad | (value.lower() in BAD_ROLES)
            elif key == "hidden" or key == "aria-hidden" and value.lower() == "true" or key == "style" and "display:none" in value.replace(" ", "").lower():
                bad = 1
            elif key in ("class", "id"):
                words = {w.lower() for w in _PART.findall(value)}
                good, bad = good | bool(words & GOOD_WORDS), bad | bool(words & BAD_WORDS)
    return good, bad


def blocks(page: str) -> tuple[list[Block], list[Element]]:
    """Text blocks in page order, and the elements around them (number 0 is the page). Open elements are pairs of name and number (0: an inline element)."""
    out: list[Block] = []
    elements = [Element(-1)]
    stack: list[tuple[str, int]] = []
    now: Block | None = None
    links, at, n = 0, 0, len(page)
    while at <= n:
        m = _TAG.search(page, at)
        piece = page[at : m.start()] if m else page[at:]
        if piece:
            if now is None and not piece.isspace():
                now = Block(next((k for _, k in reversed(stack) if k), 0), next((e for e, _ in reversed(stack) if e not in INLINE), ""))
                out.append(now)
            if now is not None:
                now.parts.append(piece)
                if links:
                    now.linked += len(piece)
        if m is None:
            break
        at = max(m.end(), m.start() + 1)
        name = m[2]
        if name is None:
            continue
        name = name.lower()
        if m[1]:  # an end tag
            if name == "a":
                links = max(0, links - 1)
            if name not in INLINE:
                now = None
            elif name == "br" and now is not None:
                now.parts.append(" ")
            for k in range(len(stack) - 1, -1, -1):
                if stack[k][0] == name:
                    del stack[k:]
                    break
                if stack[k][0] not in INLINE and name in INLINE:
                    break
            if name not in INLINE:
                links = sum(e == "a" for e, _ in stack)
            continue
        if name in RAW and not m[3].endswith("/"):
            end = _RAW_ENDS[name].search(page, at)
            if name not in INLINE:
                now = None
            if end is None:
                break
            at = page.find(">", end.start()) + 1 or n + 1
            continue
        if name in INLINE:
            if name == "br":
                if now is not None:
                    now.parts.append(" ")
                continue
            if name in VOID or m[3].endswith("/"):
                continue
            if name == "a":
                links += 1
            good, bad = _surroundings(name, m[3])
            if not (good or bad):
                if name == "a":
                    stack.append((name, 0))
                continue
            if bad:
                now = None
        else:
            now = None
            if name in _P_ENDS:  # an open paragraph ends, with what is open in it
                for k in range(len(stack) - 1, -1, -1):
                    if stack[k][0] == "p":
                        del stack[k:]
                        links = sum(e == "a" for e, _ in stack)
                        break
                    if stack[k][0] not in INLINE:
                        break
            if name in VOID:
                continue
            good, bad = _surroundings(name, m[3])
        elements.append(Element(next((k for _, k in reversed(stack) if k), 0), good, bad, int(name == "header")))
        stack.append((name, len(elements) - 1))
    return out, elements


def cost(block: Block, text: str) -> float:
    """A block's own log-odds of content, from its text."""
    words = text.count(" ") + 1
    s = SHORT + LONG * min(1.0, words / WORDS_FULL)
    if text[-1] in ".!?…:;\"'”»)":
        s += SENTENCE
    s += LINKS * min(1.0, block.linked / max(1, len(text)))
    if block.tag in ("p", "h1", "blockquote", "pre"):
        s += PARAGRAPH
    return s


def graph(found: list[tuple[Block, str]], elements: list[Element]) -> tuple[list[float], list[tuple[int, int, float, float]]]:
    """Log-odds of blocks and of those elements that have blocks below, and edges (a, b, paid if only a is content, paid if only b is).

    An element with one part, that says nothing itself, is left out: its part is joined with what is around it.
    """
    n = len(found)
    below, titles, parts = [0] * len(elements), [0] * len(elements), [0] * len(elements)
    for b, _ in found:
        below[b.element] += 1
        parts[b.element] += 1
        titles[b.element] += b.tag == "h1"
    for k in range(len(elements) - 1, 0, -1):  # an element's number is above that of the one around it
        e = elements[k]
        if below[k]:
            below[e.above] += below[k]
            titles[e.above] += titles[k]
            parts[e.above] += 1
    # kind of surroundings: 0 neutral, 1 content, 2 boilerplate; and the node of each element
    kind, node = [0] * len(elements), [-1] * len(elements)
    odds, pairs = [cost(b, t) for b, t in found], []

    def join(part: int, size: int, around: int) -> None:
        if kind[around] == 1:
            pairs.append((part, node[around], OTHERWISE * size, LEAVES_GOOD * size))
        elif kind[around] == 2:
            pairs.append((part, node[around], LEAVES_BAD * size, OTHERWISE * size))
        else:
            pairs.append((part, node[around], NEUTRAL, NEUTRAL))

    for k, e in enumerate(elements):
        if not below[k]:
            continue
        over = kind[e.above] if k else 0
        # a title in the header of an article is part of it
        plain = below[k] - (titles[k] if over == 1 else 0) if e.header else 0
        says = GOOD * e.good * below[k] + BAD * e.bad * below[k] + PLAIN_HEADER * plain
        kind[k] = 2 if over == 2 or e.bad or plain else 1 if e.good else over
        if k and not says and parts[k] == 1:
            node[k] = node[e.above]
            continue
        node[k] = len(odds)
        odds.append(says)
        if k:
            join(node[k], max(1, plain) if e.header else below[k], e.above)
    for k, (b, _) in enumerate(found):
        around = b.element
        if b.tag == "h1":
            up = around
            while up > 0:
                if elements[up].header and kind[elements[up].above] == 1:
                    around = elements[up].above
                up = elements[up].above
        join(k, 1, around)
    pairs += [(k, k + 1, NEXT, NEXT) for k in range(n - 1)]
    return odds, pairs


def minimum_cut(odds: list[float], pairs: list[tuple[int, int, float, float]]) -> list[bool]:
    """The labels (True: content) of least cost: a node against its sign pays |odds|; a pair (a, b, x, y) pays x if only a is content, y if only b is.

    A maximum flow by shortest augmenting paths in levels, from the terminal of the positive odds to that of
    the negative ones; content is what the first terminal still reaches.
    """
    n = len(odds)
    first, last = n, n + 1
    head: list[list[int]] = [[] for _ in range(n + 2)]  # numbers of arcs; an arc and its reverse differ in the last bit
    to: list[int] = []
    left: list[float] = []
    for a, b, x, y in [*pairs, *((first, k, s, 0.0) if s > 0 else (k, last, -s, 0.0) for k, s in enumerate(odds) if s)]:
        if a != b:
            head[a].append(len(to))
            head[b].append(len(to) + 1)
            to += b, a
            left += x, y
    while True:
        level = [-1] * (n + 2)
        level[first] = 0
        line = [first]
        for u in line:
            if u == last:
                continue
            for e in head[u]:
                v = to[e]
                if left[e] > 1e-12 and level[v] < 0:
                    level[v] = level[u] + 1
                    line.append(v)
        if level[last] < 0:
            return [x >= 0 for x in level[:n]]
        turn = [0] * (n + 2)
        path: list[int] = []
        u = first
        while True:
            if u == last:
                least = min([left[e] for e in path])
                cut = 0
                for k, e in enumerate(path):
                    left[e] -= least
                    left[e ^ 1] += least
                    if left[e] <= 1e-12 and not cut:
                        cut = k + 1
                del path[cut - 1 :]  # go on from before the first arc that is full
                u = to[path[-1]] if path else first
                continue
            arcs, k = head[u], turn[u]
            while k < len(arcs) and not (left[arcs[k]] > 1e-12 and level[to[arcs[k]]] == level[u] + 1):
                k += 1
            turn[u] = k
            if k < len(arcs):
                path.append(arcs[k])
                u = to[arcs[k]]
            elif path:
                u = to[path.pop() ^ 1]
                turn[u] += 1
            else:
                break


def labelled(page: str) -> list[tuple[str, bool, bool]]:
    """Each block's text, its label by the cut, and the label that its own words alone would give it."""
    made, elements = blocks(page)
    found = [(b, t) for b in made if (t := b.text())]
    if not found:
        return []
    odds, pairs = graph(found, elements)
    return [(t, k, s > 0) for (_, t), k, s in zip(found, minimum_cut(odds, pairs), odds)]


def main_text(page: str | None) -> str:
    return "\n".join(t for t, keep, _ in labelled(page or "") if keep)


def extracted(pages: DataFrame) -> DataFrame:
    """page_id, url, text and n_chars of every page; null and empty pages, and pages without content, have an empty text.

    Broken markup is read as far as it goes: unclosed elements end with their parents, an unclosed script, style or
    comment reaches to the end. Repeated rows and null ids are kept. Other columns are not read.
    """
    schema = pages.select("page_id", "url").schema
    fields = ", ".join(f"{f.name} {f.dataType.simpleString()}" for f in schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = [main_text(p) for p in batch.column(2).to_pylist()]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], ["page_id", "url", "text", "n_chars"])

    return pages.select("page_id", "url", F.col("html").cast("string")).mapInArrow(run, f"{fields}, text string, n_chars long")
