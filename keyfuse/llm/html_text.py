"""Main text of a web page by composite text density.

For every DOM node: characters per tag, adjusted for how much of its text is
link text; a run of text is a node without tags. A node's density sum adds up
its children's densities, and the block with the largest sum starts the main
text. The least density on the path from there up to the body is the threshold.
Going up that path, branches beside it belong to the content if they are as
dense as that; so do headings and plain paragraphs, and, inside an article or
main element, all but lists of links. Dense parts of other branches are taken
too, each by itself.

Before densities are computed, elements that are never text (scripts, forms'
controls, ...) and those whose role is plain from their tag go (nav, aside,
footer, form, a page's header). Containers go by name only if all words of a
class, id or role say so (``cookie-notice``, not ``social-science``). Neither
kind goes if it holds over half of the page's plain text, ``LARGE`` characters
at least, nor if it holds the page's largest article; a section of reader
comments is named plainly enough to go whatever its size.

Every step is linear in the page, whatever its nesting.

Defined results: a null or empty page, and one without text, gives an empty
string. Unclosed, misnested and cut-off markup is read as far as it goes. Rows
are judged each for itself; rows may repeat and ids may be null. An empty table
gives no rows. A column that has the output's name is replaced, as is said at
:func:`extract`; other columns pass through whatever their names are.
"""

from __future__ import annotations

import math
import re
from collections.abc import Iterator
from html.parser import HTMLParser

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql.types import StructType

# Element names of HTML.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCK = frozenset(
    "address article aside blockquote body caption center dd details dialog dir div dl dt fieldset figcaption figure footer form "
    "h1 h2 h3 h4 h5 h6 header hgroup hr html legend li main menu nav ol optgroup option p pre section summary table tbody td tfoot th thead title tr ul".split()
)
#: Never text of a page.
DROPPED = frozenset("head script style noscript template iframe object applet svg math canvas audio video map button select textarea input label datalist".split())
#: Text beside the article.
BESIDE = frozenset("nav aside footer form menu dialog".split())
HEAD_ONLY = frozenset("title meta link script style base noscript template".split())
HEADINGS = frozenset("h1 h2 h3 h4 h5 h6 hgroup".split())
#: Elements that may be named as something other than the article.
CONTAINERS = frozenset("div section ul ol dl table header span center details figure iframe ins".split())
#: Words that name what is not the article, and words that may stand with them.
NOT_TEXT = frozenset(
    "nav navbar navigation menu menus breadcrumb breadcrumbs sidebar sidebars aside widget widgets footer masthead topbar toolbar "
    "ad ads adv advert adverts advertisement advertisements advertising adsense adsbygoogle adbox adslot sponsor sponsored sponsors promo promos promoted promotion "
    "cookie cookies consent gdpr notice notices alert alerts banner banners popup popups modal overlay toast announcement newsletter subscribe subscription signup login "
    "share sharing social related recommended recommendations pagination pager copyright disclaimer search "
    "complementary contentinfo tablist".split()
)
COMMENTS = frozenset("comment comments commentlist commentary disqus respond replies".split())
BESIDE_WORDS = frozenset(
    "top left right bottom box bar block list links link wrapper wrap container inner outer area section panel item items site page global primary secondary header head "
    "slot unit module region holder row col column group text body title sticky fixed buttons button icons media thread form post posts article articles story stories entry "
    "user users reader readers blog news main sub mobile desktop js bottom-bar policy message legal info".split()
)
ADVERT = frozenset("ad ads advert advertisement sponsored notice".split())
CONTENT = frozenset(("article", "main"))
#: An opening tag on the left closes an open element on the right, unless one named last lies between.
CLOSES = {
    "li": (("li",), ("ul", "ol", "menu")), "dt": (("dt", "dd"), ("dl",)), "dd": (("dt", "dd"), ("dl",)), "tr": (("tr", "td", "th"), ("table",)),
    "td": (("td", "th"), ("tr", "table")), "th": (("td", "th"), ("tr", "table")), "option": (("option",), ("select",)),
}
_P = (("p",), ("table", "td", "th", "button", "object"))
_WORDS = re.compile(r"[A-Z]?[a-z]+|[A-Z]+")
_CUT_TAG = re.compile(r"<[/!?a-zA-Z][^<>]*\Z")
_HIDDEN = re.compile(r"display\s*:\s*none|visibility\s*:\s*hidden")
LARGE = 400  # characters of plain text that no boilerplate has together with most of a page's text

#: Why a node goes: it is never text, its tag says so, a reader's comments, or only its name.
NEVER, TAG, COMMENT, NAME = 4, 3, 2, 1
WHOLE, PART = 2, 1


class Node:
    __slots__ = ("tag", "parent", "children", "why", "out", "content", "header", "chars", "tags", "link_chars", "link_tags", "density", "total", "taken", "loose")

    def __init__(self, tag: str, parent: Node | None):
        self.tag, self.parent, self.children = tag, parent, []
        self.why = self.chars = self.tags = self.link_chars = self.link_tags = self.taken = 0
        self.out = self.content = self.header = self.loose = False
        self.density = self.total = 0.0


class _Builder(HTMLParser):
    """Builds the tree. ``open`` is the line of open nodes; ``at`` has the places in it of each open tag, so closing never searches."""

    def __init__(self, names: bool = True):
        super().__init__(convert_charrefs=True)
        self.root, self.names = Node("html", None), names
        self.open, self.at, self.nodes = [self.root], {}, [self.root]

    def _pop_to(self, size: int) -> None:
        while len(self.open) > size:
            self.at[self.open.pop().tag].pop()

    def _last(self, names: tuple[str, ...]) -> int:
        return max((self.at[n][-1] for n in names if self.at.get(n)), default=0)

    def _close(self, names: tuple[str, ...], barrier: tuple[str, ...]) -> None:
        place = self._last(names)
        if place and place > self._last(barrier):
            self._pop_to(place)

    def handle_starttag(self, tag: str, attrs) -> None:
        if tag == "html":
            return
        if self.open[-1].tag == "head" and tag not in HEAD_ONLY or tag == "body":
            self._close(("head",), ())
        if tag in BLOCK:
            self._close(*_P)
        if tag in CLOSES:
            self._close(*CLOSES[tag])
        node = Node(tag, self.open[-1])
        self._mark(node, attrs)
        self.open[-1].children.append(node)
        self.nodes.append(node)
        if tag not in VOID:
            self.at.setdefault(tag, []).append(len(self.open))
            self.open.append(node)

    def handle_startendtag(self, tag: str, attrs) -> None:
        self.handle_starttag(tag, attrs)

    def handle_endtag(self, tag: str) -> None:
        if tag not in ("html", "body") and self.at.get(tag):
            self._pop_to(self.at[tag][-1])

    def handle_data(self, data: str) -> None:
        self.open[-1].children.append(data)

    def _mark(self, node: Node, attrs) -> None:
        names, classes, hidden, tag = [], [], False, node.tag
        for name, value in attrs:
            if name in ("class", "id", "role") and value:
                names += value.split()
                classes += value.split() if name == "class" else []
            elif name == "hidden" or name == "aria-hidden" and value == "true":
                hidden = True
            elif name == "style" and value and _HIDDEN.search(value):
                hidden = True
        node.content = tag in CONTENT or "main" in names
        if tag == "body":
            return
        if tag in DROPPED or hidden:
            node.why = NEVER
        elif tag in BESIDE:
            node.why = TAG
        elif not self.names:
            return
        elif names and (tag in CONTAINERS or tag in ("article", "li")):
            said = [{w.lower() for w in _WORDS.findall(n)} for n in names]
            said = [{w for w in words if len(w) > 1} for words in said]
            if any(words & COMMENTS and words <= COMMENTS | BESIDE_WORDS for words in said):
                node.why = COMMENT
            elif tag in CONTAINERS and not node.content and any(words & NOT_TEXT and words <= NOT_TEXT | BESIDE_WORDS for words in said):
                node.why = NAME
        elif tag == "p" and ADVERT.intersection(classes):
            node.why = NAME
        node.header = tag == "header" or tag == "div" and any(n.lower() in ("header", "page-header", "site-header") for n in names)


def _line(node: Node | None) -> Iterator[Node]:
    while node is not None:
        yield node
        node = node.parent


def _prune(nodes: list[Node]) -> None:
    """Decide which nodes go. ``nodes`` has parents before children."""
    gone, linked, comment, within, plain = set(), set(), set(), set(), dict.fromkeys(nodes, 0)
    for node in nodes:
        up = node.parent
        for marked, mine in ((gone, node.why == NEVER), (linked, node.tag == "a"), (comment, node.why == COMMENT), (within, up is not None and up.content)):
            if mine or up in marked:
                marked.add(node)
    for node in reversed(nodes):
        if node not in gone:
            if node not in linked:
                plain[node] += sum(len(c.strip()) for c in node.children if isinstance(c, str))
            if node.parent is not None:
                plain[node.parent] += plain[node]
    most = plain[nodes[0]]
    largest = max((n for n in nodes if n.content and n not in gone and n not in comment), key=lambda n: plain[n], default=None)
    around = set(_line(largest))
    for node in nodes:
        large = plain[node] >= LARGE and 2 * plain[node] > most
        node.out = node.why in (NEVER, COMMENT) or node.why == TAG and not large or node.why == NAME and not large and node not in around
        if node.header and not node.out and not large and node not in around:
            if node in within:  # an article's own header holds its title
                node.children = [c for c in node.children if isinstance(c, Node) and (c.tag in HEADINGS or any(isinstance(x, Node) and x.tag in HEADINGS for x in c.children))]
            else:
                node.out = True


def _live(root: Node) -> list[Node]:
    """Nodes left after pruning, parents first."""
    out, stack = [], [root]
    while stack:
        node = stack.pop()
        node.children = [c for c in node.children if isinstance(c, str) or not c.out]
        out.append(node)
        stack += [c for c in reversed(node.children) if isinstance(c, Node)]
    return out


def _measure(order: list[Node], body: Node) -> None:
    runs = {}
    for node in reversed(order):
        runs[node] = [len(" ".join(c.split())) for c in node.children if isinstance(c, str)]
        kids = [c for c in node.children if isinstance(c, Node)]
        node.chars = sum(runs[node]) + sum(k.chars for k in kids)
        node.tags = sum(k.tags + 1 for k in kids)
        node.link_tags = sum(k.link_tags + (k.tag == "a") for k in kids)
        node.link_chars = node.chars if node.tag == "a" else sum(k.link_chars for k in kids)
    share = body.link_chars / max(1, body.chars)
    for node in reversed(order):
        node.density = composite(node.chars, node.tags, node.link_chars, node.link_tags, share)
        node.total = sum(k.density for k in node.children if isinstance(k, Node)) + (0 if node.tag == "a" else sum(runs[node]))


def composite(chars: int, tags: int, link_chars: int, link_tags: int, share: float) -> float:
    """Characters per tag, times a logarithm of how little of them is links, to a base that grows with links; ``share`` is the body's share of link text."""
    if not chars:
        return 0.0
    tags = max(1, tags)
    base = math.log(chars / max(1, chars - link_chars) * link_chars + share * chars + math.e)
    links = chars / max(1, link_chars) * tags / max(1, link_tags)
    return chars / tags * (math.log(max(1.0, links)) / math.log(base) if math.log(base) > 1e-9 else 1.0)


def _linky(node: Node) -> bool:
    return 2 * node.link_chars > node.chars


def _take(order: list[Node], body: Node) -> float:
    """Marks the content: nodes taken whole, and those of which a part is. Returns the threshold."""
    best = max(order, key=lambda n: n.total)
    while best.tag not in BLOCK and best is not body and best.parent is not None:
        best = best.parent
    line = list(_line(best))
    path = line[: line.index(body) + 1] if body in line else line
    threshold, on_path, held = min(n.density for n in path), set(path), False
    best.taken = WHOLE
    for node in line[1:]:
        node.taken = PART
    for node in reversed(path[1:]):
        held = held or node.content
        node.loose = held
        for child in node.children:
            if isinstance(child, str) or child in on_path or not child.chars:
                continue
            dense = held or child.density >= threshold or child.tag in HEADINGS or child.tag == "p" or child.tag not in BLOCK
            if dense and not _linky(child) or held and child.tag == "p":
                child.taken = WHOLE
            else:
                _search(child, threshold)
    return threshold


def _search(branch: Node, threshold: float) -> None:
    """Takes the parts of a branch that are as dense as the threshold, though it is not itself."""
    stack = [branch]
    while stack:
        node = stack.pop()
        if node.chars < threshold:  # no part of it can be as dense
            continue
        if node.density >= threshold and not _linky(node) and node.tag in BLOCK:
            node.taken = WHOLE
            for above in _line(node.parent):
                if above.taken:
                    break
                above.taken = PART
        else:
            stack += [c for c in node.children if isinstance(c, Node)]


def _blocks(root: Node, threshold: float) -> list[str]:
    """Text of each block taken, in page order; white space inside a block is one space."""
    out, line = [], []

    def flush() -> None:
        text = " ".join("".join(line).split())
        if text:
            out.append(text)
        line.clear()

    stack: list = [(root, False)]
    while stack:
        item, whole = stack.pop()
        if item is None:
            flush()
        elif isinstance(item, str):
            line.append(item)
        elif item.tag == "br":
            line.append(" ")
        elif whole or item.taken:
            whole = whole or item.taken == WHOLE
            if item.tag in BLOCK:
                flush()
                stack.append((None, False))
            stack += [(c, whole) for c in reversed(item.children) if whole or not isinstance(c, str) or item.loose or len(c) >= threshold]
    flush()
    return out


def main_text(html: str | None, names: bool = True) -> str:
    """The article of a page, its blocks joined by line breaks. Where names would take all of it, they do not count."""
    if not html:
        return ""
    parser = _Builder(names)
    parser.feed(_CUT_TAG.sub("", html))
    parser.close()
    _prune(parser.nodes)
    order = _live(parser.root)
    body = next((n for n in order if n.tag == "body"), parser.root)
    _measure(order, body)
    if names and not parser.root.chars and any(n.why in (COMMENT, NAME) for n in parser.nodes):
        return main_text(html, False)
    if body is not parser.root:
        order.remove(parser.root)
    return "\n".join(_blocks(parser.root, _take(order, body)))


def extract(pages: DataFrame, html_col: str = "html", out_col: str = "text") -> DataFrame:
    """``pages`` with ``out_col`` in place of ``html_col``."""
    columns = [c for c in pages.columns if c not in (html_col, out_col)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = pa.array([main_text(h.as_py()) for h in batch.column(len(columns))], pa.string())
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], text], [*columns, out_col])

    narrow = pages.select(*columns, html_col)
    return narrow.mapInArrow(run, StructType([*narrow.schema.fields[:-1], *StructType.fromDDL(f"`{out_col}` string")]))
