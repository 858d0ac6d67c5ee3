"""Main text of web pages by composite text density.

Every node of the page's tree gets the number of characters and tags below it, and of those inside links. Its
composite density is its characters per tag, scaled by how little of it is link text against the page's overall
share of links. A node's density sum adds the densities of its children; the node with the largest sum is chosen. The
smallest density on the path from that node to the body is the threshold: the choice goes up as long as text beside
it reaches the threshold, at most to an ``article`` or ``main`` element, whose like beside it that reaches the threshold
is taken too; children of what is chosen that do not reach it, such as link lists, are left out.

Elements that are never article text by their kind (scripts, styles, menus, footers, asides and the like) are taken
out before densities are computed. Forms, and elements with a listed class, id or role (adverts, comments, notices,
sidebars), go too, unless they hold most of the page's text outside links and no article stands beside them; comments
go unless they are most of that text and less than a paragraph is left beside them. A listed word that is only a piece of a
class, or that names a part of an article inside one, takes an element out only if that is links by more than half.
White space inside a block becomes one space, blocks are joined by one space.

Defined results: a null or empty page, or one without text, gives the empty text; a page without markup gives its
text; unclosed or misnested tags are closed where their parent closes, a tag without end ends the page, and a quote
without its like is a sign like others; elements deeper than ``DEEPEST`` stand beside each other there; if everything has been taken out as no
article, the text is empty; rows are independent, so ties and repeated rows need no rule, and of nodes with equal
sums the outermost that comes first is chosen; an empty table gives an empty result; other columns are left behind.
"""

from __future__ import annotations

import html
import math
import re
from collections import Counter
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

# fixed values: kinds of elements
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title xmp noembed noframes iframe".split())
INLINE = frozenset(
    "a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd label mark nobr q rp rt ruby s samp small"
    " span strike strong sub sup time tt u var wbr".split()
)
OUT = frozenset(
    "script style noscript template nav footer aside button select textarea input iframe object embed svg canvas"
    " head title menu dialog noembed noframes xmp".split()
)
#: A start tag on the left closes an open element of a kind on the right.
CLOSES = {
    "li": {"li"}, "dt": {"dt", "dd"}, "dd": {"dt", "dd"}, "tr": {"tr", "td", "th"}, "td": {"td", "th"},
    "th": {"td", "th"}, "option": {"option"}, "tbody": {"thead", "tbody", "tr", "td", "th"},
}
#: Start tags of these kinds close an open paragraph.
ENDS_P = frozenset(
    "address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3"
    " h4 h5 h6 header hgroup hr main menu nav ol p pre search section table ul".split()
)
SCOPES = frozenset("table td th button article section div body html main aside nav footer header form".split())
#: Words of a class, id or role that say what an element is.
NOT_ARTICLE = frozenset(
    "ad ads adv advert advertisement advertising adsbygoogle sponsor sponsored promo banner popup modal overlay"
    " cookie cookies consent gdpr notice notices alert newsletter subscribe subscription signup login paywall"
    " nav navbar navigation menu breadcrumb breadcrumbs pagination pager sidebar side aside complementary header related"
    " recommended recommendations widget share sharing social footer contentinfo masthead toolbar search form".split()
)
COMMENTS = frozenset("comment comments commentlist disqus replies reply respond discussion".split())
#: Pieces of longer names that still mean comments.
COMMENT_PIECES = COMMENTS - {"reply", "respond", "discussion"}
#: Words that inside an article name parts of its layout or its sections.
IN_ARTICLE = frozenset("widget header side form related discussion".split())
#: Ways to be taken out: if it is links, unless it holds an article, its headline or most of the text, unless the page
#: is a discussion, or for certain.
LINKS, UNLESS, COMMENT, SURE = 1, 2, 3, 4
CONTROLS = frozenset("button input select textarea".split())
#: Text outside links for each control and once more, under which a form holds labels only.
FORM_CHARS = 25
#: Text outside links under which the rest of a page is no article beside its comments.
PARAGRAPH = 100
NAMED = ("article", "main")
#: Beside a chosen child of the body, what speaks for the whole body.
BLOCKS_OF_TEXT = frozenset("p h1 h2 h3 h4 blockquote pre ul ol dl table".split())
#: Levels of elements; what is nested deeper stays at the last one.
DEEPEST = 512
# patterns: none of them looks at any sign more than a few times, whatever the page
TAG = re.compile(r"<(?:!--|[!?]|(/?)([a-zA-Z][^\s/>]*+))")
TAG_STOP = re.compile(r""">|=\s*+(["'])""")
ATTRIBUTE = re.compile(r"""(?<![a-zA-Z-])([a-zA-Z-]++)\s*+=\s*+("[^"]*+"|'[^']*+'|[^\s"'>]++)""")
LONG_NUMBER, LEADING_ZEROS = re.compile(r"&#[0-9]{8,};?"), re.compile(r"&#0+(?=[0-9])")
WORD = re.compile(r"[a-z0-9]+")
RAW_END = {name: re.compile(rf"</{name}(?=[\s/>])", re.I) for name in RAW}
HIDDEN = re.compile(r"type\s*=\s*[\"']?hidden", re.I)


class Node:
    __slots__ = ("name", "out", "holds", "parent", "children", "controls", "chars", "tags", "link_chars", "link_tags", "sum", "density")

    def __init__(self, name: str, parent: Node | None, out: int):
        self.name, self.parent, self.out, self.holds = name, parent, out, False
        self.children: list[Node | str] = []
        self.controls = self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.sum = self.density = 0.0


def out_by_attributes(name: str, attributes: str, here: Node) -> int:
    """How an element's attributes take it out, or 0; ``here`` is what it stands in."""
    if not attributes or attributes.isspace():
        return 0
    if name in ("html", "body"):
        return 0
    out = 0
    for key, value in ATTRIBUTE.findall(attributes):
        key, value = key.lower(), value.strip("\"'").lower()
        if key in ("class", "id", "role"):
            if name in ("article", "main"):  # their classes often name parts of theirs
                out = max(out, COMMENT * (not COMMENTS.isdisjoint(value.split())))
                continue
            pieces = set(WORD.findall(value))
            if COMMENTS.isdisjoint(pieces) and NOT_ARTICLE.isdisjoint(pieces):
                continue
            words = set(value.split())
            if in_article(here):
                words -= IN_ARTICLE
            if not COMMENTS.isdisjoint(words) or not COMMENT_PIECES.isdisjoint(pieces):
                out = COMMENT
            else:
                out = max(out, LINKS if NOT_ARTICLE.isdisjoint(words) else UNLESS)
        elif key == "aria-hidden" and value == "true":
            return SURE
        elif key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value):
            return SURE
    return SURE if re.search(r"(?:^|\s)hidden(?:\s|=|$)", attributes) else out


def tag_end(page: str, at: int, last: dict[str, int]) -> int:
    """Where the tag whose attributes begin here has its closing sign, or -1; ``last``: the page's last quotes."""
    while (m := TAG_STOP.search(page, at)) is not None:
        if m[1] is None:
            return m.start()
        at = page.find(m[1], m.end()) + 1 if m.end() <= last[m[1]] else m.end()
    return -1


def parse(page: str) -> Node:
    """Tree of the page; text stays undecoded in it."""
    root = Node("#root", None, 0)
    at, here, depth, size = 0, root, 0, len(page)
    last = {q: page.rfind(q) for q in "\"'"}
    opened: Counter[str] = Counter()

    def leave(to: Node) -> None:
        nonlocal here, depth
        while here is not to:
            opened[here.name] -= 1
            here, depth = here.parent, depth - 1

    while at < size:
        m = TAG.search(page, at)
        if m is None:
            here.children.append(page[at:])
            break
        if m.start() > at:
            here.children.append(page[at : m.start()])
        at = m.end()
        if m[2] is None:
            end = page.find("-->", at) + 2 if m[0] == "<!--" else page.find(">", at)
            at = end + 1 if end > 1 else size
            continue
        end = tag_end(page, at, last)
        if end < 0:
            break
        name, attributes = m[2].lower(), page[at:end]
        at = end + 1
        if m[1]:
            node = here if opened[name] else root
            while node is not root and node.name != name:
                if name in INLINE and node.name not in INLINE:  # an inline end tag does not close a block
                    node = root
                    break
                node = node.parent
            if node is not root:
                leave(node.parent)
            elif name == "p":
                here.children.append(Node("p", here, 0))
            continue
        if name in ENDS_P and opened["p"]:
            leave(closed(here, {"p"}))
        if name in CLOSES:
            leave(closed(here, CLOSES[name]))
        out = SURE if name in OUT or name == "header" and page_header(here) else out_by_attributes(name, attributes, here)
        node = Node(name, here, max(out, UNLESS * (name == "form")))
        node.controls = int(name in CONTROLS and not HIDDEN.search(attributes))
        here.children.append(node)
        if name in ("article", "main", "h1") and not node.out:
            up = here
            while up is not None and not up.holds:
                up.holds = True
                up = up.parent
        if name in RAW:
            end = RAW_END[name].search(page, at)
            at = page.find(">", end.end()) + 1 if end else size
            at = at or size
        elif name not in VOID and not attributes.endswith("/") and depth < DEEPEST:
            here, depth = node, depth + 1
            opened[name] += 1
    return root


def closed(here: Node, names: set[str]) -> Node:
    """Where the next element stands after the nearest open element of these names, if any, is closed."""
    node = here
    while node.parent is not None:
        if node.name in names:
            return node.parent
        if node.name in SCOPES or (node.name in ("ul", "ol", "dl", "tr") and not node.name in names):
            return here
        node = node.parent
    return here


def page_header(here: Node | None) -> bool:
    """A header outside of any article is the page's."""
    while here is not None:
        if here.name in ("article", "main", "section"):
            return False
        here = here.parent
    return True


def in_article(here: Node | None) -> bool:
    while here is not None:
        if here.name in ("article", "main"):
            return True
        here = here.parent
    return False


def within_or_around(order: list[Node], named: list[Node]) -> dict[int, int]:
    """For each node, how many of the named ones stand in it, around it, or are it. ``order``: parents first."""
    chosen = {id(n) for n in named}
    inside, around = {id(n): int(id(n) in chosen) for n in order}, {id(order[0]): 0}
    for node in order[1:]:
        around[id(node)] = around[id(node.parent)] + (id(node.parent) in chosen)
    for node in reversed(order[1:]):
        inside[id(node.parent)] += inside[id(node)]
    return {k: inside[k] + around[k] for k in inside}


def measure(root: Node) -> list[Node]:
    """All nodes that stay, parents first, with their counts."""
    for node in reversed(all_of(root)):
        node.controls += sum(c.controls for c in node.children if isinstance(c, Node))
    order = counted(root, lambda c: c.out != SURE)
    if not any(n.out for n in order):
        return order
    plain = lambda node: node.chars - node.link_chars
    whole = plain(root)
    named = [n for n in order if n.name in ("article", "main") and not n.out and plain(n)]
    near = within_or_around(order, named)

    def stays(node: Node) -> bool:
        if not node.out or node.out < COMMENT and node.holds:
            return True
        if node.out == LINKS:
            return 2 * node.link_chars <= node.chars
        most = 2 * plain(node) > whole and plain(node) >= FORM_CHARS * (1 + node.controls)
        return node.out == UNLESS and most and near[id(node)] == len(named)

    # a page that is comments and hardly anything else is a discussion
    said, gone, todo = 0, 0, [root]
    while todo:
        for c in todo.pop().children:
            if isinstance(c, Node) and c.out != SURE:
                if stays(c):
                    todo.append(c)
                else:
                    gone += plain(c)
                    said += plain(c) * (c.out == COMMENT)
    if 2 * said > whole and whole - gone < PARAGRAPH:
        return counted(root, lambda c: c.out == COMMENT or stays(c))
    return counted(root, stays)


def all_of(root: Node) -> list[Node]:
    """All nodes, parents first."""
    order = [root]
    for node in order:
        order += [c for c in node.children if isinstance(c, Node)]
    return order


def counted(root: Node, stays: Callable[[Node], bool]) -> list[Node]:
    """The nodes that stay, parents first, with their counts; the others are taken out."""
    order, todo = [], [root]
    while todo:
        node = todo.pop()
        order.append(node)
        node.children = [c for c in node.children if isinstance(c, str) or stays(c)]
        todo += [c for c in reversed(node.children) if isinstance(c, Node)]
    for node in reversed(order):
        own = sum(len(c) - c.count(" ") - c.count("\n") for c in node.children if isinstance(c, str))
        inner = [c for c in node.children if isinstance(c, Node)]
        node.chars = own + sum(c.chars for c in inner)
        node.tags = sum(c.tags + 1 for c in inner)
        if node.name == "a":
            node.link_chars, node.link_tags = node.chars, node.tags + 1
        else:
            node.link_chars, node.link_tags = sum(c.link_chars for c in inner), sum(c.link_tags for c in inner)
    return order


def composite(node: Node, page_links: float, page_chars: float) -> float:
    """Characters per tag, by a logarithm whose base grows with the share of links."""
    chars, links = node.chars, node.link_chars
    if not chars:
        return 0.0
    tags, link_tags = max(node.tags, 1), max(node.link_tags, 1)
    plain = max(chars - links, 1)
    # both logarithms start at one, so that plain text keeps its characters per tag
    base = math.e - 1 + math.log(chars / plain * links + page_links / max(page_chars, 1) * chars + math.e)
    ratio = chars / max(links, 1) * tags / link_tags
    return chars / tags * math.log(max(ratio, math.e)) / math.log(base)


def chosen(order: list[Node]) -> tuple[list[Node], float]:
    """The nodes that hold the article, and the least density on the way from them to the body."""
    body = next((n for n in order if n.name == "body"), order[0])
    for node in order:
        node.density = composite(node, body.link_chars, body.chars)
    for node in order:
        node.sum = sum(c.density for c in node.children if isinstance(c, Node))
    best = max(order, key=lambda n: n.sum)
    if not best.sum:
        best = body if body.chars else order[0]
    least, node = best.density, best
    while node is not None:
        if node.density:
            least = min(least, node.density)
        if node is body:
            break
        node = node.parent

    def dense(c: Node | str) -> bool:
        return isinstance(c, Node) and c is not best and c.chars > c.link_chars and c.density >= least

    # a subtree that is one paragraph of an article stands for the article around it
    while best.parent is not None and best.name in INLINE | {"p"}:
        best = best.parent
    while best.name not in NAMED and best is not body and best.parent is not None and best.parent.name not in ("html", "form", "#root"):
        own = any(isinstance(c, str) and not c.isspace() for c in best.parent.children)
        if best.parent is body and not own and not any(dense(c) and c.name in BLOCKS_OF_TEXT for c in body.children):
            break
        if not own and not any(dense(c) for c in best.parent.children):
            break
        best = best.parent
    if best.name in NAMED and best.parent is not None:
        return [c for c in best.parent.children if c is best or dense(c) and c.name == best.name and 2 * c.link_chars <= c.chars], least
    return [best], least


def decoded(text: str) -> str:
    """Character references resolved; numbers beyond all characters stand for the replacement sign."""
    if "&#" in text:
        text = LONG_NUMBER.sub("\ufffd", LEADING_ZEROS.sub("&#", text))
    return html.unescape(text)


def written(node: Node, least: float) -> str:
    """Text below the node, blocks apart. Lists that are nearly all links and thinner than the threshold are left out."""
    parts: list[str] = []

    def walk(top: Node) -> None:
        todo: list[Node | str | None] = [top]
        while todo:
            x = todo.pop()
            if isinstance(x, str):
                parts.append(decoded(x) if "&" in x else x)
                continue
            if x is None:
                parts.append(" ")
                continue
            if x is not top and x.density < least and x.name in ("ul", "ol", "div", "section", "table") and x.link_chars > 0.8 * x.chars:
                continue
            block = x.name not in INLINE
            if block:
                parts.append(" ")
                todo.append(None)
            todo += reversed(x.children)

    walk(node)
    return " ".join("".join(parts).split())


def extract_text(page: str | None) -> str:
    if not page:
        return ""
    order = measure(parse(page))
    if not order[0].chars:
        return ""
    nodes, least = chosen(order)
    return " ".join(filter(None, (written(n, least) for n in nodes)))


def extract(pages: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """``id_col, url_col, text``"""
    rows = pages.select(F.col(id_col).alias("id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"))
    kinds = [rows.schema[c].dataType.simpleString() for c in ("id", "url")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            text = pa.array([extract_text(x.as_py()) for x in batch.column(2)], pa.string())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), text], names=["id", "url", "text"])

    out = rows.mapInArrow(run, f"id {kinds[0]}, url {kinds[1]}, text string")
    return out.withColumnRenamed("id", id_col).withColumnRenamed("url", url_col)
