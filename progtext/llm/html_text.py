"""Main text of web pages by composite text density.

A page is read into a tree; what is never article text (scripts, navigation, page furniture named so by its tag, role,
or a whole class or id) leaves it. Forms, hidden elements and what only a role, class or id names stay if they hold most
of the page's text and no article or main element holds text elsewhere. Every node then has a composite density: characters per tag, raised by how little
of them is link text compared with the page as a whole. The subtree with the largest sum of child densities is the
article; the smallest density on its path to the body is the threshold under which link-heavy parts inside are cut.
"""

from __future__ import annotations

import html
import re
from collections.abc import Iterator
from math import e, log

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from progtext.llm.portions import portions
from progtext.runtime import ship_package

# Element and class names of HTML pages.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = frozenset("script style textarea title noscript template iframe xmp noembed noframes".split())
DROPPED = RAW | frozenset("nav footer aside form button select option input label svg canvas object audio video map dialog menu head fieldset".split())
INLINE = frozenset("a abbr acronym b bdi bdo big br cite code data del dfn em font i img ins kbd mark nobr q rp rt ruby s samp small span strike strong sub sup time tt u var wbr".split())
FURNITURE = frozenset(
    "ad ads adv advert adverts advertisement advertising adslot adbox sponsor sponsored promo promotion promoted sidebar sidebars aside menu menus nav navbar navigation navi breadcrumb breadcrumbs footer foot "
    "comment comments commentlist respond replies disqus discussion cookie cookies consent gdpr notice notices notification alert banner newsletter subscribe subscription signup signin login share sharing "
    "social related recommended recommendations popup modal overlay widget toolbar pagination pager skip masthead topbar copyright legal disclaimer form search tags".split()
)
#: Never dropped by class or id: their text belongs to what is around them.
UNNAMED = INLINE | frozenset("body html article main p h1 h2 h3 h4 h5 h6 li dt dd td th tr tbody thead tfoot figcaption figure blockquote pre".split())
ROLES = frozenset("navigation banner contentinfo complementary search form alert dialog menu menubar toolbar".split())
FORMS = frozenset(("form", "fieldset"))
#: Elements whose start ends an open paragraph.
ENDS_P = frozenset("address article aside blockquote center details div dl dt dd fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr li main menu nav ol p pre section table ul".split())
SAME = {"li": ("li",), "dt": ("dt", "dd"), "dd": ("dt", "dd"), "tr": ("tr", "td", "th"), "td": ("td", "th"), "th": ("td", "th"), "option": ("option",)}
SCOPE = frozenset("ul ol dl table body article section div main td th blockquote".split())

_TAG = re.compile(r"""<!--.*?(?:-->|\Z)|<[!?][^>]*+(?:>|\Z)|<(/?)([a-zA-Z][^\s/>]*+)((?:[^>"']++|"[^"]*+"|'[^']*+')*+)>|<(/?)([a-zA-Z][^\s/>]*+)([^>]*+)(?:>|\Z)""", re.S)
_NAMED = re.compile(r"""(?<![^\s"'])(class|id|role)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))""", re.I)
#: An attribute of any name with its value, to skip, or hidden, with or without a value.
_HIDDEN = re.compile(r"""(?:^|[\s/])(?:(hidden)(?=[\s=/]|$)|[^\s=/"'>]+\s*=\s*(?:"[^"]*"|'[^']*'|[^\s"'>]+))""", re.I)
_PART = re.compile(r"[^a-z]+")


class Node:
    __slots__ = ("tag", "parent", "children", "gone", "doubtful", "own", "chars", "tags", "link_chars", "link_tags", "density", "total")

    def __init__(self, tag: str, parent: Node | None, gone: bool = False, doubtful: bool = False):
        self.tag, self.parent, self.gone, self.doubtful = tag, parent, gone, doubtful
        self.children: list[Node | str] = []
        self.own = self.chars = self.tags = self.link_chars = self.link_tags = 0
        self.density = self.total = 0.0


def _dropped(tag: str, parent: Node) -> bool:
    return tag in DROPPED and tag not in FORMS or tag == "header" and not _inside(parent, ("article", "main"))


def _furniture(tag: str, attributes: str, parent: Node) -> bool:
    """Whether role, class or id name an element page furniture. Of a class or id every part must be such a name: not
    only one of them, as in no-sidebar or search-term."""
    if tag in FORMS or "hidden" in attributes.lower() and any(m[1] for m in _HIDDEN.finditer(attributes)):
        return True
    for kind, a, b, c in _NAMED.findall(attributes) if "=" in attributes else ():
        value = (a or b or c).lower()
        if kind.lower() == "role":
            if value in ROLES:
                return True
        elif tag not in UNNAMED:
            for token in value.split():
                names = [x for x in _PART.split(token) if x]
                if names and all(x in FURNITURE or x == "header" and not _inside(parent, ("article", "main")) for x in names):
                    return True
    return False


def _inside(node: Node | None, tags: tuple[str, ...]) -> Node | None:
    while node is not None and node.tag not in tags:
        node = node.parent
    return node


def parse(page: str) -> Node:
    """Tree of a page. Open paragraphs, items and cells end where HTML ends them; stray end tags are ignored."""
    root = at = Node("#page", None)
    pos, n = 0, len(page)
    while pos < n:
        m = _TAG.search(page, pos)
        if m is None:
            at.children.append(page[pos:])
            break
        if m.start() > pos:
            at.children.append(page[pos : m.start()])
        pos = m.end()
        closing, name, rest = (m[1], m[2], m[3]) if m[2] else (m[4], m[5], m[6])
        if not name:
            continue
        tag = name.lower()
        if closing:
            node = at
            while node is not root and node.tag != tag:
                if node.tag in SCOPE and tag in INLINE | {"p", "li"}:
                    break  # an end tag doesn't reach out of its block
                node = node.parent
            if node is not root and node.tag == tag:
                at = node.parent
            continue
        if tag in ENDS_P:
            open_p = at
            while open_p.parent is not None and open_p.tag not in SCOPE and open_p.tag != "p":
                open_p = open_p.parent
            if open_p.tag == "p":
                at = open_p.parent
        if tag in SAME:
            node = at
            while node.parent is not None and node.tag not in SAME[tag] and node.tag not in ("ul", "ol", "dl", "table"):
                node = node.parent
            if node.tag in SAME[tag]:
                at = node.parent
        own = Node(tag, at, at.gone or _dropped(tag, at), _furniture(tag, rest, at))
        at.children.append(own)
        if tag in RAW:
            end = re.compile(rf"</{re.escape(tag)}[\s/>]", re.I).search(page, pos)
            pos = n if end is None else page.find(">", end.start()) + 1 or n
        elif tag not in VOID:  # a slash before the end means nothing in HTML, and may belong to a value without quotes
            at = own
    return root


def _preorder(root: Node) -> list[Node]:
    out, stack = [], [root]
    while stack:
        node = stack.pop()
        out.append(node)
        stack += [c for c in reversed(node.children) if isinstance(c, Node) and not c.gone]
    return out


def _decide(root: Node) -> None:
    """Drops doubtful elements, except those that hold more than half of the page's text while no text of an article or
    main element lies outside them."""
    nodes = _preorder(root)
    marked = {}  # whether a node is inside article or main, then how much such text it holds
    for node in nodes:
        marked[node] = node.tag in ("article", "main") or marked.get(node.parent, False)
    for node in reversed(nodes):
        for c in node.children:
            if isinstance(c, str):
                node.own += len("".join(html.unescape(c).split()))
        node.chars = node.own + sum(c.chars for c in node.children if isinstance(c, Node) and not c.gone)
        marked[node] = node.own * marked[node] + sum(marked[c] for c in node.children if isinstance(c, Node) and not c.gone)
    for node in nodes:
        node.gone = node.doubtful and (2 * node.chars <= root.chars or marked[root] > marked[node])
    for node in nodes:
        node.chars = 0


def measure(root: Node) -> list[Node]:
    """Fill in counts, densities and sums of child densities; nodes in page order."""
    _decide(root)
    nodes = _preorder(root)
    for node in reversed(nodes):
        node.chars += node.own
        for c in node.children:
            if isinstance(c, Node) and not c.gone:
                node.chars += c.chars
                node.tags += c.tags + 1
                node.link_chars += c.link_chars
                node.link_tags += c.link_tags
        if node.tag == "a":
            node.link_chars, node.link_tags = node.chars, node.link_tags + 1
    whole = root.link_chars / max(root.chars, 1)
    for node in nodes:
        c, t, lc, lt = node.chars, max(node.tags, 1), node.link_chars, max(node.link_tags, 1)
        if c:
            base = log(c / max(c - lc, 1) * lc + whole * c + e)
            node.density = c / t * max(log(c / max(lc, 1) * t / lt + 1) / max(log(base + 1), 1e-9), 0.0)
    for node in nodes:
        node.total = sum(c.density for c in node.children if isinstance(c, Node) and not c.gone)
        own = sum(len("".join(c.split())) for c in node.children if isinstance(c, str))
        node.total += own  # text right under a node counts like a child without tags
    return nodes


def article_of(nodes: list[Node]) -> tuple[Node, float]:
    """The subtree with the largest sum of densities, and the smallest density on its path to the body."""
    blocks = [x for x in nodes if x.tag not in INLINE and x.tag != "p" and not re.fullmatch("h[1-6]|li|td|th|html|#page", x.tag)] or nodes[:1]
    best = max(blocks, key=lambda x: (x.total, x.tag in ("article", "main")))
    threshold, node = best.density, best
    while node is not None and node.tag not in ("html", "#page"):
        threshold, node = min(threshold, node.density), node.parent
    return best, threshold


def blocks_of(top: Node, threshold: float) -> list[str]:
    """Texts of the blocks of a subtree, in page order."""
    out: list[str] = []
    current: list[str] = []

    def close() -> None:
        text = " ".join(html.unescape("".join(current)).split())
        current.clear()
        if text:
            out.append(text)

    stack: list[tuple[Node, int]] = [(top, 0)]
    while stack:
        node, k = stack.pop()
        if k == 0 and node.tag not in INLINE:
            close()
        children = node.children
        moved = False
        while k < len(children):
            c = children[k]
            k += 1
            if isinstance(c, str):
                current.append(c)
            elif c.tag == "br":
                current.append(" ")
            elif not c.gone and not (c.tag not in INLINE and c.density < threshold and 2 * c.link_chars > c.chars):
                stack += [(node, k), (c, 0)]
                moved = True
                break
            elif c.tag not in INLINE:
                close()
        if not moved and node.tag not in INLINE:
            close()
    close()
    return out


def main_text(page: str | None) -> str:
    if not page:
        return ""
    nodes = measure(parse(page))
    top, threshold = article_of(nodes)
    return "\n\n".join(blocks_of(top, threshold))


def extract(df: DataFrame, id_col: str = "page_id", url_col: str = "url", html_col: str = "html") -> DataFrame:
    """page_id, url, text, n_chars of every whole page, mapped where it is read.

    Null and empty pages have an empty text; a page without tags is one block; repeated rows are each extracted; an empty
    table gives an empty result; other columns are not read.
    """
    ship_package(df.sparkSession)
    source = df.select(F.col(id_col).alias("page_id"), F.col(url_col).alias("url"), F.col(html_col).alias("html"))
    id_type = source.schema["page_id"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in portions(batches, 2):
            texts = [main_text(x.as_py()) for x in batch.column(2)]
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), pa.array([len(t) for t in texts], pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return source.mapInArrow(run, f"page_id {id_type}, url string, text string, n_chars long")
