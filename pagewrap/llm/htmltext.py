"""Main text of HTML pages by composite text density.

A tolerant scan builds the element tree (implied end tags, void elements, raw-text elements, fake tags inside
scripts). What the task names as no part of an article is left out first: menus, footers, asides and forms by element,
adverts, notices, sidebars, reader comments and page heads also by exact words of class, id or role. Everything else is
decided by density. With C characters, T tags, LC and LT those inside links, b for the whole page, a node's density is
C / T * log(base, C / LC * T / LT) with base = ln(C / (C - LC) * LC + LCb / Cb * C + e); a divisor of zero counts as one,
and on pages without links, where the base would be 1, the density is C / T. A node's sum is that of its children's
densities.

The node with the largest sum is the core of the article; the least density on its path to the body is the threshold.
In every other subtree at least that dense, the node with the largest sum is a further part. The article is the
least subtree that holds core and parts, as long as that is not the body, grown while its parent holds nothing but
article text; beside the core, blocks of links under the threshold are left out.

A null or empty html gives an empty text; pages without any text outside furniture give an empty text; repeated
rows and extra columns do no harm. Texts are never cut.
"""

from __future__ import annotations

import html as _html
import math
import re
from collections import Counter

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import arrow_map, load, str_rows

# Element classes of the HTML standard, and names that authors give to page furniture.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = "script|style|template|textarea|iframe|title|select"
FURNITURE = frozenset("nav footer aside form button dialog menu label fieldset head".split())
INLINE = frozenset("a abbr acronym b bdi bdo big cite code data del dfn em font i ins kbd mark q ruby rb rp rt s samp small span strike strong sub sup time tt u var wbr".split())
ROLES = frozenset("navigation banner contentinfo complementary search alertdialog menu menubar form".split())
CUES = frozenset("ad ads advert adverts advertisement advertising banner sponsored cookie cookies consent gdpr notice sidebar aside nav navbar navigation menu breadcrumb breadcrumbs footer comment comments commentlist disqus".split())
KEEPS = frozenset("article post entry content main story body".split())
HEADINGS = frozenset("header masthead".split())
CLOSED_BY = {
    "p": frozenset("address article aside blockquote center details dialog dir div dl fieldset figcaption figure footer form h1 h2 h3 h4 h5 h6 header hgroup hr main menu nav ol p pre section table ul".split()),
    "li": frozenset(["li"]), "dt": frozenset(["dt", "dd"]), "dd": frozenset(["dt", "dd"]), "tr": frozenset(["tr", "tbody", "tfoot", "thead"]), "td": frozenset("td th tr tbody tfoot thead".split()), "th": frozenset("td th tr tbody tfoot thead".split()), "option": frozenset(["option", "optgroup"]), "head": frozenset(["body"]),
}
#: What an implied end may not reach beyond.
SCOPE = {"li": frozenset(["ul", "ol", "menu"]), "dt": frozenset(["dl"]), "dd": frozenset(["dl"]), "tr": frozenset(["table"]), "td": frozenset(["table"]), "th": frozenset(["table"]), "p": frozenset("table td th button object li ul ol".split()) - {"ul", "ol"}}
_LEX = re.compile(
    r"<!--.*?(?:-->|\Z)"
    rf"|<(?P<raw>{RAW})\b(?P<rawattrs>[^>]*+)>(?:.*?)(?:</(?P=raw)\s*>|\Z)"
    r"|<(?P<end>/?)(?P<tag>[a-zA-Z][^\s/>]*+)(?P<attrs>(?:[^>\"']++|\"[^\"]*+\"|'[^']*+')*+)>"
    r"|<(?P<end2>/?)(?P<late>[a-zA-Z][^\s/>]*+)(?P<attrs2>[^>]*+)(?:>|\Z)"
    r"|<[!?][^>]*+(?:>|\Z)|</[^>]*+(?:>|\Z)",
    re.S | re.I,
)
_ATTR = re.compile(r"""\b(class|id|role|hidden|aria-hidden|style)\b(?:\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+)))?""", re.I)
_PART = re.compile(r"[a-z0-9]+")
_CAMEL = re.compile(r"([a-z0-9])([A-Z])")


class Node:
    __slots__ = ("name", "parent", "kids", "skip", "chars", "tags", "link_chars", "link_tags", "density", "total")

    def __init__(self, name, parent, skip):
        self.name, self.parent, self.kids, self.skip = name, parent, [], skip


def _furniture(name: str, attrs: str, inside: bool) -> bool:
    """Whether an element is page furniture; inside: within an article or main element, where headers belong to it."""
    if name in FURNITURE or name == "header" and not inside:
        return True
    if not attrs or name in ("html", "body", "article", "main"):
        return False
    for key, *values in _ATTR.findall(attrs):
        key, value = key.lower(), next(filter(None, values), "")
        if key == "hidden" or key == "aria-hidden" and value.lower() == "true" or key == "style" and re.search(r"display\s*:\s*none|visibility\s*:\s*hidden", value, re.I):
            return True
        if key == "role" and value.lower() in ROLES:
            return True
        if key in ("class", "id"):
            for word in value.split():
                parts = set(_PART.findall(_CAMEL.sub(r"\1-\2", word).lower()))
                if parts & CUES and not (parts & KEEPS and not parts & {"comment", "comments", "sidebar", "nav", "menu", "footer", "ad", "ads", "related", "share"}):
                    return True
                if parts & HEADINGS and not inside and not parts & KEEPS:
                    return True
    return False


#: For each element, the elements whose open tags it may close.
CLOSES = {}
for _held, _closers in CLOSED_BY.items():
    for _name in _closers:
        CLOSES.setdefault(_name, []).append(_held)


def parse(source: str) -> Node:
    """The element tree: kids are nodes and strings in page order."""
    root = Node("#root", None, False)
    top, at = root, 0
    held: Counter[str] = Counter()  # open elements by name

    def to(node):
        """Closes what is open below the node."""
        nonlocal top
        while top is not node:
            held[top.name] -= 1
            top = top.parent

    def open_(name, attrs):
        while any(held[h] for h in CLOSES.get(name, ())):
            node, found = top, None
            while node.parent is not None:
                if name in CLOSED_BY.get(node.name, ()):
                    found = node
                if found is not None or node.name in SCOPE.get(name, ()) or node.name not in INLINE and node.name not in CLOSED_BY:
                    break
                node = node.parent
            if found is None:
                break
            to(found.parent)
        node = Node(name, top, top.skip or _furniture(name, attrs, held["article"] + held["main"] > 0))
        top.kids.append(node)
        return node

    for m in _LEX.finditer(source):
        if m.start() > at and not top.skip:
            top.kids.append(source[at : m.start()])
        at = m.end()
        if m["raw"]:
            continue
        name = (m["tag"] or m["late"] or "").lower()
        if not name:
            continue
        if m["end"] or m["end2"]:
            if held[name]:
                node = top
                while node.name != name:
                    node = node.parent
                to(node.parent)
            continue
        attrs = m["attrs"] or m["attrs2"] or ""
        if name in VOID:
            if name == "hr":
                open_("hr", "")
            elif name == "br":
                top.kids.append(Node("br", top, top.skip))
            continue
        node = open_(name, attrs)
        if not attrs.rstrip().endswith("/") or name in CLOSED_BY:
            held[name] += 1
            top = node
    if at < len(source) and not top.skip:
        top.kids.append(source[at:])
    return root


def _order(root: Node) -> list[Node]:
    """Nodes outside furniture, parents first."""
    out = [root]
    for node in out:
        out.extend(k for k in node.kids if type(k) is Node and not k.skip)
    return out


def density(c: int, t: int, lc: int, lt: int, share: float) -> float:
    """Composite text density of a node; share: that of link characters on the whole page."""
    if not c:
        return 0.0
    if not share:
        return c / max(t, 1)
    base = math.log(c / max(c - lc, 1) * lc + share * c + math.e)
    return c / max(t, 1) * math.log(c / max(lc, 1) * max(t, 1) / max(lt, 1)) / math.log(base)


def measure(root: Node) -> list[Node]:
    """Sets the counts, density and density sum of every node outside furniture."""
    nodes = _order(root)
    for node in reversed(nodes):
        node.chars = node.tags = node.link_chars = node.link_tags = 0
        for k in node.kids:
            if type(k) is str:
                node.chars += len("".join(k.split()))
            elif not k.skip:
                node.chars += k.chars
                node.tags += k.tags + 1
                node.link_chars += k.link_chars
                node.link_tags += k.link_tags + (k.name == "a")
        if node.name == "a":
            node.link_chars = node.chars
    share = nodes[0].link_chars / max(nodes[0].chars, 1)
    for node in reversed(nodes):
        node.density = density(node.chars, node.tags, node.link_chars, node.link_tags, share)
        node.total = sum([k.density for k in node.kids if type(k) is Node and not k.skip])
    return nodes


#: What may stand beside an article's body without making its parent more than the article.
BESIDE = frozenset("h1 h2 h3 h4 h5 h6 hgroup header p blockquote pre ul ol dl figure table section article hr br img".split())
#: Elements that hold a whole page.
OUTER = frozenset(["#root", "html", "body"])


def _links(node: Node, least: float) -> bool:
    """Whether a block is mostly links and under the threshold."""
    return node.name not in INLINE and node.link_chars * 2 > node.chars and node.density < least


def _only_article(parent: Node, best: Node, least: float) -> bool:
    """Whether everything in the parent belongs to the article whose body is ``best``."""
    for k in parent.kids:
        if type(k) is Node and k is not best and not k.skip and k.chars and (k.link_chars * 2 > k.chars or k.name not in BESIDE and k.name not in INLINE and k.density < least):
            return False
    return True


def _path(node: Node) -> list[Node]:
    out = []
    while node is not None:
        out.append(node)
        node = node.parent
    return out


def select(root: Node) -> tuple[list[Node], float]:
    """The nodes that make up the article, in page order, and the threshold."""
    nodes = measure(root)
    best = max(nodes, key=lambda n: n.total)
    if not best.total:
        return [root], 0.0
    core = _path(best)
    least = min(n.density for n in core if n.name not in ("#root", "html") or n is best)
    # The largest sum of every subtree, from the leaves up.
    top: dict[int, Node] = {}
    for node in reversed(nodes):
        top[id(node)] = max([node, *(top[id(k)] for k in node.kids if type(k) is Node and not k.skip)], key=lambda n: n.total)
    on_core = {id(n) for n in core}
    parts, todo = [best], [n for n in core]
    for node in todo:
        for k in node.kids if node is not best else ():
            if type(k) is Node and not k.skip and id(k) not in on_core and k.density >= least and not _links(k, least):
                parts.append(top[id(k)] if top[id(k)].total else k)
    paths = [set(map(id, _path(p))) for p in parts]
    whole = next(n for n in core if all(id(n) in p for p in paths))
    if whole.name in OUTER:  # nothing but the page holds all parts: each stands for itself
        chosen = {id(p): p for p in (_grown(p, least) for p in parts)}
        found = [n for n in _walk(root) if id(n) in chosen and not any(id(x) in chosen for x in _path(n)[1:])]
    else:
        found = [_grown(whole, least)]
    # A heading right before the article's body is its title.
    first = found[0]
    kids = first.parent.kids if first.parent is not None else []
    at = next((i for i, k in enumerate(kids) if k is first), 0)
    title = [k for k in kids[:at] if type(k) is Node and not k.skip and k.name in ("h1", "h2", "hgroup", "header")]
    return [*title[-1:], *found], least


def _grown(node: Node, least: float) -> Node:
    while node.parent is not None and node.parent.name not in OUTER and _only_article(node.parent, node, least):
        node = node.parent
    return node


def _walk(root: Node):
    """Nodes outside furniture in page order."""
    stack = [root]
    while stack:
        node = stack.pop()
        yield node
        stack.extend(k for k in reversed(node.kids) if type(k) is Node and not k.skip)


def text_of(node: Node, least: float = 0.0) -> str:
    """Text in page order without blocks of links under the threshold; blocks are set apart, references decoded, white space folded."""
    out: list[str] = []
    stack: list = [node]
    while stack:
        k = stack.pop()
        if type(k) is str:
            out.append(k)
        elif not k.skip and (k is node or not _links(k, least)):
            if k.name in INLINE:
                stack.extend(reversed(k.kids))
            else:
                stack.append(" ")
                stack.extend(reversed(k.kids))
                stack.append(" ")
    return " ".join(_html.unescape("".join(out)).split())


def main_text(source: str) -> str:
    """The article of one page."""
    if not source:
        return ""
    found, least = select(parse(source))
    return " ".join(filter(None, [text_of(n, least) for n in found]))


def extract_main_text(pages: DataFrame, key: str = "page_id", url: str = "url", html: str = "html") -> DataFrame:
    """Per page its id, url and main text with the number of its code points."""

    def run(batch):
        texts = [main_text(x) for x in str_rows(batch.column(html))]
        return pa.RecordBatch.from_arrays([batch.column(key), batch.column(url), pa.array(texts, pa.string()), pa.array(map(len, texts), pa.int64())], names=["page_id", "url", "text", "n_chars"])

    return arrow_map(pages.select(key, url, html), run, "page_id bigint, url string, text string, n_chars bigint")


def op9_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The main text of all pages."""
    return extract_main_text(load(spark, sf_dir, "pages"))
