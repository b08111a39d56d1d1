"""Pages as token lists and as ordered trees.

A token is ``(kind, text)`` with kinds ``<`` opening tag, ``/`` closing tag, ``!`` void tag, ``t`` string. Pages are
repaired while they are read: raw-text elements, comments and declarations are left out, implied end tags are
inserted, stray end tags dropped, open elements closed at the end of their parent. The tree form keeps the place
of each node in the token list, counted from 1.
"""

from __future__ import annotations

import html as _html
import re
import sys
from collections import Counter
from dataclasses import dataclass
from hashlib import blake2b

# Fixed values of the HTML standard.
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
RAW = "script|style|noscript|template|textarea|iframe"
BLOCKS = frozenset("address article aside blockquote div dl fieldset figure footer form h1 h2 h3 h4 h5 h6 header hr main nav ol p pre section table ul".split())
ENDS = {"p": BLOCKS, "li": frozenset(["li"]), "dt": frozenset(["dt", "dd"]), "dd": frozenset(["dt", "dd"]), "tr": frozenset(["tr"]), "td": frozenset(["td", "th", "tr"]), "th": frozenset(["td", "th", "tr"]), "option": frozenset(["option"]), "head": frozenset(["body"])}
FENCES = frozenset("ul ol dl table select".split())
_LEX = re.compile(rf"(?is)<!--.*?(?:-->|\Z)|<({RAW})\b[^>]*>.*?(?:</\1\s*>|\Z)|<[!?][^>]*>|<(/?)([a-z][^\s/>]*)([^>]*)>")
_SPACE = re.compile(r"\s+")

Token = tuple[str, str]


@dataclass(frozen=True)
class Policy:
    """How pages are turned into tokens. ``attributes``: ignore, exact (part of the tag) or field (strings of their own)."""

    attributes: str = "ignore"
    normalize: bool = True
    region: tuple[str, str] | None = None


def _attribute_text(raw: str) -> str:
    return _SPACE.sub(" ", raw.strip().rstrip("/").strip())


def scan(page: str | None, policy: Policy = Policy()) -> list[Token]:
    """Raw tokens of a page: text with references decoded and white space folded, blank strings dropped."""
    page = page or ""
    if policy.region:
        start, end = policy.region
        a = page.find(start) if start else 0
        b = page.find(end, a + len(start)) if end and a >= 0 else len(page)
        page = "" if a < 0 else page[a : b + len(end) if b >= 0 else len(page)]
    out: list[Token] = []

    def text(raw: str) -> None:
        folded = _SPACE.sub(" ", _html.unescape(raw)).strip()
        if folded:
            if out and out[-1][0] == "t":
                out[-1] = ("t", f"{out[-1][1]} {folded}")
            else:
                out.append(("t", folded))

    at = 0
    for m in _LEX.finditer(page):
        if m.start() > at:
            text(page[at : m.start()])
        at = m.end()
        if not m[3]:
            continue
        name = m[3].lower()
        extra = _attribute_text(m[4]) if policy.attributes != "ignore" else ""
        label = f"{name} {extra}" if policy.attributes == "exact" and extra else name
        if m[2]:
            out.append(("/", name))
        elif name in VOID or m[4].rstrip().endswith("/"):
            out.append(("!", label))
        else:
            out.append(("<", label))
        if policy.attributes == "field" and extra and not m[2]:
            for value in re.findall(r"=\s*(?:\"([^\"]*)\"|'([^']*)'|([^\s\"'>]+))", extra):
                out.append(("a", _html.unescape(next(filter(None, value), ""))))
    text(page[at:])
    return [("t", v) if k == "a" else (k, v) for k, v in out]


def balance(tokens: list[Token]) -> list[Token]:
    """Closes and nests properly."""
    out: list[Token] = []
    open_: list[str] = []
    held_open: Counter[str] = Counter()

    def close(depth: int) -> None:
        while len(open_) > depth:
            name = open_.pop().split(" ")[0]
            held_open[name] -= 1
            out.append(("/", name))

    for kind, value in tokens:
        name = value.split(" ")[0] if kind in "</!" else ""
        if kind in "<!" and any(held_open[h] for h in ENDS):
            for d in range(len(open_) - 1, -1, -1):
                held = open_[d].split(" ")[0]
                if name in ENDS.get(held, ()):
                    close(d)
                elif held in FENCES or held in BLOCKS and held != "p":
                    break
        if kind == "<":
            open_.append(value)
            held_open[name] += 1
            out.append((kind, value))
        elif kind == "/":
            for d in range(len(open_) - 1, -1, -1) if held_open[name] else ():
                if open_[d].split(" ")[0] == name:
                    close(d)
                    break
        else:
            out.append((kind, value))
    close(0)
    return out


def tokens_of(page: str | None, policy: Policy = Policy()) -> list[Token]:
    raw = scan(page, policy)
    return balance(raw) if policy.normalize else raw


def is_balanced(tokens: list[Token], i: int = 0, j: int | None = None) -> bool:
    """Whether tokens[i:j] is a run of whole elements, strings and void tags."""
    open_: list[str] = []
    for kind, value in tokens[i:j]:
        if kind == "<":
            open_.append(value.split(" ")[0])
        elif kind == "/" and (not open_ or open_.pop() != value):
            return False
    return not open_


def deep() -> None:
    """Lets walks of wrappers go as deep as pages do: their frames lie on the heap, so that depth costs memory only."""
    if sys.getrecursionlimit() < 200_000:
        sys.setrecursionlimit(200_000)


class Node:
    """A node of a page or of a wrapper; never changed once made.

    Kinds: ``E`` element, ``V`` void tag (or, in flat form, any tag), ``T`` constant string, ``F`` field,
    ``P`` one or more repetitions of kids, ``O`` kids or nothing. ``pos`` and ``end`` are token places, which
    do not count when nodes are compared. Nodes are compared by a 128-bit digest of all they hold, made when first
    asked for.
    """

    __slots__ = ("kind", "label", "kids", "pos", "end", "_name", "_back")

    def __init__(self, kind: str, label: str = "", kids: tuple = (), pos: int = 0, end: int = 0):
        self.kind, self.label, self.kids, self.pos, self.end = kind, label, kids, pos, end
        self._name = self._back = None

    @property
    def name(self) -> bytes:
        if self._name is None:
            todo = [self]
            while todo:
                n = todo[-1]
                open_ = [k for k in n.kids if k._name is None]
                if open_:
                    todo += open_
                    continue
                label = n.label.encode("utf-8", "surrogatepass")
                n._name = blake2b(b"%b%d:%b" % (n.kind.encode(), len(label), label) + b"".join([k._name for k in n.kids]), digest_size=16).digest()
                todo.pop()
        return self._name

    def __eq__(self, other):
        return self is other or isinstance(other, Node) and self.kind == other.kind and self.label == other.label and len(self.kids) == len(other.kids) and (not self.kids or self.name == other.name)

    def __hash__(self):
        return hash(self.name if self.kids else (self.kind, self.label))

    def __reduce__(self):
        return Node, (self.kind, self.label, self.kids, self.pos, self.end)

    def __repr__(self):
        return f"Node({self.kind!r}, {self.label!r}, {self.kids!r})"


def tree(tokens: list[Token], flat: bool = False) -> tuple[Node, ...]:
    """Nodes of balanced tokens; flat: every tag a leaf, for matching without regard to nesting."""
    if flat:
        return tuple(Node("T", v, (), i, i) if k == "t" else Node("V", v if k == "!" else k + v, (), i, i) for i, (k, v) in enumerate(tokens, 1))
    stack: list[tuple[str, int, list[Node]]] = [("", 0, [])]
    for i, (k, v) in enumerate(tokens, 1):
        if k == "<":
            stack.append((v, i, []))
        elif k == "/":
            label, at, kids = stack.pop()
            stack[-1][2].append(Node("E", label, tuple(kids), at, i))
        else:
            stack[-1][2].append(Node("V" if k == "!" else "T", v, (), i, i))
    while len(stack) > 1:
        label, at, kids = stack.pop()
        stack[-1][2].append(Node("E", label, tuple(kids), at, len(tokens)))
    return tuple(stack[0][2])


def page_tree(page: str | None, policy: Policy = Policy(), flat: bool = False) -> tuple[Node, ...]:
    return tree(tokens_of(page, policy), flat)


def mirrored(nodes: tuple[Node, ...]) -> tuple[Node, ...]:
    """The nodes read backwards, at every depth."""
    out = []
    for n in reversed(nodes):
        if n.kids and n._back is None:
            n._back = Node(n.kind, n.label, mirrored(n.kids), n.pos, n.end)
            n._back._back = n
        out.append(n._back if n.kids else n)
    return tuple(out)
