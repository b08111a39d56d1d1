"""Union-free regular expressions: constructors, codecs, canonical form, nested types and their statistics.

Nodes are those of ``tree``: a wrapper is a tuple of nodes. ``#`` is the field symbol.
"""

from __future__ import annotations

import json
import re

from .tree import Node, Token

FIELD = Node("F")


def text(value: str) -> Node:
    return Node("T", value)


def tag(name: str, *kids: Node) -> Node:
    return Node("E", name, tuple(kids))


def void(name: str) -> Node:
    return Node("V", name)


def plus(*kids: Node) -> Node:
    return Node("P", "", tuple(kids))


def opt(*kids: Node) -> Node:
    return Node("O", "", tuple(kids))


def star(*kids: Node) -> Node:
    """Possibly no repetition: an optional list."""
    return opt(plus(*kids))


def to_text(nodes: tuple[Node, ...]) -> str:
    """Concrete syntax: ``b`` opens, ``/b`` closes, ``"x"`` is constant, ``#`` a field, ``( )+`` and ``( )?``; ``br/`` is void."""
    out = []
    for n in nodes:
        if n.kind == "E":
            out += [n.label, to_text(n.kids), f"/{n.label.split(' ')[0]}"]
        elif n.kind == "V":
            out.append(f"{n.label}/" if n.label[:1] not in "</" else n.label)
        elif n.kind == "T":
            out.append(json.dumps(n.label, ensure_ascii=False))
        elif n.kind == "F":
            out.append("#")
        else:
            out.append(f"({to_text(n.kids)}){'+' if n.kind == 'P' else '?'}")
    return " ".join(filter(None, out))


_SYNTAX = re.compile(r'"(?:[^"\\]|\\.)*"|\(|\)[+?*]|#|/[^\s()"#]+|[^\s()"#/]+/?')


def from_text(source: str) -> tuple[Node, ...]:
    """Reads ``to_text``'s syntax (labels without attributes)."""
    stack: list[tuple[str, list[Node]]] = [("", [])]
    for s in _SYNTAX.findall(source):
        if s == "(":
            stack.append(("(", []))
        elif s[0] == ")":
            _, kids = stack.pop()
            stack[-1][1].append({"+": plus, "?": opt, "*": star}[s[1]](*kids))
        elif s[0] == '"':
            stack[-1][1].append(text(json.loads(s)))
        elif s == "#":
            stack[-1][1].append(FIELD)
        elif s[0] == "/":
            label, kids = stack.pop()
            if label != s[1:]:
                raise ValueError(f"{s} closes {label}")
            stack[-1][1].append(tag(label, *kids))
        elif s[-1] == "/":
            stack[-1][1].append(void(s[:-1]))
        else:
            stack.append((s, []))
    if len(stack) != 1:
        raise ValueError("unclosed group")
    return tuple(stack[0][1])


def to_json(nodes: tuple[Node, ...]) -> str:
    """All nodes, parents first, each with the number of its kids: as flat as the wrapper is deep."""
    out, todo = [], list(reversed(nodes))
    while todo:
        n = todo.pop()
        out.append([n.kind, n.label, len(n.kids)] if n.kids else [n.kind, n.label])
        todo += reversed(n.kids)
    return json.dumps(out, ensure_ascii=False, separators=(",", ":"))


def from_json(source: str) -> tuple[Node, ...]:
    made: list[Node] = []
    for kind, label, *kids in reversed(json.loads(source)):
        n = kids[0] if kids else 0
        below = tuple(reversed(made[len(made) - n :])) if n else ()
        del made[len(made) - n :]
        made.append(Node(kind, label, below))
    return tuple(reversed(made))


def canonical(nodes: tuple[Node, ...]) -> tuple[Node, ...]:
    """Same language, fewest nested marks: (a?)? is a?, (a+)+ is a+, (a?)+ is (a+)?, empty groups vanish."""
    out = []
    for n in nodes:
        kids = canonical(n.kids)
        if n.kind in "PO":
            if not kids:
                continue
            one = kids[0] if len(kids) == 1 else None
            if one is not None and one.kind == n.kind:
                out.append(one)
                continue
            if n.kind == "P" and one is not None and one.kind == "O":
                out.append(Node("O", "", canonical((Node("P", "", one.kids),))))
                continue
        out.append(Node(n.kind, n.label, kids, n.pos, n.end) if kids != n.kids else n)
    return tuple(out)


def letters(i: int) -> str:
    """A, B, ..., Z, AA, AB, ..."""
    out = ""
    i += 1
    while i:
        i, r = divmod(i - 1, 26)
        out = chr(65 + r) + out
    return out


class Shape:
    """The nested type of a wrapper: members in page order, each a field or a list; flags for bare optionals on demand."""

    def __init__(self, nodes: tuple[Node, ...], flags: bool = False):
        self._fields = self._lists = self._flags = 0
        self.flags = flags
        self.members = self._walk(nodes, False)

    def _walk(self, nodes, nullable):
        out = []
        for n in nodes:
            if n.kind == "F":
                out.append(("field", letters(self._fields), nullable, None))
                self._fields += 1
            elif n.kind == "P":
                self._lists += 1
                name = f"list_{self._lists}"
                out.append(("list", name, nullable, self._walk(n.kids, False)))
            elif n.kind == "O":
                inner = self._walk(n.kids, True)
                if not inner and self.flags:
                    self._flags += 1
                    inner = [("flag", f"has_{self._flags}", False, None)]
                out += inner
            else:
                out += self._walk(n.kids, nullable)
        return [m for m in out if m[0] != "list" or m[3]]

    def ddl(self, members=None) -> str:
        members = self.members if members is None else members
        kind = lambda m: {"field": "string", "flag": "boolean"}.get(m[0]) or f"array<struct<{self.ddl(m[3])}>>"
        return ",".join(f"{m[1]}:{kind(m)}" for m in members)


def type_of(nodes: tuple[Node, ...]) -> str:
    """Spark's name of the nested type, in time linear in the wrapper."""
    return f"struct<{Shape(nodes).ddl()}>"


def schema_text(nodes: tuple[Node, ...]) -> str:
    """The type with anonymous labels: fields, ``?`` for nullable ones, ``( )+`` and ``( )*`` for lists."""

    def say(members):
        return ", ".join(m[1] + "?" * m[2] if m[0] == "field" else f"({say(m[3])}){'*' if m[2] else '+'}" for m in members)

    return say(Shape(nodes).members)


def stats(nodes: tuple[Node, ...]) -> dict[str, int]:
    """Greatest list depth, fields, optionals and lists."""
    out = {"nest": 0, "pcd": 0, "opt": 0, "lists": 0}

    def walk(ns, depth):
        out["nest"] = max(out["nest"], depth)
        for n in ns:
            out["pcd"] += n.kind == "F"
            out["opt"] += n.kind == "O"
            out["lists"] += n.kind == "P"
            walk(n.kids, depth + (n.kind == "P"))

    walk(nodes, 0)
    return out


def tokens_in(nodes: tuple[Node, ...]) -> list[Token]:
    """Tokens of nodes without marks."""
    out: list[Token] = []
    for n in nodes:
        if n.kind == "E":
            out += [("<", n.label), *tokens_in(n.kids), ("/", n.label.split(" ")[0])]
        elif n.kind == "T":
            out.append(("t", n.label))
        elif n.kind == "V":
            out.append(("!", n.label))
        else:
            raise ValueError("not a plain page")
    return out


def unroll(nodes: tuple[Node, ...], times: int, enter: bool, value: str = "x") -> tuple[Node, ...]:
    """A member of the language: every list so often, every optional in or out, every field the value."""
    out: list[Node] = []
    for n in nodes:
        if n.kind == "P":
            out += list(unroll(n.kids, times, enter, value)) * times
        elif n.kind == "O":
            out += unroll(n.kids, times, enter, value) if enter else ()
        elif n.kind == "F":
            out.append(Node("T", value))
        else:
            out.append(Node(n.kind, n.label, unroll(n.kids, times, enter, value), n.pos, n.end))
    return tuple(out)
