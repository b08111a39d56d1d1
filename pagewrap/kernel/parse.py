"""Parsing pages with wrappers: membership and values.

Each list of siblings of a wrapper becomes a small program over siblings of a page. Lists repeat as long as they
can and give repetitions back if what follows fails; optionals are entered before they are skipped. A choice is
entered once for each place, so the work is bounded by the program's length times the siblings' number, and levels
lie on a stack of their own: lists of any length and pages of any depth are parsed, and None means rejected.
"""

from __future__ import annotations

from .tree import Node, deep
from .ufre import Shape

#: Instructions of a program.
PLAIN, CALL, SPLIT, JUMP, NOTE = range(5)
#: Elements without marks up to this height are compared in one go.
LOW = 40


class Program:
    """What a wrapper's level says about siblings."""

    def __init__(self, nodes: tuple[Node, ...], heights: dict[int, int]):
        self.code: list[tuple] = []
        self._add(nodes, heights)

    def _add(self, nodes, heights) -> None:
        code = self.code
        for n in nodes:
            if n.kind == "P":
                code.append((NOTE, "list", _has(n.kids)))
                start = len(code)
                code.append((NOTE, "item", None))
                self._add(n.kids, heights)
                code.append((NOTE, "end item", None))
                code.append((SPLIT, start, len(code) + 1))
                code.append((NOTE, "end list", None))
            elif n.kind == "O":
                at = len(code)
                code.append(())
                self._add(n.kids, heights)
                code.append((JUMP, len(code) + 2, None))
                code[at] = (SPLIT, at + 1, len(code))
                code.append((NOTE, "absent", _width(n.kids)))
            elif heights[id(n)] <= LOW:
                code.append((PLAIN, n, None))
            else:
                code.append((CALL, n, None))


class Parser:
    """A wrapper made ready to parse any number of pages."""

    def __init__(self, wrapper: tuple[Node, ...]):
        deep()
        self.wrapper = tuple(wrapper)
        self.members = Shape(self.wrapper).members
        self.heights = _heights(self.wrapper)
        self.programs: dict[int, Program] = {}
        self.top = Program(self.wrapper, self.heights)

    def _program(self, n: Node) -> Program:
        if id(n) not in self.programs:
            self.programs[id(n)] = Program(n.kids, self.heights)
        return self.programs[id(n)]

    def values(self, page: tuple[Node, ...]) -> list | None:
        """The values of the wrapper's fields and lists in page order; None if the page is rejected."""
        levels, given = [_Level(self.top.code, page)], None
        while True:
            level = levels[-1]
            asked = level.run(given)
            if asked is not None:
                n, m = asked
                levels.append(_Level(self._program(n).code, m.kids))
                given = None
                continue
            levels.pop()
            if not levels:
                return level.found
            given = (level.found,)

    def accepts(self, page: tuple[Node, ...]) -> bool:
        return self.values(page) is not None

    def record(self, page: tuple[Node, ...]) -> dict | None:
        """The page's nested record under anonymous labels; None if the wrapper rejects the page."""
        values = self.values(page)
        return None if values is None else _named(self.members, values)


class _Level:
    """One list of siblings under one program, halted whenever an element has to be looked into."""

    __slots__ = ("code", "nodes", "pc", "at", "trail", "choices", "seen", "known", "found")

    def __init__(self, code: list[tuple], nodes: tuple[Node, ...]):
        self.code, self.nodes = code, nodes
        self.pc = self.at = 0
        self.trail, self.choices, self.seen, self.known, self.found = [], [], set(), {}, None

    def run(self, given: tuple | None) -> tuple[Node, Node] | None:
        """Goes on until the level is done (None; see ``found``) or an element's kids are wanted; given: what came of those."""
        code, nodes, trail, choices, seen = self.code, self.nodes, self.trail, self.choices, self.seen
        end, size, pc, at = len(code), len(nodes), self.pc, self.at
        if given is not None:
            self.known[pc, at] = given[0]
        while True:
            ok = True
            if pc == end:
                if at == size:
                    self.found = _gathered(trail)
                    return None
                ok = False
            else:
                op, x, y = code[pc]
                if op == PLAIN:
                    got: list = []
                    ok = at < size and _plain(x, nodes[at], got)
                    if ok:
                        if got:
                            trail.append((None, got))
                        pc, at = pc + 1, at + 1
                elif op == CALL:
                    ok = at < size and nodes[at].kind == "E" and nodes[at].label == x.label
                    if ok:
                        if (pc, at) not in self.known:
                            self.pc, self.at = pc, at
                            return x, nodes[at]
                        got = self.known[pc, at]
                        ok = got is not None
                        if ok:
                            trail.append((None, got))
                            pc, at = pc + 1, at + 1
                elif op == SPLIT:
                    ok = (pc, at) not in seen
                    if ok:
                        seen.add((pc, at))
                        choices.append((y, at, len(trail)))
                        pc = x
                elif op == JUMP:
                    pc = x
                else:
                    trail.append((x, y))
                    pc += 1
            if not ok:
                if not choices:
                    return None
                pc, at, mark = choices.pop()
                del trail[mark:]


def _plain(n: Node, m: Node, out: list) -> bool:
    """Whether a page's node is what a node without marks says; its values are added to out."""
    if n.kind == "F":
        if m.kind != "T":
            return False
        out.append(m.label)
        return True
    if n.kind != m.kind or n.label != m.label or len(n.kids) != len(m.kids):
        return False
    for x, y in zip(n.kids, m.kids):
        if not _plain(x, y, out):
            return False
    return True


def _gathered(trail: list[tuple]) -> list:
    """Values of a level from the notes of the way through it."""
    out: list = []
    held: list[tuple[list, list, bool]] = []
    for what, x in trail:
        if what is None:
            out += x
        elif what == "absent":
            out += [None] * x
        elif what == "list":
            held.append((out, [], x))
        elif what == "item":
            out = []
        elif what == "end item":
            held[-1][1].append(out)
        else:
            out, rows, wanted = held.pop()
            if wanted:
                out.append(rows)
    return out


def _heights(nodes: tuple[Node, ...]) -> dict[int, int]:
    """Heights of all nodes by identity; nodes that hold marks count as high."""
    out: dict[int, int] = {}
    todo = list(nodes)
    order = []
    while todo:
        n = todo.pop()
        order.append(n)
        todo += n.kids
    for n in reversed(order):
        out[id(n)] = LOW + 1 if n.kind in "PO" else 1 + max([out[id(k)] for k in n.kids], default=0)
    return out


def _width(nodes) -> int:
    """Members that nodes contribute to the record around them."""
    total = 0
    for n in nodes:
        if n.kind == "F":
            total += 1
        elif n.kind == "P":
            total += _has(n.kids)
        else:
            total += _width(n.kids)
    return total


def _has(nodes) -> bool:
    for n in nodes:
        if n.kind == "F" or _has(n.kids):
            return True
    return False


def _named(members, values):
    return {m[1]: v if m[0] == "field" or v is None else [_named(m[3], row) for row in v] for m, v in zip(members, values, strict=True)}


def accepts(w: tuple[Node, ...], page: tuple[Node, ...]) -> bool:
    return Parser(w).accepts(page)


def extract(w: tuple[Node, ...], page: tuple[Node, ...]) -> dict | None:
    """The page's nested record under anonymous labels; None if the wrapper rejects the page."""
    return Parser(w).record(page)
