"""Generalising a wrapper by a page.

Both are ordered trees, and siblings are aligned level by level, so every square and every optional is a run of
whole nodes. A level is walked with one cursor on each side; where the sides disagree, the disagreement (two
strings, or anything with a tag) is solved by a field, by a list, or by an optional part, in the order that the
policy says. Checking a square matches a fragment with what precedes it, mirrored, by the same walk; disagreements
inside it are solved the same way. A choice that leads nowhere is undone and the next one tried.
"""

from __future__ import annotations

from dataclasses import dataclass, field, replace

from .tree import Node, deep, mirrored
from .ufre import canonical


@dataclass(frozen=True)
class Policy:
    """Switches of the search; the defaults are the pruned search.

    k: candidates per choice, the shortest ones. order: lists or optionals first. freeze: lists found at the page's
    own level of matching are final. forbid_optional_delimiters: no list or optional part may start, end or be
    neighboured by an optional. fold_optional_runs: an optional run of equal parts is an optional list. max_nest:
    lists in lists up to this depth. flat: tags are leaves, squares may be unbalanced (ablation). max_nodes: visits that
    a search may make beyond ``PER_NODE`` for each node of wrapper and page; a search that needs more gives up.
    """

    k: int | None = 4
    order: str = "iterator_first"
    freeze: bool = True
    forbid_optional_delimiters: bool = True
    fold_optional_runs: bool = True
    max_nest: int | None = None
    flat: bool = False
    max_nodes: int = 5_000


STRICT = Policy()
RELAXED = replace(STRICT, forbid_optional_delimiters=False)
UNPRUNED = replace(STRICT, k=None, freeze=False, forbid_optional_delimiters=False)
OPTIONAL_FIRST = replace(STRICT, order="optional_first")
FLAT_ONLY = replace(STRICT, max_nest=1)
LITERAL = replace(STRICT, flat=True, forbid_optional_delimiters=False)


@dataclass
class Outcome:
    """The generalised wrapper (None: no visit of the search tree succeeds; with ``budget_exceeded``: the search gave up), the mismatches on the way, and counters."""

    wrapper: tuple[Node, ...] | None
    trace: list[dict] = field(default_factory=list)
    counters: dict[str, int] = field(default_factory=dict)
    budget_exceeded: bool = False


class _Spent(Exception):
    """The budget is used up."""


class _Final(Exception):
    """A list found at the page's own level led nowhere, and such lists are not taken back."""


#: Squares within squares that a search looks into, and visits granted for each node.
MAX_DEPTH, PER_NODE = 5, 20


def alike(a: Node, b: Node) -> bool:
    """Whether two nodes may stand for each other as far as their heads tell."""
    if a.kind in "TF" and b.kind in "TF":
        return True
    if a.kind != b.kind or a.label != b.label or a.kind not in "EV":
        return False
    if not a.kids or not b.kids:
        return True
    # Elements begin or end alike, one level down.
    return any(_same_head(x, y) for last in (False, True) for x in _edge(a.kids, last) for y in _edge(b.kids, last))


def _same_head(a: Node, b: Node) -> bool:
    return a.kind in "TF" and b.kind in "TF" or a.kind == b.kind and a.label == b.label


def _edge(kids: tuple[Node, ...], last: bool) -> list[Node]:
    out: list[Node] = []
    for k in reversed(kids) if last else kids:
        out += heads(k, last)
        if k.kind != "O":
            break
    return out


def heads(n: Node, last: bool = False) -> list[Node]:
    """Plain nodes with which a node may begin (or end)."""
    if n.kind not in "PO":
        return [n]
    out: list[Node] = []
    for k in reversed(n.kids) if last else n.kids:
        out += heads(k, last)
        if k.kind != "O":
            break
    return out


def borders_optional(nodes: tuple[Node, ...] | list[Node], deep: bool = False) -> bool:
    """Whether a list or optional part has an optional as its border, inside its edge or next to it."""
    for i, n in enumerate(nodes):
        if n.kind in "PO":
            if n.kids[0].kind == "O" or n.kids[-1].kind == "O":
                return True
            if i + 1 < len(nodes) and nodes[i + 1].kind in "PO" and "O" in (n.kind, nodes[i + 1].kind):
                return True
        if n.kids and (deep or n.kind in "PO") and borders_optional(n.kids, deep):
            return True
    return False


def list_depth(nodes) -> int:
    most = 0
    for n in nodes:
        if n.kids:
            most = max(most, list_depth(n.kids) + (n.kind == "P"))
    return most


def size_of(nodes) -> int:
    total, todo = 0, list(nodes)
    while todo:
        n = todo.pop()
        total += 1
        todo += n.kids
    return total


class Search:
    """One match of a wrapper with a page."""

    def __init__(self, policy: Policy, nodes: int = 0):
        self.policy = policy
        self.limit = policy.max_nodes + PER_NODE * nodes
        self.trace: list[dict] = []
        self.peak = self.budget = 0
        self.counts = {"and_nodes": 0, "or_nodes": 0, "candidates_tried": 0, "backtracks": 0, "max_depth": 0, "visited": 0, "peak_trail": 0}

    def align(self, a: tuple[Node, ...], b: tuple[Node, ...], prefix: bool = False, solve: bool | str = True, depth: int = 0, mirror: bool = False, at: int = 0):
        """Common generalisation of all of a and all (prefix: a beginning) of b[at:]: (nodes, consumed) or None.

        solve: whether mismatches with tags are solved; "inner": only those within elements.
        """
        if depth > MAX_DEPTH:
            return None
        level = _Level(self, b, prefix, solve, depth, mirror, at)
        mark = len(self.trace)
        found = level.walk(tuple(a), 0, at, [])
        if found is None:
            del self.trace[mark:]
            return None
        out, used = found
        if self.policy.max_nest is not None and list_depth(out) > self.policy.max_nest:
            del self.trace[mark:]
            return None
        return tuple(out), used - at

    def note(self, level: _Level, a: Node | None, b: Node | None, how: str, side: str, rank: int, at: tuple[int, int]) -> None:
        self.trace.append({"seq": len(self.trace) + 1, "depth": level.depth, "kind": "text" if how == "field" else "tag", "w_pos": at[0], "s_pos": at[1], "w_tok": _say(a), "s_tok": _say(b), "resolution": how, "side": side, "cand_rank": rank})
        self.counts["peak_trail"] = max(self.counts["peak_trail"], len(self.trace))


def _say(n: Node | None) -> str:
    return "end" if n is None else {"E": "<" + n.label, "V": n.label, "T": repr(n.label), "F": "#", "P": "(", "O": "("}[n.kind]


class _Level:
    """The walk along two sibling lists."""

    def __init__(self, search: Search, b: tuple[Node, ...], prefix: bool, solve: bool, depth: int, mirror: bool, base: int = 0):
        self.search, self.b, self.prefix, self.solve, self.depth, self.mirror, self.base = search, b, prefix, solve, depth, mirror, base
        self.seen: set[tuple[Node, ...]] = set()
        search.counts["max_depth"] = max(search.counts["max_depth"], depth)

    # -- the walk ------------------------------------------------------------------------------------------------

    def walk(self, a: tuple[Node, ...], i: int, j: int, out: list[Node]):
        """From cursors i and j on, with what has been made of a[:i] in out."""
        search, b, out = self.search, self.b, list(out)
        while True:
            search.counts["visited"] += 1
            if search.counts["visited"] > search.limit:
                raise _Spent
            if i == len(a) and (self.prefix or j == len(b)):
                return None if search.policy.forbid_optional_delimiters and self.solve is True and borders_optional(out) else (out, j)
            x, y = a[i] if i < len(a) else None, b[j] if j < len(b) else None
            if x is not None and x.kind in "PO" or y is not None and y.kind in "PO":
                return self.marked(a, i, j, out)
            made = self.pair(x, y) if x is not None and y is not None else None
            if made is None:
                return self.mismatch(a, i, j, out) if self.solve is True else None
            out.append(made)
            i, j = i + 1, j + 1

    def pair(self, x: Node, y: Node) -> Node | None:
        """Generalisation of two plain nodes."""
        if x.kind in "TF" and y.kind in "TF":
            if x.kind == "T" and y.kind == "T" and x.label != y.label:
                self.search.note(self, x, y, "field", "", 0, self.places(x, y))
            return x if x.kind == "F" or x == y else Node("F", "", (), x.pos, x.end)
        if x.kind != y.kind or x.label != y.label:
            return None
        if x.kind == "V":
            return x
        if not alike(x, y):
            return None
        if x.kids == y.kids and not any(k.kind in "PO" for k in x.kids):
            return x
        found = self.search.align(x.kids, y.kids, False, bool(self.solve), self.depth, self.mirror)
        return None if found is None else Node("E", x.label, found[0], x.pos, x.end)

    def marked(self, a: tuple[Node, ...], i: int, j: int, out: list[Node]):
        """One side stands at a list or an optional part."""
        b, search = self.b, self.search
        x, y = a[i] if i < len(a) else None, b[j] if j < len(b) else None
        mark = len(search.trace)
        if x is not None and y is not None and x.kind == y.kind == "O":
            body = search.align(x.kids, y.kids, False, self.solve, self.depth, self.mirror)
            if body is not None and (found := self.walk(a, i + 1, j + 1, [*out, Node("O", "", body[0], x.pos, x.end)])) is not None:
                return found
            del search.trace[mark:]
        if x is not None and x.kind == "P":
            found = self.repeat(a, i, j, out)
            if found is not None:
                return found
        elif x is not None and x.kind == "O":
            if y is not None:
                body = search.align(x.kids, b, True, False, self.depth, self.mirror, j) or (search.align(x.kids, b, True, self.solve, self.depth, self.mirror, j) if any(alike(h, k) for h in heads(x) for k in heads(y)) else None)
                if body is not None and (found := self.walk(a, i + 1, j + body[1], [*out, Node("O", "", body[0], x.pos, x.end)])) is not None:
                    return found
                del search.trace[mark:]
            if (found := self.walk(a, i + 1, j, [*out, x])) is not None:
                return found
            del search.trace[mark:]
            return None
        elif y is not None:  # only the other side is marked: it takes in plain nodes of this one
            kids, at, n = y.kids, i, 0
            while at < len(a):
                body = search.align(kids, a, True, n == 0 and self.solve, self.depth, self.mirror, at)
                if body is None or not body[1]:
                    break
                kids, at, n = body[0], at + body[1], n + 1
                if y.kind == "O":
                    break
            if n and (found := self.walk(a, at, j + 1, [*out, Node(y.kind, "", kids, y.pos, y.end)])) is not None:
                return found
            del search.trace[mark:]
            if y.kind == "O":
                if (found := self.walk(a, i, j + 1, [*out, y])) is not None:
                    return found
                del search.trace[mark:]
        return self.mismatch(a, i, j, out) if self.solve is True else None

    def repeat(self, a: tuple[Node, ...], i: int, j: int, out: list[Node]):
        """The wrapper's list takes repetitions of the other side: first those that fit as they are, then, if what follows fails, generalised ones."""
        b, search, x = self.b, self.search, a[i]
        kids, n = x.kids, 0
        mark = len(search.trace)
        while True:
            while j < len(b):
                y = b[j]
                if y.kind == "P":
                    step = search.align(kids, y.kids, False, self.solve, self.depth, self.mirror)
                    step = step and (step[0], 1)
                else:
                    if not any(alike(h, k) for h in heads(x) for k in heads(y)):
                        break
                    step = search.align(kids, b, True, False, self.depth, self.mirror, j)
                if step is None or not step[1]:
                    break
                kids, j, n = step[0], j + step[1], n + 1
            if n:
                inner = len(search.trace)
                if (found := self.walk(a, i + 1, j, [*out, Node("P", "", kids, x.pos, x.end)])) is not None:
                    return found
                del search.trace[inner:]
                search.counts["backtracks"] += 1
            if self.solve is not True or j >= len(b) or not any(alike(h, k) for h in heads(x) for k in heads(b[j])):
                break
            step = search.align(kids, b, True, True, self.depth, self.mirror, j)
            if step is None or not step[1]:
                break
            kids, j, n = step[0], j + step[1], n + 1
        del search.trace[mark:]
        return None

    # -- mismatches ----------------------------------------------------------------------------------------------

    def places(self, x: Node | None, y: Node | None, a: tuple[Node, ...] = (), i: int = 0) -> tuple[int, int]:
        """Token places of the cursors; going backwards an element is met at its closing tag."""
        return tuple(n.end if self.mirror and n.kind == "E" else n.pos for n in (x or Node("T"), y or Node("T")))

    def mismatch(self, a: tuple[Node, ...], i: int, j: int, out: list[Node]):
        search, policy = self.search, self.search.policy
        if i == len(a) and j == len(self.b):
            return None
        search.counts["and_nodes"] += 1
        mark = len(search.trace)
        first, second = (self.iterators, self.optionals) if policy.order == "iterator_first" else (self.optionals, self.iterators)
        for kind in (first, second):
            for attempt in kind(a, i, j, out):
                if attempt is not None:
                    return attempt
                search.counts["backtracks"] += 1
                del search.trace[mark:]
        return None

    def shortest(self, found: list) -> list:
        found.sort(key=lambda c: c[0])
        k = self.search.policy.k
        return found if k is None else found[:k]

    def iterators(self, a: tuple[Node, ...], i: int, j: int, out: list[Node]):
        """Squares that begin at the mismatch and end like what precedes it; the wrapper's side first."""
        search = self.search
        done = tuple(out)
        for side, nodes, low, at in (("wrapper", done + a[i:], 0, len(done)), ("sample", self.b, self.base, j)):
            if at <= low or at >= len(nodes) or not done:
                continue
            terminal = heads(nodes[at - 1], True)
            ends = self.shortest([(e - at, e) for e in range(at, len(nodes)) if any(alike(t, h) for t in terminal for h in heads(nodes[e], True))])
            search.counts["or_nodes"] += len(ends)
            for rank, (_, e) in enumerate(ends, 1):
                search.counts["candidates_tried"] += 1
                mark = len(search.trace)
                square = self.square(nodes, low, at, e + 1)
                folded = self.collapse(done, a[i:], square) if square is not None else None
                if folded is None or folded in self.seen:  # a wrapper that this level began with before gets no further
                    del search.trace[mark:]
                    yield None
                    continue
                self.seen.add(folded)
                search.note(self, a[i] if i < len(a) else None, self.b[j] if j < len(self.b) else None, "iterator", side, rank, self.cursor(a, i, j))
                found = self.walk(folded, 0, 0, [])
                if found is None and search.policy.freeze and self.depth == 0:
                    raise _Final
                yield found

    def cursor(self, a: tuple[Node, ...], i: int, j: int) -> tuple[int, int]:
        """Token places of the mismatch, also at the end of a list: one past the last sibling."""
        place = []
        for nodes, at in ((a, i), (self.b, j)):
            if at < len(nodes):
                n = nodes[at]
                place.append(n.end if self.mirror and n.kind == "E" else n.pos)
            elif at > (0 if nodes is a else self.base):
                n = nodes[at - 1]
                place.append(n.pos - 1 if self.mirror else n.end + 1)
            else:
                place.append(0)
        return tuple(place)

    def square(self, nodes: tuple[Node, ...], low: int, at: int, end: int) -> tuple[Node, ...] | None:
        """nodes[at:end] matched backwards with what precedes it, down to low; the common form, or None."""
        back = self.search.align(mirrored(nodes[at:end]), mirrored(nodes[low:at]), True, True, self.depth + 1, not self.mirror)
        if back is None or not back[1]:
            return None
        square = mirrored(back[0])
        if self.search.policy.forbid_optional_delimiters and (square[0].kind == "O" or square[-1].kind == "O"):
            return None
        return square

    def collapse(self, before: tuple[Node, ...], after: tuple[Node, ...], square: tuple[Node, ...]) -> tuple[Node, ...] | None:
        """The wrapper with the unbroken run of copies that touches the mismatch replaced by a list."""
        search, n = self.search, 0
        lo, behind = len(before), mirrored(before)
        while lo:
            last, step = before[lo - 1], None
            if last.kind == "P":
                step = search.align(square, last.kids, False, "inner", self.depth + 1, self.mirror)
                step = step and (step[0], 1)
            elif last.kind == "O" and n == 0 and (inner := self.collapse(last.kids, (), square)) is not None:
                return (*before[: lo - 1], Node("O", "", inner, last.pos, last.end), *after)
            if step is None:
                back = search.align(mirrored(square), behind, True, "inner", self.depth + 1, not self.mirror, len(before) - lo)
                step = back and (mirrored(back[0]), back[1])
            if not step or not step[1]:
                break
            square, lo, n = step[0], lo - step[1], n + 1
        if not n:
            return None
        hi = 0
        while hi < len(after):
            step = None
            if after[hi].kind == "P":
                step = search.align(square, after[hi].kids, False, "inner", self.depth + 1, self.mirror)
                step = step and (step[0], 1)
            if step is None:
                step = search.align(square, after, True, "inner", self.depth + 1, self.mirror, hi)
            if not step or not step[1]:
                break
            square, hi = step[0], hi + step[1]
        at = before[lo] if lo < len(before) else Node("P")
        return (*before[:lo], Node("P", "", square, at.pos, before[-1].end), *after[hi:])

    def optionals(self, a: tuple[Node, ...], i: int, j: int, out: list[Node]):
        """Parts that one side lacks: cross-search for the other side's node; the wrapper's side first."""
        search, b = self.search, self.b
        x, y = a[i] if i < len(a) else None, b[j] if j < len(b) else None
        for side, nodes, at, target in (("wrapper", a, i, y), ("sample", b, j, x)):
            if target is None:
                stops = [] if self.prefix and side == "wrapper" and j < len(b) else [(len(nodes) - at, len(nodes))] if at < len(nodes) else []
            else:
                stops = self.stops(nodes, at, target)
            stops = self.shortest(stops)
            search.counts["or_nodes"] += len(stops)
            for rank, (_, stop) in enumerate(stops, 1):
                search.counts["candidates_tried"] += 1
                part = nodes[at:stop]
                if search.policy.forbid_optional_delimiters and ((out and out[-1].kind in "PO") or part[0].kind == "O" and len(part) > 1 or part[-1].kind == "O" and len(part) > 1):
                    yield None
                    continue
                if len(part) > 1 and search.policy.fold_optional_runs:
                    part = self.folded(part)
                wrapped = part[0] if len(part) == 1 and part[0].kind == "O" else Node("O", "", part, part[0].pos, part[-1].end)
                search.note(self, x, y, "optional", side, rank, self.cursor(a, i, j))
                yield self.walk(a, stop, j, [*out, wrapped]) if side == "wrapper" else self.walk(a, i, stop, [*out, wrapped])

    @staticmethod
    def stops(nodes: tuple[Node, ...], at: int, target: Node) -> list[tuple[int, int]]:
        """Where the target is met again: by value before by kind if it is a constant string."""
        wanted = heads(target)
        later = [e for e in range(at + 1, len(nodes)) if any(alike(h, t) for h in heads(nodes[e]) for t in wanted)]
        if target.kind == "T" and (same := [e for e in later if nodes[e].kind == "T" and nodes[e].label == target.label]):
            later = same
        return [(e - at, e) for e in later]

    def folded(self, part: tuple[Node, ...]) -> tuple[Node, ...]:
        """A list, if the part is a run of at least two equal-shaped pieces."""
        for period in range(1, len(part) // 2 + 1):
            if len(part) % period:
                continue
            body = part[:period]
            mark = len(self.search.trace)
            for k in range(period, len(part), period):
                step = self.search.align(body, part[k : k + period], False, False, self.depth + 1, self.mirror)
                if step is None:
                    break
                body = step[0]
            else:
                return (Node("P", "", body, part[0].pos, part[-1].end),)
            del self.search.trace[mark:]
        return part


def generalize(wrapper: tuple[Node, ...], sample: tuple[Node, ...], policy: Policy = STRICT) -> Outcome:
    """The wrapper made to accept the sample as well, if the search finds a way."""
    deep()
    search = Search(policy, size_of(wrapper) + size_of(sample))
    try:
        found = search.align(wrapper, sample)
    except (_Spent, RecursionError):
        return Outcome(None, search.trace, search.counts, True)
    except _Final:
        found = None
    if found is not None and policy.forbid_optional_delimiters and borders_optional(found[0], True):
        found = None
    return Outcome(None if found is None else canonical(found[0]), search.trace, search.counts)
