"""Order among wrappers: inclusion, least upper bounds, minimality, and an exhaustive search for tiny cases."""

from __future__ import annotations

from itertools import product

from .match import RELAXED, STRICT, Outcome, Policy, generalize
from .parse import accepts
from .tree import Node
from .ufre import canonical, unroll

Auto = tuple[dict[int, set[tuple[str, int]]], int]


def _symbols(nodes: tuple[Node, ...]):
    """The wrapper as nested tuples over tag and string symbols: ("s", symbol), ("+", body), ("?", body)."""
    out = []
    for n in nodes:
        if n.kind == "E":
            out += [("s", "<" + n.label), *_symbols(n.kids), ("s", "/" + n.label.split(" ")[0])]
        elif n.kind in "PO":
            out.append(("+" if n.kind == "P" else "?", _symbols(n.kids)))
        else:
            out.append(("s", {"V": "!" + n.label, "T": "t" + n.label, "F": "#"}[n.kind]))
    return out


def positions(nodes: tuple[Node, ...]) -> tuple[dict[int, str], dict[int, set[int]], set[int]]:
    """Position automaton: symbol of each state, followers of each (0 starts), accepting states."""
    symbol: dict[int, str] = {}
    follow: dict[int, set[int]] = {0: set()}

    def walk(items):
        first, last, nullable = set(), set(), True
        for kind, body in items:
            if kind == "s":
                k = len(symbol) + 1
                symbol[k], follow[k] = body, set()
                f, l, e = {k}, {k}, False
            else:
                f, l, e = walk(body)
                if kind == "+":
                    for x in l:
                        follow[x] |= f
                else:
                    e = True
            for x in last:
                follow[x] |= f
            first, last, nullable = first | f if nullable else first, l | last if e else l, nullable and e
        return first, last, nullable

    first, last, nullable = walk(_symbols(nodes))
    follow[0] = first
    return symbol, follow, last | ({0} if nullable else set())


def includes(big: tuple[Node, ...], small: tuple[Node, ...]) -> bool:
    """Whether every page of ``small`` is one of ``big``: product of the two position automata."""
    sym_b, next_b, end_b = positions(big)
    sym_s, next_s, end_s = positions(small)
    seen, todo = set(), [(0, frozenset([0]))]
    while todo:
        s, bs = todo.pop()
        if (s, bs) in seen:
            continue
        seen.add((s, bs))
        if s in end_s and not bs & end_b:
            return False
        for t in next_s[s]:
            c = sym_s[t]
            ok = frozenset(x for b in bs for x in next_b[b] if sym_b[x] == c or sym_b[x] == "#" and c[0] == "t")
            if not ok:
                return False
            todo.append((t, ok))
    return True


def equivalent(a: tuple[Node, ...], b: tuple[Node, ...]) -> bool:
    return includes(a, b) and includes(b, a)


def lub(a: tuple[Node, ...], b: tuple[Node, ...], policy: Policy = STRICT) -> tuple[Node, ...] | None:
    """Upper bound of a wrapper and a page or wrapper."""
    return generalize(a, b, policy).wrapper


def lub_all(items: list[tuple[Node, ...]], policy: Policy = STRICT) -> tuple[Node, ...] | None:
    """Folds from the left."""
    now = items[0]
    for x in items[1:]:
        now = lub(now, x, policy)
        if now is None:
            return None
    return now


def merge_wrappers(a: tuple[Node, ...], b: tuple[Node, ...], policy: Policy = STRICT) -> tuple[Node, ...] | None:
    """Upper bound of two wrappers by matching one with members of the other; checked by inclusion."""
    now: tuple[Node, ...] | None = a
    for times, enter in ((1, False), (1, True), (2, True)):
        for value in ("x", "y"):
            if now is None:
                return None
            page = unroll(b, times, enter, value)
            if not accepts(now, page):
                now = generalize(now, page, policy).wrapper
    return now if now is not None and includes(now, a) and includes(now, b) else None


def _undo(nodes: tuple[Node, ...]):
    """Every wrapper with one mark taken back: a list to one copy, an optional to its body or nothing."""
    for i, n in enumerate(nodes):
        head, tail = nodes[:i], nodes[i + 1 :]
        if n.kind == "P":
            yield ("list", (*head, *n.kids, *tail))
        elif n.kind == "O":
            yield ("optional", (*head, *n.kids, *tail))
            yield ("optional", (*head, *tail))
        for kind, kids in _undo(n.kids):
            yield kind, (*head, Node(n.kind, n.label, kids, n.pos, n.end), *tail)


def slack_nodes(w: tuple[Node, ...], samples: list[tuple[Node, ...]]) -> list[tuple[str, tuple[Node, ...]]]:
    """Marks that no sample needs."""
    return [(kind, v) for kind, v in _undo(w) if all(accepts(v, s) for s in samples)]


def brute_force_lub(samples: list[tuple[Node, ...]], max_size: int = 5) -> tuple[Node, ...] | None:
    """The first wrapper by size (symbols and marks) that accepts all samples; leaves only, tiny sizes only."""
    leaves = list({n for s in samples for n in s if n.kind in "VT"})
    leaves = sorted(leaves, key=lambda n: (n.kind, n.label)) + ([Node("F")] if any(n.kind == "T" for n in leaves) else [])
    by_size: dict[int, list[tuple[Node, ...]]] = {0: [()]}
    for size in range(1, max_size + 1):
        found = {(x,) for x in leaves} if size == 1 else set()
        for left in range(1, size):
            for a, b in product(by_size[left], by_size[size - left]):
                if len(a) == 1:
                    found.add((*a, *b))
        if size > 1:
            for body in by_size[size - 1]:
                found |= {(Node("P", "", body),), (Node("O", "", body),)}
        by_size[size] = sorted({canonical(f) for f in found}, key=repr)
        for w in by_size[size]:
            if all(accepts(w, s) for s in samples):
                return w
    return None


__all__ = ["RELAXED", "Outcome", "brute_force_lub", "equivalent", "includes", "lub", "lub_all", "merge_wrappers", "positions", "slack_nodes"]
