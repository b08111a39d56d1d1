"""Baselines: supervised delimiter and landmark learners, hand-written wrappers, one-page repeats, k-tails.

The supervised ones take gold spans (page_id, attr, start, end, value, record): places of values in the page's
text. They are written from the general literature on wrapper induction with delimiters and with landmarks.
"""

from __future__ import annotations

import os
import re
import time
from collections import defaultdict
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..kernel import tree
from ..kernel.tree import Token

Gold = list[tuple[int, int, int]]  # attribute, start, end: in page order


def _common_suffix(texts: list[str]) -> str:
    return os.path.commonprefix([t[::-1] for t in texts])[::-1]


@dataclass
class DelimiterWrapper:
    """Left and right strings of each attribute, and optional strings around the whole and around each record."""

    left: list[str]
    right: list[str]
    head: str = ""
    tail: str = ""
    open: str = ""
    close: str = ""

    def extract(self, page: str) -> list[tuple[str, ...]]:
        at, stop = 0, len(page)
        if self.head:
            at = page.find(self.head)
            if at < 0:
                return []
            at += len(self.head)
        rows = []
        while True:
            start = at
            if self.open:
                at = page.find(self.open, at)
                if at < 0:
                    break
                at += len(self.open)
            if self.tail and 0 <= page.find(self.tail, start) < (page.find(self.left[0], at) if page.find(self.left[0], at) >= 0 else stop):
                break
            row = []
            for l, r in zip(self.left, self.right, strict=True):
                a = page.find(l, at)
                if a < 0:
                    return rows
                a += len(l)
                b = page.find(r, a)
                if b < 0:
                    return rows
                row.append(page[a:b])
                at = b
            rows.append(tuple(row))
            if self.close:
                c = page.find(self.close, at)
                at = c + len(self.close) if c >= 0 else at
        return rows


class DelimiterLearner:
    """Flat tuples in a fixed order. variant: lr, hlrt (head and tail), oclr (record marks), hoclrt (both).

    exhaustive: every length of every delimiter is validated on all pages, and the shortest consistent wrapper is
    taken, as the learners do that search the whole space of candidates; otherwise the first one of four lengths.
    """

    def __init__(self, variant: str = "hlrt", window: int = 60, exhaustive: bool = False):
        self.variant, self.window, self.exhaustive, self.learn_ms, self.tried = variant, window, exhaustive, 0.0, 0

    def fit(self, pages: list[tuple[str, list[list[tuple[int, int]]]]]) -> DelimiterWrapper | None:
        """pages: text and, per record, the spans of its attributes in order (None for a missing one)."""
        began = time.perf_counter_ns()
        try:
            return self._fit(pages)
        finally:
            self.learn_ms = (time.perf_counter_ns() - began) / 1e6

    def _fit(self, pages):
        width = {len(r) for _, records in pages for r in records}
        if len(width) != 1 or any(s is None for _, records in pages for r in records for s in r):
            return None
        k = width.pop()
        if any(r[i][0] > r[i + 1][0] for _, rs in pages for r in rs for i in range(k - 1)):
            return None
        before, after = [[] for _ in range(k)], [[] for _ in range(k)]
        heads, tails, gaps = [], [], []
        for text, records in pages:
            for n, r in enumerate(records):
                for i, (a, b) in enumerate(r):
                    last = r[i - 1][1] if i else records[n - 1][-1][1] if n else 0
                    following = r[i + 1][0] if i + 1 < k else records[n + 1][0][0] if n + 1 < len(records) else len(text)
                    before[i].append(text[max(last, a - self.window) : a])
                    after[i].append(text[b : min(following, b + self.window)])
                if n:
                    gaps.append(text[records[n - 1][-1][1] : r[0][0]])
            if records:
                heads.append(text[: records[0][0][0]])
                tails.append(text[records[-1][-1][1] :])
        lefts = [_common_suffix(x) for x in before]
        rights = [os.path.commonprefix(x) for x in after]
        expected = [[tuple(text[a:b] for a, b in r) for r in records] for text, records in pages]
        sizes = range(1, self.window + 1) if self.exhaustive else (6, 12, 24, self.window)
        best = None
        for cut_l in sizes:
            for cut_r in sizes if self.exhaustive else (cut_l,):
                l, r = [x[-cut_l:] for x in lefts], [x[:cut_r] for x in rights]
                if not all(l) or not all(r):
                    continue
                head = _common_suffix(heads)[: -len(l[0])] if heads and "h" in self.variant else ""
                tail = os.path.commonprefix(tails)[: self.window] if tails and "t" in self.variant else ""
                mark = _common_suffix(gaps)[: -len(l[0])][-cut_l:] if gaps and "o" in self.variant else ""
                for h in dict.fromkeys((head[-cut_l:], head, "")):
                    for t in dict.fromkeys((tail[:cut_r], tail, "")):
                        self.tried += 1
                        w = DelimiterWrapper(l, r, h, t, mark, "")
                        if [w.extract(text) for text, _ in pages] == expected:
                            if not self.exhaustive:
                                return w
                            size = sum(map(len, (*l, *r, h, t, mark)))
                            if best is None or size < best[0]:
                                best = (size, w)
        return best[1] if best else None


class LandmarkRule:
    """Sequences of landmarks (tokens) that lead to a place; alternatives are tried in order."""

    def __init__(self, options: list[list[str]]):
        self.options = options

    def find(self, tokens: list[str], at: int = 0) -> int | None:
        for marks in self.options:
            i = at
            for m in marks:
                while i < len(tokens) and tokens[i] != m:
                    i += 1
                if i == len(tokens):
                    break
                i += 1
            else:
                if i < len(tokens) and not tokens[i].startswith("<"):
                    return i
        return None


class LandmarkLearner:
    """Records of a flat list; each attribute has rules with alternatives, so it may be missing and stand in any order."""

    def __init__(self, max_marks: int = 8, window: int = 8, exhaustive: bool = False):
        self.max_marks, self.window, self.exhaustive, self.learn_ms, self.tried = max_marks, window, exhaustive, 0.0, 0

    def fit(self, records: list[tuple[list[str], dict[str, int | None]]]) -> dict[str, LandmarkRule] | None:
        """records: tokens of a record and, per attribute, the place of its value among them (None: missing)."""
        began = time.perf_counter_ns()
        try:
            rules = {}
            for attr in sorted({a for _, gold in records for a in gold}):
                rule = self._cover([(t, g.get(attr)) for t, g in records])
                if rule is None:
                    return None
                rules[attr] = rule
            return rules
        finally:
            self.learn_ms = (time.perf_counter_ns() - began) / 1e6

    def _cover(self, examples):
        """Sequential covering: rules that are right wherever they match, until all examples with a value are met."""
        open_, options = [e for e in examples if e[1] is not None], []
        while open_:
            tokens, place = open_[0]
            best = None
            for n in range(1, self.max_marks + 1):
                # Stretches that end before the value, stretches with a gap, and the same landmark n times over.
                stretches = [[*tokens[start : start + n - 1], tokens[place - 1]] for start in range(max(0, place - self.window), place - n + 1)]
                for marks in [*stretches, [tokens[place - 1]] * n]:
                    if not all(x.startswith("<") for x in marks):
                        continue  # values are no landmarks
                    rule = LandmarkRule([marks])
                    self.tried += 1
                    got = [(rule.find(t), p) for t, p in examples]
                    if all(g is None or g == p for g, p in got):
                        covered = sum(g is not None and g == p for g, p in got)
                        if best is None or covered > best[0]:
                            best = (covered, marks)
                if best is not None and best[0] >= len(open_) and not self.exhaustive:
                    break
            if best is None:
                return None
            options.append(best[1])
            rule = LandmarkRule([best[1]])
            open_ = [e for e in open_ if rule.find(e[0]) != e[1]]
        return LandmarkRule(options)

    @staticmethod
    def extract(rules: dict[str, LandmarkRule], tokens: list[str]) -> dict[str, str | None]:
        return {a: tokens[i] if (i := r.find(tokens)) is not None and i < len(tokens) else None for a, r in rules.items()}


def marks_of(page: str) -> list[str]:
    """A page as landmark tokens: tags with their kind, strings as they are."""
    return [v if k == "t" else {"<": "<", "/": "</", "!": "<!"}[k] + v + ">" for k, v in tree.tokens_of(page)]


@dataclass
class ManualWrapper:
    """What a person writes per class: a pattern for the records and one per column."""

    record: str
    columns: dict[str, str]

    def extract(self, pages: DataFrame, key: str = "page_id", html: str = "html") -> DataFrame:
        rows = pages.select(key, F.posexplode(F.regexp_extract_all(F.col(html), F.lit(self.record), F.lit(0))).alias("record_no", "_r"))
        return rows.select(key, "record_no", *[F.nullif(F.regexp_extract("_r", p, 1), F.lit("")).alias(c) for c, p in self.columns.items()])


def single_page_repeats(tokens: list[Token], least: int = 2) -> list[tuple[int, int, int]]:
    """Tandem repeats of balanced tag runs within one page: (start, period, copies); strings count as equal."""
    word = [(k, v if k != "t" else "") for k, v in tokens]
    found, at = [], 0
    while at < len(word):
        best = (0, 0)
        for period in range(1, (len(word) - at) // 2 + 1):
            if not tree.is_balanced(tokens, at, at + period):
                continue
            n = 1
            while word[at + n * period : at + (n + 1) * period] == word[at : at + period]:
                n += 1
            if n >= least and n * period > best[0] * best[1]:
                best = (period, n)
        if best[1]:
            found.append((at, *best))
            at += best[0] * best[1]
        else:
            at += 1
    return found


class KTails:
    """Prefix-tree acceptor of symbol sequences with states of equal k-tails merged."""

    def __init__(self, words: list[list[str]], k: int = 2):
        edges: list[dict[str, int]] = [{}]
        final = set()
        for w in words:
            s = 0
            for c in w:
                if c not in edges[s]:
                    edges.append({})
                    edges[s][c] = len(edges) - 1
                s = edges[s][c]
            final.add(s)
        tails: dict[int, frozenset] = {}

        def tail(s: int, depth: int) -> frozenset:
            out = {("end",)} if s in final else set()
            if depth:
                for c, t in edges[s].items():
                    out |= {(c, *x) for x in tail(t, depth - 1)} or {(c,)}
            return frozenset(out)

        for s in range(len(edges)):
            tails[s] = tail(s, k)
        group = {t: i for i, t in enumerate(dict.fromkeys(tails.values()))}
        self.start, self.final = group[tails[0]], {group[tails[s]] for s in final}
        self.next: dict[int, dict[str, set[int]]] = defaultdict(lambda: defaultdict(set))
        for s, out in enumerate(edges):
            for c, t in out.items():
                self.next[group[tails[s]]][c].add(group[tails[t]])
        self.states = len(group)

    def accepts(self, word: list[str]) -> bool:
        now = {self.start}
        for c in word:
            now = {t for s in now for t in self.next[s].get(c, ())}
        return bool(now & self.final)


__all__ = ["DelimiterLearner", "DelimiterWrapper", "KTails", "LandmarkLearner", "LandmarkRule", "ManualWrapper", "marks_of", "re", "single_page_repeats"]
