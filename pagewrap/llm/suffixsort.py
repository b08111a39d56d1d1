"""External induced sorting of suffixes with common-prefix values.

A shard is a sequence of pieces; symbols are byte + 2, each piece ends with 1 and the shard with 0. Suffixes are
classed as falling (L) or rising (S); the rising ones right after a falling one are the seeds. The seeds' substrings,
each up to the next seed, get ranks as names: a queue hands out the seeds by first symbol, and those of one symbol are
ranked by what follows. The string of names is sorted by the same means, level upon level, until all names differ or the
string fits in memory, where doubling ends the recursion. The seeds in the order that this gave induce the order of all
suffixes: a scan in ascending order hands every falling suffix to a priority queue under its first symbol, a scan in
descending order does the same for the rising ones.

Queues hold tuples (symbol, position, prefix shared with the tuple before it). They keep ``memory`` bytes; beyond
that, sorted runs go to an unlinked file of the task, and come back merged, block by block. All arrays that are as
long as the text are mapped from unlinked files once they exceed the same bound. Prefixes shared by induced
neighbours are one more than the least value between their sources, which range minima over each batch give;
nothing is cut off at a length.

A batch takes as many tuples as can be final: those before the first place that one of them hands a tuple to.
"""

from __future__ import annotations

import tempfile

import numpy as np

#: Bytes that a queue keeps in memory; arrays over this size live in files.
MEMORY = 1 << 20
#: Tuples in a block that is read back, in a batch at most, and among the latest before they join the others in memory.
BLOCK, BATCH, LATEST = 4096, 1 << 15, 4096
#: Positions handled at a time by passes over the whole text.
STRIDE = 1 << 18


class Workspace:
    """Arrays of a shard: in memory, or mapped from an unlinked temporary file if large."""

    def __init__(self, memory: int = MEMORY):
        self.memory = memory

    def array(self, n: int, dtype) -> np.ndarray:
        if n * np.dtype(dtype).itemsize <= self.memory:
            return np.zeros(n, dtype)
        return np.asarray(np.memmap(tempfile.TemporaryFile(), dtype=dtype, mode="w+", shape=(n,)))


def by_key(k: np.ndarray) -> np.ndarray:
    """Stable order of keys; short ones are sorted by radix."""
    return np.argsort(k.astype(np.uint16) if len(k) and k.max() < 1 << 16 else k, kind="stable")


class _Run:
    """A sorted run of tuples in a file, read block by block."""

    def __init__(self, file, offset: int, n: int):
        self.file, self.offset, self.n, self.read = file, offset, n, 0
        self.k = self.p = self.l = np.empty(0, np.int32)
        self.size = BLOCK

    def load(self) -> None:
        """Makes sure that the block holds something, if anything is left."""
        if not len(self.k) and self.read < self.n:
            self._more()

    def _more(self) -> None:
        a, b = self.read, min(self.read + self.size, self.n)
        found = []
        for column in range(3):
            self.file.seek(self.offset + 4 * (column * self.n + a))
            found.append(np.frombuffer(self.file.read(4 * (b - a)), np.int32))
        self.k, self.p, self.l = (np.concatenate(x) if len(x[0]) else x[1] for x in zip((self.k, self.p, self.l), found, strict=True))
        self.read = b

    def more(self) -> None:
        """Reads a further block behind the one at hand: the key at the head goes on."""
        self.size = min(self.size * 2, BATCH)
        self._more()

    @property
    def ends(self) -> bool:
        return self.read >= self.n

    def advance(self, n: int) -> None:
        self.k, self.p, self.l = self.k[n:], self.p[n:], self.l[n:]


class _Fresh(_Run):
    """What is still in memory."""

    def __init__(self):
        super().__init__(None, 0, 0)

    def take(self, parts: list) -> None:
        """Holds these parts, runs or tuples of arrays, sorted."""
        k, p, l = (np.concatenate(x) for x in zip(*[(x.k, x.p, x.l) if isinstance(x, _Run) else x for x in parts], strict=True))
        order = by_key(k)
        self.k, self.p, self.l = k[order], p[order], l[order]


class TupleQueue:
    """Priority queue of (key, position, shared prefix): least key first, equal keys in order of arrival; on disk beyond ``memory``."""

    def __init__(self, memory: int = MEMORY):
        self.memory, self.file, self.end, self.size, self.spilled = memory, None, 0, 0, 0
        self.runs: list[_Run] = []
        self.fresh, self.latest, self.waiting, self.held = _Fresh(), _Fresh(), [], 0

    def push(self, k: np.ndarray, p: np.ndarray, l: np.ndarray) -> None:
        self.waiting.append((k.astype(np.int32), p.astype(np.int32), l.astype(np.int32)))
        self.size += len(k)
        self.held += 12 * len(k)
        if self.held > self.memory:
            self._settle(0)
            self._spill()

    def _settle(self, most: int = LATEST) -> None:
        """Sorts what has arrived into what arrived lately, and that, if there is more of it, into the rest in memory."""
        if self.waiting:
            self.latest.take([self.latest, *self.waiting])
            self.waiting = []
        if len(self.latest.k) > most:
            self.fresh.take([self.fresh, self.latest])
            self.latest = _Fresh()

    def _spill(self) -> None:
        if self.file is None:
            self.file = tempfile.TemporaryFile()
        f = self.fresh
        self.file.seek(self.end)
        for x in (f.k, f.p, f.l):
            self.file.write(np.ascontiguousarray(x).tobytes())
        self.runs.append(_Run(self.file, self.end, len(f.k)))
        self.end += 12 * len(f.k)
        self.spilled += len(f.k)
        self.fresh, self.held = _Fresh(), 0

    def peek(self, most: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The first tuples, at most so many, at least one if there is any; ``advance`` takes them off."""
        self._settle()
        self.runs = [r for r in self.runs if len(r.k) or not r.ends]
        sources = [*self.runs, self.fresh, self.latest]
        for r in sources:
            r.load()
        sources = [r for r in sources if len(r.k)]
        self.source = None
        if not sources:
            none = np.empty(0, np.int32)
            return none, none, none
        first = min(int(r.k[0]) for r in sources)
        if any(r.k[-1] == first and not r.ends for r in sources):
            return self._one_key(sources, first, most)
        k, p, l, own, size = [], [], [], [], []
        for i, r in enumerate(sources):
            n = min(len(r.k), most)
            k.append(r.k[:n])
            p.append(r.p[:n])
            l.append(r.l[:n])
            own.append(np.full(n, i))
            size.append(n)
        key = np.concatenate(k)
        order = by_key(key)
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        last = np.cumsum(size) - 1
        count = min(most, len(key))
        for i, r in enumerate(sources):  # what follows the last tuple seen of a source is not known
            if size[i] < len(r.k) or not r.ends:
                count = min(count, int(place[last[i]]) + 1)
        order = order[:count]
        self.sources, self.source = sources, np.concatenate(own)[order]
        return key[order], np.concatenate(p)[order], np.concatenate(l)[order]

    def _one_key(self, sources: list[_Run], first: int, most: int):
        """The key at the head reaches beyond a block: it alone, source by source."""
        p, l, own, left = [], [], [], most
        for i, r in enumerate(sources):
            if r.k[0] != first:
                continue
            while r.k[-1] == first and not r.ends and len(r.k) < left:
                r.more()
            n = int(np.searchsorted(r.k, first, "right"))
            n, whole = min(n, left), n < len(r.k) or r.ends
            p.append(r.p[:n])
            l.append(r.l[:n])
            own.append(np.full(n, i))
            left -= n
            if not left or not whole:
                break
        self.sources, self.source = sources, np.concatenate(own)
        return np.full(len(self.source), first, np.int32), np.concatenate(p), np.concatenate(l)

    def advance(self, n: int) -> None:
        """Takes off the first n tuples of what ``peek`` returned last."""
        if n:
            for i, c in enumerate(np.bincount(self.source[:n], minlength=len(self.sources)).tolist()):
                if c:
                    self.sources[i].advance(c)
                    if isinstance(self.sources[i], _Fresh):
                        self.held -= 12 * c
            self.size -= n


class _Listed:
    """Tuples in two arrays, already in order of their keys, read as a queue is."""

    def __init__(self, text: np.ndarray, p: np.ndarray, l: np.ndarray, key):
        self.text, self.p, self.l, self.key, self.at = text, p, l, key, 0

    @property
    def size(self) -> int:
        return len(self.p) - self.at

    def peek(self, most: int):
        p = np.asarray(self.p[self.at : self.at + most])
        return self.key(self.text[p].astype(np.int32)), p, np.asarray(self.l[self.at : self.at + most])

    def advance(self, n: int) -> None:
        self.at += n


#: Largest power of two within a length, by length.
_POWER = np.frexp(np.arange(2 * BATCH + 2))[1] - 1


class RangeMinimum:
    """Minima of ranges of one batch."""

    def __init__(self, values: np.ndarray):
        rows, step = [values], 1
        while step * 2 <= len(values):
            last = rows[-1]
            rows.append(np.minimum(last[:-step], last[step:]))
            step *= 2
        self.flat = np.concatenate(rows)
        self.begin = np.concatenate(([0], np.cumsum([len(r) for r in rows])[:-1]))

    def __call__(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Of values[a..b], ends included."""
        level = _POWER[b - a + 1]
        begin = self.begin[level]
        return np.minimum(self.flat[begin + a], self.flat[begin + b + 1 - (1 << level)])


class Text:
    """A string that ends with its least symbol, which occurs once; with the class of every suffix and the run it begins with."""

    def __init__(self, symbols: np.ndarray, alphabet: int, space: Workspace):
        self.symbols, self.alphabet, self.space = symbols, alphabet, space
        n = len(symbols)
        self.rising, self.run = space.array(n, bool), space.array(n, np.int32)
        next_symbol, next_up, next_run = -1, True, 0
        for b in range(n, 0, -STRIDE):
            a = max(0, b - STRIDE)
            t = np.append(symbols[a:b].astype(np.int64), next_symbol)
            m = b - a
            ends = np.where(t[1:] != t[:-1], np.arange(m), m)
            ends = np.minimum.accumulate(ends[::-1])[::-1]
            inside = ends < m
            self.run[a:b] = np.where(inside, ends - np.arange(m) + 1, m - np.arange(m) + next_run)
            at = np.minimum(ends, m - 1)
            self.rising[a:b] = np.where(inside, t[at] < t[at + 1], next_up)
            if b == n:
                self.rising[n - 1] = True
            next_symbol, next_up, next_run = int(t[0]), bool(self.rising[a]), int(self.run[a])
        count = sum(len(x) for x in self._seeds())
        self.seeds = space.array(max(count, 1), np.int32)
        at = 0
        for x in self._seeds():
            self.seeds[at : at + len(x)] = x
            at += len(x)
        if not count:
            self.seeds[0] = n - 1

    def _seeds(self):
        for a in range(1, len(self.symbols), STRIDE):
            b = min(a + STRIDE, len(self.symbols))
            yield a + np.flatnonzero(self.rising[a:b] & ~self.rising[a - 1 : b - 1])

    # -- induction -----------------------------------------------------------------------------------------------------

    def _scan(self, queue: TupleQueue, second, key, want_rising: bool):
        """Sources in order, batch by batch, as (positions, shared prefixes); what they induce goes to the queue.

        ``second`` has sources of its own that come after all queued ones of their symbol; the last queued and the first
        other one share a run of that symbol. key: symbols as keys of the scan's direction.
        """
        carry = np.zeros(self.alphabet, np.int32)
        before, most = None, BATCH
        while queue.size or second.size:
            k, p, l = queue.peek(most)
            k2, p2, l2 = second.peek(most)
            mark = np.concatenate((2 * k.astype(np.int64), 2 * k2.astype(np.int64) + 1))
            end = min([int(x[-1]) * 2 + i for i, (q, x) in enumerate(((queue, k), (second, k2))) if q.size > len(x)], default=None)
            order = np.argsort(mark, kind="stable")
            if end is not None:
                order = order[: np.searchsorted(mark[order], end, "right")]
            mark, at, shared = mark[order], np.concatenate((p, p2))[order], np.concatenate((l, l2))[order]
            # Nothing is final behind the first place that one of these hands a tuple to.
            lead = np.maximum(at - 1, 0)
            ok = (at > 0) & (self.rising[lead] == want_rising)
            to = key(self.symbols[lead].astype(np.int32))
            n = len(mark)
            if ok.any():
                n = int(np.searchsorted(mark, 2 * int(to[ok].min()), "right"))
            mark, at, shared = mark[:n], at[:n], shared[:n].copy()
            fresh = np.concatenate(([before is None or before[0] >> 1 != mark[0] >> 1], mark[1:] >> 1 != mark[:-1] >> 1))
            turn = np.flatnonzero(np.concatenate(([before is not None and before[0] != mark[0]], mark[1:] != mark[:-1])) & ~fresh)
            shared[fresh] = 0
            if len(turn):
                last = np.where(turn > 0, at[np.maximum(turn - 1, 0)], before[1] if before else 0)
                shared[turn] = np.minimum(self.run[last], self.run[at[turn]])
            second_n = int((mark & 1).sum())
            queue.advance(n - second_n)
            second.advance(second_n)
            before = int(mark[-1]), int(at[-1])
            self._induce(queue, at, shared, ok[:n], to[:n], carry)
            most = min(BATCH, max(512, 2 * n))
            yield at, shared

    @staticmethod
    def _induce(queue: TupleQueue, at: np.ndarray, shared: np.ndarray, ok: np.ndarray, to: np.ndarray, carry: np.ndarray) -> None:
        """Hands on the suffixes that begin one place earlier."""
        src = np.flatnonzero(ok)
        low = shared.min()
        if not len(src):
            np.minimum(carry, low, out=carry)
            return
        minima = RangeMinimum(shared)
        target = to[src]
        order = by_key(target)
        src, target = src[order], target[order]
        first = np.concatenate(([True], target[1:] != target[:-1]))
        start = np.where(first, 0, np.concatenate(([0], src[:-1])) + 1)
        found = minima(start, src)
        found[first] = np.minimum(found[first], carry[target[first]])
        ends = np.flatnonzero(np.concatenate((first[1:], [True])))
        tail, n = src[ends] + 1, len(shared)
        rest = np.full(len(ends), np.iinfo(np.int32).max, np.int32)
        some = tail < n
        if some.any():
            rest[some] = minima(tail[some], np.full(int(some.sum()), n - 1))
        np.minimum(carry, low, out=carry)
        carry[target[ends]] = rest
        queue.push(target, at[src] - 1, found + 1)

    def induced(self, seeds):
        """All suffixes but the last symbol's, in descending order, as batches (positions, prefix shared with the suffix
        before), from the seeds in ascending order."""
        t = self.symbols
        total = int(sum(np.count_nonzero(~self.rising[a : a + STRIDE]) for a in range(0, len(t), STRIDE)))
        falling, falling_shares = self.space.array(max(total, 1), np.int32), self.space.array(max(total, 1), np.int32)
        n = 0
        for at, shared in self._scan(TupleQueue(self.space.memory), seeds, lambda s: s, False):
            own = ~self.rising[at]
            m = int(own.sum())
            falling[n : n + m], falling_shares[n : n + m] = at[own], shared[own]
            n += m
        # Read backwards, each shares with the one before what that one shared with it.
        yield from self._scan(TupleQueue(self.space.memory), _Listed(t, falling[:n][::-1], _Shifted(falling_shares, n), self._mirror), self._mirror, True)

    def _mirror(self, symbols: np.ndarray) -> np.ndarray:
        return np.int32(self.alphabet - 1) - symbols

    # -- seeds ---------------------------------------------------------------------------------------------------------

    def _names(self) -> tuple[np.ndarray, int]:
        """Ranks of the seeds' substrings, each up to and with the next seed; equal ones have equal ranks. And their number."""
        n = len(self.seeds)
        names = self.space.array(n, np.int32)
        by_symbol = TupleQueue(self.space.memory)
        for a in range(0, n - 1, STRIDE):
            own = np.arange(a, min(a + STRIDE, n - 1), dtype=np.int32)
            by_symbol.push(self.symbols[self.seeds[own]], own, own)
        count, held, symbol = 1, [], None  # the last symbol's name is 0
        while by_symbol.size or held:
            k, own, _ = by_symbol.peek(BATCH)
            if not len(k) or sum(map(len, held)) >= BATCH and k[0] != symbol:
                own = np.concatenate(held)
                rank, more = self._ranked(own)
                names[own] = rank + count
                count, held = count + more, []
                continue
            # Symbols stay together; many rare ones are ranked at a time.
            m = int(np.searchsorted(k, k[-1])) or len(k)
            symbol = k[m - 1]
            held.append(own[:m])
            by_symbol.advance(m)
        return names, count

    def _ranked(self, own: np.ndarray) -> tuple[np.ndarray, int]:
        """Dense ranks of some seeds' substrings among each other, by symbols and classes, and their number."""
        start, size = self.seeds[own], self.seeds[own + 1] - self.seeds[own] + 1
        bits = (2 * self.alphabet + 1).bit_length()
        step = 62 // bits
        rank, open_, offset = np.zeros(len(own), np.int64), np.arange(len(own)), 0
        while len(open_):
            p, left, key = start[open_] + offset, size[open_] - offset, np.zeros(len(open_), np.int64)
            for i in range(step):
                q = np.minimum(p + i, len(self.symbols) - 1)
                key = key << bits | np.where(left > i, 2 * self.symbols[q].astype(np.int64) + self.rising[q] + 1, 0)
            order = np.argsort(key, kind="stable")
            if offset:
                order = order[np.argsort(rank[open_][order], kind="stable")]
            r, k = rank[open_][order], key[order]
            group = np.concatenate(([True], r[1:] != r[:-1]))
            new = group | np.concatenate(([True], k[1:] != k[:-1]))
            # Ranks are places in the sorted order, so that refining some groups leaves the others alone.
            begin = np.maximum.accumulate(np.where(group, np.arange(len(r)), 0))
            mine = np.maximum.accumulate(np.where(new, np.arange(len(r)), 0))
            rank[open_[order]] = r + mine - begin
            offset += step
            tied = ~new | np.concatenate((~new[1:], [False]))
            again = open_[order[tied]]
            open_ = again[size[again] > offset]
        found, dense = np.unique(rank, return_inverse=True)
        return dense, len(found)

    def ordered_seeds(self) -> tuple[np.ndarray, np.ndarray]:
        """The seeds in the order of their suffixes, and the prefix that each shares with the one before."""
        n = len(self.seeds)
        if n == 1:
            return self.seeds, np.zeros(1, np.int32)
        names, count = self._names()
        if count == n:
            order, common = self.space.array(n, np.int32), None
            for a in range(0, n, STRIDE):
                order[names[a : a + STRIDE]] = np.arange(a, min(a + STRIDE, n))
        elif 4 * n <= self.space.memory:
            order, common = doubled(np.asarray(names))
        else:
            order, common = Text(names, count, self.space).sorted()
        out, shared = self.space.array(n, np.int32), self.space.array(n, np.int32)
        for a in range(0, n, STRIDE):
            now = np.asarray(order[a : a + STRIDE])
            out[a : a + STRIDE] = self.seeds[now]
            last = np.concatenate((order[max(a - 1, 0) : a] if a else now[:1], now[:-1]))
            skip = np.zeros(len(now), np.int32) if common is None else np.asarray(common[a : a + STRIDE])
            x, y = np.asarray(self.seeds[last + skip]).copy(), np.asarray(self.seeds[now + skip]).copy()
            base = np.asarray(self.seeds[last])
            live = np.flatnonzero(x != y)
            while len(live):
                live = live[self.symbols[x[live]] == self.symbols[y[live]]]
                step = np.minimum(self.run[x[live]], self.run[y[live]])
                x[live] += step
                y[live] += step
            shared[a : a + STRIDE] = np.where(last == now, 0, x - base)
        return out, shared

    def descending(self):
        """Batches (positions, prefix shared with the suffix before) of all suffixes but the last symbol's."""
        seeds, shared = self.ordered_seeds()
        yield from self.induced(_Listed(self.symbols, seeds, shared, lambda s: s))

    def sorted(self) -> tuple[np.ndarray, np.ndarray]:
        """All suffixes in ascending order, and the prefix that each shares with the one before."""
        n = len(self.symbols)
        order, shared = self.space.array(n, np.int32), self.space.array(n + 1, np.int32)
        order[0], end = n - 1, n
        for at, l in self.descending():
            order[end - len(at) : end] = at[::-1]
            shared[end - len(at) + 1 : end + 1] = l[::-1]
            end -= len(at)
        shared[1] = 0  # with the last symbol's
        return order, shared[:n]


def doubled(names: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Suffixes of a string that fits in memory in ascending order, with the prefixes that they share, by doubling."""
    n = len(names)
    levels, step = [names], 1
    while True:
        after = np.zeros(n, np.int64)
        after[: max(n - step, 0)] = levels[-1][step:].astype(np.int64) + 1
        key = levels[-1].astype(np.int64) * (n + 2) + after
        order = np.argsort(key, kind="stable")
        new = np.concatenate(([True], key[order[1:]] != key[order[:-1]]))
        rank = np.empty(n, np.int32)
        rank[order] = np.cumsum(new) - 1
        if new.all():
            break
        levels.append(rank)
        step *= 2
    a, b = order[:-1].copy(), order[1:].copy()
    for k in reversed(range(len(levels))):
        inside = (a < n) & (b < n)
        same = inside & (levels[k][np.where(inside, a, 0)] == levels[k][np.where(inside, b, 0)])
        a[same] += 1 << k
        b[same] += 1 << k
    return order.astype(np.int32), np.concatenate(([0], a - order[:-1])).astype(np.int32)


class _Shifted:
    """The shares of the falling suffixes as they are met backwards."""

    def __init__(self, shares: np.ndarray, n: int):
        self.shares, self.n = shares, n

    def __getitem__(self, part: slice) -> np.ndarray:
        at = self.n - np.arange(part.start, min(part.stop, self.n))
        return np.where(at < self.n, self.shares[np.minimum(at, self.n - 1)], 0).astype(np.int32)


class Shard:
    """Pieces of text that are sorted together; they go to a file as they come, and only their lengths stay in memory."""

    def __init__(self, memory: int = MEMORY):
        self.space, self.file, self.ends = Workspace(memory), tempfile.TemporaryFile(), []
        self.symbols = 0

    def add(self, piece: bytes) -> None:
        self.file.write((np.frombuffer(piece, np.uint8).astype(np.uint16) + np.uint16(2)).tobytes() + b"\1\0")
        self.symbols += len(piece) + 1
        self.ends.append(self.symbols)

    def text(self) -> Text:
        self.file.write(b"\0\0")
        self.file.flush()
        return Text(np.memmap(self.file, np.uint16, "r", shape=(self.symbols + 1,)), 258, self.space)

    def descending(self):
        """Batches (positions, prefix shared with the suffix before) of all suffixes, in descending order."""
        return self.text().descending()

    def repeated_starts(self, size: int):
        """Yields per piece which of its substrings of ``size`` bytes start elsewhere in the shard too (by start)."""
        flag = self.space.array(self.symbols + 1, bool)
        last = 0
        for p, l in self.descending():
            hit = np.flatnonzero(l >= size)
            flag[p[hit]] = True
            flag[np.where(hit > 0, p[np.maximum(hit - 1, 0)], last)] = True
            last = p[-1]
        for a, b in zip([0, *self.ends], self.ends):
            yield np.asarray(flag[a : max(a, b - size)])


def shard_of(pieces, memory: int = MEMORY) -> Shard:
    shard = Shard(memory)
    for piece in pieces:
        shard.add(piece)
    return shard


def sorted_suffixes(pieces: list[bytes], memory: int = MEMORY):
    """Batches of the suffixes of a shard of these pieces."""
    return shard_of(pieces, memory).descending()


def repeated_starts(pieces: list[bytes], size: int, memory: int = MEMORY) -> list[np.ndarray]:
    """Per piece, which of its substrings of ``size`` bytes start elsewhere in the shard too (by start)."""
    return list(shard_of(pieces, memory).repeated_starts(size))
