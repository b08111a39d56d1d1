"""Masked pseudo-likelihood by a bidirectional window network with a memory of the whole corpus.

Words are split at ASCII white space in lower case. Every word of the corpus is counted; words that make up at least
``SHARE`` of all tokens have a code of their own, all others a class by their ending and a spelling: a chain of byte
pairs, counted over all rarer words, which gives every possible word a probability.

Network: embeddings of the two words on either side feed a hidden layer; a softmax over groups of codes and one over the
codes of a group give the masked word's probability, so the probabilities over all codes add up to one. Codes of like
frequency make up a group, of fewer codes the more frequent they are. Every task trains on every token of its documents from
common initial values, the networks' rows are averaged with the number of times that each was trained.

Memory: all windows of the corpus are counted, by the four words around (64 bits) and the word between (24 bits). With C
further occurrences of the surroundings, c of them around the same word, a token's probability is (c + K p) / (C + K), p
being the network's: exact counts smoothed by the network. So what is gathered grows with the corpus, and a text that
occurs elsewhere is told apart. Windows are dealt to buckets by their surroundings, packed and folded by task; windows
that a task meets very often are sent as a count, and their documents are joined with the result.

A document's score is the sum of the logarithms over all its tokens, each masked in turn, with boundaries at both ends.
Null and empty texts have no tokens, sum 0 and mean 0. Repeated rows are counted as often as they occur and are
scored alike. An empty table gives an empty table.
"""

from __future__ import annotations

import zlib
from functools import cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, arrow_map, give_back, load, utf8_rows

#: Least share of all tokens for a code of one's own (so there are at most 1 / SHARE such words); classes of other words.
SHARE, RARE = 1 / 50_000, 256
#: Width of embeddings and hidden layer; words on either side; tokens a step (one step follows another through all the text), rate.
WIDTH, SIDE, STEP, RATE, SEED = 16, 2, 1 << 14, 0.1, 11
#: Weight of the network against counts; tokens packed together, tokens in a bucket, and occurrences in a pack that count as very often.
K, PACK, BUCKET, OFTEN = 2.0, 1 << 20, 3 << 19, 1000
#: Steps that a task makes at least: with little text, it goes over its first texts again.
LEAST_STEPS = 120
#: Parts of one that log-probabilities are rounded to, and the largest number of them that is packed in two bytes.
FINE, FINEST = 256, 65_535
#: Bytes of text looked at together, tokens scored side by side, and those of them that go through a softmax at once.
GROUP, SIDE_BY_SIDE, ABREAST = 2 << 20, 1 << 15, 1 << 11
#: Logits between this and its negative need no shift before they are raised: hundreds of thousands of them add up in 32 bits.
CALM = 60.0
#: Which bytes part words.
BLANK = np.isin(np.arange(256), list(b" \t\n\r\v\f"))


def word_counts(documents: DataFrame, text: str = "text") -> DataFrame:
    """Every word of the corpus with its number of occurrences."""

    def run(batch):
        found = [Split(texts).words.value_counts().flatten() for texts in _groups([batch], text)]
        words, n = map(pa.concat_arrays, zip(*found, strict=True))
        words = words.dictionary_encode()
        n = np.bincount(words.indices.to_numpy(), weights=n.to_numpy()).astype(np.int64)
        return pa.RecordBatch.from_arrays([words.dictionary.cast(pa.binary()), pa.array(n)], names=["w", "n"])

    return arrow_map(documents.select(text), run, "w binary, n bigint").groupBy("w").agg(F.sum("n").alias("n"))


def ending(word: bytes) -> int:
    """Class of a word without a code of its own."""
    return zlib.crc32(word[-2:]) % RARE


def bordered(words: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Bytes of words with a border (256) before, between and after them; and where the border before each stands."""
    sizes = np.fromiter(map(len, words), np.int64, len(words))
    flat = np.full(int(sizes.sum()) + len(words) + 1, 256, np.int64)
    after = np.cumsum(sizes + 1)
    inner = np.ones(len(flat), bool)
    inner[0] = False
    inner[after] = False
    flat[inner] = np.frombuffer(b"".join(words), np.uint8)
    return flat, after - sizes - 1


def spelling_counts(rare: DataFrame) -> DataFrame:
    """Byte pairs of the rarer words (256: the border) and, above 257 * 257, their classes, weighted by occurrences: (k, n)."""

    def run(batch):
        words, n = batch.column("w").to_pylist(), batch.column("n").to_numpy()
        flat, at = bordered(words)
        key = np.concatenate((flat[:-1] * 257 + flat[1:], 257 * 257 + np.array([ending(w) for w in words], np.int64)))
        weight = np.concatenate((np.repeat(n, np.diff(np.append(at, len(flat) - 1))), n))
        total = np.bincount(key, weights=weight)
        found = np.flatnonzero(total)
        return pa.RecordBatch.from_arrays([pa.array(found), pa.array(total[found].astype(np.int64))], names=["k", "n"])

    return arrow_map(rare, run, "k bigint, n bigint").groupBy("k").agg(F.sum("n").alias("n"))


@cache
def endings() -> np.ndarray:
    """Classes of words by their last two bytes; a blank before the last: words of one byte."""
    return np.array([[ending(bytes([q]) if BLANK[p] else bytes([p, q])) for q in range(256)] for p in range(256)], np.int64)


#: Bytes from which on a word is very long, which bytes of eight belong to a word that ends after so many of them, and by what a
#: word's length and bytes are mixed.
LONG = 64
WITHIN = np.array([(1 << 8 * k) - 1 for k in range(9)], np.uint64)
MIXERS = [np.uint64(x) for x in (0x9E3779B97F4A7C15, 0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53)]


class Split:
    """Words of texts in lower case, the bytes that they stand in, where the blank before and the last byte of each is, and
    how many words each text has."""

    def __init__(self, texts: list[bytes]):
        self.flat = np.frombuffer(b" " + b" ".join(texts).lower() + b" " * 9, np.uint8)
        self.blank = BLANK[self.flat]
        edges = np.flatnonzero(self.blank[1:] != self.blank[:-1])
        self.start, self.end = edges[::2], edges[1::2]
        ends = np.concatenate(([0], np.cumsum(self.end - self.start)))
        self.words = pa.LargeBinaryArray.from_buffers(pa.large_binary(), len(self.end), [None, pa.py_buffer(ends), pa.py_buffer(self.flat[~self.blank])])
        stops = np.cumsum(np.fromiter(map(len, texts), np.int64, len(texts)) + 1)
        self.sizes = np.diff(np.searchsorted(self.end, stops), prepend=0)

    def hashes(self, some: np.ndarray) -> np.ndarray:
        """64 bits for each of some words: the length and eight bytes after eight, mixed one to one at each step (very long words
        one by one)."""
        at, left = self.start[some] + 1, self.end[some] - self.start[some]
        eight = np.ndarray(len(self.flat) - 7, "<u8", self.flat, strides=(1,))
        h = left.astype(np.uint64) * MIXERS[0]
        for i in np.flatnonzero(left > LONG).tolist():
            h[i] = xxhash.xxh3_64_intdigest(self.flat[at[i] : at[i] + left[i]])
        on = np.flatnonzero(left <= LONG)
        at, left = at[on], left[on]
        while len(on):
            x = h[on] + (eight[at] & WITHIN[np.minimum(left, 8)])
            for by in MIXERS[1:]:
                x = (x ^ x >> np.uint64(33)) * by
            h[on] = x ^ x >> np.uint64(33)
            longer = left > 8
            on, at, left = on[longer], at[longer] + 8, left[longer] - 8
        return h

    def framed(self) -> tuple[np.ndarray, np.ndarray]:
        """Text numbers of all words, and their places when boundaries stand around every text."""
        doc = np.repeat(np.arange(len(self.sizes)), self.sizes)
        return doc, np.arange(len(doc)) + SIDE * (1 + doc)


class Words:
    """Codes, spelling and hashes of words. Codes: 0 the boundary, then words of their own, then classes."""

    def __init__(self, own: list[tuple[bytes, int]], spelling: dict[int, int]):
        self.own = pa.array([w for w, _ in own], pa.large_binary())
        classes = np.array([spelling.get(257 * 257 + c, 0) for c in range(RARE)], float)
        #: Occurrences of every code but the boundary.
        self.counts = np.concatenate(([n for _, n in own], classes)) + 1.0
        pairs = np.zeros((257, 257)) + 0.01
        for k, n in spelling.items():
            if k < 257 * 257:
                pairs[k // 257, k % 257] += n
        self.pairs = np.log(pairs / pairs.sum(1, keepdims=True))
        self.share = np.log((classes + 1) / (classes.sum() + RARE))
        #: Of the boundary (none) and the words with codes of their own.
        split = Split([w for w, _ in own])
        self.hashes = np.concatenate((np.zeros(1, np.uint64), split.hashes(np.arange(len(own)))))

    def codes(self, split: Split) -> np.ndarray:
        """Codes of words alone."""
        code = pc.index_in(split.words, self.own).fill_null(-1).to_numpy().astype(np.int64) + 1
        rare = np.flatnonzero(code == 0)
        last = split.end[rare]
        code[rare] = 1 + len(self.own) + endings()[split.flat[last - 1], split.flat[last]]
        return code

    def read(self, split: Split) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Codes of words, the logarithms of their shares of the codes, and their hashes."""
        code = self.codes(split)
        spell, hashed, of_a_class = np.zeros(len(code)), self.hashes.take(code, mode="clip"), code > len(self.own)
        rare = np.flatnonzero(of_a_class)
        if len(rare):
            hashed[rare] = split.hashes(rare)
            symbol = np.where(split.blank, np.int32(256), split.flat)
            pairs = self.pairs.ravel().take(symbol[:-1] * 257 + symbol[1:])
            spell[rare] = np.add.reduceat(pairs, np.stack((split.start[rare], split.end[rare] + 1), axis=1).ravel())[::2]
            spell[rare] -= self.share[code[rare] - 1 - len(self.own)]
        return code, spell, hashed

    def of(self, words: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The same of words given one by one."""
        return self.read(Split([b" ".join(words)]))

    look = of


def grouped(counts: np.ndarray) -> np.ndarray:
    """Where groups of codes begin, and the number of codes: a group ends as soon as its share of all tokens times its size is one
    (so there are at most one more than the root of the number of codes). A token meets a row for every group and one for every
    code of its own group, and this makes about as many of the former as, on average, of the latter: the least together."""
    total, cuts, held = counts.sum(), [0], 0.0
    for i, n in enumerate(counts.tolist(), 1):
        held += n
        if held * (i - cuts[-1]) >= total:
            cuts.append(i)
            held = 0.0
    return np.array(cuts if cuts[-1] == len(counts) else [*cuts, len(counts)])


class Network:
    """Weights, all as rows of WIDTH: embeddings, mixing matrix and bias, groups and their biases, codes and their biases."""

    def __init__(self, words: Words):
        rng = np.random.default_rng(SEED)
        n = len(words.counts)
        #: First code (less one) of every group, and their number at the end; sizes of groups; the group of every code.
        self.cuts = grouped(words.counts)
        self.sizes = np.diff(self.cuts)
        groups, self.each = len(self.sizes), int(self.sizes[0])  # of the most frequent codes
        self.group = np.repeat(np.arange(groups, dtype=np.uint16), self.sizes)
        draw = lambda *shape: rng.normal(0, 0.3, shape).astype(np.float32)
        empty = lambda k: np.zeros((k, WIDTH), np.float32)
        self.parts = [draw(n + 1, WIDTH), draw(2 * SIDE * WIDTH, WIDTH), empty(1), empty(groups), empty(groups), empty(n), empty(n)]
        total = np.add.reduceat(words.counts, self.cuts[:-1])
        self.parts[4][:, 0] = np.log(total / total.sum())
        self.parts[6][:, 0] = np.log(words.counts / np.repeat(total, self.sizes))

    @staticmethod
    def around(framed: np.ndarray, at: np.ndarray) -> np.ndarray:
        """What stands around the positions, column by column."""
        return np.stack([framed[at + d] for d in range(-SIDE, SIDE + 1) if d], axis=1)

    @staticmethod
    def laid_out(near: np.ndarray, code: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Single windows as a framed text: codes, and the places of the tokens in it."""
        return np.insert(near, SIDE, code, axis=1).ravel(), SIDE + (2 * SIDE + 1) * np.arange(len(code))

    def _mixed(self, framed: np.ndarray, where: np.ndarray):
        """Embeddings of what stands around some places of a framed text, side by side, and their mixture."""
        x = self.parts[0].take(self.around(framed, where), axis=0).reshape(len(where), -1)
        return x, x @ self.parts[1] + self.parts[2]

    def _sorted(self, code: np.ndarray):
        """An order by groups, each token's group and place in it in that order, and the groups that occur: (group, tokens)."""
        group = self.group.take(code - 1)
        order = np.argsort(group, kind="stable")
        group = group[order].astype(np.int64)
        place = code[order] - 1 - self.cuts[group]
        cuts = np.searchsorted(group, np.arange(len(self.parts[3]) + 1)).tolist()
        return order, group, place, [(g, a, b) for g, (a, b) in enumerate(zip(cuts, cuts[1:])) if a < b]

    def _of(self, g: int) -> slice:
        """The codes of a group."""
        return slice(self.cuts[g], self.cuts[g + 1])

    def _softmaxes(self):
        """Rows and biases of the softmax over groups, those over the codes of each group, and which of them are calm: whether
        no row can leave that range, and one reaches it, whatever the hidden layer (-1 to 1)."""
        top, inner = (np.concatenate((self.parts[k], self.parts[k + 1][:, :1]), axis=1) for k in (3, 5))
        calm = []
        for rows, cuts in ((top, [0]), (inner, self.cuts[:-1])):
            reach = np.abs(rows[:, :WIDTH]).sum(1)
            calm.append((np.maximum.reduceat(rows[:, WIDTH] + reach, cuts) < CALM) & (np.maximum.reduceat(rows[:, WIDTH] - reach, cuts) > -CALM))
        return top, inner, calm[0][0], calm[1]

    @staticmethod
    def _hidden(z: np.ndarray) -> np.ndarray:
        """The hidden layer, a column for each token (its numbers side by side in memory), and a row of ones for the biases."""
        h = np.ones((z.shape[1], WIDTH + 1), np.float32)
        h[:, :WIDTH] = np.tanh(z.T)
        return h.T

    def log_probability(self, near: np.ndarray, code: np.ndarray) -> np.ndarray:
        """Of every code, given what stands around."""
        return self.log_probability_in(*self.laid_out(near, code))

    def log_probability_in(self, framed: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Of the codes at some places of a framed text."""
        order, group, place, found = self._sorted(framed[at])
        top, inner, calm_top, calm = self._softmaxes()
        h = self._hidden(self._mixed(framed, at[order])[1].T)
        got, out = np.empty(len(at)), np.empty(len(at))
        for s in _abreast(0, len(at)):
            got[s] = _chosen(top, h[:, s], group[s], calm_top)
        for g, a, b in found:
            for s in _abreast(a, b):
                got[s] += _chosen(inner[self._of(g)], h[:, s], place[s], calm[g])
        out[order] = got
        return out

    def step(self, near: np.ndarray, code: np.ndarray, square: list[np.ndarray], met: list[np.ndarray]) -> None:
        """One step on single windows."""
        self.step_in(*self.laid_out(near, code), square, met)

    def step_in(self, framed: np.ndarray, at: np.ndarray, square: list[np.ndarray], met: list[np.ndarray]) -> None:
        """One step of gradient descent on some places of a framed text, with rates by row, counted in met."""
        order, group, place, found = self._sorted(framed[at])
        top, inner, calm_top, calm = self._softmaxes()
        where = at[order]
        x, z = self._mixed(framed, where)
        h = self._hidden(z.T)
        dh, outer, each = np.zeros_like(h[:WIDTH]), np.zeros_like(top), np.zeros_like(inner)
        for s in _abreast(0, len(at)):
            _descend(top, h[:, s], group[s], calm_top, dh[:, s], outer)
        for g, a, b in found:
            for s in _abreast(a, b):
                _descend(inner[self._of(g)], h[:, s], place[s], calm[g], dh[:, s], each[self._of(g)])
        n = np.zeros(len(top))
        n[[g for g, _, _ in found]] = [b - a for _, a, b in found]
        n = np.repeat(n, self.sizes)
        every, bias = np.s_[:, :], np.s_[:, :1]
        moves = [(3, every, outer[:, :WIDTH], len(at)), (4, bias, outer[:, WIDTH:], len(at)), (5, every, each[:, :WIDTH], n), (6, bias, each[:, WIDTH:], n)]
        dz = dh.T * (1 - np.square(h[:WIDTH].T))
        moves += [(1, every, x.T @ dz, len(at)), (2, every, np.ones((1, len(at)), np.float32) @ dz, len(at))]
        placed, dx = np.zeros((len(framed), WIDTH), np.float32), np.zeros((len(framed), WIDTH), np.float32)
        placed[where] = dz
        placed = placed[SIDE : len(framed) - SIDE]
        for k, d in enumerate(d for d in range(-SIDE, SIDE + 1) if d):
            dx[SIDE + d : SIDE + d + len(placed)] += placed @ self.parts[1][k * WIDTH : (k + 1) * WIDTH].T
        order = np.argsort(framed.astype(np.uint16), kind="stable")
        code = framed[order]
        first = np.flatnonzero(np.concatenate(([True], code[1:] != code[:-1])))
        moves.append((0, (code[first], slice(None)), np.add.reduceat(dx.take(order, axis=0), first, axis=0), np.diff(np.append(first, len(code)))))
        for part, where, gradient, n in moves:
            met[part][where[0]] += n
            square[part][where] += gradient * gradient
            self.parts[part][where] -= RATE * gradient / (np.sqrt(square[part][where]) + 1e-6)


def _abreast(start: int, stop: int):
    return (slice(a, min(stop, a + ABREAST)) for a in range(start, stop, ABREAST))


def _chosen(rows: np.ndarray, h: np.ndarray, place: np.ndarray, calm: bool) -> np.ndarray:
    """Log-probabilities of the chosen rows under a softmax, column by column."""
    z = rows @ h
    if not calm:
        z -= z.max(0)
    chosen = z.ravel().take(place * z.shape[1] + np.arange(z.shape[1]))
    np.exp(z, out=z)
    return (chosen - np.log(z.sum(0))).astype(np.float64)


def _descend(rows: np.ndarray, h: np.ndarray, place: np.ndarray, calm: bool, dh: np.ndarray, outer: np.ndarray) -> None:
    """Adds to the gradients of the hidden layer and of the rows of a softmax: probabilities less what was the case."""
    z = rows @ h
    if not calm:
        z -= z.max(0)
    np.exp(z, out=z)
    z *= 1 / z.sum(0)
    z.reshape(-1)[place * z.shape[1] + np.arange(z.shape[1])] -= 1
    dh.T[...] += z.T @ rows[:, :WIDTH]
    outer += z @ h.T


def _framed(words: Words, texts: list[bytes]):
    """Codes and hashes of all tokens, framed by boundaries; spelling and document numbers of tokens, and their places."""
    split = Split(texts)
    code, spell, hashed = words.read(split)
    doc, at = split.framed()
    codes, hashes = (np.zeros(len(doc) + SIDE * (len(texts) + 1), x.dtype) for x in (code, hashed))
    codes[at], hashes[at] = code, hashed
    return codes, spell, hashes, doc, at


def _framed_codes(words: Words, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Codes of all tokens of the texts, framed by boundaries, and the places of all tokens."""
    split = Split(texts)
    _, at = split.framed()
    codes = np.zeros(len(at) + SIDE * (len(texts) + 1), np.int64)
    codes[at] = words.codes(split)
    return codes, at


def _groups(batches, text: str):
    """The texts in groups of a bounded size (a long text is one alone)."""
    held, size = [], 0
    for batch in batches:
        for t in utf8_rows(batch.column(text)):
            held.append(t)
            size += len(t)
            if size >= GROUP:
                yield held
                held, size = [], 0
    if held:
        yield held


def trained(documents: DataFrame, words, network, text: str = "text") -> Network:
    """The average of networks that every task trains on all tokens of its documents."""

    def run(batches):
        net, seen = Network.__new__(Network), words.value
        net.__dict__ |= network.value.__dict__ | {"parts": [p.copy() for p in network.value.parts]}
        square, met = [np.zeros_like(p) for p in net.parts], [np.zeros(len(p)) for p in net.parts]
        steps, first = 0, None

        def go(codes, at):
            nonlocal steps
            for a in range(0, len(at), STEP):
                some = at[a : a + STEP]
                start = some[0] - SIDE
                net.step_in(codes[start : some[-1] + SIDE + 1], some - start, square, met)
                steps += 1

        for texts in _groups(batches, text):
            found = _framed_codes(seen, texts)
            go(*found)
            if first is None and len(found[1]):
                first = found
        while first and steps < LEAST_STEPS:
            go(*first)
        for part, (rows, n) in enumerate(zip(net.parts, met, strict=True)):
            some = np.flatnonzero(n)
            if len(some):
                weighted = rows[some].astype(np.float64) * n[some, None]
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(some), part, np.int32)), pa.array(some.astype(np.int32)), pa.array(n[some]), *(pa.array(np.ascontiguousarray(weighted[:, i])) for i in range(WIDTH))], names=["part", "row", "n", *values])

    values = [f"x{i}" for i in range(WIDTH)]
    rows = documents.select(text).mapInArrow(run, "part int, row int, n double, " + ", ".join(f"{v} double" for v in values))
    mean = rows.groupBy("part", "row").agg(F.sum("n").alias("n"), *[F.sum(v).alias(v) for v in values]).toArrow()
    out = Network.__new__(Network)
    out.__dict__ |= network.value.__dict__ | {"parts": [p.copy() for p in network.value.parts]}
    part, row, n = (mean[c].to_numpy() for c in ("part", "row", "n"))
    new = np.stack([mean[v].to_numpy() for v in values], axis=1) / np.maximum(n, 1)[:, None] if len(n) else np.zeros((0, WIDTH))
    for k, rows_ in enumerate(out.parts):
        rows_[row[part == k]] = new[part == k]
    return out


class Model:
    """What is known of the corpus but for its windows."""

    def __init__(self, words: Words, network: Network, tokens: int):
        self.words, self.network, self.tokens = words, network, tokens

    def score(self, texts: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Of all tokens: document number, the network's log-probability, hash of the surroundings, hash of the word."""
        code, spell, hashed, doc, at = _framed(self.words, texts)
        sides = (at[a : a + SIDE_BY_SIDE] for a in range(0, len(at), SIDE_BY_SIDE))
        logp = np.concatenate([np.zeros(0), *(self.network.log_probability_in(code[p[0] - SIDE : p[-1] + SIDE + 1], p - p[0] + SIDE) for p in sides)]) + spell
        logp = -np.rint(-logp * FINE) / FINE
        around = np.full(len(at), 0x9E3779B97F4A7C15, np.uint64)
        for d in range(-SIDE, SIDE + 1):
            if d:
                around = (around ^ hashed[at + d]) * np.uint64(0xD6E8FEB86659FD93)
                around ^= around >> np.uint64(32)
        return doc, logp, around, (hashed[at] >> np.uint64(40)).astype(np.uint32)


def fit(documents: DataFrame, text: str = "text") -> Model:
    """Counts the corpus's words and trains the network on its documents."""
    spark = documents.sparkSession
    scratch = Scratch(spark, "lm")
    counts = scratch.save(word_counts(documents, text), "words")
    tokens = counts.agg(F.sum("n")).first()[0] or 0
    least = max(2, tokens * SHARE)
    own = [(bytes(r.w), r.n) for r in counts.filter(F.col("n") >= least).orderBy(F.desc("n"), "w").collect()]
    spelling = {r.k: r.n for r in spelling_counts(counts.filter(F.col("n") < least)).collect()}
    scratch.drop(counts)
    words = Words(own, spelling)
    network = Network(words)
    network = trained(documents, spark.sparkContext.broadcast(words), spark.sparkContext.broadcast(network), text)
    return Model(words, network, tokens)


#: What the tasks hand to each other; a document is named by the hash of its pack's documents and its number there. kind 0: the
#: documents of a pack (keys, tokens, totals). 1: windows of a pack. 2: documents of a window met very often (ctx, word). 3: what
#: documents of a pack gain. 4: what such a window gains (ctx, word, total).
_ROWS = "kind int, bucket bigint, pack bigint, total double, ctx bigint, word bigint, data binary"
_TYPES = {"kind": pa.int32(), "bucket": pa.int64(), "pack": pa.int64(), "total": pa.float64(), "ctx": pa.int64(), "word": pa.int64(), "data": pa.binary()}


def _rows(kind: int, size: int, **columns) -> pa.RecordBatch:
    made = [pa.array(np.full(size, kind, np.int32)) if c == "kind" else pa.array(columns[c], t) if c in columns else pa.nulls(size, t) for c, t in _TYPES.items()]
    return pa.RecordBatch.from_arrays(made, names=list(_TYPES))


def _packed(*arrays: np.ndarray) -> bytes:
    raw = b"".join(np.ascontiguousarray(a).tobytes() for a in arrays)
    head = np.array([len(raw), *(x for a in arrays for x in (len(a), np.dtype(a.dtype).num))], np.int64)
    return np.int64(len(head)).tobytes() + head.tobytes() + pa.compress(raw, "zstd", asbytes=True)


_BY_NUMBER = {np.dtype(t).num: np.dtype(t) for t in (np.uint64, np.uint32, np.uint16, np.uint8, np.int64, np.float64)}


def _unpacked(data: bytes) -> list[np.ndarray]:
    k = int(np.frombuffer(data, np.int64, 1)[0])
    head = np.frombuffer(data, np.int64, k, 8)
    raw = pa.decompress(data[8 + 8 * k :], int(head[0]), "zstd", asbytes=True)
    out, at = [], 0
    for n, number in head[1:].reshape(-1, 2).tolist():
        kind = _BY_NUMBER[number]
        out.append(np.frombuffer(raw, kind, n, at))
        at += n * kind.itemsize
    return out


def _order(around: np.ndarray, word: np.ndarray) -> np.ndarray:
    """Windows by surroundings, then by word; only those that share their surroundings are looked at twice."""
    order = np.argsort(around)
    a = around[order]
    tied = np.concatenate(([False], a[1:] == a[:-1]))
    tied[:-1] |= tied[1:]
    some = np.flatnonzero(tied)
    order[some] = order[some][np.lexsort((word[order[some]], a[some]))]
    return order


def _pack(pack: int, doc: np.ndarray, logp: np.ndarray, around: np.ndarray, word: np.ndarray, buckets: int):
    """Rows of kinds 1 and 2 for the windows of some documents: equal windows are one entry with its documents."""
    order = _order(around, word)
    around, word, doc, logp = around[order], word[order], doc[order], logp[order]
    place = (around >> np.uint64(32)) * np.uint64(buckets) >> np.uint64(32)  # buckets are ranges
    new = np.concatenate(([True], (around[1:] != around[:-1]) | (word[1:] != word[:-1])))
    first = np.flatnonzero(new)
    count = np.diff(np.append(first, len(around))).astype(np.uint32)
    often = count > OFTEN
    cuts = np.searchsorted(place[first], np.arange(buckets + 1).astype(np.uint64))
    data, at = [], []
    for b in np.flatnonzero(np.diff(cuts)).tolist():
        a, z = cuts[b], cuts[b + 1]
        refs = doc[first[a] : first[z] if z < len(first) else len(doc)]
        kept = refs[np.repeat(~often[a:z], count[a:z])]
        ctx = around[first[a:z]]
        w, p = word[first[a:z]], logp[first[a:z]]
        fine = np.minimum(np.rint(-p * FINE), FINEST).astype(np.uint16)
        data.append(_packed(np.diff(ctx, prepend=np.uint64(0)), w.astype(np.uint16), (w >> np.uint32(16)).astype(np.uint8), fine, p[fine == FINEST], count[a:z], often[a:z].astype(np.uint8), kept.astype(np.uint32)))
        at.append(b)
    if data:
        yield _rows(1, len(data), bucket=at, pack=np.full(len(data), pack), data=data)
    hot = np.flatnonzero(often)
    if len(hot):
        refs = [doc[first[i] : first[i] + count[i]] for i in hot.tolist()]
        yield _rows(2, len(hot), bucket=np.arange(len(hot)) % buckets, pack=np.full(len(hot), pack), ctx=around[first[hot]].view(np.int64), word=word[first[hot]].astype(np.int64), data=[_packed(x.astype(np.uint32)) for x in refs])


def _gains(packs: list[tuple[int, bytes]]):
    """Rows of kinds 3 and 4 for the windows of one bucket: what counts add to the network's log-probabilities."""
    found = [_unpacked(data) for _, data in packs]
    ctx = np.concatenate([np.cumsum(x[0], dtype=np.uint64) for x in found])
    word = np.concatenate([x[1].astype(np.uint32) | x[2].astype(np.uint32) << np.uint32(16) for x in found])
    fine, count, often = (np.concatenate([x[i] for x in found]) for i in (3, 5, 6))
    logp = fine / -float(FINE)
    logp[fine == FINEST] = np.concatenate([x[4] for x in found])
    order = _order(ctx, word)
    c, w, n = ctx[order], word[order], count[order].astype(np.float64)
    new_ctx = np.concatenate(([True], c[1:] != c[:-1]))
    new = new_ctx | np.concatenate(([True], w[1:] != w[:-1]))
    same = np.add.reduceat(n, np.flatnonzero(new))[np.cumsum(new) - 1] - 1
    every = np.add.reduceat(n, np.flatnonzero(new_ctx))[np.cumsum(new_ctx) - 1] - 1
    gain = np.empty(len(ctx))
    p = logp[order]
    gain[order] = np.where(every > 0, np.log((same + K * np.exp(p)) / (every + K)) - p, 0.0)
    flagged = np.flatnonzero(often)
    if len(flagged):
        yield _rows(4, len(flagged), ctx=ctx[flagged].view(np.int64), word=word[flagged].astype(np.int64), total=gain[flagged])
    at = 0
    for (pack, _), (_, _, _, own, _, count, often, doc) in zip(packs, found, strict=True):
        value = np.repeat(gain[at : at + len(own)], np.where(often > 0, 0, count))
        at += len(own)
        total = np.bincount(doc, weights=value)
        some = np.flatnonzero(total)
        if len(some):
            yield _rows(3, 1, pack=[pack], data=[_packed(some, total[some])])


def score(documents: DataFrame, model: Model, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document its tokens, summed and mean conditional log-probability, and pseudo-perplexity, the corpus being these documents."""
    spark = documents.sparkSession
    scratch, shared = Scratch(spark, "windows"), spark.sparkContext.broadcast(model)
    buckets = max(1, -(-model.tokens // BUCKET))
    own = documents.select(F.col(key).cast("bigint").alias("key"), F.col(text).alias("text"))

    def windows(batches):
        def out():
            names = b"".join(held_names)
            pack = xxhash.xxh3_64_intdigest(names) - (1 << 63)
            doc, logp, around, word = (np.concatenate(x) for x in zip(*held, strict=True))
            key = pa.concat_arrays(keys)
            n = np.bincount(doc, minlength=docs)
            base = _packed(key.fill_null(0).to_numpy(), key.is_null().to_numpy(zero_copy_only=False).astype(np.uint8), n, np.bincount(doc, weights=logp, minlength=docs))
            yield _rows(0, 1, bucket=[pack % buckets], pack=[pack], data=[base])
            if len(doc):
                yield from _pack(pack, doc, logp, around, word, buckets)

        keys, held_names, held, docs, tokens = [], [], [], 0, 0
        for batch in batches:
            at = 0
            for texts in _groups([batch], "text"):
                own_keys = batch.column("key").slice(at, len(texts))
                at += len(texts)
                doc, *found = shared.value.score(texts)
                keys.append(own_keys)
                held_names += [xxhash.xxh3_128_digest(t) + str(k).encode() for t, k in zip(texts, own_keys.to_pylist(), strict=True)]
                held.append((doc + docs, *found))
                docs, tokens = docs + len(texts), tokens + len(doc)
                if tokens >= PACK:
                    yield from out()
                    keys, held_names, held, docs, tokens = [], [], [], 0, 0
        if docs:
            yield from out()
        keys = held_names = held = None
        give_back()

    def counted(batches):
        now, packs = None, []
        for batch in batches:
            kinds = batch.column("kind").to_numpy()
            if (kinds != 1).any():
                yield batch.filter(pa.array(kinds != 1))
            rest = batch.filter(pa.array(kinds == 1))
            for b, pack, data in zip(rest.column("bucket").to_pylist(), rest.column("pack").to_pylist(), rest.column("data").to_pylist(), strict=True):
                if b != now and packs:
                    yield from _gains(packs)
                    packs = []
                now = b
                packs.append((pack, data))
        if packs:
            yield from _gains(packs)
        packs = None
        give_back()

    dealt = own.mapInArrow(windows, _ROWS).repartition(min(buckets, 100_000), "bucket").sortWithinPartitions("bucket", "kind")
    rows = scratch.save(dealt.mapInArrow(counted, _ROWS), "scored")
    scratch.release()

    def summed(batches):
        """All that a pack's documents gain, added to what the network gave them. Packs of equal documents share a name: their
        gains came together, and each gets its part."""

        def out():
            key, null, n, total = bases[0]
            m = len(bases)
            total = total + gain[: len(n)] / m
            mean = total / np.maximum(n, 1)
            one = pa.RecordBatch.from_arrays([pa.array(key, mask=null > 0), pa.array(n), pa.array(total), pa.array(mean), pa.array(np.exp(-mean))], names=names)
            for _ in range(m):
                yield one

        now, bases, gain = None, [], None
        for batch in batches:
            for kind, pack, data, each in zip(*(batch.column(c).to_pylist() for c in ("kind", "pack", "data", "gain")), strict=True):
                if pack != now:
                    if bases:
                        yield from out()
                    now, bases, gain = pack, [], None
                found = _unpacked(data)
                if kind == 0:
                    bases.append(found)
                    gain = np.zeros(len(found[0])) if gain is None else gain
                elif kind == 3:
                    gain[found[0]] += found[1]
                else:
                    gain += np.bincount(found[0], minlength=len(gain)) * each
        if bases:
            yield from out()

    names = [key, "n_tokens", "pseudo_log_likelihood", "mean_log_probability", "pseudo_perplexity"]
    gains = rows.filter("kind = 4").groupBy("ctx", "word").agg(F.max("total").alias("gain"))
    often = rows.filter("kind = 2").select("kind", "pack", "ctx", "word", "data").join(gains, ["ctx", "word"]).select("kind", "pack", "data", "gain")
    every = rows.filter("kind IN (0, 3)").select("kind", "pack", "data", F.lit(None).cast("double").alias("gain")).unionByName(often)
    packs = max(1, -(-model.tokens // (8 * PACK)))
    return every.repartition(min(packs, 100_000), "pack").sortWithinPartitions("pack", "kind").mapInArrow(summed, f"{key} bigint, n_tokens bigint, pseudo_log_likelihood double, mean_log_probability double, pseudo_perplexity double")


def op5_pseudo_lm(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents under a model of all documents."""
    documents = load(spark, sf_dir, "documents").select("doc_id", "text")
    return score(documents, fit(documents))
