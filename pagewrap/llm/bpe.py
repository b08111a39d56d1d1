"""Byte-level BPE encoding and decoding by corpus-level merge replay.

All texts are cut into words at single spaces, at which every pattern used here begins a new match; words hold the
pieces that the pattern finds in them. The corpus's words are counted, and its frequent ones, at most
``FREQUENT_WORDS``, are replayed once for all texts: their pieces lie in one symbol sequence (dealt out by hash to
tasks of a bounded size); an inverted index leads from the rank of a mergeable pair to the positions where such a pair
starts. Ranks come off a heap in ascending order, every merge is applied at all its positions from left to right,
and only the two neighbours of a merged pair are looked up again. The result is that of the usual piece-by-piece loop:
pieces are independent of each other, and a piece in which a merge opens a pair of a lower rank than its own (impossible
in vocabularies that BPE training made) is redone alone. Words too rare for that table, each of which stands in few
places, are replayed in the same way where they stand, all of a task's chunk together.

Null texts count as empty (no ids). Every row is encoded whole; repeated rows give equal results; columns
other than the text are passed through untouched. An empty table gives an empty table.
"""

from __future__ import annotations

import base64
import hashlib
import heapq
from array import array
from collections import Counter
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType

from .common import Scratch, give_back, load, str_rows

#: Words that go to every task at most, words replayed together, words of a chunk of texts, and distinct words that a task counts before it hands them on.
FREQUENT_WORDS, REPLAY_WORDS, CHUNK_WORDS, COUNT_WORDS = 1_000_000, 200_000, 2_000_000, 400_000
#: Where words are not cut at every space, and where they are cut there.
_ODD_SPACE, _CUT = regex.compile(r"\s | \s|^ | $"), regex.compile(r"(?<=\S) (?=\S)")


class MergeReplay:
    """Encoder and decoder of one vocabulary; ``ranks`` has the id of every token's bytes."""

    def __init__(self, ranks: dict[bytes, int], pattern: str):
        self.ranks, self.split = ranks, regex.compile(pattern).findall
        self.tokens = [b""] * (max(ranks.values(), default=-1) + 1)
        for token, i in ranks.items():
            self.tokens[i] = token
        self.first = np.array([ranks[bytes([b])] for b in range(256)], np.int64)
        self.pairs: tuple[np.ndarray, np.ndarray] | None = None
        self.width = max(1, len(self.tokens))
        self.pair_rank: dict[int, int] = {}
        self.whole: dict[str, bytes] = {}
        for token, i in ranks.items():
            try:
                word = token.decode()
            except UnicodeDecodeError:  # no piece of a text
                continue
            if self.split(word) == [word]:
                self.whole[word] = i.to_bytes(4, "little")

    @classmethod
    def from_file(cls, path: str, pattern: str) -> MergeReplay:
        with open(path, "rb") as lines:
            ranks = {base64.b64decode(token): int(i) for token, i in (line.split() for line in lines if line.strip())}
        return cls(ranks, pattern)

    @staticmethod
    def words(text: str) -> list[str]:
        """The text cut before every space between two other characters."""
        parts = _CUT.split(text) if _ODD_SPACE.search(text) else text.split(" ")
        return [parts[0], *[" " + x for x in parts[1:]]] if text else []

    def word_ids(self, words: list[str]) -> list[bytes]:
        """Packed ids of many words; all their pieces are replayed together."""
        pieces = [self.split(w) for w in words]
        hard = list({p for ps in pieces for p in ps}.difference(self.whole))
        known = dict(zip(hard, self.replay([p.encode() for p in hard]), strict=True))
        return [b"".join([self.whole.get(p) or known[p] for p in ps]) for ps in pieces]

    def encode_all(self, texts: Iterable[str], frequent: dict[str, bytes]) -> Iterator[bytes]:
        """The ids of each text as little-endian unsigned 32-bit integers."""
        waiting: list[list[str]] = []
        held = 0
        for text in texts:
            waiting.append(self.words(text))
            held += len(waiting[-1])
            if held >= CHUNK_WORDS:
                yield from self._flush(waiting, frequent)
                waiting, held = [], 0
        yield from self._flush(waiting, frequent)

    def _flush(self, waiting: list[list[str]], frequent: dict[str, bytes]) -> Iterator[bytes]:
        rare: set[str] = set()
        for words in waiting:
            rare |= set(words).difference(frequent)
        listed = list(rare)
        known, get = dict(zip(listed, self.word_ids(listed), strict=True)), frequent.get
        for words in waiting:
            yield b"".join([get(w) or known[w] for w in words])

    def _rank(self, left: int, right: int) -> int:
        """Rank of the token that the two make, -1 if none."""
        key = left * self.width + right
        found = self.pair_rank.get(key)
        if found is None:
            if len(self.pair_rank) > 4_000_000:
                self.pair_rank.clear()
            found = self.pair_rank[key] = self.ranks.get(self.tokens[left] + self.tokens[right], -1)
        return found

    def alone(self, piece: bytes) -> list[int]:
        """One piece: again and again the leftmost pair of the lowest rank."""
        if piece in self.ranks:
            return [self.ranks[piece]]
        ids = self.first[np.frombuffer(piece, np.uint8)].tolist()
        while len(ids) > 1:
            best, at = min(((r, i) for i in range(len(ids) - 1) if (r := self._rank(ids[i], ids[i + 1])) >= 0), default=(-1, -1))
            if at < 0:
                break
            ids[at : at + 2] = [best]
        return ids

    def _pair_table(self) -> tuple[np.ndarray, np.ndarray]:
        """Keys of all mergeable pairs, ascending, and the ranks of what they make."""
        if self.pairs is None:
            found = {}
            for token, r in self.ranks.items():
                for cut in range(1, len(token)):
                    a, b = self.ranks.get(token[:cut]), self.ranks.get(token[cut:])
                    if a is not None and b is not None:
                        found[a * self.width + b] = r
            keys = np.array(sorted(found), np.int64)
            self.pairs = keys, np.array([found[k] for k in keys.tolist()], np.int64)
        return self.pairs

    def _ranks_of(self, left: np.ndarray, right: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Keys and ranks of pairs of symbols; rank -1 where nothing merges."""
        keys, ranks = self._pair_table()
        key = left * self.width + right
        if not len(keys):
            return key, np.full(len(key), -1)
        at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
        return key, np.where((left >= 0) & (right >= 0) & (keys[at] == key), ranks[at], -1)

    def replay(self, pieces: list[bytes]) -> list[bytes]:
        """Packed ids of many pieces; every merge goes through all of them at once."""
        if not pieces:
            return []
        ends = np.cumsum(np.fromiter(map(len, pieces), np.int64, len(pieces)) + 1) - 1
        n = int(ends[-1]) + 1
        sym = np.full(n, -1, np.int64)
        inner = np.ones(n, bool)
        inner[ends] = False
        sym[inner] = self.first[np.frombuffer(b"".join(pieces), np.uint8)]
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
        index: dict[int, list[tuple[np.ndarray, np.ndarray]]] = {}
        heap: list[int] = []
        odd: list[np.ndarray] = []

        def enter(at: np.ndarray, left: np.ndarray, right: np.ndarray, now: int) -> None:
            """Puts pairs that start at the positions into the index."""
            key, rank = self._ranks_of(left, right)
            some = np.flatnonzero(rank >= 0)
            if not len(some):
                return
            order = some[np.argsort(rank[some], kind="stable")]
            at, key, rank = at[order], key[order], rank[order]
            cuts = np.flatnonzero(rank[1:] != rank[:-1]) + 1
            begins = [0, *cuts.tolist()]
            for a, b, r in zip(begins, [*begins[1:], len(rank)], rank[begins].tolist(), strict=True):
                if r < now:
                    odd.append(at[a:b])
                if r in index:
                    index[r].append((at[a:b], key[a:b]))
                else:
                    index[r] = [(at[a:b], key[a:b])]
                    heapq.heappush(heap, r)

        enter(np.arange(n - 1), sym[:-1], sym[1:], -1)
        while heap:
            r = heapq.heappop(heap)
            entries = index.pop(r)
            at, key = entries[0] if len(entries) == 1 else (np.concatenate([x for x, _ in entries]), np.concatenate([k for _, k in entries]))
            left = sym[at]
            good = np.flatnonzero(left >= 0)
            at, left, key = at[good], left[good], key[good]
            right = sym[after[at]]
            at = np.unique(at[(right >= 0) & (left * self.width + right == key)])
            if not len(at):
                continue
            touching = after[at[:-1]] == at[1:]
            if touching.any():  # of pairs that overlap, every other one from the left
                run = np.arange(len(at)) - np.maximum.accumulate(np.where(np.concatenate(([True], ~touching)), np.arange(len(at)), 0))
                at = at[run % 2 == 0]
            gone = after[at]
            sym[at], sym[gone] = r, -2
            follow = after[gone]
            after[at] = follow
            before[follow] = at
            lead = np.maximum(before[at], 0)
            same = np.full(len(at), r)
            ok = before[at] >= 0
            enter(np.concatenate((at, lead[ok])), np.concatenate((same, sym[lead[ok]])), np.concatenate((sym[follow], same[ok])), r)
        alive = sym != -2
        flat = sym[alive]
        stops = np.flatnonzero(flat == -1)
        packed = flat[flat >= 0].astype("<u4").tobytes()
        stop = ((stops - np.arange(len(stops))) * 4).tolist()
        out = [packed[a:b] for a, b in zip([0, *stop[:-1]], stop, strict=True)]
        if odd:
            for k in set(np.searchsorted(ends, np.concatenate(odd)).tolist()):
                out[k] = array("I", self.alone(pieces[k])).tobytes()
        return out

    def decode(self, packed: bytes) -> bytes:
        """The bytes that packed ids stand for."""
        return b"".join(map(self.tokens.__getitem__, memoryview(packed).cast("I") if packed else ()))


_made: dict[tuple[str, str], MergeReplay] = {}


def codec(path: str, pattern: str) -> MergeReplay:
    """One codec per worker and vocabulary."""
    if (path, pattern) not in _made:
        _made[path, pattern] = MergeReplay.from_file(path, pattern)
    return _made[path, pattern]


def default_vocabulary() -> tuple[str, str]:
    """Path and pattern of the installed 50k vocabulary."""
    from pagewrap import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN


def _packed_array(packed: list[bytes]) -> pa.Array:
    ends, total = [0], 0
    for x in packed:
        total += len(x) // 4
        ends.append(total)
    return pa.ListArray.from_arrays(pa.array(ends, pa.int32()), pa.Array.from_buffers(pa.int32(), total, [None, pa.py_buffer(b"".join(packed))]))


def word_counts(df: DataFrame, text: str = "text", vocabulary: tuple[str, str] | None = None) -> DataFrame:
    """The distinct words of all texts that are no tokens by themselves, with the number of texts that hold them."""
    path, pattern = vocabulary or default_vocabulary()

    def run(batches):
        c, seen = codec(path, pattern), Counter()

        def out():
            return pa.RecordBatch.from_arrays([pa.array(list(seen), pa.string()), pa.array(list(seen.values()), pa.int64())], names=["word", "n"])

        for batch in batches:
            whole = c.whole
            for row in str_rows(batch.column(text)):
                seen.update(set(c.words(row)).difference(whole))
                if len(seen) > COUNT_WORDS:
                    yield out()
                    seen.clear()
        if seen:
            yield out()
        seen = None
        give_back()

    return df.select(text).mapInArrow(run, "word string, n bigint").groupBy("word").agg(F.sum("n").alias("n"))


def replayed(words: DataFrame, parts: int, vocabulary: tuple[str, str] | None = None) -> DataFrame:
    """Adds to every word its packed ids: one replay of all merges for each part of the words."""
    path, pattern = vocabulary or default_vocabulary()

    def run(batches):
        c, held = codec(path, pattern), []
        out = lambda: pa.RecordBatch.from_arrays([pa.array(held, pa.string()), pa.array(c.word_ids(held), pa.binary())], names=["word", "packed"])
        for batch in batches:
            held += batch.column("word").to_pylist()
            if len(held) >= REPLAY_WORDS:
                yield out()
                held = []
        if held:
            yield out()
        held = None
        give_back()

    return words.select("word").repartition(parts, "word").mapInArrow(run, "word string, packed binary")


def least_frequent(words: DataFrame, most: int) -> tuple[int, int]:
    """The least number of texts, a power of two, that at most so many words reach; and how many do."""
    rows = words.groupBy(F.floor(F.log2("n")).cast("int").alias("e")).agg(F.count("*").alias("c")).collect()
    total, least = 0, 63
    for r in sorted(rows, key=lambda r: -r.e):
        if total + r.c > most:
            break
        total, least = total + r.c, r.e
    return 1 << min(least, 62), total


class FrequentWords:
    """Tokens and frequent words with their packed ids. The driver holds and sends the words as two columns, without an
    object for each and without the tokens; a worker makes its table of them once."""

    def __init__(self, columns: pa.Table, vocabulary: tuple[str, str]):
        self.columns, self.vocabulary, self._table = columns, vocabulary, None

    @property
    def table(self) -> dict[str, bytes]:
        if self._table is None:
            table = dict(codec(*self.vocabulary).whole)
            for batch in self.columns.to_batches(max_chunksize=1 << 14):
                table.update(zip(*(batch.column(c).to_numpy(zero_copy_only=False).tolist() for c in ("word", "packed")), strict=True))
            self._table, self.columns = table, None
        return self._table


def frequent_words(df: DataFrame, text: str, vocabulary: tuple[str, str] | None):
    """Tokens and the corpus's frequent words with their packed ids, for every task; their number is bounded by ``FREQUENT_WORDS``."""
    spark = df.sparkSession
    scratch = Scratch(spark, "words")
    words = scratch.save(word_counts(df, text, vocabulary), "counts")
    least, total = least_frequent(words, FREQUENT_WORDS)
    found = replayed(words.filter(F.col("n") >= least), max(1, -(-total // (REPLAY_WORDS // 4))), vocabulary).toArrow()
    scratch.keep_only()
    scratch.release()
    shared = spark.sparkContext.broadcast(FrequentWords(found, vocabulary or default_vocabulary()))
    found = None
    give_back()
    return shared


def encode(df: DataFrame, text: str = "text", out: str = "ids", vocabulary: tuple[str, str] | None = None) -> DataFrame:
    """Adds the ids of every text as ``array<int>``; a column called ``out`` is replaced."""
    path, pattern = vocabulary or default_vocabulary()
    kept = [c for c in df.columns if c != out]
    frequent = frequent_words(df, text, vocabulary)

    def run(batches):
        for batch in batches:
            packed = list(codec(path, pattern).encode_all(str_rows(batch.column(text)), frequent.value.table))
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in kept] + [_packed_array(packed)], names=[*kept, out])

    return df.mapInArrow(run, df.select(*kept).schema.add(out, ArrayType(IntegerType())))


def decode(df: DataFrame, ids: str = "ids", out: str = "bytes", vocabulary: tuple[str, str] | None = None) -> DataFrame:
    """Adds the decoded bytes of an ``array<int>`` column; null counts as no ids."""
    path, pattern = vocabulary or default_vocabulary()
    kept = [c for c in df.columns if c != out]

    def run(batches):
        for batch in batches:
            c, lists = codec(path, pattern), batch.column(ids)
            values = memoryview(np.ascontiguousarray(lists.values.fill_null(0).to_numpy(), np.uint32)) if len(lists.values) else memoryview(b"").cast("I")
            starts, sizes = lists.offsets.to_numpy()[:-1].tolist(), [x or 0 for x in lists.value_lengths().to_pylist()]
            texts = [b"".join(map(c.tokens.__getitem__, values[a : a + n])) for a, n in zip(starts, sizes, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(k) for k in kept] + [pa.array(texts, pa.binary())], names=[*kept, out])

    return df.mapInArrow(run, df.select(*kept).schema.add(out, "binary"))


def encode_decode(df: DataFrame, text: str = "text", out: str = "ids", vocabulary: tuple[str, str] | None = None) -> DataFrame:
    """Adds the ids of every text and replaces the text by what the ids decode to; one trip through Python."""
    path, pattern = vocabulary or default_vocabulary()
    kept = [c for c in df.columns if c != out]
    frequent = frequent_words(df, text, vocabulary)

    def run(batches):
        c = codec(path, pattern)
        for batch in batches:
            packed = list(c.encode_all(str_rows(batch.column(text)), frequent.value.table))
            decoded = pa.array([c.decode(x).decode() for x in packed], pa.string())
            yield pa.RecordBatch.from_arrays([decoded if k == text else batch.column(k) for k in kept] + [_packed_array(packed)], names=[*kept, out])
            packed = decoded = None
        give_back()

    return df.mapInArrow(run, df.select(*kept).schema.add(out, ArrayType(IntegerType())))


def round_trip_digests(df: DataFrame, key: str = "doc_id", text: str = "text", vocabulary: tuple[str, str] | None = None) -> DataFrame:
    """Encodes each text, decodes the ids, and returns count and digests of both."""
    path, pattern = vocabulary or default_vocabulary()
    frequent = frequent_words(df, text, vocabulary)

    def run(batches):
        c = codec(path, pattern)
        for batch in batches:
            rows = [(len(x) // 4, hashlib.sha256(x).hexdigest(), hashlib.sha256(c.decode(x)).hexdigest()) for x in c.encode_all(str_rows(batch.column(text)), frequent.value.table)]
            counts, ids, decoded = zip(*rows, strict=True) if rows else ((), (), ())
            yield pa.RecordBatch.from_arrays([batch.column(key), pa.array(counts, pa.int64()), pa.array(ids, pa.string()), pa.array(decoded, pa.string())], names=[key, "n_tokens", "ids_sha256", "decoded_sha256"])
        give_back()

    return df.select(key, text).mapInArrow(run, f"{key} bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string")


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Every document encoded and decoded again; count and digests."""
    return round_trip_digests(load(spark, sf_dir, "documents"))
