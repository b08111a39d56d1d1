"""Removal of long repeated substrings: every byte that a string of ``size`` bytes covers which starts elsewhere too.

Sharding: every window of ``size`` bytes has an anchor, the least hash of its k-grams. Equal windows have equal
anchors, so neighbouring windows with one anchor form a piece, and only pieces of one anchor can hold equal
windows. Anchors met once (in a piece that holds its anchor once) are done with at that point. A piece that occurs
more than once as a whole is repeated as a whole (copies are told by length and 128 bits of digest). All others that
share their anchor go to shards by anchor, together with one copy of the repeated ones of that anchor. Each shard is
ordered by external induced suffix sorting (``suffixsort``), and neighbours in that order that share ``size`` bytes are
repeated.

An anchor with very many distinct pieces (a passage in a third of all documents, each time in other surroundings)
would make one shard without bound. Its pieces are cut into single windows, which are pieces of their own, dealt out
by their digest: they repeat if they occur twice as a whole.

Counts are folded before they are shuffled, so a passage that a third of all documents copy is one row per task.
Null texts count as empty; texts under ``size`` bytes lose nothing; repeated rows are copies of each other. Text
is cut at bytes: a cut through a character drops the rest of that character from the cleaned text (the digest
query keeps the exact bytes). Other columns are passed through. An empty table gives an empty table.
"""

from __future__ import annotations

import hashlib
from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, give_back, load, utf8_rows
from .suffixsort import Shard

#: Bytes of the k-grams, window starts hashed at a time, bytes of text that a shard should hold, and distinct pieces
#: of one anchor that a shard takes; anchors with more are cut into windows. Queues of a shard spill at ``suffixsort.MEMORY``.
GRAM, CHUNK, SHARD_BYTES, HOT_PIECES = 32, 1 << 20, 3 << 19, 10_000
#: Steps in which the place of an anchor in a window is told apart before sorting.
SIDES = 8
_RNG = np.random.default_rng(20)
_BYTE = _RNG.integers(0, 1 << 63, 256, dtype=np.int64).view(np.uint64)
_ODD = _RNG.integers(0, 1 << 63, 8, dtype=np.int64).view(np.uint64) | np.uint64(1)


def gram_hashes(data: np.ndarray) -> np.ndarray:
    """Hash of the GRAM bytes from every position, by doubling."""
    h, m, i = _BYTE[data], 1, 0
    while m < GRAM:
        left = h[:-m] * _ODD[i]
        left ^= left >> np.uint64(29)
        h = left + h[m:]
        m, i = m * 2, i + 1
    h = h * _ODD[6]
    h ^= h >> np.uint64(32)
    h *= _ODD[7]
    return h


def window_minima(h: np.ndarray, w: int) -> np.ndarray:
    m = 1
    while m * 2 <= w:
        h = np.minimum(h[:-m], h[m:])
        m *= 2
    return np.minimum(h[: len(h) - (w - m)], h[w - m :]) if w > m else h


def _anchor_places(h: np.ndarray, low: np.ndarray, s: np.ndarray, w: int) -> tuple[np.ndarray, np.ndarray]:
    """For pieces (first windows s) where their anchor stands first, and whether it stands at further places, so that they may repeat themselves."""
    # A place is the minimum of some window if it equals the largest minimum of the windows that hold it.
    edge = np.zeros(w - 1, np.uint64)
    at = np.flatnonzero(h == ~window_minima(~np.concatenate((edge, low, edge)), w))
    first = np.searchsorted(at, s)
    count = np.searchsorted(at, np.append(s[1:], len(low)) + w - 1) - first
    begin = np.cumsum(count) - count
    place = at[np.arange(count.sum()) + np.repeat(first - begin, count)]
    here = h[place] == np.repeat(low[s], count)
    return np.minimum.reduceat(np.where(here, place, len(h)), begin), np.add.reduceat(here.astype(np.int64), begin) > 1


def pieces_of(text: bytes, size: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """A text's pieces: anchors, first window starts, numbers of windows, whether one may repeat within itself, and the anchor's place in it."""
    w, total = size - GRAM + 1, len(text) - size + 1
    data = np.frombuffer(text, np.uint8)
    anchors, starts, twice, places = [], [], [], []
    for at in range(0, max(total, 0), CHUNK):
        h = gram_hashes(data[at : min(at + CHUNK, total) + size - 1])
        low = window_minima(h, w)
        s = np.concatenate(([0], np.flatnonzero(low[1:] != low[:-1]) + 1))
        (p, t), a = _anchor_places(h, low, s, w), low[s]
        p = p - s
        if anchors and anchors[-1][-1] == a[0]:  # a piece across the border of two chunks is not told apart
            twice[-1][-1] = True
            s, a, t, p = s[1:], a[1:], t[1:], p[1:]
        if len(s):
            anchors.append(a)
            starts.append(s + at)
            twice.append(t)
            places.append(p)
    if not anchors:
        none = np.empty(0, np.int64)
        return none.view(np.uint64), none, none, none.astype(bool), none
    s = np.concatenate(starts)
    return np.concatenate(anchors), s, np.diff(np.append(s, total)), np.concatenate(twice), np.concatenate(places)


_ROW = ("rid", "sid")
_PIECE = ("v", "h", "g", "n")


def _digests(parts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """128 bits for each part."""
    both = np.frombuffer(b"".join(map(xxhash.xxh3_128_digest, parts)), np.int64).reshape(-1, 2)
    return both[:, 0].copy(), both[:, 1].copy()


def piece_table(keyed: DataFrame, size: int) -> DataFrame:
    """All pieces of (rid, sid, text) rows: anchor, content (128 bits), number of windows, row and start, self-repeat possible, anchor's place."""
    names = [*_PIECE, *_ROW, "a", "t", "p"]

    def run(batches):
        for batch in batches:
            out: list[list[np.ndarray]] = [[] for _ in names]
            for rid, sid, text in zip(batch.column("rid").to_numpy(), batch.column("sid").to_numpy(), utf8_rows(batch.column("text")), strict=True):
                if len(text) < size:
                    continue
                v, s, n, t, p = pieces_of(text, size)
                h, g = _digests([text[a:b] for a, b in zip(s.tolist(), (s + n + size - 1).tolist(), strict=True)])
                for column, values in zip(out, (v.view(np.int64), h, g, n, np.full(len(s), rid), np.full(len(s), sid), s, t, p.astype(np.int32)), strict=True):
                    column.append(values)
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in out], names=names)
            out = None
        give_back()

    return keyed.select("rid", "sid", "text").mapInArrow(run, ", ".join(f"{c} bigint" for c in names[:-2]) + ", t boolean, p int")


def _runs(flags: np.ndarray) -> list[tuple[int, int]]:
    edges = np.flatnonzero(np.diff(np.concatenate(([False], flags, [False])).astype(np.int8)))
    return list(zip(edges[::2].tolist(), (edges[1::2] - 1).tolist(), strict=True))


_RANGES = "array<struct<x:bigint,y:bigint>>"
_RANGES_PA = pa.list_(pa.struct([("x", pa.int64()), ("y", pa.int64())]))


def _sharing(group: list[tuple[tuple, int | None, bytes]], size: int) -> list[tuple[tuple, int | None, bytes]]:
    """Of pieces of one anchor (name, the anchor's place, bytes), those that may share a window.

    A window holds the anchor and ``size - GRAM`` bytes beside it. Cut into ``SIDES`` steps by how many of those stand
    before the anchor, windows of one step have all but one step of these bytes in common: pieces that share those of no
    step with another piece share no window. Without a place a piece stays.
    """
    beside = size - GRAM
    step = -(-beside // SIDES)
    if any(p is None for _, p, _ in group):
        return group
    keys = []
    for _, p, raw in group:
        spans = [(p - k * step, p + GRAM + max(0, beside - (k + 1) * step)) for k in range(SIDES)]
        keys.append([(k, raw[a:b]) for k, (a, b) in enumerate(spans) if a >= 0 and b <= len(raw)])
    seen = Counter(x for own in keys for x in own)
    return [x for x, own in zip(group, keys, strict=True) if any(seen[k] > 1 for k in own)]


def _sort_shards(dealt: DataFrame, size: int) -> DataFrame:
    """Suffix-sorts every shard; returns the repeated window starts of its pieces as ranges."""

    def solve(shard: Shard, names: list[tuple]):
        out = [[], [], [], [], []]
        for name, own in zip(names, shard.repeated_starts(size), strict=True):
            if own.any():
                for column, value in zip(out, (*name, [{"x": x, "y": y} for x, y in _runs(own)]), strict=True):
                    column.append(value)
        if out[0]:
            yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in out[:4]), pa.array(out[4], _RANGES_PA)], names=[*_PIECE, "ranges"])

    def run(batches):
        shard, names, group = Shard(), [], []
        for batch in batches:
            for v, h, g, n, p, raw in zip(*(batch.column(c).to_pylist() for c in (*_PIECE, "p", "raw")), strict=True):
                if group and group[-1][0][0] != v:
                    for name, _, piece in _sharing(group, size):
                        shard.add(piece)
                        names.append(name)
                    group = []
                    # Shards that turn out small are sorted together, and a large one is cut between anchors.
                    if shard.symbols >= SHARD_BYTES:
                        yield from solve(shard, names)
                        shard, names = Shard(), []
                if not group or group[-1][0] != (v, h, g, n):
                    group.append(((v, h, g, n), p, raw))
        for name, _, piece in _sharing(group, size):
            shard.add(piece)
            names.append(name)
        if names:
            yield from solve(shard, names)
        shard = names = group = None
        give_back()

    return dealt.mapInArrow(run, f"v bigint, h bigint, g bigint, n bigint, ranges {_RANGES}")


def _counted_windows(keyed: DataFrame, hot: DataFrame, size: int, scratch: Scratch) -> DataFrame:
    """Repeated windows of the distinct pieces of hot anchors, as ranges."""
    wanted = hot.groupBy(*_ROW).agg(F.collect_list(F.struct(*_PIECE, "a")).alias("p"))
    names = ["x", "y", *_PIECE, "o"]

    def run(batches):
        for batch in batches:
            for text, p in zip(utf8_rows(batch.column("text")), batch.column("p").to_pylist(), strict=True):
                for piece in p:
                    a, n = piece["a"], piece["n"]
                    x, y = _digests([text[a + k : a + k + size] for k in range(n)])
                    yield pa.RecordBatch.from_arrays([pa.array(z) for z in (x, y, *(np.full(n, piece[c]) for c in _PIECE), np.arange(n))], names=names)

    windows = scratch.save(keyed.select(*_ROW, "text").join(wanted, list(_ROW)).dropDuplicates(list(_ROW)).mapInArrow(run, ", ".join(f"{c} bigint" for c in names)), "windows")
    twice = scratch.save(windows.groupBy("x", "y").agg(F.count("*").alias("c")).filter("c > 1").select("x", "y"), "twice")
    hits = windows.join(twice, ["x", "y"], "left_semi")
    return hits.groupBy(*_PIECE).agg(F.collect_list(F.struct(F.col("o").alias("x"), F.col("o").alias("y"))).alias("ranges"))


def with_row_ids(documents: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Adds ``__rid`` and ``__sid``, 128 bits of hash of key and text: rows that share both are equal."""
    body = F.coalesce(F.col(text), F.lit(""))
    return documents.withColumn("__rid", F.xxhash64(F.col(key), body)).withColumn("__sid", F.xxhash64(F.lit("second"), body, F.col(key)))


def repeated_spans(keyed: DataFrame, size: int = 200) -> DataFrame:
    """For (rid, sid, text) rows: per row with repeats, the window starts that repeat, as ranges (a, x, y) from a + x to a + y."""
    spark = keyed.sparkSession
    scratch = Scratch(spark, "suffix")
    every = scratch.save(piece_table(keyed, size), "pieces")
    # Written first, so that the join below reads two exchanges and Spark can split its hot anchors.
    shared = scratch.save(every.groupBy("v").agg(F.count("*").alias("c"), F.max("t").alias("t")).filter((F.col("c") > 1) | F.col("t")).select("v"), "anchors")
    rows = scratch.save(every.join(shared, "v", "left_semi"), "shared")
    scratch.drop(every)
    scratch.drop(shared)
    scratch.release()
    distinct = scratch.save(rows.groupBy(*_PIECE).agg(F.count("*").alias("c"), F.max("t").alias("t"), F.min("p").alias("p"), F.min(F.struct(*_ROW, "a")).alias("r")).select(*_PIECE, "c", "t", "p", "r.*"), "distinct")
    # An anchor needs sorting if a piece of it was met once, and may repeat within itself or in another piece.
    open_ = scratch.save(distinct.groupBy("v").agg(F.count("*").alias("d"), F.min("c").alias("least"), F.max("t").alias("s")).filter((F.col("least") == 1) & ((F.col("d") > 1) | F.col("s"))).select("v", "d"), "open")
    every_chosen = scratch.save(distinct.join(open_, "v"), "chosen")
    scratch.drop(open_)
    chosen, hot = every_chosen.filter(F.col("d") <= HOT_PIECES), every_chosen.filter(F.col("d") > HOT_PIECES)
    weight = chosen.agg(F.sum(F.col("n") + size)).first()[0] or 0
    shards = max(1, -(-weight // SHARD_BYTES))
    wanted = chosen.groupBy(*_ROW).agg(F.collect_list(F.struct(*_PIECE, "a", F.when(~F.col("t"), F.col("p")).alias("p"))).alias("p"))

    def slices(batches):
        for batch in batches:
            out = [], [], [], [], [], []
            for text, p in zip(utf8_rows(batch.column("text")), batch.column("p").to_pylist(), strict=True):
                for x in p:
                    for column, value in zip(out, (*(x[c] for c in _PIECE), x["p"], text[x["a"] : x["a"] + x["n"] + size - 1]), strict=True):
                        column.append(value)
            yield pa.RecordBatch.from_arrays([*(pa.array(c, pa.int64()) for c in out[:4]), pa.array(out[4], pa.int32()), pa.array(out[5], pa.binary())], names=[*_PIECE, "p", "raw"])

    # Rows of equal key and text may bring a piece more than once: one copy stays.
    pieces = keyed.select(*_ROW, "text").join(wanted, list(_ROW)).mapInArrow(slices, ", ".join(f"{c} bigint" for c in _PIECE) + ", p int, raw binary").withColumn("shard", F.pmod(F.xxhash64("v"), F.lit(shards)))
    dealt = pieces.repartition(min(shards, 100_000), "shard").sortWithinPartitions("shard", *_PIECE)
    found = scratch.save(_sort_shards(dealt, size), "found")
    scratch.release()
    if not hot.isEmpty():
        found = found.unionByName(scratch.save(_counted_windows(keyed, hot, size, scratch), "ranges"))
    whole = distinct.filter("c > 1").select(*_PIECE, F.array(F.struct(F.lit(0).cast("long").alias("x"), (F.col("n") - 1).alias("y"))).alias("ranges"))
    single = found.join(distinct.filter("c = 1").select(*_PIECE), list(_PIECE), "left_semi").select(*_PIECE, "ranges")
    hits = rows.join(whole.unionByName(single), list(_PIECE))
    spans = scratch.save(hits.groupBy(*_ROW).agg(F.collect_set(F.struct("a", "ranges")).alias("hits")), "spans")
    scratch.keep_only(spans)
    scratch.release()
    return spans


def byte_runs(hits: list | None, size: int) -> list[tuple[int, int]]:
    """Maximal removed runs [from, to) of one text."""
    out: list[list[int]] = []
    for a, b in sorted((h["a"] + r["x"], h["a"] + r["y"] + size) for h in hits or () for r in h["ranges"]):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]


def _kept(text: bytes, runs: list[tuple[int, int]]) -> bytes:
    at, out = 0, []
    for a, b in runs:
        out.append(text[at:a])
        at = b
    return b"".join([*out, text[at:]])


def _spread(documents: DataFrame, size: int, key: str, text: str) -> DataFrame:
    keyed = with_row_ids(documents, key, text)
    spans = repeated_spans(keyed.select(F.col("__rid").alias("rid"), F.col("__sid").alias("sid"), F.col(text).alias("text")), size)
    return keyed.join(spans.select(F.col("rid").alias("__rid"), F.col("sid").alias("__sid"), F.col("hits").alias("__hits")), ["__rid", "__sid"], "left")


def remove_repeats(documents: DataFrame, size: int = 200, key: str = "doc_id", text: str = "text", n_chars: str | None = "n_chars") -> DataFrame:
    """The documents with repeated bytes cut out; a column ``n_chars`` is set to the new length."""
    names = documents.columns

    def run(batches):
        for batch in batches:
            texts = [_kept(t, byte_runs(h, size)).decode("utf-8", "ignore") for t, h in zip(utf8_rows(batch.column(text)), batch.column("__hits").to_pylist(), strict=True)]
            new = {text: pa.array(texts, pa.string())}
            if n_chars in names:
                new[n_chars] = pa.array(map(len, texts), pa.int64())
            yield pa.RecordBatch.from_arrays([new[c] if c in new else batch.column(c) for c in names], names=names)

    return _spread(documents, size, key, text).mapInArrow(run, documents.schema)


def repeat_digests(documents: DataFrame, size: int = 200, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document its length, what is removed, and the digest of the remaining bytes."""

    def run(batches):
        for batch in batches:
            rows = []
            for t, h in zip(utf8_rows(batch.column(text)), batch.column("__hits").to_pylist(), strict=True):
                runs = byte_runs(h, size)
                rows.append((len(t), sum(b - a for a, b in runs), len(runs), hashlib.sha256(_kept(t, runs)).hexdigest()))
            columns = list(zip(*rows, strict=True))
            yield pa.RecordBatch.from_arrays([batch.column(key), *(pa.array(c, pa.int64()) for c in columns[:3]), pa.array(columns[3], pa.string())], names=[key, "n_bytes", "n_removed", "n_spans", "kept_sha256"])

    return _spread(documents.select(key, text), size, key, text).select(key, text, "__hits").mapInArrow(run, f"{key} bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string")


def op6_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents; strings of 200 bytes."""
    return repeat_digests(load(spark, sf_dir, "documents").select("doc_id", "text"))
