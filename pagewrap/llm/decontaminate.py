"""Benchmark decontamination by a prefix-filtered join of windows with documents.

Shingles of two words (one in an item of one word) are ordered by rarity: document frequency over all documents, ties by
bytes. A window of an item is met only in full, so one shingle of it, the rarest, is the prefix that a document must
share: documents are joined with the benchmark on these shingles alone. A joined pair of positions is aligned, bounded
by the ends of both texts, and verified word by word in both directions; it counts if the equal stretch reaches the size
of the item's window.

The benchmark is cut into blocks of a bounded size, each shipped whole to the tasks; with more than one block
every document meets each block and the hits are merged per document. Null or wordless texts have no words; a
document without hits gets the digest of the empty string. Repeated documents are judged each on its own; items
of equal text all count, under their ids. Items without an id mark words as hit, but are not counted or named among
the items. Documents without an id are judged like others. Other columns of the inputs are not looked at.
"""

from __future__ import annotations

import hashlib
from collections import Counter, defaultdict

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import load, utf8_rows

#: Bytes of benchmark text that one block ships to the tasks at most (one item may exceed it alone).
BLOCK_BYTES = 16 << 20
#: Letters to lower case; 0-9, a-z and all bytes of non-ASCII characters stay, everything else separates.
_TABLE = bytes(c + 32 if 65 <= c <= 90 else c if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def words_of(text: bytes) -> list[bytes]:
    return text.translate(_TABLE).split()


def shingles(words: list[bytes], window: int = 2) -> list[tuple[bytes, ...]]:
    """All neighbouring pairs; single words where a window has no more."""
    return [(w,) for w in words] if window < 2 or len(words) < 2 else list(zip(words, words[1:]))


class WindowIndex:
    """Prefix shingles of a block of items: by first and second word, the places (item, position) that a document may align with."""

    def __init__(self, items: list[tuple[object, list[bytes]]], df: dict[tuple[bytes, ...], int], size: int):
        self.items = [(None if i is None else str(i), words, min(size, len(words))) for i, words in items if words]
        places: dict[tuple[bytes, ...], list[tuple[int, int]]] = defaultdict(list)
        for k, (_, words, width) in enumerate(self.items):
            own = shingles(words, width)
            order = [(df.get(x, 0), x) for x in own]
            inner = max(1, width - 1)  # shingles of a window
            for q in sorted({min(range(a, a + inner), key=order.__getitem__) for a in range(len(words) - width + 1)}):
                places[own[q]].append((k, q))
        #: First word: what follows it (None: nothing has to) and the places.
        self.places: dict[bytes, dict[bytes | None, list[tuple[int, int]]]] = defaultdict(dict)
        for x, found in places.items():
            self.places[x[0]][x[1] if len(x) > 1 else None] = found
        self.places = dict(self.places)

    def hits(self, words: list[bytes]) -> tuple[list[tuple[int, int]], set[str]]:
        """Hit stretches [from, to) of a document, and the items that occur."""
        spans, found, n = [], set(), len(words)
        places = self.places
        done: dict[tuple[int, int], int] = {}
        for i, w in enumerate(words):
            follow = places.get(w)
            if follow is None:
                continue
            here = follow.get(None, ())
            if i + 1 < n and (two := follow.get(words[i + 1])):
                here = [*here, *two]
            for k, q in here:
                if done.get((k, i - q), -1) > i:
                    continue
                name, item, width = self.items[k]
                m = len(item)
                if min(q, i) + min(m - q, n - i) < width:
                    continue
                right = 1
                while q + right < m and i + right < n and item[q + right] == words[i + right]:
                    right += 1
                left = 0
                while left < q and left < i and item[q - left - 1] == words[i - left - 1]:
                    left += 1
                done[k, i - q] = i + right
                if left + right >= width:
                    spans.append((i - left, i + right))
                    if name is not None:
                        found.add(name)
        return spans, found


def merged_length(spans: list[tuple[int, int]]) -> int:
    total, end = 0, -1
    for a, b in sorted(spans):
        if b > end:
            total += b - max(a, end)
            end = b
    return total


def shingle_frequencies(documents: DataFrame, wanted: set[tuple[bytes, ...]], text: str = "text") -> dict[tuple[bytes, ...], int]:
    """Over all documents, how many hold each of the wanted shingles (a set of bounded size)."""
    shared = documents.sparkSession.sparkContext.broadcast((wanted, any(len(x) == 1 for x in wanted)))

    def count(batches):
        asked, single = shared.value
        seen: Counter[tuple[bytes, ...]] = Counter()
        for batch in batches:
            for row in utf8_rows(batch.column(text)):
                words = words_of(row)
                seen.update(asked.intersection(zip(words, words[1:])))
                if single:
                    seen.update(asked.intersection(zip(words)))
        if seen:
            yield pa.RecordBatch.from_arrays([pa.array(list(map(b" ".join, seen)), pa.binary()), pa.array(list(seen.values()), pa.int64())], names=["w", "n"])

    rows = documents.select(text).mapInArrow(count, "w binary, n bigint").groupBy("w").agg(F.sum("n").alias("n"))
    return {tuple(bytes(r.w).split(b" ")): r.n for r in rows.collect()}


def item_blocks(benchmark: DataFrame, item_id: str, text: str, block_bytes: int):
    """Items in ascending order, in blocks of bounded size, one on the driver at a time."""
    block, held = [], 0
    for row in benchmark.select(F.col(item_id).alias("i"), F.coalesce(F.col(text), F.lit("")).alias("t")).orderBy("i", "t").toLocalIterator():
        raw = row.t.encode()
        if block and held + len(raw) > block_bytes:
            yield block
            block, held = [], 0
        block.append((row.i, words_of(raw)))
        held += len(raw)
    if block:
        yield block


_SPANS = pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))
_ADDED = ("n_words", "spans", "items")


def _meet(rows: DataFrame, index, text: str, kept: list[str], schema: str) -> DataFrame:
    """Adds the hits of one block to rows that have met the blocks before it, or none yet."""

    def run(batches):
        for batch in batches:
            before = [batch.column(c).to_pylist() for c in _ADDED[1:]] if _ADDED[0] in batch.schema.names else [[()] * batch.num_rows] * 2
            ns, spans, items = [], [], []
            for row, s, f in zip(utf8_rows(batch.column(text)), *before, strict=True):
                words = words_of(row)
                hit, found = index.value.hits(words)
                ns.append(len(words))
                spans.append([*s, *({"a": a, "b": b} for a, b in hit)])
                items.append(sorted({*f, *found}))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in kept), pa.array(ns, pa.int64()), pa.array(spans, _SPANS), pa.array(items, pa.list_(pa.string()))], names=[*kept, *_ADDED])

    return rows.mapInArrow(run, schema)


def find_hits(documents: DataFrame, benchmark: DataFrame, *, window: int = 10, text: str = "text", item_id: str = "item_id", item_text: str = "text", block_bytes: int = BLOCK_BYTES) -> DataFrame:
    """Adds to each document ``n_words``, ``spans`` (hit stretches of word numbers) and ``items`` (sorted ids); columns of these names are replaced."""
    kept = [c for c in documents.columns if c not in _ADDED]
    rows = documents.select(*[F.col(f"`{c}`") for c in kept])
    own = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in rows.schema)
    schema = f"{own}, n_words bigint, spans array<struct<a:bigint,b:bigint>>, items array<string>"
    context, met = documents.sparkSession.sparkContext, None
    for block in item_blocks(benchmark, item_id, item_text, block_bytes):
        df = shingle_frequencies(rows, {x for _, words in block for x in shingles(words, window)}, text)
        met = _meet(rows if met is None else met, context.broadcast(WindowIndex(block, df, window)), text, kept, schema)
    return met if met is not None else _meet(rows, context.broadcast(WindowIndex([], {}, window)), text, kept, schema)


def remove_contaminated(documents: DataFrame, benchmark: DataFrame, **options) -> DataFrame:
    """The documents without any hit, columns as they came."""
    text = options.get("text", "text")
    whole = documents.select(F.struct(*[F.col(f"`{c}`") for c in documents.columns]).alias("__row"), text)
    return find_hits(whole, benchmark, **options).filter(F.size("spans") == 0).select("__row.*")


def digests(hits: DataFrame, key: str = "doc_id") -> DataFrame:
    """Per document the figures of its hits."""

    def run(batches):
        for batch in batches:
            spans, items = batch.column("spans").to_pylist(), batch.column("items").to_pylist()
            n_hit = [merged_length([(x["a"], x["b"]) for x in s]) for s in spans]
            yield pa.RecordBatch.from_arrays(
                [batch.column(key), batch.column("n_words"), pa.array(n_hit, pa.int64()), pa.array([len(x) for x in items], pa.int64()), pa.array([hashlib.sha256(",".join(x).encode()).hexdigest() for x in items], pa.string()), pa.array([x > 0 for x in n_hit], pa.bool_())],
                names=[key, "n_words", "n_hit", "n_items", "items_sha256", "contaminated"],
            )

    return hits.select(key, "n_words", "spans", "items").mapInArrow(run, f"{key} bigint, n_words bigint, n_hit bigint, n_items bigint, items_sha256 string, contaminated boolean")


def op8_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents against all benchmark items, windows of ten words."""
    return digests(find_hits(load(spark, sf_dir, "documents").select("doc_id", "text"), load(spark, sf_dir, "benchmark")))


ORACLE_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(len(w), 10) AS k, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') AS s FROM (SELECT item_id, w, unnest(generate_series(1, len(w) - least(len(w), 10) + 1)) AS i FROM b WHERE len(w) > 0)),
sizes AS (SELECT DISTINCT k FROM bw),
dw AS (SELECT doc_id, i, k, array_to_string(w[i:i + k - 1], ' ') AS s FROM (SELECT doc_id, w, k, unnest(generate_series(1, len(w) - k + 1)) AS i FROM d, sizes WHERE len(w) >= k)),
m AS (SELECT doc_id, i, dw.k, item_id FROM dw JOIN bw ON dw.s = bw.s AND dw.k = bw.k),
hit AS (SELECT doc_id, count(*) AS n_hit FROM (SELECT DISTINCT doc_id, unnest(generate_series(i, i + k - 1)) AS p FROM (SELECT DISTINCT doc_id, i, k FROM m)) GROUP BY doc_id),
items AS (SELECT doc_id, count(*) AS n_items, sha256(string_agg(t, ',' ORDER BY t)) AS items_sha256 FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS t FROM m) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(d.w) AS BIGINT) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, coalesce(items_sha256, sha256('')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN items USING (doc_id)
"""
