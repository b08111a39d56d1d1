"""SimHash near-duplicates by bit-sliced comparison.

Fingerprint: words are split at ASCII white space after lower-casing A-Z, every run of ``width`` words is hashed
with XXH64 (seeds 42, 43, ... for each 64 bits of fingerprint), and a bit is set if more than half of the hashes
have it. Fewer words than ``width``: the whole sequence is one shingle; no words: fingerprint zero.

Candidates: equal fingerprints are first folded into one node. The bits are cut into blocks, and nodes that agree
on some ``per_key`` of them meet in a bucket. With ``blocks - per_key >= radius`` that finds every pair within the
radius (pigeonhole); fewer, wider agreements are a sampling scheme for large radii, its loss is stated with the
parameters. Buckets over ``CELL_ROWS`` rows are dealt out as a triangle of cells, so no task holds one whole.
``similar_groups`` links by an exact share of common shingles instead; see there.

Comparison: the fingerprints of a run of buckets are stored as bit planes, one packed row per fingerprint bit.
Shifting the planes by d rows compares every row with the d-th after it; carry-save counters add up the differing
bits of 64 rows per machine word, and words whose rows all exceed the radius are abandoned. Links leave a task
as a forest over its rows, never as all pairs; connected components over the forests give the groups.

Null texts count as empty. Empty documents link to each other. Repeated rows share a group. Rows without an id take
part in linking; the id of a group without any id is null. An empty table gives an empty table.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import Scratch, arrow_map, give_back, load, utf8_rows
from .components import connected_components

#: Rows of a bucket that meet in one task side by side, and rows that are sliced together.
CELL_ROWS, SLICE_ROWS = 4096, 1 << 16
SEED = 42
#: Fingerprints that leave out candidates before sets are compared: bits, and how many may differ. Sets that share 0.8
#: differ in a bit with a probability of at most 0.1875 (4 of 5 shingles), so in over 96 of 256 bits with one under 1e-12.
PRINT_BITS, PRINT_RADIUS = 256, 96
#: Sets of a candidate group that meet in one task; slots that count common shingles, and those of them in a block.
SET_ROWS, SKETCH, SKETCH_BLOCK = 2048, 1 << 20, 1 << 12


def shingle_hashes(text: bytes, width: int, words64: int = 1) -> np.ndarray:
    """XXH64 of every shingle, one column per 64 bits of fingerprint."""
    words = text.lower().split()
    if not words:
        return np.empty((0, words64), np.uint64)
    joined = b" ".join(words)
    if len(words) <= width:
        return mixed(np.array([xxhash.xxh64_intdigest(joined, SEED)], np.uint64), words64)
    ends = np.cumsum(np.fromiter(map(len, words), np.int64, len(words)) + 1) - 1
    n = len(words) - width + 1
    words = None
    starts = np.concatenate(([0], ends[: n - 1] + 1))
    ends, first = ends[width - 1 :], np.empty(n, np.uint64)
    for at in range(0, n, 1 << 15):  # a long text's shingles are never all at hand
        spans = zip(starts[at : at + (1 << 15)].tolist(), ends[at : at + (1 << 15)].tolist(), strict=True)
        first[at : at + (1 << 15)] = [xxhash.xxh64_intdigest(joined[a:b], SEED) for a, b in spans]
    return mixed(first, words64)


def mixed(first: np.ndarray, words64: int) -> np.ndarray:
    """The hashes, and further columns of independent bits by mixing them again."""
    if words64 == 1:
        return first[:, None]
    out = np.empty((len(first), words64), np.uint64)
    out[:, 0] = first
    for k in range(1, words64):
        z = first + np.uint64(0x9E3779B97F4A7C15 * k & 0xFFFFFFFFFFFFFFFF)
        z = (z ^ (z >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        z = (z ^ (z >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        out[:, k] = z ^ (z >> np.uint64(31))
    return out


def fingerprint(text: bytes, width: int = 4, words64: int = 1) -> np.ndarray:
    """Majority bits over all shingles, as ``words64`` unsigned words."""
    return majority(shingle_hashes(text, width, words64))


def majority(h: np.ndarray) -> np.ndarray:
    """The bits that more than half of the rows have."""
    n, words64 = h.shape
    if not n:
        return np.zeros(words64, np.uint64)
    count = np.zeros(64 * words64, np.int64)
    for at in range(0, n, 1 << 15):
        part = np.ascontiguousarray(h[at : at + (1 << 15)])
        count += np.unpackbits(part.view(np.uint8).reshape(len(part), -1), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return np.packbits(count * 2 > n, bitorder="little").view(np.uint64)


def fingerprints(documents: DataFrame, width: int = 4, bits: int = 64, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document its id and fingerprint words ``f0``, ``f1``, ... as signed 64-bit integers."""
    k = bits // 64
    names = [f"f{i}" for i in range(k)]

    def run(batch):
        rows = np.array([fingerprint(t, width, k) for t in utf8_rows(batch.column(text))], np.uint64).reshape(-1, k).view(np.int64)
        return pa.RecordBatch.from_arrays([batch.column(key), *(pa.array(rows[:, i]) for i in range(k))], names=[key, *names])

    return arrow_map(documents.select(key, text), run, f"{key} bigint, " + ", ".join(f"{n} bigint" for n in names))


def bit_planes(words: np.ndarray) -> np.ndarray:
    """Fingerprints (n, k) stored vertically: (64 k, ceil(n / 64)) packed words."""
    n = len(words)
    width = -(-n // 64)
    bits = np.zeros((words.shape[1] * 64, width * 64), np.uint8)
    bits[:, :n] = np.unpackbits(np.ascontiguousarray(words).view(np.uint8).reshape(n, -1), axis=1, bitorder="little").T
    return np.packbits(bits, axis=1, bitorder="little").view(np.uint64)


def shifted(planes: np.ndarray, d: int) -> np.ndarray:
    """The planes moved so that row i holds what row i + d held."""
    q, r = divmod(d, 64)
    out = np.zeros_like(planes)
    n = planes.shape[-1]
    if q < n:
        out[..., : n - q] = planes[..., q:] >> np.uint64(r)
        if r and q + 1 < n:
            out[..., : n - q - 1] |= planes[..., q + 1 :] << np.uint64(64 - r)
    return out


def within(a: np.ndarray, b: np.ndarray, asked: np.ndarray, radius: int) -> np.ndarray:
    """Packed rows of ``asked`` in which the planes differ in at most ``radius`` bits."""
    live = np.flatnonzero(asked)
    answer = np.zeros_like(asked)
    a, b, asked = a[:, live], b[:, live], asked[live]
    digits = radius.bit_length() + 1
    counters = [np.zeros(len(live), np.uint64) for _ in range(digits)]
    top = np.zeros(len(live), np.uint64)

    def exceeds() -> np.ndarray:
        more, same = top.copy(), np.full(len(live), ~np.uint64(0))
        for i in reversed(range(digits)):
            if radius >> i & 1:
                same &= counters[i]
            else:
                more |= same & counters[i]
                same &= ~counters[i]
        return more

    for p in range(len(a)):
        carry = a[p] ^ b[p]
        for i in range(digits):
            counters[i], carry = counters[i] ^ carry, counters[i] & carry
        top |= carry
        if p % 8 == 7 and p >= radius:
            asked = asked & ~exceeds()
            left = asked != 0
            n = np.count_nonzero(left)
            if not n:
                return answer
            if n < 0.7 * len(live):
                live, a, b, asked, top = live[left], a[:, left], b[:, left], asked[left], top[left]
                counters = [c[left] for c in counters]
    answer[live] = asked & ~exceeds()
    return answer


def forest(u: np.ndarray, v: np.ndarray, n: int) -> np.ndarray:
    """Smallest row reachable over the links, for each of n rows."""
    label = np.arange(n)
    while len(u):
        lo = np.minimum(label[u], label[v])
        np.minimum.at(label, label[u], lo)
        np.minimum.at(label, label[v], lo)
        while not np.array_equal(up := label[label], label):
            label = up
        open_ = label[u] != label[v]
        u, v = u[open_], v[open_]
    return label


def links(groups: np.ndarray, words: np.ndarray, radius: int, cross: np.ndarray | None = None) -> np.ndarray:
    """Labels of rows (sorted by group) linked within their group; ``cross``: rows are compared only across its values."""
    n = len(groups)
    label = np.arange(n)
    _, start, size = np.unique(groups, return_index=True, return_counts=True)
    rows, limit = np.arange(n), int(size.max(initial=1))
    room = np.repeat(size + start, size)
    d, planes = 1, None
    while d < limit:
        if planes is None or d & (d - 1) == 0:  # rows of groups that are compared out leave at powers of two
            keep = np.repeat(size > d, size)
            rows = np.flatnonzero(keep)
            planes = bit_planes(words[rows])
            ends = room[rows]
            sides = None if cross is None else cross[rows]
        m = len(rows)
        valid = np.zeros(planes.shape[1] * 64, bool)
        valid[:m] = rows + d < ends
        if sides is not None:
            valid[: m - d] &= sides[: m - d] != sides[d:]
        hit = within(planes, shifted(planes, d), np.packbits(valid, bitorder="little").view(np.uint64), radius)
        if hit.any():
            at = np.flatnonzero(np.unpackbits(hit.view(np.uint8), bitorder="little"))
            label = label[label]
            a, b = label[rows[at]], label[rows[at] + d]
            if (a != b).any():
                label = forest(np.concatenate((np.arange(n), a)), np.concatenate((label, b)), n)
        d += 1
    return label


def candidate_keys(bits: int, blocks: int, per_key: int) -> list[list[tuple[int, int]]]:
    """For each key the bit ranges that make it up."""
    edges = [bits * i // blocks for i in range(blocks + 1)]
    return [[(edges[i], edges[i + 1]) for i in chosen] for chosen in combinations(range(blocks), per_key)]


def _key_column(ranges: list[tuple[int, int]], number: int) -> F.Column:
    """The bits in the ranges, and the key's number, in one long."""
    out, used = F.lit(number).cast("long"), 0
    for a, b in ranges:
        for lo, hi in ((a, min(b, (a // 64 + 1) * 64)), ((a // 64 + 1) * 64, b)):
            if lo < hi:
                part = F.shiftrightunsigned(F.col(f"f{lo // 64}"), lo % 64).bitwiseAND((1 << (hi - lo)) - 1)
                out = F.shiftleft(out, hi - lo).bitwiseOR(part)
                used += hi - lo
    if used > 50:
        raise ValueError("keys of over 50 bits")
    return out


def block_keys(nodes: DataFrame, bits: int, blocks: int, per_key: int) -> DataFrame:
    """The nodes (node, f0, f1, ...) once for each of their buckets."""
    return nodes.withColumn("bucket", F.explode(F.array(*[_key_column(r, i) for i, r in enumerate(candidate_keys(bits, blocks, per_key))])))


def forest_edges(keyed: DataFrame, bits: int, radius: int, scratch: Scratch) -> DataFrame:
    """Edges (u, v) of a forest per bucket cell; keyed: (bucket, node, f0, f1, ...)."""
    names = [f"f{i}" for i in range(bits // 64)]
    hot = scratch.save(keyed.groupBy("bucket").agg(F.count("*").alias("n")).filter(F.col("n") > CELL_ROWS), "hot")
    sides = F.ceil(F.col("n") / CELL_ROWS).cast("int")
    own = F.pmod(F.xxhash64("node"), sides).cast("int")
    dealt = (
        keyed.join(hot, "bucket", "left")
        .withColumn("side", F.coalesce(own, F.lit(0)))
        .withColumn("other", F.explode(F.when(F.col("n").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), sides - 1))))
        .select("bucket", F.least("side", "other").alias("x"), F.greatest("side", "other").alias("y"), "side", "node", *names)
    )

    def run(batches):
        held, rows = [], 0
        for batch in batches:
            held.append(batch)
            rows += batch.num_rows
            while rows >= SLICE_ROWS:
                whole = pa.Table.from_batches(held).combine_chunks()
                cut = _last_group_start(whole)
                if cut == 0:
                    break
                yield from _linked(whole.slice(0, cut), names, radius)
                held, rows = whole.slice(cut).to_batches(), whole.num_rows - cut
                break
        if rows:
            yield from _linked(pa.Table.from_batches(held), names, radius)
        held = None
        give_back()

    kind = keyed.schema["node"].dataType.simpleString()
    return dealt.repartition("bucket", "x", "y").sortWithinPartitions("bucket", "x", "y").mapInArrow(run, f"u {kind}, v {kind}")


def _column(table: pa.Table, name: str) -> np.ndarray:
    return table.column(name).combine_chunks().to_numpy(zero_copy_only=False)


def _last_group_start(table: pa.Table) -> int:
    key = np.stack([_column(table, c) for c in ("bucket", "x", "y")])
    change = np.flatnonzero((key[:, 1:] != key[:, :-1]).any(0))
    return int(change[-1]) + 1 if len(change) else 0


def _linked(table: pa.Table, names: list[str], radius: int):
    key = np.stack([_column(table, c) for c in ("bucket", "x", "y")])
    group = np.concatenate(([0], np.cumsum((key[:, 1:] != key[:, :-1]).any(0))))
    size = np.bincount(group)
    some = size[group] > 1
    if not some.any():
        return
    words = np.stack([_column(table, c) for c in names], axis=1).view(np.uint64)[some]
    group, node, side = group[some], _column(table, "node")[some], _column(table, "side")[some]
    # In a cell of two sides rows of one side meet elsewhere; a node may stand on one side only.
    off = (key[1] != key[2])[some]
    label = np.arange(len(group))
    for mask, cross in ((~off, None), (off, side)):
        at = np.flatnonzero(mask)
        if len(at):
            label[at] = at[links(group[at], words[at], radius, None if cross is None else cross[at])]
    at = np.flatnonzero(label != np.arange(len(label)))
    if len(at):
        yield pa.RecordBatch.from_arrays([pa.array(node[at]), pa.array(node[label[at]])], names=["u", "v"])


def near_groups(documents: DataFrame, *, width: int = 4, bits: int = 64, radius: int = 4, blocks: int = 6, per_key: int = 2, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per document its fingerprint words and ``component_id``, the smallest id of its group."""
    spark: SparkSession = documents.sparkSession
    scratch = Scratch(spark, "simhash")
    names = [f"f{i}" for i in range(bits // 64)]
    prints = scratch.save(fingerprints(documents, width, bits, key, text), "prints")
    # A node is named by its fingerprint: the one word it has, or all of them spelled out.
    node = F.col("f0") if bits == 64 else F.concat(*[F.lpad(F.hex(n), 16, "0") for n in names])
    nodes = scratch.save(prints.groupBy(*names).agg(F.min(key).alias("_id")).withColumn("node", node), "nodes")
    edges = scratch.save(forest_edges(block_keys(nodes.select("node", *names), bits, blocks, per_key), bits, radius, scratch).distinct(), "edges")
    linked = nodes.join(connected_components(edges), "node", "left").withColumn("component", F.coalesce("component", "node"))
    least = linked.groupBy("component").agg(F.min("_id").alias("component_id"))
    groups = scratch.save(linked.join(least, "component").select(*names, "component_id"), "groups")
    scratch.keep_only(prints, groups)
    return prints.join(groups, names)


def shingle_set(text: bytes, width: int) -> np.ndarray:
    """Hashes of the distinct shingles, sorted."""
    return np.unique(shingle_hashes(text, width)[:, 0])


def set_name(shingles: np.ndarray) -> int:
    """One signed number for a set."""
    return xxhash.xxh64_intdigest(shingles.tobytes(), SEED) - (1 << 63)


def common_shingles(documents: DataFrame, width: int, text: str) -> np.ndarray:
    """Per slot the logarithm of how many of all the texts its shingles occur in.

    It only orders shingles so that common ones come last: any order finds the same pairs, this one has small buckets.
    """

    def run(batches):
        total = np.zeros(SKETCH, np.int64)
        for batch in batches:
            for row in utf8_rows(batch.column(text)):
                np.add.at(total, (shingle_set(row, width) % np.uint64(SKETCH)).astype(np.int64), 1)
        blocks = total.reshape(-1, SKETCH_BLOCK)
        some = np.flatnonzero(blocks.any(1))
        yield pa.RecordBatch.from_arrays([pa.array(some), pa.array([blocks[i].tobytes() for i in some.tolist()], pa.binary())], names=["k", "n"])

    def added(batches):
        total: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, n in zip(batch.column("k").to_pylist(), batch.column("n").to_pylist(), strict=True):
                total[k] = total.get(k, 0) + np.frombuffer(n, np.int64)
        logs = [np.log2(np.maximum(n, 1)).astype(np.uint8).tobytes() for n in total.values()]
        yield pa.RecordBatch.from_arrays([pa.array(list(total), pa.int64()), pa.array(logs, pa.binary())], names=["k", "n"])

    blocks = documents.select(text).mapInArrow(run, "k bigint, n binary").repartition("k")
    out = np.zeros((SKETCH // SKETCH_BLOCK, SKETCH_BLOCK), np.uint8)
    for k, n in zip(*(c.to_pylist() for c in blocks.mapInArrow(added, "k bigint, n binary").toArrow().columns), strict=True):
        out[k] = np.frombuffer(n, np.uint8)
    return out.ravel()


def shingle_prints(named: DataFrame, order, width: int, share: tuple[int, int]) -> DataFrame:
    """Per row (rid, sid, id, text) its ids, its set's name, fingerprint, and the prefix of its set in the common order."""
    names = [f"f{i}" for i in range(PRINT_BITS // 64)]
    least, of = share

    def run(batch):
        node, prints, prefix = [], [], []
        for row in utf8_rows(batch.column("text")):
            h = shingle_set(row, width)
            n = len(h)
            node.append(set_name(h))
            prints.append(majority(mixed(h, len(names))))
            first = np.lexsort((h, order.value[(h % np.uint64(SKETCH)).astype(np.int64)]))[: n - -(-n * least // of) + 1]
            prefix.append(h[first].view(np.int64))
        words = np.array(prints, np.uint64).reshape(-1, len(names)).view(np.int64)
        ends = np.concatenate(([0], np.cumsum([len(x) for x in prefix]))).astype(np.int32)
        lists = pa.ListArray.from_arrays(pa.array(ends), pa.array(np.concatenate(prefix)))
        return pa.RecordBatch.from_arrays([*(batch.column(c) for c in ("rid", "sid", "id")), pa.array(node, pa.int64()), *(pa.array(words[:, i]) for i in range(len(names))), lists], names=["rid", "sid", "id", "node", *names, "prefix"])

    return arrow_map(named.select("rid", "sid", "id", "text"), run, "rid bigint, sid bigint, id bigint, node bigint, " + ", ".join(f"{n} bigint" for n in names) + ", prefix array<bigint>")


def with_names(documents: DataFrame, key: str, text: str) -> DataFrame:
    """Adds ``__rid`` and ``__sid``: 128 bits of hash of id and text, which tell rows apart that differ in either."""
    body = F.coalesce(F.col(text), F.lit(""))
    return documents.withColumn("__rid", F.xxhash64(F.col(key), body)).withColumn("__sid", F.xxhash64(F.lit("second"), body, F.col(key)))


def set_links(sets: list[np.ndarray], share: tuple[int, int]) -> list[tuple[int, int]]:
    """Links of a forest over the sets: two sets hang together if a chain of pairs joins them that have the share."""
    least, of = share
    size = np.array([len(x) for x in sets])
    _, tokens = np.unique(np.concatenate(sets), return_inverse=True)
    ends = np.cumsum(size)
    mark = np.zeros(int(tokens.max(initial=-1)) + 1, bool)
    rest, out = np.flatnonzero(size), []
    while len(rest) > 1:
        queue, rest = [int(rest[0])], rest[1:]
        own = np.concatenate([tokens[ends[i] - size[i] : ends[i]] for i in rest])
        while queue and len(rest):
            i = queue.pop()
            mine = tokens[ends[i] - size[i] : ends[i]]
            mark[mine] = True
            both = np.add.reduceat(mark[own], np.cumsum(size[rest]) - size[rest], dtype=np.int64)
            mark[mine] = False
            hit = both * of >= least * (size[rest] + size[i] - both)
            if hit.any():
                out += [(i, int(j)) for j in rest[hit]]
                queue += rest[hit].tolist()
                own, rest = own[np.repeat(~hit, size[rest])], rest[~hit]
    return out


def verified_edges(named: DataFrame, candidates: DataFrame, width: int, share: tuple[int, int], scratch: Scratch) -> DataFrame:
    """Edges (u, v) of forests over the candidates (node, group, rid, sid) whose sets have the share in common."""
    large = scratch.save(candidates.groupBy("group").agg(F.count("*").alias("n")).filter(F.col("n") > SET_ROWS), "large")
    sides = F.ceil(F.col("n") / SET_ROWS).cast("int")
    side = F.coalesce(F.pmod(F.xxhash64("node"), sides).cast("int"), F.lit(0))
    other = F.explode(F.when(F.col("n").isNull(), F.array(F.lit(0))).otherwise(F.sequence(F.lit(0), sides - 1)))
    dealt = candidates.join(large, "group", "left").withColumn("side", side).withColumn("other", other)
    dealt = dealt.select("rid", "sid", "node", "group", F.least("side", "other").alias("x"), F.greatest("side", "other").alias("y"))
    texts = named.select("rid", "sid", "text").join(dealt, ["rid", "sid"]).select("group", "x", "y", "node", "text")

    def linked(held):
        nodes, sets = list(held), list(held.values())
        found = set_links(sets, share) if len(sets) > 1 else []
        if found:
            yield pa.RecordBatch.from_arrays([pa.array([nodes[i] for i, _ in found], pa.int64()), pa.array([nodes[j] for _, j in found], pa.int64())], names=["u", "v"])

    def run(batches):
        now, held = None, {}
        for batch in batches:
            cells = zip(*(batch.column(c).to_pylist() for c in ("group", "x", "y")), strict=True)
            for cell, node, row in zip(cells, batch.column("node").to_pylist(), utf8_rows(batch.column("text")), strict=True):
                if cell != now:
                    yield from linked(held)
                    now, held = cell, {}
                if node not in held:  # equal rows come more than once
                    held[node] = shingle_set(row, width)
        yield from linked(held)
        held = None
        give_back()

    return texts.repartition("group", "x", "y").sortWithinPartitions("group", "x", "y").mapInArrow(run, "u bigint, v bigint")


def similar_rows(documents: DataFrame, *, width: int = 5, share: tuple[int, int] = (4, 5), key: str = "doc_id", text: str = "text") -> DataFrame:
    """Per row its hash name (rid, sid), its id, and the group of rows that it hangs together with (``component``, the name of a set).

    Pairs are linked that have the share of common shingles in all distinct shingles of both (by 64-bit hashes; a set
    is named by 64 bits). Two sets that reach it
    have a shingle in common among the first of each, in any order of all shingles, the common ones last here; those
    are the buckets. Pairs of a bucket whose sets' fingerprints differ in over ``PRINT_RADIUS`` of ``PRINT_BITS`` bits
    are left out. What is left hangs together in candidate groups, within which sets are compared.
    """
    spark: SparkSession = documents.sparkSession
    scratch = Scratch(spark, "similar")
    names = [f"f{i}" for i in range(PRINT_BITS // 64)]
    named = with_names(documents, key, text).select(F.col("__rid").alias("rid"), F.col("__sid").alias("sid"), F.col(key).cast("bigint").alias("id"), F.col(text).alias("text"))
    order = spark.sparkContext.broadcast(common_shingles(documents, width, text))
    every = scratch.save(shingle_prints(named, order, width, share), "every")
    nodes = scratch.save(every.groupBy("node").agg(F.min(F.struct("rid", "sid")).alias("r"), *[F.first(n).alias(n) for n in names], F.first("prefix").alias("prefix")).select("node", "r.*", *names, "prefix"), "nodes")
    prints = scratch.save(every.select("rid", "sid", "id", "node"), "prints")
    scratch.drop(every)
    scratch.release()
    keyed = nodes.select("node", F.explode("prefix").alias("bucket"))
    shared = scratch.save(keyed.groupBy("bucket").agg(F.count("*").alias("_n")).filter("_n > 1").select("bucket"), "shared")
    scratch.release()
    met = scratch.save(keyed.join(shared, "bucket", "left_semi"), "met")
    scratch.drop(shared)
    firsts = scratch.save(nodes.select("node", "rid", "sid", *names), "firsts")
    scratch.drop(nodes)
    scratch.release()
    near = scratch.save(forest_edges(met.join(firsts.select("node", *names), "node"), PRINT_BITS, PRINT_RADIUS, scratch).distinct(), "near")
    scratch.drop(met)
    scratch.release()
    groups = scratch.save(connected_components(near).withColumnRenamed("component", "group").join(firsts.select("node", "rid", "sid"), "node"), "groups")
    scratch.drop(near)
    edges = scratch.save(verified_edges(named, groups, width, share, scratch), "edges")
    scratch.release()
    linked = prints.join(connected_components(edges), "node", "left").select("rid", "sid", "id", F.coalesce("component", "node").alias("component"))
    found = scratch.save(linked, "rows")
    scratch.keep_only(found)
    scratch.release()
    return found


def similar_groups(documents: DataFrame, *, key: str = "doc_id", **options) -> DataFrame:
    """Per document ``component_id``, the smallest id of its group (null where no row of it has one)."""
    rows = similar_rows(documents, key=key, **options)
    return rows.join(rows.groupBy("component").agg(F.min("id").alias("component_id")), "component").select(F.col("id").alias(key), "component_id")


def keep_one(documents: DataFrame, rows: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """One document of each group of ``similar_rows``: that with the smallest id; rows without an id come last, equal ids are told apart by text."""
    first = rows.groupBy("component").agg(F.min(F.struct(F.col("id").isNull().alias("z"), "id", "rid", "sid")).alias("r")).select(F.col("r.rid").alias("__rid"), F.col("r.sid").alias("__sid"))
    kept = with_names(documents, key, text).join(first.distinct(), ["__rid", "__sid"], "left_semi")
    # Of rows that share id and text, one.
    numbered = kept.withColumn("__n", F.row_number().over(Window.partitionBy("__rid", "__sid").orderBy("__rid")))
    return numbered.filter("__n = 1").select(*[F.col(f"`{c}`") for c in documents.columns])


def op2_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents; four-word shingles, 64 bits, radius 4, every pair within it found."""
    found = near_groups(load(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lower(F.lpad(F.hex("f0"), 16, "0")).alias("fingerprint"), "component_id")
