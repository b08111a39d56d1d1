"""I-Match document fingerprints, DataFrame functions only.

Terms are runs of letters and digits in lower case. Their document frequencies are counted over all documents; the
lexicon holds every term of a band of document frequency (an idf band). As a term of the band is in a least share of
the documents, there are at most (distinct terms of an average document) / ``MIN_SHARE`` of them, however many documents.
A document keeps its distinct terms that are in the lexicon, sorted by hash; each of several random subsets of the
lexicon, of different widths, keeps some of those, and their joint hash is one part of the fingerprint. A term is known
by its 64-bit hash, whose bits say to which subset of each width it belongs. Likeness
of two fingerprints is the share of equal parts among those to which either document contributes a term.

A document without lexicon terms uses all its terms. Null texts count as empty; empty texts have a fingerprint of
empty parts, equal to each other. Equal texts have equal fingerprints. Rows with the same id are ordered by text;
null ids come first. An empty table gives an empty table.
"""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import load

#: Least and greatest share of documents that hold a term of the band; slots in which a term is looked up.
MIN_SHARE, MAX_SHARE, SLOTS = 0.0005, 0.1, 1 << 16
#: Each width deals the lexicon into so many cells, by so many bits of a term's hash from the given one on; the first eight are subsets.
WIDTHS = ((3, 4), (5, 8), (7, 16), (9, 24))
#: Documents in a range of neighbouring ids; ranges at most; and those that one step of the search for a range looks at.
RANGE_ROWS, RANGES, FAN = 2000, 1 << 16, 256


def term_hashes(text: Column) -> Column:
    """Hashes of the distinct terms."""
    words = F.split(F.lower(text), r"[^\p{L}\p{N}]+")
    return F.array_distinct(F.transform(F.filter(words, lambda t: t != ""), lambda t: F.xxhash64(t)))


def slot_of(h: Column) -> Column:
    return F.pmod(h, F.lit(SLOTS)).cast("int")


def lexicon(documents: DataFrame, text: str = "text", min_share: float = MIN_SHARE, max_share: float = MAX_SHARE) -> DataFrame:
    """One row, one column: the hashes of the lexicon's terms, as one array per slot."""
    total = documents.count()
    counts = documents.select(F.explode(term_hashes(F.coalesce(F.col(text), F.lit("")))).alias("h")).groupBy("h").agg(F.count("*").alias("df"))
    band = counts.filter((F.col("df") >= max(2, min_share * total)) & (F.col("df") <= max(2, max_share * total)))
    filled = band.groupBy(slot_of(F.col("h")).alias("slot")).agg(F.collect_list("h").alias("terms"))
    every = documents.sparkSession.range(SLOTS).select(F.col("id").cast("int").alias("slot"), F.array().cast("array<bigint>").alias("terms"))
    slots = filled.unionByName(every).groupBy("slot").agg(F.flatten(F.collect_list("terms")).alias("terms"))
    return slots.agg(F.transform(F.sort_array(F.collect_list(F.struct("slot", "terms"))), lambda s: s["terms"]).alias("lexicon"))


def constant(found: DataFrame) -> Column:
    """The lexicon as a constant: its size is bounded (see above), and lambdas hold no subqueries."""
    return F.from_json(F.lit(json.dumps(found.first().lexicon)), "array<array<bigint>>")


def entered(hashes: Column, words: Column) -> Column:
    """The sorted hashes that a document enters with: its lexicon terms, or all if it has none."""
    own = F.filter(hashes, lambda h: F.array_contains(F.get(words, slot_of(h)), h))
    return F.sort_array(F.when(F.size(own) > 0, own).otherwise(hashes))


def _with_bits(terms: str, at: int, n: int, value: int) -> Column:
    """The terms of a column whose n bits from the given one on have a value."""
    return F.filter(terms, lambda t: F.shiftright(t, at).bitwiseAND(F.lit((1 << n) - 1).cast("bigint")) == value)


def _part(chosen: Column) -> Column:
    return F.when(F.size(chosen) > 0, F.lower(F.substring(F.lpad(F.hex(F.xxhash64(chosen)), 16, "0"), 1, 8))).otherwise("-")


def with_fingerprint(df: DataFrame, kept: str, out: str) -> DataFrame:
    """Adds all parts as one string for the sorted hashes in a column, which goes; ``-`` stands for a subset without terms."""
    # A step each, so that no filter is evaluated twice.
    names = {f"_{out}{bits}": _with_bits(kept, at + 3, bits - 3, 0) if bits > 3 else F.col(kept) for bits, at in WIDTHS}
    df = df.withColumns(names)
    at = {f"_{out}{bits}": at for bits, at in WIDTHS}
    for level in (2, 1, 0):
        held = [c for c in df.columns if c in at]
        df = df.select(*[F.col(f"`{c}`") for c in df.columns if c not in at], *[_with_bits(c, at[c] + level, 1, v).alias(f"{c}{v}") for c in held for v in (0, 1)])
        at = {f"{c}{v}": at[c] for c in held for v in (0, 1)}
    return df.select(*[F.col(f"`{c}`") for c in df.columns if c not in at and c != kept], F.concat_ws(".", *[_part(F.col(c)) for c in at]).alias(out))


def likeness(a: Column, b: Column) -> Column:
    """Share of equal parts among those that either has; 1 for two equal fingerprints."""
    pairs = F.arrays_zip(F.split(a, r"\.").alias("x"), F.split(b, r"\.").alias("y"))
    used = F.filter(pairs, lambda p: (p["x"] != "-") | (p["y"] != "-"))
    same = F.filter(used, lambda p: p["x"] == p["y"])
    return F.when(a == b, 1.0).when(F.size(used) == 0, 0.0).otherwise(F.size(same) / F.greatest(F.size(used), F.lit(1))).cast("double")


def fingerprints(documents: DataFrame, text: str = "text", out: str = "fingerprint") -> DataFrame:
    """Adds the fingerprint of every document under the lexicon of these documents."""
    words = constant(lexicon(documents, text))
    whole = documents.select(F.struct(*[F.col(f"`{c}`") for c in documents.columns if c != out]).alias("_row"), entered(term_hashes(F.coalesce(F.col(text), F.lit(""))), words).alias("_kept"))
    return with_fingerprint(whole, "_kept", out).select("_row.*", out)


def bucket_of(cuts: list[int], name: str) -> Column:
    """Number of the id range that a row falls into; null ids come first."""
    c = F.col(name).cast("bigint")
    if not cuts:
        return F.lit(0)
    table = F.from_json(F.lit(json.dumps([cuts[a : a + FAN] for a in range(0, len(cuts), FAN)])), "array<array<bigint>>")
    block = F.greatest(F.size(F.filter(table, lambda x: x[0] <= c)) - 1, F.lit(0))
    return F.when(c.isNull(), 0).otherwise(block * FAN + F.size(F.filter(F.get(table, block), lambda x: x <= c))).cast("int")


def with_next(documents: DataFrame, key: str = "doc_id", text: str = "text") -> tuple[DataFrame, Window]:
    """Rows (key, text, bucket, ghost) in which a bucket holds a range of ids, and the window that orders it.

    A row with ghost > 0 repeats the first row of what follows the bucket (after the last bucket: the first row of
    all), so that every document has its successor within its bucket.
    """
    ids = documents.select(F.col(key).cast("bigint").alias("i"))
    n = ids.count()
    k = max(1, min(RANGES, n // RANGE_ROWS))
    cuts = sorted({x for x in (ids.select(F.percentile_approx("i", [i / k for i in range(1, k)], min(100 * k, 2_000_000))).first()[0] or [] if k > 1 else [])})
    firsts = {r.b: (r.i, r.z) for r in ids.select(bucket_of(cuts, "i").alias("b"), "i").groupBy("b").agg(F.min("i").alias("i"), F.max(F.col("i").isNull()).alias("z")).collect()}
    order = sorted(firsts)
    base = documents.select(F.col(key), F.coalesce(F.col(text), F.lit("")).alias(text), bucket_of(cuts, key).alias("own"))
    if not order:
        return base.select(key, text, F.col("own").alias("bucket"), F.lit(0).alias("ghost")), Window.partitionBy("bucket").orderBy("ghost", key, text)
    width = order[-1] + 1
    lead, least = [None] * width, [None] * width
    for before, now in zip([order[-1], *order[:-1]], order, strict=True):
        lead[now], least[now] = before, firsts[now][0] if not firsts[now][1] else None
    # Per bucket: the id of its first row and the bucket before it; a bucket of null ids starts with them.
    constant_of = lambda values: F.from_json(F.lit(json.dumps(values)), "array<bigint>")
    first_id = F.get(constant_of(least), F.col("own"))
    before = F.get(constant_of(lead), F.col("own")).cast("int")
    is_first = F.col(key).eqNullSafe(first_id)
    copy = F.struct(before.alias("bucket"), F.when(F.col("own") == order[0], 2).otherwise(1).alias("ghost"))
    spread = base.withColumn("to", F.explode(F.when(is_first, F.array(F.struct(F.col("own").alias("bucket"), F.lit(0).alias("ghost")), copy)).otherwise(F.array(F.struct(F.col("own").alias("bucket"), F.lit(0).alias("ghost"))))))
    return spread.select(key, text, "to.bucket", "to.ghost"), Window.partitionBy("bucket").orderBy("ghost", F.asc_nulls_first(key), text)


def edited_likeness(documents: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Fingerprints of every text and of its edited form, and how alike they and the next document's are."""
    words = constant(lexicon(documents, text))
    rows, order = with_next(documents, key, text)
    half = F.floor(F.char_length(text) / 2).cast("int")
    joined = rows.withColumn("_next", F.lead(text).over(order))
    edited = F.concat(F.substring(F.col(text), F.lit(1), F.char_length(text) - half), F.substring(F.col("_next"), F.lit(1), half))
    kept = joined.withColumn("_edited", F.when(F.col("ghost") == 0, F.coalesce(edited, F.col(text)))).select(
        key, "bucket", "ghost", F.col(text), F.char_length(text).cast("bigint").alias("n_chars"), F.sha2(F.col("_edited").cast("binary"), 256).alias("edited_sha256"),
        entered(term_hashes(F.col(text)), words).alias("_a"), entered(term_hashes(F.col("_edited")), words).alias("_b"),
    )
    printed = with_fingerprint(with_fingerprint(kept, "_a", "fingerprint"), "_b", "edited_fingerprint")
    found = printed.withColumn("_n", F.lead("fingerprint").over(order)).filter("ghost = 0")
    return found.select(key, "n_chars", "edited_sha256", "fingerprint", "edited_fingerprint", likeness(F.col("fingerprint"), F.col("edited_fingerprint")).alias("near_edited"), likeness(F.col("fingerprint"), F.col("_n")).alias("near_next"))


def op1_imatch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents, each against its edited text and the next document."""
    return edited_likeness(load(spark, sf_dir, "documents").select("doc_id", "text"))
