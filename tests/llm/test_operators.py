"""Corpus operators on Spark: odd inputs, brute force on small tables, and the pipeline's stages."""

import hashlib
import math
import os
import random
import zlib
from collections import Counter

import duckdb
import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from pagewrap.llm import bpe, common, components, decontaminate, htmltext, imatch, pseudolm, quality, simhash, suffixdedup, urlfilter, warc
from pagewrap.llm.queries import ORACLES, QUERIES

LONG = " ".join(f"word{i}" for i in range(30_000))
P = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega " * 2
ROWS = [(None, None, None, None, None), (1, None, "en", "s", 0), (2, "", "en", "s", 0), (3, LONG, "en", "s", len(LONG)), (4, P, None, "s", len(P)), (5, P, "en", None, len(P)), (5, P, "en", None, len(P)), (6, "É é ü " + P[:300] + " tail", "de", "s", 310), (7, "<b>", "xx", "s", 3), (-8, " \t\n", "en", "s", 3)]
DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"


@pytest.fixture(scope="module")
def odd(spark, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("odd"))
    extra = spark.createDataFrame(ROWS, DOCS)
    for c in ("score", "fingerprint", "ids", "spans", "items", "v", "h", "n", "rid", "node", "u", "_score"):
        extra = extra.withColumn(c, F.lit(1))
    extra.coalesce(2).write.parquet(f"{d}/documents.parquet")
    pages = [(None, None, None), (1, "http://A.example.net/en/x", "<p>one</p>"), (2, "x.net", "<p>one</p>"), (3, "https://b.example.net", None), (3, "https://b.example.net", None), (4, "ftp://org/fr/1?q#f", ""), (5, "http://q.com/p", '<link rel="canonical" href="http://c.example.com/de/1"><p>é</p>'), (6, "http://c.example.com/de/1#top", "x"), (7, "http://ok.com/1", '<link href="http://y.example.net/en/9" rel=canonical>'), (8, "http://ok.com/2", '<meta http-equiv=refresh content="0;url=/1">')]
    spark.createDataFrame(pages, "page_id bigint, url string, html string").withColumn("host", F.lit("clash")).withColumn("rule", F.lit("clash")).write.parquet(f"{d}/pages.parquet")
    spark.createDataFrame([(1, None), (2, ""), (3, P[:120]), (4, "<B>"), (None, "xyzzy nothing")], "item_id bigint, text string").write.parquet(f"{d}/benchmark.parquet")
    spark.createDataFrame([(4, 1, 0), (5, None, None), (None, 0, 1)], "doc_id bigint, quality int, toxic int").write.parquet(f"{d}/labels.parquet")
    return d


@pytest.fixture(scope="module")
def empty(spark, odd, tmp_path_factory):
    d = str(tmp_path_factory.mktemp("empty"))
    for t in ("documents", "pages", "benchmark", "labels"):
        spark.read.parquet(f"{odd}/{t}.parquet").limit(0).write.parquet(f"{d}/{t}.parquet")
    return d


@pytest.mark.parametrize("name", list(QUERIES))
def test_odd_and_empty_tables(spark, odd, empty, name):
    want = 10
    rows = QUERIES[name](spark, odd).collect()
    assert len(rows) == want
    assert QUERIES[name](spark, empty).count() == 0


@pytest.mark.parametrize("name", list(ORACLES))
def test_equals_sql(spark, sf, name):
    c = duckdb.connect()
    for t in ("documents", "pages", "benchmark", "labels"):
        c.sql(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df, want = QUERIES[name](spark, sf), c.sql(ORACLES[name])
    cols = sorted(df.columns)
    assert sorted(cols) == sorted(want.columns)
    order = [want.columns.index(k) for k in cols]
    assert sorted([tuple(r[k] for k in cols) for r in df.collect()], key=repr) == sorted([tuple(r[i] for i in order) for r in want.fetchall()], key=repr)


def texts(spark, sf):
    return [(r.doc_id, r.text or "") for r in common.load(spark, sf, "documents").select("doc_id", "text").orderBy("doc_id").collect()]


def test_edited_texts(spark, sf):
    t = texts(spark, sf)
    got = {r.doc_id: r for r in imatch.op1_imatch(spark, sf).collect()}
    prints = Counter()
    for k, (d, x) in enumerate(t):
        nxt, half = t[(k + 1) % len(t)][1], len(x) // 2
        edited = x[: len(x) - half] + nxt[:half]
        assert got[d].n_chars == len(x) and got[d].edited_sha256 == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= got[d].near_edited <= 1 and 0 <= got[d].near_next <= 1
        assert edited != x or got[d].near_edited == 1
        prints[x, got[d].fingerprint] += 1
    assert len({x for x, _ in prints}) == len(prints)
    assert sum(r.near_edited for r in got.values()) > 3 * sum(r.near_next for r in got.values())


def test_fingerprints_brute_force(spark, sf):
    """Terms, band, subsets and likeness again in Python; hashes of terms and of lists of them from Spark."""
    import re

    t = texts(spark, sf)
    full = [x[: len(x) - len(x) // 2] + t[(k + 1) % len(t)][1][: len(x) // 2] for k, (_, x) in enumerate(t)]
    split = lambda x: [w for w in dict.fromkeys(re.split(r"[\W_]+", x.lower())) if w]
    df = Counter(w for _, x in t for w in split(x))
    band = {w for w, n in df.items() if max(2, imatch.MIN_SHARE * len(t)) <= n <= max(2, imatch.MAX_SHARE * len(t))}
    every = sorted({w for x in [x for _, x in t] + full for w in split(x)})
    hashed = dict(zip(every, [r.h for r in spark.createDataFrame([(w,) for w in every], "w string").coalesce(1).select(F.xxhash64("w").alias("h")).collect()], strict=True))
    cells = {}

    def parts(x):
        words = split(x)
        own = [w for w in words if w in band] or words
        kept = sorted(hashed[w] for w in own)
        return [tuple(h for h in kept if (h >> at) % (1 << bits) == c) for bits, at in imatch.WIDTHS for c in range(8)]

    lists = [parts(x) for _, x in t], [parts(x) for x in full]
    for p in {p for ps in (*lists[0], *lists[1]) for p in ps if p}:
        cells[p] = None
    names = list(cells)
    joint = spark.createDataFrame([(list(p),) for p in names], "l array<bigint>").coalesce(1).select(F.xxhash64("l").alias("h")).collect()
    cells = {p: f"{r.h & (1 << 64) - 1:016x}"[:8] for p, r in zip(names, joint, strict=True)} | {(): "-"}
    prints = [[".".join(cells[p] for p in ps) for ps in side] for side in lists]

    def like(a, b):
        pairs = [(x, y) for x, y in zip(a.split("."), b.split("."), strict=True) if (x, y) != ("-", "-")]
        return 1.0 if a == b else sum(x == y for x, y in pairs) / len(pairs) if pairs else 0.0

    got = {r.doc_id: (r.fingerprint, r.edited_fingerprint, r.near_edited, r.near_next) for r in imatch.op1_imatch(spark, sf).collect()}
    for k, (d, _) in enumerate(t):
        a, b, c = prints[0][k], prints[1][k], prints[0][(k + 1) % len(t)]
        assert got[d] == (a, b, pytest.approx(like(a, b)), pytest.approx(like(a, c))), d


@pytest.mark.parametrize("fan", [256, 3])
def test_ranges_of_ids(spark, monkeypatch, fan):
    monkeypatch.setattr(imatch, "RANGE_ROWS", 3)
    monkeypatch.setattr(imatch, "FAN", fan)
    df = spark.createDataFrame([(i * i, f"text number {i} of it") for i in range(40)], "doc_id bigint, text string").repartition(5)
    rows, order = imatch.with_next(df)
    got = {r.doc_id: r.n for r in rows.withColumn("n", F.lead("text").over(order)).filter("ghost = 0").collect()}
    assert got == {i * i: f"text number {(i + 1) % 40} of it" for i in range(40)}


def brute_components(prints, radius):
    parent = {d: d for d in prints}

    def find(k):
        while parent[k] != k:
            k = parent[k]
        return k

    ids = sorted(prints)
    for i, a in enumerate(ids):
        for b in ids[:i]:
            if bin(prints[a] ^ prints[b]).count("1") <= radius:
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {d: find(d) for d in ids}


def test_near_groups_brute_force(spark, sf):
    prints = {d: int(simhash.fingerprint(x.encode())[0]) for d, x in texts(spark, sf)}
    got = {r.doc_id: (int(r.fingerprint, 16), r.component_id) for r in simhash.op2_simhash(spark, sf).collect()}
    want = brute_components(prints, 4)
    assert got == {d: (prints[d], want[d]) for d in prints}


def test_hot_buckets_are_dealt_out(spark, sf, monkeypatch):
    monkeypatch.setattr(simhash, "CELL_ROWS", 5)
    prints = {d: int(simhash.fingerprint(x.encode())[0]) for d, x in texts(spark, sf)}
    got = simhash.near_groups(common.load(spark, sf, "documents"), radius=24, blocks=25, per_key=1)
    want = brute_components(prints, 24)
    assert {r.doc_id: r.component_id for r in got.collect()} == want


def test_repeats_brute_force(spark, sf):
    t = texts(spark, sf)
    count = Counter(b[i : i + 200] for _, x in t for b in [x.encode()] for i in range(len(b) - 199))
    got = {r.doc_id: r for r in suffixdedup.op6_suffix_dedup(spark, sf).collect()}
    for d, x in t:
        b = x.encode()
        cover = bytearray(len(b))
        for i in range(len(b) - 199):
            if count[b[i : i + 200]] > 1:
                cover[i : i + 200] = b"\x01" * 200
        kept = bytes(c for c, f in zip(b, cover, strict=True) if not f)
        spans = sum(f and (not i or not cover[i - 1]) for i, f in enumerate(cover))
        assert (got[d].n_bytes, got[d].n_removed, got[d].n_spans, got[d].kept_sha256) == (len(b), sum(cover), spans, hashlib.sha256(kept).hexdigest())


def test_self_repeats_and_cut_characters(spark):
    rows = [(1, "é" * 300 + "x"), (2, "abc" * 200), (3, "q" * 199), (4, "unique " + "".join(chr(200 + i) for i in range(300)))]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r.doc_id: r.n_removed for r in suffixdedup.repeat_digests(df).collect()}
    assert got == {1: 600, 2: 600, 3: 0, 4: 0}
    assert {r.doc_id: r.text for r in suffixdedup.remove_repeats(df).collect()} == {1: "x", 2: "", 3: "q" * 199, 4: rows[3][1]}


def test_archives_round_trip(spark, odd, tmp_path):
    pages = common.load(spark, odd, "pages").select("page_id", "url", "html")
    for packed in (True, False):
        path = str(tmp_path / str(packed))
        warc.write_archives(pages, path, compressed=packed)
        rows = warc.read_archives(spark, path).collect()
        assert Counter((r.record_type, r.refers_to) for r in rows if r.page_id in (1, 2)) == {("response", None): 1, ("revisit", 1): 1}
        assert all((r.payload is None) == (r.record_type == "revisit") for r in rows) and len(rows) == 10
    html = {r.page_id: r.html or "" for r in pages.collect()}
    for r in warc.op7_warc(spark, odd).collect():
        assert (r.payload_bytes, r.payload_digest) == (len(html[r.page_id].encode()), warc.base32_sha1(html[r.page_id].encode()))
    assert warc.resolve_revisits(warc.payload_headers(pages), 1000).filter("refers_to IS NOT NULL").count() == 0


def test_revisits_brute_force(spark, sf, tmp_path):
    pages = common.load(spark, sf, "pages").select("page_id", "url", "html")
    pages = pages.unionByName(pages.filter("page_id % 3 = 0").withColumn("page_id", F.col("page_id") + 1000)).unionByName(spark.createDataFrame([(2000, None, None), (2001, "u", ""), (1999, "v", "é" * 500_000)], pages.schema)).repartition(3)
    rows = pages.collect()
    first = {}
    for r in rows:
        first[r.html or ""] = min(first.get(r.html or "", r.page_id), r.page_id)
    pages.write.parquet(f"{tmp_path}/pages.parquet")
    got = {r.page_id: r for r in warc.op7_warc(spark, str(tmp_path)).collect()}
    assert len(got) == len(rows)
    for r in rows:
        body, at = (r.html or "").encode(), first[r.html or ""]
        want = (len(body), warc.base32_sha1(body), "response" if at == r.page_id else "revisit", None if at == r.page_id else at)
        assert (got[r.page_id].payload_bytes, got[r.page_id].payload_digest, got[r.page_id].record_type, got[r.page_id].refers_to) == want
    # Bounded archives, one member for each record, and only those that the manifest names.
    manifest = warc.write_archives(pages, f"{tmp_path}/w", file_bytes=8_000).collect()
    assert len(manifest) > 5 and sum(m.records for m in manifest) == len(rows)
    with open(f"{tmp_path}/w/archives/stray.warc.gz", "wb") as stray:
        stray.write(b"half a rec")
    assert warc.read_archives(spark, f"{tmp_path}/w").count() == len(rows)
    m = max(manifest, key=lambda m: m.records)
    data, members = open(f"{tmp_path}/w/archives/{m.file}", "rb").read(), 0
    while data:
        one = zlib.decompressobj(31)
        one.decompress(data)
        data, members = one.unused_data, members + 1
    assert members == m.records


def test_aliases_carry_decisions(spark, odd):
    got = {r.page_id: (r.host, r.path, r.rule, r.verdict) for r in urlfilter.op4_url_filter(spark, odd).collect()}
    assert got[1] == ("a.example.net", "/en/x", "example.net/en/", "allow") and got[2] == ("", "", None, "allow")
    assert got[3] == ("b.example.net", "", None, "allow") and got[4] == ("org", "/fr/1", "org/fr/", "allow")
    assert got[5][3] == "block" and got[6][3] == "block"
    assert got[7][3] == "allow" and got[8][3] == "allow"
    told = spark.createDataFrame([("http://ok.com/2", "http://evil.net/z")], "source string, target string")
    assert {r.page_id: r.verdict for r in urlfilter.judge(common.load(spark, odd, "pages"), redirects=told).collect()}[8] == "allow"  # its component has an explicit allow
    assert {r.page_id: r.verdict for r in urlfilter.judge(common.load(spark, odd, "pages"), html=None, redirects=told).collect()}[8] == "block"


LINKS = [
    ("http://a.com/x/y/one?q=1", "two.html", "http://a.com/x/y/two.html"), ("http://a.com/x/y/one", "../z/./w", "http://a.com/x/z/w"), ("http://a.com", "p", "http://a.com/p"),
    ("http://a.com/x/y", "?p=2&amp;q=3", "http://a.com/x/y?p=2&q=3"), ("http://a.com/x/", "../../..", "http://a.com/"), ("https://a.com/x", "//b.net/k#f", "https://b.net/k"),
    ("http://a.com/x", "/r/s/../t/.", "http://a.com/r/t/"), ("http://a.com/x", "HTTP://B.net/K", "http://b.net/K"), ("http://a.com/x", "mailto:a@b.net", None), ("http://a.com/x", "#top", None),
]


def test_references_are_resolved(spark, tmp_path):
    tags = ["<link rel='nofollow canonical' href='{}'>", '<link href={} rel=CANONICAL>', "<meta http-equiv=\"Refresh\" content=\"0; url={}\">"]
    for tag in tags:
        page = spark.createDataFrame([(u, f"<link rel=alternate href=/no><meta name=x content='url=/no'>{tag.format(r)}") for u, r, _ in LINKS], "url string, html string")
        got = sorted((r.u, r.v) for r in urlfilter.page_edges(page).collect())
        assert got == sorted((u, v) for u, r, v in LINKS if v and u != v)
    # Two links of one page; and SQL finds the same.
    rows = [(i, u, tags[i % 3].format(r)) for i, (u, r, _) in enumerate(LINKS)] + [(100 + i, v, "") for i, (_, _, v) in enumerate(LINKS) if v] + [(200, "http://two.com/a", tags[0].format("/b") + tags[1].format("http://x.net/")), (201, "http://two.com/b", ""), (202, None, None)]
    spark.createDataFrame(rows, "page_id bigint, url string, html string").write.parquet(f"{tmp_path}/pages.parquet")
    c = duckdb.connect()
    c.sql(f"CREATE VIEW pages AS SELECT * FROM '{tmp_path}/pages.parquet/*.parquet'")
    want = c.sql(urlfilter.ORACLE_SQL)
    got = urlfilter.op4_url_filter(spark, str(tmp_path))
    assert sorted(map(repr, got.select(*want.columns).collect())) == sorted(map(repr, [type(got.first())(**dict(zip(want.columns, r, strict=True))) for r in want.fetchall()]))
    assert {r.page_id: r.verdict for r in got.collect()}[201] == "block"


def test_components(spark):
    edges = spark.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101), (102, 101), (7, 7), (None, 3)], "u bigint, v bigint")
    got = {r.node: r.component for r in components.connected_components(edges).collect()}
    assert got == {**{i: 0 for i in range(61)}, 100: 100, 101: 100, 102: 100}
    assert components.connected_components(edges.limit(0)).count() == 0


def test_benchmark_in_blocks(spark, sf):
    docs, items = common.load(spark, sf, "documents"), common.load(spark, sf, "benchmark")
    a = sorted(map(repr, decontaminate.digests(decontaminate.find_hits(docs, items)).collect()))
    assert a == sorted(map(repr, decontaminate.digests(decontaminate.find_hits(docs, items, block_bytes=600)).collect()))
    assert any("contaminated=True" in x for x in a)


def test_items_without_an_id(spark):
    docs = spark.createDataFrame([(1, "a b c d e"), (None, "x a b c y"), (3, None)], "doc_id bigint, text string")
    items = spark.createDataFrame([(None, "a b c"), (None, None), (7, "d")], "item_id bigint, text string")
    got = {r.doc_id: (r.n_words, r.n_hit, r.n_items, r.contaminated) for r in decontaminate.digests(decontaminate.find_hits(docs, items)).collect()}
    assert got == {1: (5, 4, 1, True), None: (5, 3, 0, True), 3: (0, 0, 0, False)}


def test_held_out_quality(spark):
    d = "/root/testdata/sf0.01"
    label = {r.doc_id: r.quality for r in common.load(spark, d, "labels").collect()}
    rows = [(r.score, r.predicted, label[r.doc_id]) for r in quality.op3_quality(spark, d).collect() if r.held_out and r.doc_id in label]
    good, bad = [s for s, _, y in rows if y], [s for s, _, y in rows if not y]
    assert sum(g > b for g in good for b in bad) / max(1, len(good) * len(bad)) > 0.9
    assert sum(p for _, p, y in rows if y) >= 0.97 * len(good)


@pytest.mark.parametrize("often, pack, bucket", [(1000, 1 << 21, 1 << 20), (3, 2000, 5000)])
def test_pseudo_likelihood_brute_force(spark, sf, monkeypatch, often, pack, bucket):
    monkeypatch.setattr(pseudolm, "OFTEN", often)
    monkeypatch.setattr(pseudolm, "PACK", pack)
    monkeypatch.setattr(pseudolm, "BUCKET", bucket)
    docs = common.load(spark, sf, "documents").select("doc_id", "text")
    docs = docs.unionByName(docs.filter("doc_id % 10 = 0"))  # equal rows
    model = pseudolm.fit(docs)
    got = {r.doc_id: r for r in pseudolm.score(docs, model).collect()}
    rows = [(r.doc_id, r.text or "") for r in docs.collect()]
    assert pseudolm.score(docs, model).count() == len(rows)
    windows, around = Counter(), Counter()
    framed = [(d, [b"", b"", *x.encode().lower().split(), b"", b""]) for d, x in rows]
    for _, w in framed:
        for i in range(2, len(w) - 2):
            windows[tuple(w[i - 2 : i + 3])] += 1
            around[w[i - 2], w[i - 1], w[i + 1], w[i + 2]] += 1
    for d, w in framed:
        _, logp, _, _ = model.score([b" ".join(w[2:-2])])
        total = 0.0
        for i, p in zip(range(2, len(w) - 2), logp, strict=True):
            c, e = windows[tuple(w[i - 2 : i + 3])] - 1, around[w[i - 2], w[i - 1], w[i + 1], w[i + 2]] - 1
            total += math.log((c + pseudolm.K * math.exp(p)) / (e + pseudolm.K)) if e else p
        assert got[d].n_tokens == len(w) - 4 and got[d].pseudo_log_likelihood == pytest.approx(total, rel=1e-4, abs=1e-3)


def test_words_are_counted_by_column(spark, sf, monkeypatch):
    rows = [*(x for _, x in texts(spark, sf)), None, "", " \n", "\x0bA\x0ca\u00a0\u00c4 \u00e4\x1f A" + "b" * 5000]
    docs = spark.createDataFrame([(i, x) for i, x in enumerate(rows)], "doc_id bigint, text string").repartition(3)
    want = Counter(w for x in rows for w in (x or "").encode().lower().split())
    for group in (pseudolm.GROUP, 3000):  # a batch counted at once, and in many parts
        monkeypatch.setattr(pseudolm, "GROUP", group)
        got = pseudolm.word_counts(docs).collect()
        assert len(got) == len(want) and {bytes(r.w): r.n for r in got} == want
    for empty in (docs.filter("doc_id < 0"), docs.filter("trim(text) = '' OR text IS NULL")):
        assert pseudolm.word_counts(empty).count() == 0


def test_pseudo_likelihood_prefers_order(spark, sf):
    model = pseudolm.fit(common.load(spark, sf, "documents"))
    real = [x for _, x in texts(spark, sf) if len(x.split()) > 50][:80]
    wins = sum(model.score([x.encode()])[1].mean() > model.score([" ".join(sorted(x.split())).encode()])[1].mean() for x in real)
    assert wins > 0.6 * len(real), wins


def test_pseudo_likelihood_uses_what_stands_around_and_knows_copies(spark):
    sf = "/root/testdata/sf0.01"
    rows = texts(spark, sf)
    model = pseudolm.fit(common.load(spark, sf, "documents").select("doc_id", "text"))
    untrained = pseudolm.Network(model.words)
    real = [x for _, x in rows if len(x.split()) > 50][:200]
    gain = [model.score([x.encode()])[1].mean() - pseudolm.Model(model.words, untrained, 0).score([x.encode()])[1].mean() for x in real]
    assert sum(gain) > 0.2 * len(real)  # what stands around says more than the share in the corpus alone
    times = Counter(x for _, x in rows)
    mean = {r.doc_id: r.mean_log_probability for r in pseudolm.op5_pseudo_lm(spark, sf).collect()}
    copies = [mean[d] for d, x in rows if times[x] > 1 and len(x.split()) > 20]
    others = sorted(mean[d] for d, x in rows if times[x] == 1 and len(x.split()) > 20)
    assert copies and sorted(copies)[len(copies) // 10] > others[len(others) * 3 // 4]


def test_pseudo_likelihood_is_trained_on_every_token(spark, monkeypatch):
    monkeypatch.setattr(pseudolm, "LEAST_STEPS", 1)
    text = " ".join(f"w{i % 64}" for i in range(6400))
    model = pseudolm.fit(spark.createDataFrame([(1, text)], "doc_id bigint, text string"))
    codes = model.words.of([f"w{i}".encode() for i in range(64)])[0]
    assert len(set(codes.tolist())) == 64 and all(model.network.parts[5][c - 1].any() for c in codes)


def test_common_shingles_are_counted_over_all_texts(spark):
    rows = [f"one two three four five{i}" for i in range(40)] + ["a b c d e", "a b c d e f", "", None] * 4
    docs = spark.createDataFrame([(i, x) for i, x in enumerate(rows)], "doc_id bigint, text string").repartition(3)
    count = Counter(int(h) % simhash.SKETCH for x in rows for h in simhash.shingle_set((x or "").encode(), 5))
    want = np.zeros(simhash.SKETCH, np.uint8)
    for slot, n in count.items():
        want[slot] = int(math.log2(n))
    assert (simhash.common_shingles(docs, 5, "text") == want).all() and want.max() == 3


def test_ids_round_trip(spark, odd):
    df = common.load(spark, odd, "documents").select("doc_id", "text", "ids")
    back = bpe.decode(bpe.encode(df))
    assert back.filter(F.coalesce("text", F.lit("")) != F.col("bytes").cast("string")).count() == 0
    assert bpe.encode_decode(df).filter("size(ids) = 0").count() == 3


@pytest.mark.parametrize("frequent", [bpe.FREQUENT_WORDS, 50])
def test_digests_equal_library(spark, sf, monkeypatch, frequent):
    import base64
    from array import array

    from pagewrap import _tokenizer_assets
    import tiktoken

    monkeypatch.setattr(bpe, "FREQUENT_WORDS", frequent)
    path, pattern = bpe.default_vocabulary()
    with open(path, "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    got = {r.doc_id: (r.n_tokens, r.ids_sha256, r.decoded_sha256) for r in bpe.op10_byte_bpe(spark, sf).collect()}
    want = {d: library.encode_ordinary(x) for d, x in texts(spark, sf)}
    assert got == {d: (len(want[d]), hashlib.sha256(array("I", want[d]).tobytes()).hexdigest(), hashlib.sha256(x.encode()).hexdigest()) for d, x in texts(spark, sf)}


def test_driver_holds_no_object_for_each_frequent_word(spark):
    """Frequent words pass through the driver as columns; tasks make the same table of them as before."""
    import tracemalloc

    df = spark.range(200).select(F.concat_ws(" ", F.transform(F.sequence(F.lit(0), F.lit(299)), lambda i: F.concat(F.lit("w"), F.hex(F.xxhash64("id", i))))).alias("text"))
    bpe.frequent_words(df.limit(1), "text", None)
    tracemalloc.start()
    shared = bpe.frequent_words(df, "text", None)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    n = shared.value.columns.num_rows
    assert n > 50_000 and peak < 2 * shared.value.columns.nbytes
    codec = bpe.codec(*bpe.default_vocabulary())
    table = shared.value.table
    assert len(table) == n + len(codec.whole) and shared.value.columns is None and all(table[w] == i for w, i in codec.whole.items())
    some = [w for w in list(table) if w not in codec.whole][:500]
    assert [table[w] for w in some] == codec.word_ids(some)


def test_training_gives_back_memory(spark, monkeypatch):
    """The driver holds two bytes for every word and shape of the sample, and gives freed memory back after training."""
    held, given, vectors = [], [], quality.word_vectors
    monkeypatch.setattr(quality, "word_vectors", lambda sequences, *a: (held.extend(s.itemsize for s in sequences), vectors(sequences, *a))[1])
    monkeypatch.setattr(quality, "give_back", lambda: given.append(1), raising=False)
    docs = spark.range(200).select(F.col("id").alias("doc_id"), F.concat_ws(" ", F.lit("some words of number"), F.hex("id"), F.when(F.col("id") % 2 == 0, "good").otherwise("bad")).alias("text"))
    model = quality.fit(docs, docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("quality")))
    assert model.net is not None and held and max(held) <= 2 and given


def test_pages_main_text_columns(spark, odd):
    assert htmltext.op9_html_text(spark, odd).columns == ["page_id", "url", "text", "n_chars"]


def test_pipeline_stages(spark, sf, odd):
    docs = common.load(spark, sf, "documents")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality", "simhash", "suffix", "decontaminate", "bpe"]
    before = docs
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES):
        after = common.Scratch(spark, "t").save(stage(spark, before, sf))
        if k < 4:
            assert after.columns == docs.columns and after.dtypes == docs.dtypes
        rows = after.count()
        assert 0 < rows <= before.count() and after.select("doc_id").distinct().count() == rows
        if name == "decontaminate":
            assert decontaminate.digests(decontaminate.find_hits(after, common.load(spark, sf, "benchmark"))).filter("contaminated").count() == 0
        if name == "suffix":
            assert rows == before.count()
        before = after
    assert before.filter(F.size("ids") != F.col("n_tokens")).count() == 0
    assert corpus_pipeline.run(spark, odd).count() > 0


def test_entry_without_the_subpackage(tmp_path):
    import shutil
    import subprocess
    import sys

    root = os.path.dirname(os.path.abspath(corpus_pipeline.__file__))
    shutil.copytree(f"{root}/pagewrap", tmp_path / "pagewrap", ignore=shutil.ignore_patterns("llm", "__pycache__"))
    shutil.copy(f"{root}/__spark_entry__.py", tmp_path)
    code = "import __spark_entry__ as e; assert 'lub_laws' in e.queries() and not any(n.startswith('op') and n[2].isdigit() for n in e.queries())"
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    subprocess.run([sys.executable, "-c", code], cwd=tmp_path, check=True, env=env)


def test_hot_anchors_are_cut_into_windows(spark, sf, monkeypatch):
    want = sorted(map(repr, suffixdedup.op6_suffix_dedup(spark, sf).collect()))
    monkeypatch.setattr(suffixdedup, "HOT_PIECES", 1)
    assert sorted(map(repr, suffixdedup.op6_suffix_dedup(spark, sf).collect())) == want


def test_near_duplicates_of_the_pipeline_brute_force(spark, monkeypatch):
    rng, rows = random.Random(5), []
    for n in (3, 6, 9, 14, 40, 60, 104, 204):
        for _ in range(6):
            base = [f"w{rng.randrange(9999)}" for _ in range(n)]
            for edits in range(0, n // 10 + 2):
                words = base[:]
                for at in rng.sample(range(n), edits):
                    words[at] = f"x{rng.randrange(9999)}"
                rows.append((len(rows), " ".join(words[: n - rng.randrange(2)])))
    line = "one line that is said over and over again "
    rows += [(len(rows) + i, line * (30 + i) + " ".join(f"v{rng.randrange(9999)}" for _ in range(30))) for i in range(6)]
    sets = {d: set(zip(*(w[i:] for i in range(5)))) or {tuple(w)} for d, x in rows for w in [x.split()]}
    want = {d: d for d in sets}
    linked = 0
    for a in sets:
        for b in range(a):
            if 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                linked += sets[a] != sets[b]
                x, y = sorted((want[a], want[b]))
                want = {d: x if c == y else c for d, c in want.items()}
    assert linked > 40
    df = spark.createDataFrame(rows, "doc_id bigint, text string").repartition(3)
    for cells in ((4096, 2048), (5, 4)):
        monkeypatch.setattr(simhash, "CELL_ROWS", cells[0])
        monkeypatch.setattr(simhash, "SET_ROWS", cells[1])
        assert {r.doc_id for r in corpus_pipeline.one_of_each_group(spark, df, "").collect()} == set(want.values())
    assert {r.doc_id: r.component_id for r in simhash.similar_groups(df, **corpus_pipeline.NEAR).collect()} == want


def test_lexicon_is_the_whole_band(spark):
    shared, often = [f"s{i}" for i in range(6000)], [f"o{i}" for i in range(3)]
    rows = [(i, " ".join(often + ([*shared, f"own{i}"] if i < 2 else [f"own{i}"]))) for i in range(20)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    words = imatch.lexicon(df)
    assert sum(map(len, words.first().lexicon)) == 6000 and len(words.first().lexicon) == imatch.SLOTS
    kept = df.select("doc_id", F.size(imatch.entered(imatch.term_hashes(F.col("text")), imatch.constant(words))).alias("n")).collect()
    assert {r.doc_id: r.n for r in kept} == {i: 6000 if i < 2 else 4 for i in range(20)}


def test_rows_without_an_id_are_not_lost(spark):
    words = lambda k: " ".join(f"w{k}x{i}" for i in range(30))
    rows = [(None, words(1)), (None, words(2)), (None, words(3)), (7, words(4)), (None, words(4)), (8, words(5)), (8, words(6)), (9, words(7)), (9, words(7)), (4, words(7) + " end")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("lang", F.lit("en")).repartition(3)
    kept = corpus_pipeline.one_of_each_group(spark, df, "")
    assert kept.columns == df.columns
    assert sorted(map(repr, ((r.doc_id, r.text) for r in kept.collect()))) == sorted(map(repr, [(None, words(1)), (None, words(2)), (None, words(3)), (7, words(4)), (8, words(5)), (8, words(6)), (4, words(7) + " end")]))
    groups = Counter((r.doc_id, r.component_id) for r in simhash.similar_groups(df).collect())
    assert groups == {(None, None): 3, (7, 7): 1, (None, 7): 1, (8, 8): 2, (9, 4): 2, (4, 4): 1}
    near = Counter((r.doc_id, r.component_id) for r in simhash.near_groups(df).collect())
    assert near[(None, None)] == 3 and near[(None, 7)] == 1 and near[(7, 7)] == 1
    wide = Counter((r.doc_id, r.component_id) for r in simhash.near_groups(df, bits=128, radius=3, blocks=4, per_key=1).collect())
    assert wide[(None, None)] == 3 and wide[(None, 7)] == 1


def test_pipeline_on_odd_and_empty_tables(spark, odd, empty):
    rows = corpus_pipeline.run(spark, odd).collect()
    assert {r.doc_id for r in rows} <= {None, 1, 2, 3, 4, 5, 6, 7, -8} and len({r.doc_id for r in rows}) == len(rows)
    # All texts but those of 3 to 7 are empty: one of them stays, that with the smallest id.
    assert -8 in {r.doc_id for r in rows} and 1 not in {r.doc_id for r in rows} and None not in {r.doc_id for r in rows}
    assert all(r.n_tokens == len(r.ids) and r.n_chars == len(r.text) for r in rows if r.doc_id == 3)
    assert corpus_pipeline.run(spark, empty).count() == 0


def test_odd_values(spark, odd):
    """What each query gives for null and empty texts, repeated rows and rows without an id."""
    docs = lambda name: {(r.doc_id, k): r for k, r in enumerate(QUERIES[name](spark, odd).collect())}
    of = lambda rows, d: [r for (k, _), r in rows.items() if k == d]
    one, two, three, five, six, ten = docs("op1_imatch"), docs("op2_simhash"), docs("op3_quality"), docs("op5_pseudo_lm"), docs("op6_suffix_dedup"), docs("op10_byte_bpe")
    assert [r.n_chars for r in of(one, 1) + of(one, None) + of(one, 3)] == [0, 0, len(LONG)] and of(one, 1)[0].fingerprint == of(one, 2)[0].fingerprint
    assert {r.component_id for d in (None, 1, 2, -8) for r in of(two, d)} == {-8} and {r.fingerprint for d in (None, 1, 2, -8) for r in of(two, d)} == {"0" * 16}
    assert [r.component_id for r in of(two, 5) + of(two, 4)] == [4, 4, 4]
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.3) for r in three.values()) and len({r.score for r in of(three, 5)}) == 1
    assert [(r.n_tokens, r.pseudo_log_likelihood, r.pseudo_perplexity) for r in of(five, 1)] == [(0, 0.0, 1.0)] and of(five, 3)[0].n_tokens == 30_000
    assert [(r.n_bytes, r.n_removed, r.n_spans) for r in of(six, 1) + of(six, 3)] == [(0, 0, 0), (len(LONG), 0, 0)]
    assert [(r.n_removed, r.n_spans) for r in of(six, 5)] == [(len(P), 1)] * 2
    assert [(r.n_tokens, r.decoded_sha256) for r in of(ten, 1)] == [(0, hashlib.sha256(b"").hexdigest())] and of(ten, 3)[0].decoded_sha256 == hashlib.sha256(LONG.encode()).hexdigest()
    eight = {r.doc_id: r for r in decontaminate.op8_decontamination(spark, odd).collect()}
    assert (eight[5].n_items, eight[5].contaminated, eight[1].n_words, eight[7].items_sha256) == (1, True, 0, hashlib.sha256(b"4").hexdigest())
    nine = {r.page_id: (r.text, r.n_chars) for r in htmltext.op9_html_text(spark, odd).collect()}
    assert nine[1] == ("one", 3) and nine[3] == nine[None] == nine[4] == ("", 0) and nine[5] == ("é", 1)


def test_pipeline_brute_force(spark, sf):
    """Every stage on its own input against plain Python."""
    import base64

    from pagewrap import _tokenizer_assets
    import tiktoken

    docs = common.load(spark, sf, "documents")
    stages = dict(corpus_pipeline.STAGES)
    rows = {r.doc_id: r for r in docs.collect()}
    model = quality.fit(docs, common.load(spark, sf, "labels"))
    good = common.Scratch(spark, "t").save(stages["quality"](spark, docs, sf))
    left = {d: r.text or "" for d, r in rows.items() if model.scores([(r.text or "").encode()])[0] >= quality.THRESHOLD}
    assert {r.doc_id: r.text or "" for r in good.collect()} == left

    sets = {d: set(zip(*(w[i:] for i in range(5)))) or {tuple(w)} for d, x in left.items() for w in [x.encode().lower().split()]}
    group = {d: d for d in sets}
    for a in sets:
        for b in sets:
            if b < a and 5 * len(sets[a] & sets[b]) >= 4 * len(sets[a] | sets[b]):
                x, y = sorted((group[a], group[b]))
                group = {d: x if g == y else g for d, g in group.items()}
    single = common.Scratch(spark, "t").save(stages["simhash"](spark, good, sf))
    left = {d: left[d] for d in set(group.values())}
    assert {r.doc_id: r.text or "" for r in single.collect()} == left

    count = Counter(b[i : i + 200] for x in left.values() for b in [x.encode()] for i in range(len(b) - 199))

    def cut(b):
        cover = bytearray(len(b))
        for i in range(len(b) - 199):
            if count[b[i : i + 200]] > 1:
                cover[i : i + 200] = b"\x01" * 200
        return bytes(c for c, f in zip(b, cover, strict=True) if not f).decode("utf-8", "ignore")

    plain = common.Scratch(spark, "t").save(stages["suffix"](spark, single, sf))
    left = {d: cut(x.encode()) for d, x in left.items()}
    assert {r.doc_id: (r.text, r.n_chars) for r in plain.collect()} == {d: (x, len(x)) for d, x in left.items()}

    windows = set()
    for r in common.load(spark, sf, "benchmark").collect():
        w = decontaminate.words_of((r.text or "").encode())
        windows |= {tuple(w[i : i + 10]) for i in range(max(1, len(w) - 9))} if w else set()
    hit = lambda w: any(tuple(w[i : i + k]) in windows for k in {len(x) for x in windows} for i in range(len(w) - k + 1))
    clean = common.Scratch(spark, "t").save(stages["decontaminate"](spark, plain, sf))
    left = {d: x for d, x in left.items() if not hit(decontaminate.words_of(x.encode()))}
    assert {r.doc_id: r.text for r in clean.collect()} == left

    with open(bpe.default_vocabulary()[0], "rb") as lines:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines)}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    want = {d: (x, library.encode_ordinary(x)) for d, x in left.items()}
    assert {r.doc_id: (r.text, r.ids) for r in stages["bpe"](spark, clean, sf).collect()} == want
    assert {r.doc_id: (r.text, r.ids) for r in corpus_pipeline.run(spark, sf).collect()} == want
