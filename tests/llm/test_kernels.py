"""Kernels of the corpus operators against brute force, without Spark."""

import base64
import random
import sys
from array import array
from collections import Counter

import numpy as np
import pytest
import xxhash

from pagewrap.llm import bpe, decontaminate, htmltext, pseudolm, quality, simhash, suffixdedup, suffixsort, warc


def test_replay_equals_library():
    from pagewrap import _tokenizer_assets
    import tiktoken

    path, pattern = bpe.default_vocabulary()
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(path, "rb"))}
    library = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
    rng = random.Random(5)
    texts = ["", " ", "a" * 3000, "aaaa bbbb aaaa", "<|endoftext|>", "\x00\x01", "  a  b \n c\n\n d e\u00a0 f \u2003g", " x ", "it's  we'll\t 12 345 ,,"] + ["".join(rng.choice("ab cé\n\t 'sll日本😀1290-_thein") for _ in range(rng.randint(0, 80))) for _ in range(3000)]
    c = bpe.codec(path, pattern)
    assert all([p for w in c.words(t) for p in c.split(w)] == c.split(t) and "".join(c.words(t)) == t for t in texts)
    words = sorted({w for t in texts for w in c.words(t)})
    some = dict(zip(words[::3], c.word_ids(words[::3]), strict=True))
    for text, packed in zip(texts, c.encode_all(texts, some), strict=True):
        assert packed == array("I", library.encode_ordinary(text)).tobytes()
        assert c.decode(packed).decode() == text
        assert all(c.alone(p.encode()) == library.encode_ordinary(p) for p in c.split(text)[:3])


@pytest.mark.parametrize("memory", [1, 1 << 20])
def test_suffix_order_and_shared_prefixes(memory):
    rng = random.Random(memory)
    for _ in range(150):
        a = rng.choice([1, 2, 3, 255])
        pieces = [bytes(rng.randint(0, a) for _ in range(rng.randint(0, 30))) for _ in range(rng.randint(0, 4))]
        pieces += [rng.choice(pieces) for _ in range(2 * bool(pieces))]
        t = tuple(x for p in pieces for x in [*(b + 2 for b in p), 1]) + (0,)
        want = sorted(range(len(t) - 1), key=lambda i: t[i:], reverse=True)
        got, shared = [], []
        for p, l in suffixsort.sorted_suffixes(pieces, memory):
            got += p.tolist()
            shared += l.tolist()
        pairs = [(g, s) for g, s in zip(got, shared, strict=True) if g != len(t) - 1]
        assert [g for g, _ in pairs] == want
        for (x, _), (y, s) in zip(pairs, pairs[1:], strict=False):
            assert s == next(k for k in range(len(t) + 1) if t[x + k : x + k + 1] != t[y + k : y + k + 1] or not t[x + k : x + k + 1])


def test_repeated_starts_brute_force():
    rng = random.Random(9)
    base = bytes(rng.randint(97, 99) for _ in range(900))
    pieces = [base[:400], base[100:700], bytes(rng.randint(97, 122) for _ in range(500)), b"ab" * 200, b""]
    count = Counter(p[i : i + 50] for p in pieces for i in range(len(p) - 49))
    for p, flags in zip(pieces, suffixsort.repeated_starts(pieces, 50), strict=True):
        assert [bool(f) for f in flags] == [count[p[i : i + 50]] > 1 for i in range(len(p) - 49)]


def test_anchor_pieces_cover_all_windows(monkeypatch):
    rng = random.Random(2)
    text = bytes(rng.randint(97, 122) for _ in range(3000)) + b"x" * 700 + b"line of text\n" * 80
    whole = suffixdedup.pieces_of(text, 200)
    monkeypatch.setattr(suffixdedup, "CHUNK", 333)
    parts = suffixdedup.pieces_of(text, 200)
    for v, s, n, _, p in (whole, parts):
        assert all((suffixdedup.gram_hashes(np.frombuffer(text[a + k : a + k + suffixdedup.GRAM], np.uint8))[0] == x) for x, a, k in zip(v, s, p, strict=True))
        assert s[0] == 0 and (s[1:] == s[:-1] + n[:-1]).all() and s[-1] + n[-1] == len(text) - 199
    assert (whole[0] == parts[0]).all() and (whole[1] == parts[1]).all() and not (whole[3] & ~parts[3]).any()
    assert len(suffixdedup.pieces_of(b"short", 200)[0]) == 0 and suffixdedup.byte_runs(None, 200) == []


@pytest.mark.parametrize("bits, radius", [(64, 0), (64, 4), (128, 20), (256, 48)])
def test_bit_sliced_links(bits, radius):
    rng = np.random.default_rng(radius)
    words = rng.integers(0, 1 << 63, (260, bits // 64), dtype=np.int64).view(np.uint64)
    for i in range(80, 260):
        words[i] = words[rng.integers(0, 80)]
        for b in rng.integers(0, bits, rng.integers(0, radius + 3)):
            words[i, b // 64] ^= np.uint64(1) << np.uint64(b % 64)
    group = np.sort(rng.integers(0, 3, 260))
    label = simhash.links(group, words, radius)
    far = np.bitwise_count(words[:, None] ^ words[None]).sum(2)
    parent = list(range(260))

    def find(k):
        while parent[k] != k:
            k = parent[k]
        return k

    for i in range(260):
        for j in range(i):
            if group[i] == group[j] and far[i, j] <= radius:
                a, b = find(i), find(j)
                parent[max(a, b)] = min(a, b)
    assert [find(i) for i in range(260)] == label.tolist()


def test_fingerprint_by_definition():
    def plain(text):
        words = [w for w in text.lower().split() if w]
        pieces = [b" ".join(words[k : k + 4]) for k in range(len(words) - 3)] if len(words) > 3 else [b" ".join(words)] if words else []
        h = [xxhash.xxh64_intdigest(p, 42) for p in pieces]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    for t in (b"", b"   ", b"one", b"a b c", b"A b\x0bc d e f g A B c d", "é É ü ü x y z".encode(), b"a a a a a a a"):
        assert int(simhash.fingerprint(t)[0]) == plain(t)


def test_hit_windows_brute_force():
    rng = random.Random(4)
    word = lambda: rng.choice([b"a", b"b", b"c", b"dd"])
    items = [(i, [word() for _ in range(rng.randint(0, 14))]) for i in range(12)]
    assert decontaminate.WindowIndex([(1, [b"a", b"b"])], {}, 1).hits([b"b", b"c", b"a"]) == ([(0, 1), (2, 3)], {"1"})
    index = decontaminate.WindowIndex(items, Counter(x for _, ws in items for x in set(decontaminate.shingles(ws))), 5)
    for _ in range(300):
        doc = [word() for _ in range(rng.randint(0, 40))]
        hit, found = set(), set()
        for i, ws in items:
            k = min(5, len(ws))
            for a in range(len(ws) - k + 1 if k else 0):
                for b in range(len(doc) - k + 1):
                    if doc[b : b + k] == ws[a : a + k]:
                        hit.update(range(b, b + k))
                        found.add(str(i))
        spans, got = index.hits(doc)
        assert got == found and {p for a, b in spans for p in range(a, b)} == hit and decontaminate.merged_length(spans) == len(hit)


PAGE = """<html><head><title>T</title><style>p{}</style><script>var x="</p><p>no</p>";</script></head><body><header><h1>Site</h1></header>
<nav><ul><li><a href=/>Home</a></li></ul></nav><div class="cookie-notice">We use cookies</div><aside class="sidebar"><p>Other things to read here</p></aside>
<article><h1>Head &amp; line</h1><p>First   paragraph with <b>bold</b>text &lt;x&gt;.<p>Second<br>line</p><div class="ad">Buy now</div><form><input>Mail</form></article>
<section id="comments"><p>I think this is a rather long comment by a reader of the page, and it goes on.</p></section><footer>&copy; us</footer></body></html>"""


def test_main_text():
    assert htmltext.main_text(PAGE) == "Head & line First paragraph with boldtext <x>. Second line"
    assert htmltext.main_text("") == "" and htmltext.main_text("<nav>x</nav>") == ""
    assert htmltext.main_text("plain words") == "plain words" and htmltext.main_text("<p>a<p>b</i></p>&nbsp;c") == "a b c"
    assert htmltext.main_text("<div><p>unclosed <a href='x>y'>link</a> text that is long enough to count" ).startswith("unclosed link")
    assert len(htmltext.main_text("<p>" + "word " * 50_000 + "</p>")) == 5 * 50_000 - 1


def test_archive_parser():
    one = b"WARC/1.1\r\nWARC-Type: response\r\nContent-Length: 7\r\n\r\na\r\n\r\nb\x00\r\n\r\n"
    two = b"WARC/1.1\r\nWARC-Type: revisit\r\nContent-Length: 0\r\n\r\n\r\n\r\n"
    got = list(warc.parse_archive(one + two))
    assert [p for _, p in got] == [b"a\r\n\r\nb\x00", b""] and got[1][0][b"warc-type"] == b"revisit"
    import gzip

    packed = gzip.compress(one) + gzip.compress(two)
    for n in (1, 2, 7, 1000):
        assert list(warc.parse_archive(packed[a : a + n] for a in range(0, len(packed), n))) == got
        assert list(warc.parse_archive((one + two)[a : a + n] for a in range(0, len(one + two), n))) == got
    with pytest.raises(ValueError):
        list(warc.parse_archive(one[:-6]))
    assert warc.base32_sha1(b"") == "3I42H3S6NNFQ2MSVX7XZKYAYSCX5QBYJ"


def test_classifier_learns_and_calibrates():
    rng = random.Random(3)
    good = lambda: " ".join(rng.choice(["tree", "river", "stone", "cloud", "walks", "slowly"]) for _ in range(60)).encode()
    bad = lambda: " ".join(rng.choice(["buy", "NOW!!", "###", "free", "$$$"]) for _ in range(60)).encode()
    model = quality.train([(good(), 1) if i % 3 else (bad(), 0) for i in range(300)])
    assert model.scores([good()])[0] > 0.9 and model.scores([bad()])[0] < 0.1 and 0 <= model.scores([b""])[0] <= 1
    assert quality.train([]).scores([b"x"])[0] == 0.5 and quality.train([(b"x", 1)] * 30).scores([b"y"])[0] == 1.0


def test_pseudo_likelihood_is_a_distribution():
    words = pseudolm.Words([(b"a", 50), (b"b", 30), (b"c", 9)], {257 * 257 + c: c % 7 for c in range(pseudolm.RARE)})
    net = pseudolm.Network(words)
    codes = np.arange(1, len(words.counts) + 1)
    near = np.zeros((len(codes), 2 * pseudolm.SIDE), np.int64)
    assert np.exp(net.log_probability(near, codes)).sum() == pytest.approx(1)
    # At first it is the share of each code in the corpus, whatever stands around.
    assert np.allclose(np.exp(net.log_probability(near, codes)), words.counts / words.counts.sum(), atol=1e-5)
    square, met = [np.zeros_like(p) for p in net.parts], [np.zeros(len(p)) for p in net.parts]
    framed = np.array([0, 0, *[1, 2, 3] * 40, 0, 0])
    at = np.flatnonzero(framed)
    for _ in range(60):
        net.step(net.around(framed, at), framed[at], square, met)
    assert np.exp(net.log_probability(net.around(framed, at), framed[at])).mean() > 0.8
    near = net.around(framed, np.full(len(codes), 30))
    assert np.exp(net.log_probability(near, codes)).sum() == pytest.approx(1, abs=1e-4)


def test_pseudo_likelihood_softmaxes_with_and_without_a_shift():
    """Logits are raised as they are where none can leave the range, and shifted elsewhere: both give the same, and none overflows."""
    words = pseudolm.Words([(b"w%d" % i, 90 - i) for i in range(60)], {257 * 257 + c: c % 7 for c in range(pseudolm.RARE)})
    rng = np.random.default_rng(5)
    net = pseudolm.Network(words)
    net.parts[3] += rng.normal(0, 1, net.parts[3].shape).astype(np.float32)
    top, inner, calm_top, calm = net._softmaxes()
    assert calm_top and calm.all()
    h, place = net._hidden(rng.normal(0, 1, (pseudolm.WIDTH, 500)).astype(np.float32)), rng.integers(0, len(top), 500)
    found = []
    for shift in (True, False):
        dh, outer = np.zeros_like(h[: pseudolm.WIDTH]), np.zeros_like(top)
        pseudolm._descend(top, h, place, not shift, dh, outer)
        found.append((pseudolm._chosen(top, h, place, not shift), dh, outer))
    z = (top.astype(float) @ h).T
    p = np.exp(z) / np.exp(z).sum(1, keepdims=True)
    wrong = p - np.eye(len(top))[place]
    for got in found:
        for x, want in zip(got, (np.log(p[np.arange(500), place]), (wrong @ top[:, : pseudolm.WIDTH]).T, wrong.T @ h.T), strict=True):
            assert np.allclose(x, want, atol=1e-3)
    net.parts[4][:, 0] -= 300
    net.parts[6][: net.each, 0] += 300
    assert not net._softmaxes()[2] and not net._softmaxes()[3][0]
    codes = np.arange(1, len(words.counts) + 1)
    assert np.exp(net.log_probability(np.ones((len(codes), 2 * pseudolm.SIDE), np.int64), codes)).sum() == pytest.approx(1, abs=1e-4)


def test_pseudo_likelihood_tokens_meet_few_rows():
    """Groups of frequent codes are small: a token meets a quarter fewer rows than with groups of one size, and none is left out."""
    own = [(b"w%d" % i, 200_000 // (i + 3)) for i in range(4700)]
    words = pseudolm.Words(own, {257 * 257 + c: 2000 for c in range(pseudolm.RARE)})
    net, share = pseudolm.Network(words), words.counts / words.counts.sum()
    rows = [len(net.parts[3]) + (net.group == net.group[i]).sum() for i in range(len(share))]
    assert (share * rows).sum() < 0.75 * 2 * len(share) ** 0.5
    assert net.sizes.sum() == len(share) == len(net.parts[5]) and (np.diff(net.group.astype(int)) >= 0).all()
    assert pseudolm.grouped(np.ones(100)).tolist() == list(range(0, 101, 10)) and pseudolm.grouped(np.ones(3)).tolist() == [0, 2, 3]


def test_pseudo_likelihood_steps_follow_the_gradient():
    """Every part's gradient against finite differences of the whole log-likelihood in 64 bits, boundaries and groups of one included."""
    words = pseudolm.Words([(b"w%d" % i, 900 // (i + 1)) for i in range(40)], {257 * 257 + c: c % 3 for c in range(pseudolm.RARE)})
    rng = np.random.default_rng(3)
    net = pseudolm.Network(words)
    for part in net.parts:
        part += rng.normal(0, 0.2, part.shape).astype(np.float32)
    framed = np.concatenate(([0, 0], rng.integers(1, 60, 30), [0, 0], rng.integers(1, 297, 20), [0, 0]))
    at = np.flatnonzero(framed)

    def loss(parts):
        e, mix, bias, top, top_bias, inner, inner_bias = parts
        hidden = np.tanh(np.stack([np.concatenate([e[framed[i + d]] for d in (-2, -1, 1, 2)]) for i in at]) @ mix + bias)
        out = 0
        for h, code in zip(hidden, framed[at] - 1, strict=True):
            own, a = np.flatnonzero(net.group == net.group[code]), np.exp(top @ h + top_bias[:, 0])
            b = np.exp(inner[own] @ h + inner_bias[own, 0])
            out -= np.log(a[net.group[code]] / a.sum() * b[code - own[0]] / b.sum())
        return out

    before = [p.astype(float) for p in net.parts]
    assert -net.log_probability_in(framed, at).sum() == pytest.approx(loss(before), rel=1e-5)
    square, met = [np.zeros_like(p) for p in net.parts], [np.zeros(len(p)) for p in net.parts]
    net.step_in(framed, at, square, met)
    for k, part in enumerate(before):
        used = np.flatnonzero(met[k])
        for row in rng.choice(used, min(6, len(used)), replace=False):
            x = 0 if k in (4, 6) else rng.integers(pseudolm.WIDTH)
            up, down = ([p.copy() for p in before] for _ in range(2))
            up[k][row, x] += 1e-4
            down[k][row, x] -= 1e-4
            want = (loss(up) - loss(down)) / 2e-4
            assert square[k][row, x] ** 0.5 == pytest.approx(abs(want), rel=2e-3, abs=2e-4), (k, row)
            assert abs(want) < 1e-3 or net.parts[k][row, x] - part[row, x] == pytest.approx(-pseudolm.RATE * np.sign(want), rel=1e-2)
    assert sum(met[0]) == len(framed) and met[3].tolist() == [len(at)] * len(net.parts[3])


def test_pseudo_likelihood_reads_words_without_a_call_for_each():
    texts = [b"", b" A\tb\x0bC\x85d  ", "\u00c4pfel x".encode(), b"\n\r\f", b" ".join(b"%dword%d" % (i % 7, i) for i in range(5000)), b"x" * 3000 + b" x"]
    split = [t.lower().split() for t in texts]
    every = [w for t in split for w in t]
    words = pseudolm.Words([(b"b", 5), (b"x", 3)], {})
    pseudolm.endings()  # made once
    calls = Counter()
    sys.setprofile(lambda _, event, __: calls.update([event]))
    try:
        codes, spell, hashed, doc, at = pseudolm._framed(words, texts)
        alone, same = pseudolm._framed_codes(words, texts)
    finally:
        sys.setprofile(None)
    assert calls["call"] + calls["c_call"] < 2000
    assert doc.tolist() == [i for i, t in enumerate(split) for _ in t] and (at == same).all() and (codes == alone).all()
    assert codes[at].tolist() == [{b"b": 1, b"x": 2}.get(w, 3 + pseudolm.ending(w)) for w in every] and not np.delete(codes, at).any()
    assert dict(zip(every, hashed[at].tolist())).items() == set(zip(every, hashed[at].tolist())) and len(set(hashed[at].tolist())) == len(set(every))
    for w, p in zip(every, spell, strict=True):
        pairs = sum(words.pairs[a, b] for a, b in zip([256, *w], [*w, 256], strict=True)) - words.share[pseudolm.ending(w)]
        assert p == pytest.approx(0 if w in (b"b", b"x") else pairs)


def test_spelling_of_rare_words():
    spelling = Counter()
    for w in [b"abc", b"abd", b"x"]:
        for p, q in zip([256, *w], [*w, 256], strict=True):
            spelling[p * 257 + q] += 1
        spelling[257 * 257 + pseudolm.ending(w)] += 1
    words = pseudolm.Words([(b"the", 5)], spelling)
    code, share, _ = words.look([b"the", b"abc", b"cab", b"zzzzzzzz"])
    assert (code[0], share[0]) == (1, 0.0) and share[1] > share[2] > share[3] and code[1] == 2 + pseudolm.ending(b"abc")
    own = sum(words.pairs[p, q] for p, q in zip([256, *b"cab"], [*b"cab", 256], strict=True)) - words.share[pseudolm.ending(b"cab")]
    assert share[2] == pytest.approx(own) and [x.tolist() for x in words.of([b"abc", b"the", b"the"])[:1]] == [[code[1], 1, 1]]
    assert np.allclose(np.exp(words.pairs).sum(1), 1)


def test_main_text_without_article_element():
    page = "<body><div id=top><a href=/>Home</a> <a href=/b>B</a></div><div class=wrap><h1>Title</h1><div class=text><p>" + "One sentence here. " * 9 + "</p><p>" + "Another one there. " * 7 + "</p></div></div><div class=sidebar><p>Not this</p></div><div><a href=/1>x</a> <a href=/2>y</a></div></body>"
    got = htmltext.main_text(page)
    assert got.startswith("Title One sentence") and got.endswith("there.") and "Not this" not in got and "Home" not in got
    parts = "<body><main><section><p>" + "first part of it " * 9 + "</p></section><section><p>second</p><p>" + "and more text " * 9 + "</p></section></main></body>"
    assert htmltext.main_text(parts).startswith("first part") and "second and more" in htmltext.main_text(parts)


def test_densities_by_definition():
    import math

    rng = random.Random(8)

    def tree_of(depth):
        """(name, kids): kids are strings and trees."""
        return (rng.choice(["div", "section", "a", "ul", "b"]), [rng.choice(["some words ", "x", " ", "rather more text in here "]) if depth == 0 or rng.random() < 0.5 else tree_of(depth - 1) for _ in range(rng.randint(0, 4))])

    def source(t):
        return t if isinstance(t, str) else f"<{t[0]}>{''.join(map(source, t[1]))}</{t[0]}>"

    def figures(t):
        """Characters, tags, and both within links."""
        c = lc = n = ln = 0
        for k in t[1]:
            if isinstance(k, str):
                c += len("".join(k.split()))
            else:
                x = figures(k)
                c, n, lc, ln = c + x[0], n + x[1] + 1, lc + x[2], ln + x[3] + (k[0] == "a")
        return (c, n, c if t[0] == "a" else lc, ln)

    def dens(t, page):
        c, n, lc, ln = figures(t)
        n, share = max(n, 1), page[2] / max(page[0], 1)
        if not c or not share:
            return c / n
        return c / n * math.log(c / max(lc, 1) * n / max(ln, 1), math.log(c / max(c - lc, 1) * lc + share * c + math.e))

    def flat(t):
        yield t
        for k in t[1]:
            if not isinstance(k, str):
                yield from flat(k)

    for _ in range(200):
        body = ("body", [tree_of(4) for _ in range(3)])
        root = htmltext.parse(source(body))
        nodes = htmltext.measure(root)
        page = figures(body)
        mine = [n for n in htmltext._walk(root) if n.name != "#root"]
        want = list(flat(body))
        assert [n.name for n in mine] == [t[0] for t in want] and len(nodes) == len(mine) + 1
        for n, t in zip(mine, want, strict=True):
            assert n.density == pytest.approx(dens(t, page)) and n.total == pytest.approx(sum(dens(k, page) for k in t[1] if not isinstance(k, str)))


def test_main_text_is_found_by_density_alone():
    long, links = "A sentence of the text goes on for a while here. " * 6, "<div><ul><li><a href=/1>first thing</a></li><li><a href=/2>second thing</a></li><li><a href=/3>third</a></li></ul></div>"
    page = f"<body>{links}<div class=x><div><div class=y><h2>Part</h2><p>{long}</p><p>Short.</p><p>{long}</p>{links}</div></div></div><div>All rights <a href=/c>reserved</a></div></body>"
    assert htmltext.main_text(page) == " ".join(f"Part {long}Short. {long}".split())
    # A list of links inside main is no article text, whatever holds it.
    assert "thing" not in htmltext.main_text(f"<body><main>{links}<article><p>{long}</p><p>{long}</p></article></main></body>")
    assert htmltext.main_text("<article><p>Area is <math>x</math> large</p><p class='search-results'>Found things here</p><noscript>or not</noscript></article>") == "Area is x large Found things here or not"


def test_main_text_takes_linear_time_on_stray_tags():
    import time

    began = time.perf_counter()
    assert htmltext.main_text("<b>" * 20_000 + "</x></i>" * 20_000 + "text") == "text"
    assert time.perf_counter() - began < 5


def test_pieces_left_out_share_no_window():
    rng = random.Random(12)
    gram = bytes(rng.randint(97, 122) for _ in range(suffixdedup.GRAM))
    left, right = (bytes(rng.randint(97, 122) for _ in range(200)) for _ in range(2))
    for _ in range(300):
        group = []
        for i in range(rng.randint(1, 6)):
            a, b = rng.randint(0, 168), rng.randint(0, 168)
            own = [bytes(rng.randint(97, 122) for _ in range(200)) for _ in range(2)]
            cut, keep = rng.randint(0, 168), rng.randint(0, 168)  # what it has in common with others
            before, after = (own[0] + left[200 - cut :])[-a:] if a else b"", (right[:keep] + own[1])[: max(b, 168 - a)]
            group.append(((1, i, 0, 0), len(before), before + gram + after))
        stay = {n[1] for n, _, _ in suffixdedup._sharing(group, 200)}
        count = Counter((raw[i : i + 200], n[1]) for n, _, raw in group for i in range(len(raw) - 199))
        owners = Counter(w for w, _ in count)
        assert {i for w, i in count if owners[w] > 1} <= stay
