"""Worked examples, algebra and search, without Spark."""

import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from pagewrap.kernel import lattice, match, parse, tree, ufre
from pagewrap.kernel.ufre import FIELD, opt, plus, star, tag, text, void
from pagewrap.plans.experiments import LIST_PAGES, NESTED_PAGES


def fold(*pages, policy=match.STRICT):
    now = tree.page_tree(pages[0])
    for p in pages[1:]:
        now = match.generalize(now, tree.page_tree(p), policy).wrapper
        if now is None:
            return None
    assert all(parse.accepts(now, tree.page_tree(p)) for p in pages)
    return now


def text_of(*pages, **kw):
    w = fold(*pages, **kw)
    return None if w is None else ufre.to_text(w)


def test_list_example_token_places_and_trace():
    a, b = (tree.tokens_of(p) for p in LIST_PAGES)
    assert (len(a), len(b)) == (43, 22)
    out = match.generalize(tree.tree(a), tree.tree(b))
    steps = [(t["kind"], t["w_pos"], t["s_pos"], t["resolution"], t["side"]) for t in out.trace if t["depth"] == 0]
    assert steps == [("text", 5, 5, "field", ""), ("text", 8, 8, "field", ""), ("tag", 14, 14, "iterator", "wrapper"), ("text", 38, 16, "field", ""), ("tag", 40, 18, "optional", "sample")]
    assert ufre.type_of(out.wrapper) == "struct<list_1:array<struct<A:string,B:string>>,C:string>"
    assert ufre.stats(out.wrapper) == {"nest": 1, "pcd": 3, "opt": 1, "lists": 1}


def test_nested_example_internal_mismatches():
    a, b = (tree.tokens_of(p) for p in NESTED_PAGES)
    assert (len(a), len(b)) == (15, 56)
    out = match.generalize(tree.tree(a), tree.tree(b))
    inner = [(t["w_pos"], t["s_pos"], t["resolution"]) for t in out.trace if t["kind"] == "tag"]
    assert inner == [(13, 13, "iterator"), (28, 12, "iterator"), (27, 5, "optional"), (15, 21, "iterator")]
    assert ufre.to_text(out.wrapper) == 'main (section h3 # /h3 (small "Offline" /small)? dl (dt # /dt dd # /dd)+ /dl /section)+ /main'


def test_bookstore_shape():
    ed = lambda c, d, e: f"<tr><td>{c}</td><td>{d}</td><td>{e}</td></tr>"
    book = lambda b, f, *e: f"<li><b>{b}</b><table>{''.join(e)}</table><i>{f}</i></li>"
    one = f"<html><h1>A1</h1><ul>{book('B1', 'F1', ed('c1', 'd1', 'e1'), ed('', 'd2', 'e2'))}{book('B2', 'F2', ed('c3', 'd3', 'e3'))}</ul></html>"
    two = f"<html><h1>A2</h1><ul>{''.join(book(f'B{i}', f'F{i}', ed(f'c{i}', f'd{i}', f'e{i}')) for i in range(4, 7))}</ul></html>"
    w = fold(one, two)
    assert ufre.type_of(w) == "struct<A:string,list_1:array<struct<B:string,list_2:array<struct<C:string,D:string,E:string>>,F:string>>>"
    assert ufre.schema_text(w) == "A, (B, (C?, D, E)+, F)+"
    got = parse.extract(w, tree.page_tree(one))
    assert got["A"] == "A1" and [r["C"] for b in got["list_1"] for r in b["list_2"]] == ["c1", None, "c3"]


def test_optional_first_misses_the_list():
    w = fold(*LIST_PAGES, policy=match.OPTIONAL_FIRST)
    assert ufre.stats(w) == {"nest": 1, "pcd": 5, "opt": 2, "lists": 1} and ufre.stats(fold(*LIST_PAGES))["pcd"] == 3


def test_constants_stay():
    assert text_of("<p>same</p><b>x</b>", "<p>same</p><b>y</b>") == 'p "same" /p b # /b'


def test_delimiter_rule():
    pages = ("<ul><hr/><li>a</li><li>b</li></ul>", "<ul><li>c</li><hr/><li>d</li><li>e</li></ul>")
    assert fold(*pages) is None
    assert ufre.stats(fold(*pages, policy=match.RELAXED))["lists"] == 1
    two = ("<div><br/><hr/><b>x</b></div>", "<div><hr/><b>y</b></div>", "<div><br/><b>z</b></div>")
    assert fold(*two) is None and fold(*two, policy=match.RELAXED) is not None
    assert match.borders_optional((opt(void("br")), opt(void("hr")))) and match.borders_optional((plus(opt(void("hr")), tag("li", FIELD)),))


def test_inputs_that_end():
    assert text_of("<b>x</b>", "<b>x</b><i>y</i>") == 'b "x" /b (i "y" /i)?'
    assert text_of("", "<b>x</b>") == '(b "x" /b)?' and text_of("<b>x</b>", "") == '(b "x" /b)?'
    assert fold("", "") == ()


def test_optional_field_in_a_cell():
    assert text_of("<tr><td>k</td><td>x</td></tr>", "<tr><td>k</td><td></td></tr>", "<tr><td>k</td><td>z</td></tr>") == 'tr td "k" /td td (#)? /td /tr'


def test_list_of_strings_between_void_tags():
    assert text_of("<div>a<br/>b</div>", "<div>c<br/>d<br/>e<br/>f</div>") == "div # (br/ #)+ /div"


def test_sections_share_their_first_tag():
    sec = lambda h, *p: f"<p><b>{h}</b><br/></p>" + "".join(f"<p>{x}</p>" for x in p)
    assert text_of("<div>" + sec("h1", "a", "b", "c") + "</div>", "<div>" + sec("h2", "d") + sec("h3", "e", "f", "g") + "</div>", "<div>" + sec("h4", "i") + sec("h5", "k", "l") + sec("h6", "m") + "</div>") == "div (p b # /b br/ /p (p # /p)+)+ /div"


def test_optional_list():
    assert text_of("<div><ul></ul></div>", "<div><ul><li>a</li><li>b</li></ul></div>", "<div><ul><li>a</li><li>b</li><li>c</li></ul></div>") == "div ul ((li # /li)+)? /ul /div"


def test_decoy_needs_a_second_candidate():
    item = lambda a: f"<p>{a}</p><hr/><p>x{a}</p><i>k</i><p>{a}</p>"
    out = match.generalize(tree.page_tree(f"<div>{item('a')}{item('b')}</div>"), tree.page_tree(f"<div>{item('c')}</div>"))
    assert out.wrapper is not None and ufre.stats(out.wrapper)["lists"] >= 1 and out.counters["candidates_tried"] > 1 and out.counters["backtracks"] > 0


def test_identical_pages_and_bounded_depth():
    assert fold(LIST_PAGES[0], LIST_PAGES[0]) == tree.page_tree(LIST_PAGES[0])
    chain = lambda n: f"<ul><li>n{n}{chain(n - 1)}</li></ul>" if n else ""
    w = fold(chain(3), chain(4))
    assert parse.accepts(w, tree.page_tree(chain(4))) and not parse.accepts(w, tree.page_tree(chain(5)))


def test_malformed_pages_are_repaired():
    page = '<html><body><script>var t="</p>";</script><p><b>Title<br><p>one<p>two</p><ul><li>a<li>b</ul>&amp; &lt;x&gt;'
    t = tree.tokens_of(page)
    assert tree.is_balanced(t) and ("t", "& <x>") in t and not any("var" in v for _, v in t)
    assert tree.tokens_of(None) == [] and tree.tokens_of("</b></i>") == []


def test_attribute_policies_and_regions():
    page = '<a href="/x">l</a>'
    assert tree.tokens_of(page, tree.Policy("exact"))[0] == ("<", 'a href="/x"')
    assert ("t", "/x l") in tree.tokens_of(page, tree.Policy("field")) or ("t", "/x") in tree.tokens_of(page, tree.Policy("field"))
    assert tree.tokens_of("<p>a</p><ul><li>b</li></ul><p>c</p>", tree.Policy(region=("<ul>", "</ul>")))[0] == ("<", "ul")


def test_codecs_and_canonical_form():
    w = ufre.from_text('main "Rain (mm)" h2 # /h2 (hr/)? ul (li i "At:" /i # /li)* /ul /main')
    assert ufre.from_text(ufre.to_text(w)) == w and ufre.from_json(ufre.to_json(w)) == w
    assert ufre.canonical((opt(opt(void("br"))), plus(plus(void("hr"))), plus(opt(void("br"))))) == (opt(void("br")), plus(void("hr")), star(void("br")))
    assert [ufre.letters(i) for i in (0, 25, 26, 27, 701, 702)] == ["A", "Z", "AA", "AB", "ZZ", "AAA"]


def test_inclusion_and_slack():
    big, small = ufre.from_text("ul (li # /li)+ /ul"), ufre.from_text('ul li "a" /li li # /li /ul')
    assert lattice.includes(big, small) and not lattice.includes(small, big)
    assert lattice.includes(ufre.from_text("(a/ (b/)?)+"), ufre.from_text("(a/)+"))
    assert lattice.equivalent((opt(plus(void("a"))),), (plus(opt(void("a"))),))
    page = tree.page_tree("<ul><li>a</li></ul>")
    assert lattice.slack_nodes(big, [page]) and not lattice.slack_nodes(big, [page, tree.page_tree("<ul><li>a</li><li>b</li></ul>")])


def test_minimal_on_tiny_alphabets():
    a, b, c = void("a"), void("b"), text("x")
    for s in ([(a,), (a, b)], [(a, b), (a, b, b)], [(c,), (text("y"),)]):
        found, best = lattice.lub_all(s), lattice.brute_force_lub(s, 4)
        assert best is not None and found is not None and lattice.includes(found, best)


rows = st.lists(st.tuples(st.text("abc", min_size=1, max_size=2), st.booleans()), min_size=1, max_size=5)


@settings(max_examples=60, deadline=None)
@given(st.lists(rows, min_size=2, max_size=4))
def test_soundness_and_monotony(sites):
    pages = [tree.page_tree("<ul>" + "".join(f"<li><b>{v}</b><i>{'<img/>' if f else ''}</i></li>" for v, f in r) + "</ul>") for r in sites]
    now, seen = pages[0], [pages[0]]
    for p in pages[1:]:
        out = match.generalize(now, p)
        if out.wrapper is None:
            continue
        seen.append(p)
        assert all(parse.accepts(out.wrapper, x) for x in seen)
        assert lattice.includes(out.wrapper, now)
        assert match.generalize(out.wrapper, p).wrapper == out.wrapper
        assert len(ufre.Shape(out.wrapper).members) <= ufre.stats(out.wrapper)["pcd"] + ufre.stats(out.wrapper)["lists"]
        now = out.wrapper


def test_budget_stops_a_search():
    random.seed(1)
    mess = lambda: "".join(random.choice(["<b>x</b>", "<i>y</i>", "<p>z</p>", "<br/>"]) for _ in range(60))
    out = match.generalize(tree.page_tree(mess()), tree.page_tree(mess()), match.Policy(max_nodes=300))
    assert out.budget_exceeded or out.counters["visited"] <= 301


def test_merge_of_wrappers():
    a = ufre.from_text("html h1 # /h1 ul (li # /li)+ /ul /html")
    b = ufre.from_text("html h1 # /h1 (img/)? ul li # /li /ul /html")
    m = lattice.merge_wrappers(a, b)
    assert m is not None and lattice.includes(m, a) and lattice.includes(m, b)


@pytest.mark.parametrize("policy", [match.FLAT_ONLY, match.LITERAL, match.UNPRUNED])
def test_ablations_run(policy):
    out = match.generalize(tree.page_tree(LIST_PAGES[0], flat=policy.flat), tree.page_tree(LIST_PAGES[1], flat=policy.flat), policy)
    assert out.wrapper is not None
    nested = match.generalize(tree.page_tree(NESTED_PAGES[0]), tree.page_tree(NESTED_PAGES[1]), match.FLAT_ONLY)
    assert nested.wrapper is None or ufre.stats(nested.wrapper)["nest"] <= 1


def test_long_lists_take_linear_time():
    page = lambda n: tree.page_tree(f"<h1>{n}</h1><table>" + "".join(f"<tr><td>a{i}</td><td>{n}</td></tr>" for i in range(n)) + "</table>")
    out = match.generalize(page(4000), page(6000))
    assert ufre.to_text(out.wrapper) == "h1 # /h1 table (tr td # /td td # /td /tr)+ /table" and not out.budget_exceeded
    assert out.counters["visited"] < 300_000
    got = parse.extract(out.wrapper, page(100_000))
    assert len(got["list_1"]) == 100_000 and got["list_1"][-1] == {"B": "a99999", "C": "100000"}


def test_deep_pages():
    a, b = ("<div>" * 5000 + x + "</div>" * 5000 for x in "xy")
    a, b = tree.page_tree(a), tree.page_tree(b)
    out = match.generalize(a, b)
    assert parse.extract(out.wrapper, b) == {"A": "y"} and parse.accepts(a, a) and not parse.accepts(a, b)
    assert ufre.from_json(ufre.to_json(out.wrapper)) == out.wrapper and ufre.stats(out.wrapper)["pcd"] == 1


def test_parser_tries_every_choice_once():
    # A reading that gives back at every place would look at some 2 ** 40 ways.
    w = ufre.from_text("div (i # /i)+ (i # /i)+ (i # /i)+ (i # /i)? b # /b /div")
    page = "<div>" + "<i>x</i>" * 40 + "%s</div>"
    assert parse.accepts(w, tree.page_tree(page % "<b>y</b>")) and not parse.accepts(w, tree.page_tree(page % "<u>y</u>"))
    got = parse.extract(ufre.from_text("ul (li # /li (b # /b)?)+ li # /li /ul"), tree.page_tree("<ul><li>1</li><b>2</b><li>3</li><li>4</li></ul>"))
    assert got == {"list_1": [{"A": "1", "B": "2"}, {"A": "3", "B": None}], "C": "4"}
