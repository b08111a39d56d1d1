"""The engine on Spark: inference, extraction, clustering, sources, functions, streams, and queries against SQL."""

import glob
import os

import duckdb
import pytest
from pyspark.errors import AnalysisException
from pyspark.sql import functions as F

from pagewrap.functions import lex, sqlfuncs
from pagewrap.kernel import match, ufre
from pagewrap.operators import baselines, extract, induce, measures, sitegen
from pagewrap.operators.induce import Plan
from pagewrap.plans import experiments as x
from pagewrap.plans.workloads import ORACLES, QUERIES
from pagewrap.sources import io
from pagewrap.streaming import arrivals


@pytest.fixture(scope="module")
def con(sf):
    c = duckdb.connect()
    for f in glob.glob(f"{sf}/*.parquet"):
        c.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return c


SMALL_ONLY_LARGE = {"schema_stats_report", "raw_pages_main_cluster", "raw_pages_sections", "capability_matrix", "split_class_clusters", "split_class_merged", "value_accuracy", "native_equals_kernel", "landmark_learner_extract", "raw_pages_relaxed", "partial_coverage", "minimality_slack", "coverage_report", "class_totals", "flat_only_outcome", "cluster_purity", "layout_inflation", "tree_fold", "single_page_repeats", "refinement_coverage", "all_accounts_extract", "stream_extract_equals_batch", "union_failure_verdict", "order_failure_verdict", "recursive_failure_verdict", "lub_laws", "levels_extract", "reviews_extract", "accounts_extract", "ledger_extract", "two_up_layout_raw", "two_up_layout_repaired", "teams_extract"}


@pytest.mark.parametrize("name", [n for n in ORACLES if n in QUERIES and n not in SMALL_ONLY_LARGE])
def test_query_equals_sql(spark, con, sf, name):
    df = QUERIES[name](spark, sf)
    cols = sorted(df.columns)
    rows = sorted([tuple(r[c] for c in cols) for r in df.collect()], key=repr)
    want = con.sql(ORACLES[name])
    order = [want.columns.index(c) for c in cols]
    assert rows == sorted([tuple(r[i] for i in order) for r in want.fetchall()], key=repr)


@pytest.mark.parametrize("name", ["schema_stats_report", "capability_matrix", "raw_pages_main_cluster", "split_class_clusters", "union_failure_verdict", "two_up_layout_repaired", "partial_coverage"])
def test_experiment_equals_sql(spark, name):
    """Classes that need more rows than the smallest tables have."""
    d = "/root/testdata/sf0.01"
    c = duckdb.connect()
    for f in glob.glob(f"{d}/*.parquet"):
        c.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    df, want = QUERIES[name](spark, d), c.sql(ORACLES[name])
    cols = sorted(df.columns)
    order = [want.columns.index(k) for k in cols]
    assert sorted([tuple(r[k] for k in cols) for r in df.collect()], key=repr) == sorted([tuple(r[i] for i in order) for r in want.fetchall()], key=repr)


def test_partitioning_does_not_change_registries(spark, sf):
    pages = sitegen.render(spark, sf, "contacts").persist()
    a = [r.ufre for r in induce.induce(pages.repartition(1)).orderBy("wrapper_id").collect()]
    assert a == [r.ufre for r in induce.induce(pages.repartition(7)).orderBy("wrapper_id").collect()]


def test_noise_and_round_trip(spark, sf):
    pages = sitegen.render(spark, sf, "contacts")
    noisy = sitegen.add_noise(pages, unclosed=3, cut=4)
    w = induce.induce(pages, Plan(sample=30)).first().ufre
    a, b = (sorted(map(repr, extract.extract(p, w).collect())) for p in (pages, noisy))
    assert a == b and len(a) == pages.count()


def test_tree_fold_and_refinement(spark, sf):
    pages = sitegen.render(spark, sf, "contacts")
    assert induce.induce_tree(pages, Plan(sample=16), 4).count() == 1
    registry, assigned = induce.induce_refine(pages, Plan(sample=3), 2)
    assert measures.coverage(assigned).first().coverage == 1.0 and registry.count() >= 1
    assert induce.induce(pages, Plan(sample=12, patience=2)).count() == 1


def test_rejected_and_broken_pages(spark):
    rows = [("c", 1, "<ul><li>a</li><li>b</li></ul>"), ("c", 2, "<ul><li>c</li></ul>"), ("c", 3, None), ("c", 4, ""), ("c", 5, "<<<>&#0;</")]
    pages = spark.createDataFrame(rows, "class_id string, page_id bigint, html string")
    w = ufre.from_text("ul (li # /li)+ /ul")
    got = {r.page_id: r.accepted for r in extract.extract(pages, w, rejected=True).collect()}
    assert got == {1: True, 2: True, 3: False, 4: False, 5: False}
    assert extract.extract(pages, w).count() == 2 and extract.extractable(pages, w).first().coverage == 0.4
    registry = induce.induce(pages)
    assert registry.agg(F.sum("n_matched")).first()[0] == 5
    assert induce.induce(pages.limit(0)).count() == 0


def test_output_forms(spark, tmp_path):
    pages = spark.read.format("parquet").load("/root/testdata/sf0.001/pages.parquet").limit(0)
    spark.dataSource.register(io.SiteSource)
    pages = spark.read.format("pagewrap_site").option("pages", 40).load()
    w = induce.induce(pages).first().ufre
    nested = extract.extract(pages, w)
    assert nested.columns == ["page_id", "A", "list_1"]
    flat = extract.flatten(nested)
    assert flat.columns == ["page_id", "A", "list_1_pos", "B", "C"] and flat.count() == sum(1 + i % 4 for i in range(40))
    tables = extract.to_relations(nested)
    assert set(tables) == {"page", "list_1"} and tables["list_1"].count() == flat.count()
    named = extract.rename(nested, {"A": "title", "list_1": "items", "B": "item", "C": "price"})
    assert named.select("items.price").count() == 40
    assert dict(extract.retype(flat).dtypes)["C"] == "bigint" and dict(extract.retype(flat).dtypes)["B"] == "string"
    io.write_html_report(flat, str(tmp_path / "r"))
    io.write_dataset(pages, str(tmp_path / "d"))
    assert spark.read.parquet(str(tmp_path / "d")).filter("class_id = 'demo'").count() == 40
    for kind in ("json", "csv", "orc"):
        io.write_any(flat, str(tmp_path / kind), kind)
        assert io.read_any(spark, str(tmp_path / kind), kind, "page_id bigint, A string, list_1_pos int, B string, C string").count() == flat.count()
    registry = io.Registry(spark, str(tmp_path / "reg"))
    registry.save(induce.induce(pages), 1)
    registry.save(induce.induce(pages), 2)
    assert registry.load().select("version").distinct().collect()[0][0] == 2 and registry.load(1).count() == 1
    assert registry.merge(induce.induce(pages.withColumn("class_id", F.lit("new"))), 3).count() == 2
    (tmp_path / "h").mkdir()
    (tmp_path / "h" / "a.html").write_text("<ul><li>x</li></ul>")
    assert io.read_html_dir(spark, str(tmp_path / "h")).count() == 1


def test_sql_functions(spark, sf):
    sqlfuncs.register_all(spark)
    w = ufre.to_json(ufre.from_text("ul (li # /li)+ /ul"))
    spark.createDataFrame([(1, "<ul><li>a<li>b</ul>"), (2, "<p>x</p>"), (3, None)], "k int, html string").createOrReplaceTempView("pp")
    assert [r.ok for r in spark.sql(f"SELECT wrapper_accepts(html, '{w}') AS ok FROM pp ORDER BY k").collect()] == [True, False, False]
    assert spark.sql(f"SELECT ufre_text('{w}') AS t, ufre_type('{w}') AS y, ufre_stats('{w}').pcd AS p").first() == ("ul (li # /li)+ /ul", "struct<list_1:array<struct<A:string>>>", 1)
    assert spark.sql("SELECT count(*) FROM pp, LATERAL html_tokens(html)").first()[0] == 11
    assert spark.sql(f"SELECT size(list_1) AS n FROM pp, LATERAL extract_with('{w}', html)").first().n == 2
    a, b = x.LIST_PAGES
    assert spark.sql("SELECT count(*) FROM match_trace(:a, :b)", {"a": a, "b": b}).first()[0] == 5
    got = spark.createDataFrame([("<b>x</b>",), ("<b>y</b>",)], "html string").agg(sqlfuncs.lub_agg("html").alias("w")).first().w
    assert ufre.to_text(ufre.from_json(got)) == "b # /b"


def test_native_lexing(spark):
    df = spark.createDataFrame([(1, "<ul><li>a &amp; b</li><li> c  d</li></ul><br/>"), (2, None)], "page_id bigint, html string")
    tokens = lex.clean_text(lex.typed_tokens(lex.content_lexemes(F.col("html"))))
    row = df.select(tokens.alias("t"), lex.depth_profile(tokens).alias("d"), lex.symbol_string(F.col("html")).alias("s")).orderBy(F.size("t").desc()).first()
    assert [t.text for t in row.t if t.kind == "TEXT"] == ["a & b", "c d"] and row.d == 2 and row.s == "ul li # /li li # /li /ul br"
    assert df.select(lex.restrict(F.col("html"), "<li>", "</li>").alias("r")).first().r == "<li>a &amp; b</li>"
    coded = df.filter("html IS NOT NULL").select(F.lit("c").alias("class_id"), lex.typed_tokens(lex.content_lexemes(F.col("html"))).alias("tokens"))
    joined = coded.join(lex.dictionary(coded), "class_id")
    assert len(joined.select(lex.encode(F.col("tokens"), F.col("dictionary")).alias("e")).first().e) == 9


def test_baselines():
    page = "<h1>x</h1><tr><td>a</td><td>1</td></tr><tr><td>b</td><td>2</td></tr>"
    from pagewrap.kernel import tree

    assert (3, 8, 2) in baselines.single_page_repeats(tree.scan(page))
    k = baselines.KTails([list("ab"), list("aab"), list("aaab")], 1)
    assert k.accepts(list("aaaaab")) and not k.accepts(list("ba"))


def test_manual_wrapper(spark):
    df = spark.createDataFrame([(1, "<tr><td>a</td><td>1</td></tr><tr><td>b</td><td></td></tr>")], "page_id bigint, html string")
    rows = baselines.ManualWrapper("<tr>.*?</tr>", {"n": "<td>(.*?)</td>", "v": "<td>.*?</td><td>(.*?)</td>"}).extract(df).orderBy("record_no").collect()
    assert [(r.n, r.v) for r in rows] == [("a", "1"), ("b", None)]


def test_streams(spark, tmp_path):
    spark.dataSource.register(io.SiteSource)
    pages = spark.read.format("pagewrap_site").option("pages", 40).load()
    pages.repartition(4).write.parquet(str(tmp_path / "in"))
    stream = arrivals.stream_pages(spark, str(tmp_path / "in"), files_per_batch=1)
    got = arrivals.run_once(arrivals.online_inference(stream), "online", "update", str(tmp_path / "c1"))
    last = got.orderBy(F.desc(F.col("accepted"))).collect()
    assert len(last) == 4 and max(r.n_wrappers for r in last) == 1
    assert sum(r.accepted + r.generalized + r.started for r in last) == 40
    registry = induce.induce(pages)
    assigned = arrivals.run_once(arrivals.assign_stream(stream, registry), "assigned", checkpoint=str(tmp_path / "c2"))
    assert assigned.filter("wrapper_id = 0").count() == 40
    registry.write.parquet(str(tmp_path / "reg"))
    arrivals.refreshing(stream, str(tmp_path / "reg"), str(tmp_path / "out"), str(tmp_path / "c3")).trigger(availableNow=True).start().awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == 40
    timed = pages.withColumn("ts", F.timestamp_seconds(F.col("page_id") * 60 + 1_699_999_260)).withColumn("wrapper_id", F.when(F.col("page_id") % 2 == 0, 0))
    timed.write.parquet(str(tmp_path / "timed"))
    ts = arrivals.stream_pages(spark, str(tmp_path / "timed"), "class_id string, page_id bigint, url string, html string, ts timestamp, wrapper_id int")
    assert arrivals.run_once(arrivals.drift(ts), "drift", "update", str(tmp_path / "c4")).count() == 1
    timed.select("page_id", (F.col("ts") + F.expr("INTERVAL 1 MINUTE")).alias("event_ts")).write.parquet(str(tmp_path / "log"))
    log = arrivals.stream_pages(spark, str(tmp_path / "log"), "page_id bigint, event_ts timestamp")
    assert arrivals.run_once(arrivals.fetch_join(ts, log), "fetched", checkpoint=str(tmp_path / "c6")).count() == 40
    clicks = ts.select((F.col("page_id") % 2).alias("user_id"), "ts")
    assert arrivals.run_once(arrivals.sessions(clicks), "sessions", checkpoint=str(tmp_path / "c7")).count() <= 2
    assert arrivals.run_once(arrivals.deduplicated(ts), "dedup", checkpoint=str(tmp_path / "c5")).count() == 40


def test_plan_shapes(spark, sf):
    """Extraction is map-only; sampling shuffles keys before it fetches text; native extraction runs no Python."""
    pages = sitegen.table(spark, sf, "pages").withColumn("class_id", F.lit("all"))
    w = ufre.from_text("html # /html")
    plan = extract.extract(pages, w)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan
    native = extract.extract_native(pages, w)._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in native and "Arrow" not in native
    halves = pages.withColumn("class_id", (F.col("page_id") % 2).cast("string"))
    sample = induce.sample_per_class(halves)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in sample and "SortMergeJoin" not in sample and "WindowGroupLimit" in sample


def test_relaxed_policy_covers_raw_pages(spark, sf):
    pages = x.raw_pages(spark, sf)
    registry = induce.induce(pages, Plan(sample=50, seed_order="shape", policy=match.RELAXED))
    assert measures.coverage(induce.cluster(pages, registry)).first().coverage == 1.0


def test_long_lists_in_both_forms(spark):
    """A hundred thousand items on one page: the kernel form and the native one give the same rows."""
    page = "<html><h1>T</h1><ul>" + "".join(f"<li><b>{i}</b><i>{'x' * (i % 3)}</i></li>" for i in range(100_000)) + "</ul></html>"
    pages = spark.createDataFrame([(1, page), (2, page.replace("</ul>", "<p>z</p></ul>"))], "page_id bigint, html string")
    w = ufre.from_text("html h1 # /h1 ul (li b # /b i (#)? /i /li)+ /ul /html")
    a, b = (extract.flatten(f(pages, w)).groupBy("page_id").agg(F.count("*").alias("n"), F.sum(F.xxhash64("A", "list_1_pos", "B", "C").cast("decimal(38,0)")).alias("s")).collect() for f in (extract.extract, extract.extract_native))
    assert a == b and [(r.page_id, r.n) for r in a] == [(1, 100_000)]
    with pytest.raises(ValueError):
        extract.extract_native(pages, ufre.from_text("ul (li # /li)+ li # /li /ul"))


def test_targets_and_failures(spark):
    """Searches that gave up are told apart from classes without a wrapper."""
    rows = [("a", 1, 10, 6, False), ("b", 1, 10, 10, False), ("c", 1, 10, 3, True)]
    registry = None
    for c, _, n, wrappers, spent in rows:
        one = spark.createDataFrame([(c, k, n, 1, spent) for k in range(wrappers)], "class_id string, wrapper_id int, n_pages int, n_matched int, budget_exceeded boolean")
        registry = one if registry is None else registry.unionByName(one)
    assert {r.class_id: (r.verdict, r.gave_up) for r in induce.verdict(registry).collect()} == {"a": ("failed", False), "b": ("failed", False), "c": ("partitioned", True)}


@pytest.mark.parametrize("query", ["worked_example_list", "worked_example_nested", "optional_first_ablation", "worked_example_trace", "type_names"])
def test_worked_examples_come_from_the_given_events(spark, tmp_path, query):
    rows = [(i, i % 7, ["view", "click", None, "buy"][i % 4], 0.25 * i if i % 5 else None) for i in range(90)]
    spark.createDataFrame(rows, "event_id bigint, user_id bigint, event_type string, value double").write.parquet(f"{tmp_path}/events.parquet")
    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    got = QUERIES[query](spark, str(tmp_path))
    want = con.sql(ORACLES[query])
    assert got.columns == want.columns and sorted(map(tuple, got.collect())) == sorted(want.fetchall())
    with pytest.raises(AnalysisException):
        QUERIES[query](spark, f"{tmp_path}/none").collect()
