"""All queries of the wrapper engine by name, and SQL for those that SQL can express."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import lex
from ..kernel import match
from ..operators import extract, induce, relational, sitegen
from ..streaming import arrivals
from . import experiments as x

_BARE = r"""regexp_replace(coalesce(html, ''), '(?is)<!--.*?-->|<script\b[^>]*>.*?</script>|<style\b[^>]*>.*?</style>|<![^>]*>', '', 'g')"""
_TOKENS = rf"""t AS (SELECT page_id, generate_subscripts(l, 1) AS pos, unnest(l) AS s FROM (SELECT page_id, list_filter(regexp_extract_all({_BARE}, '<[^>]+>|[^<]+'), lambda z: length(trim(z)) > 0) AS l FROM pages)),
k AS (SELECT page_id, pos, s, lower(regexp_extract(s, '^</?\s*([A-Za-z][A-Za-z0-9]*)', 1)) AS name FROM t),
typed AS (SELECT page_id, CAST(pos AS BIGINT) AS pos, CASE WHEN NOT starts_with(s, '<') THEN 'TEXT' WHEN starts_with(s, '</') THEN 'CLOSE' WHEN ends_with(s, '/>') OR name IN ('area','base','br','col','embed','hr','img','input','link','meta','param','source','track','wbr') THEN 'VOID' ELSE 'OPEN' END AS kind, name FROM k)"""


def lex_token_counts(spark: SparkSession, d: str) -> DataFrame:
    return sitegen.table(spark, d, "pages").select("page_id", F.size(lex.lex(F.col("html"))).cast("bigint").alias("n_tokens"))


def tag_histogram(spark: SparkSession, d: str) -> DataFrame:
    return lex.token_table(sitegen.table(spark, d, "pages")).groupBy("kind", "name").agg(F.count("*").alias("n"))


def page_depth_profile(spark: SparkSession, d: str) -> DataFrame:
    return lex.token_table(sitegen.table(spark, d, "pages")).groupBy("page_id").agg(F.max("depth").cast("bigint").alias("max_depth"), F.count("*").alias("n_tokens"))


def url_classes(spark: SparkSession, d: str) -> DataFrame:
    return induce.assign_class(sitegen.table(spark, d, "pages"), "pattern").groupBy("class_id").agg(F.count("*").alias("n"))


def page_shape_groups(spark: SparkSession, d: str) -> DataFrame:
    return induce.assign_class(sitegen.table(spark, d, "pages"), "shape").groupBy("class_id").agg(F.count("*").alias("n"))


def native_equals_kernel(spark: SparkSession, d: str) -> DataFrame:
    """Rows on which the native and the kernel form of extraction differ: none. Each row counts for one form and against the other."""
    out = None
    for site in ("contacts", "accounts", "bookstore"):
        pages, w = x.site_wrapper(spark, d, site)
        kernel, native = (x.rows_of(site, rows).withColumn("_s", F.lit(s)) for rows, s in ((extract.extract(pages, w), 1), (extract.extract_native(pages, w), -1)))
        columns = sitegen.SITES[site].columns
        one = kernel.unionByName(native).groupBy(*columns).agg(F.sum("_s").alias("_s")).agg(F.coalesce(F.sum(F.abs("_s")), F.lit(0)).alias("n_different")).select(F.lit(site).alias("class_id"), "n_different")
        out = one if out is None else out.unionByName(one)
    return out


def _extract(site: str):
    return lambda spark, d: x.site_rows(spark, d, site)


def _truth(site: str) -> str:
    s = sitegen.SITES[site]
    return f"SELECT * FROM ({s.truth}) AS truth({', '.join(f'\"{c}\"' for c in s.columns)})"


def _values(columns: str, *rows: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join(rows)}) AS v({columns})"


QUERIES = {
    "lex_token_counts": lex_token_counts,
    "tag_histogram": tag_histogram,
    "page_depth_profile": page_depth_profile,
    "url_classes": url_classes,
    "page_shape_groups": page_shape_groups,
    **{f"{s}_extract": _extract(s) for s, site in sitegen.SITES.items() if site.truth and s != "two_up"},
    "two_up_layout_raw": x.two_up_raw,
    "two_up_layout_repaired": x.two_up_repaired,
    "split_class_clusters": x.split_clusters,
    "split_class_merged": x.split_merged,
    "union_failure_verdict": lambda s, d: x.verdict_of(s, d, "bestsellers"),
    "recursive_failure_verdict": lambda s, d: x.verdict_of(s, d, "directory"),
    "order_failure_verdict": lambda s, d: x.verdict_of(s, d, "orders_vary"),
    "worked_example_list": lambda s, d: x.worked(s, d, "list"),
    "worked_example_nested": lambda s, d: x.worked(s, d, "nested"),
    "worked_example_trace": lambda s, d: x.trace(s, d, "list").select("seq", "kind", "w_pos", "s_pos", "resolution").filter("depth = 0"),
    "optional_first_ablation": lambda s, d: x.worked(s, d, "list", match.OPTIONAL_FIRST),
    "schema_stats_report": x.schema_stats,
    "match_times": x.match_times,
    "fanout_sweep": x.sweep,
    "fanout_outcomes": x.sweep_outcomes,
    "convergence_curve": x.convergence,
    "capability_matrix": x.capability,
    "delimiter_learner_extract": x.delimiter_rows,
    "landmark_learner_extract": x.landmark_rows,
    "native_equals_kernel": native_equals_kernel,
    "value_accuracy": x.value_accuracy,
    "lub_laws": x.lub_laws,
    "raw_pages_main_cluster": x.raw_main_cluster,
    "raw_pages_relaxed": lambda s, d: x.raw_clusters(s, d, match.RELAXED).filter("wrapper_id = 0").select("n_pages"),
    "raw_pages_sections": x.raw_paragraphs,
    "manual_wrapper_extract": x.manual_rows,
    "ablation_report": x.ablations,
    "flat_only_outcome": x.flat_only,
    "minimality_slack": x.minimality,
    "single_page_repeats": x.single_page,
    "automaton_learner": x.automaton,
    "layout_inflation": x.layout_inflation,
    "cluster_purity": x.cluster_purity,
    "coverage_report": x.coverage_report,
    "class_totals": x.class_totals,
    "all_accounts_extract": x.all_accounts,
    "tree_fold": x.tree_fold,
    "partial_coverage": x.partial_coverage,
    "split_class_schemas": x.split_schemas,
    "target_flags": x.target_flags,
    "search_claims": x.search_claims,
    "type_names": x.type_names,
    "long_lists": x.long_lists,
    "relation_of_lines": x.relation_of_lines,
    "renamed_contacts": x.renamed_contacts,
    "accepted_pages": x.accepted_pages,
    "page_regions": x.regions,
    "symbol_strings": x.symbols,
    "attribute_tokens": x.attribute_tokens,
    "noisy_pages_extract": x.noisy_pages,
    "learner_times": x.learner_times,
    "refinement_coverage": x.refinement,
    "stream_extract_equals_batch": arrivals.stream_equals_batch,
    "stream_sessions": arrivals.session_counts,
    "stream_arrivals": arrivals.arrival_counts,
    **relational.OPS,
}

_SECTIONS = """a AS (SELECT page_id, string_split(regexp_extract(html, '(?s)<article>(.*?)(</article>|$)', 1), '<p><b>')[2:] AS s FROM pages),
good AS (SELECT page_id, s FROM a WHERE len(s) > 0 AND len(list_filter(s, lambda z: len(regexp_extract_all(z, '<p>[^<]+</p>')) = 0)) = 0)"""

ORACLES = {
    "lex_token_counts": "SELECT page_id, CAST(len(regexp_extract_all(html, '<[^>]+>|[^<]+')) AS BIGINT) AS n_tokens FROM pages",
    "tag_histogram": f"WITH {_TOKENS} SELECT kind, name, count(*) AS n FROM typed GROUP BY kind, name",
    "page_depth_profile": f"""WITH {_TOKENS}, d AS (SELECT page_id, kind, sum(CASE kind WHEN 'OPEN' THEN 1 WHEN 'CLOSE' THEN -1 ELSE 0 END) OVER (PARTITION BY page_id ORDER BY pos) - CASE WHEN kind = 'OPEN' THEN 1 ELSE 0 END AS depth FROM typed)
        SELECT page_id, CAST(max(depth) AS BIGINT) AS max_depth, count(*) AS n_tokens FROM d GROUP BY page_id""",
    "url_classes": r"SELECT regexp_extract(url, '://([^/?#]*)', 1) || regexp_replace(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '\d+', 'N', 'g') AS class_id, count(*) AS n FROM pages GROUP BY 1",
    **{f"{s}_extract": _truth(s) for s, site in sitegen.SITES.items() if site.truth and s != "two_up"},
    "two_up_layout_repaired": _truth("two_up"),
    "two_up_layout_raw": """WITH c AS (SELECT n_name, c_nationkey AS n, c_custkey // 500 AS g, c_name, cast(CAST(round(c_acctbal * 100) AS BIGINT) AS varchar) AS b, row_number() OVER (PARTITION BY c_nationkey, c_custkey // 500 ORDER BY c_custkey) - 1 AS i FROM customer JOIN nation ON c_nationkey = n_nationkey)
        SELECT p.n_name AS "A", p.c_name AS "B", p.b AS "C", q.c_name AS "D", q.b AS "E" FROM c p LEFT JOIN c q ON p.n = q.n AND p.g = q.g AND q.i = p.i + 1 WHERE p.i % 2 = 0""",
    "split_class_clusters": "SELECT count(DISTINCT c_custkey) AS n_pages FROM customer JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey % 2",
    "split_class_merged": "SELECT count(DISTINCT c_custkey) AS n_pages FROM customer JOIN orders ON o_custkey = c_custkey",
    "split_class_schemas": _values("class_id, nest, pcd, opt, lists", "('notes', 1, 26, 3, 5)", "('notes', 1, 25, 3, 3)"),
    "target_flags": _values("class_id, pcd, missing, varies", "('contacts', CAST(4 AS BIGINT), false, false)", "('parts', 6, false, false)", "('reviews', 5, true, false)", "('orders_vary', 6, true, true)", "('ledger', 3, false, false)"),
    "search_claims": _values("class_id, within_bound, settles", *[f"('{s}', true, true)" for s, site in sitegen.SITES.items() if site.outcome == "ok"]),
    "relation_of_lines": """WITH o AS (SELECT o_custkey, o_orderkey, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey) - 1 AS i FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem) AND o_custkey IN (SELECT c_custkey FROM customer))
        SELECT o_custkey AS page_id, i AS list_1_pos, row_number() OVER (PARTITION BY o_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice) - 1 AS list_2_pos, cast(CAST(l_quantity AS BIGINT) AS varchar) AS "F", cast(CAST(round(l_extendedprice * 100) AS BIGINT) AS varchar) AS "G" FROM o JOIN lineitem ON l_orderkey = o_orderkey""",
    "renamed_contacts": "SELECT c_name AS customer, c_custkey AS number, CAST(round(c_acctbal * 100) AS BIGINT) AS cents, c_mktsegment AS segment FROM customer",
    "accepted_pages": "SELECT 'contacts' AS class_id, count(DISTINCT (c_nationkey, c_custkey // 1000)) AS accepted, count(DISTINCT (c_nationkey, c_custkey // 1000)) AS n_pages FROM customer UNION ALL SELECT 'teams', 0, count(DISTINCT (c_nationkey, c_custkey // 250)) FROM customer",
    "page_regions": "SELECT page_id, CAST(length(regexp_extract(html, '(?s)<article>.*?(</article>|$)', 0)) AS BIGINT) AS n FROM pages",
    "symbol_strings": f"WITH {_TOKENS} SELECT page_id, count(*) AS n, count(DISTINCT kind || ':' || name) AS kinds FROM typed GROUP BY page_id",
    "attribute_tokens": "SELECT page_id, CAST(len(regexp_extract_all(html, '<a href=')) AS BIGINT) AS n FROM pages",
    "noisy_pages_extract": _truth("contacts"),
    "fanout_outcomes": _values("k, class_id, n_wrappers", *[f"('{k}', '{s}', CAST(1 AS BIGINT))" for k in ("4", "8", "none") for s in x.SOLVED]),
    "type_names": _values("example, same, other", "('list', true, false)", "('nested', true, false)"),
    "long_lists": "SELECT c_custkey // 10000 AS page_id, count(*) AS n_rows, CAST(0 AS BIGINT) AS n_different FROM customer GROUP BY 1",
    "union_failure_verdict": _values("class_id, verdict, gave_up", "('bestsellers', 'failed', true)"),
    "recursive_failure_verdict": _values("class_id, verdict, gave_up", "('directory', 'failed', true)"),
    "order_failure_verdict": _values("class_id, verdict, gave_up", "('orders_vary', 'failed', true)"),
    "worked_example_list": _values("wrapper, schema_text, nest, pcd, opt, lists", """('main table (tr th # /th td # /td td "mm" /td /tr)+ /table h2 # /h2 (hr/)? p "Rain gauge" /p /main', '(A, B)+, C', 1, 3, 1, 1)"""),
    "worked_example_nested": _values("wrapper, schema_text, nest, pcd, opt, lists", """('main (section h3 # /h3 (small "Offline" /small)? dl (dt # /dt dd # /dd)+ /dl /section)+ /main', '(A, (B, C)+)+', 2, 3, 1, 2)"""),
    # A row of the list is eleven tokens, and there is one for every kind of events.
    "worked_example_trace": """WITH n AS (SELECT CAST(count(DISTINCT coalesce(event_type, 'none')) AS INTEGER) AS n FROM events)
        SELECT seq, kind, CASE WHEN seq > 3 THEN p + 11 * n ELSE p END AS w_pos, s_pos, resolution FROM n, (VALUES (1, 'text', 5, 5, 'field'), (2, 'text', 8, 8, 'field'), (3, 'tag', 14, 14, 'iterator'), (4, 'text', 5, 16, 'field'), (5, 'tag', 7, 18, 'optional')) AS v(seq, kind, p, s_pos, resolution)""",
    "optional_first_ablation": _values("wrapper, schema_text, nest, pcd, opt, lists", """('main table tr th # /th td # /td td "mm" /td /tr ((tr th # /th td # /td td "mm" /td /tr)+)? /table h2 # /h2 (hr/)? p "Rain gauge" /p /main', 'A, B, (C, D)*, E', 1, 5, 2, 1)"""),
    "schema_stats_report": _values("class_id, n_wrappers, nest, pcd, opt, lists", *[f"('{s}', 1, {', '.join(map(str, site.stats))})" for s, site in sitegen.SITES.items() if site.outcome == "ok"]),
    "capability_matrix": _values("class_id, system, solved", *[f"('{c}', '{n}', {v})" for c, row in {"contacts": (1, 1, 1), "parts": (1, 1, 1), "reviews": (1, 0, 1), "orders_vary": (0, 0, 1), "ledger": (1, 0, 0)}.items() for n, v in zip(("wrapper inference", "delimiter learner", "landmark learner"), (str(bool(b)) for b in row), strict=True)]),
    "delimiter_learner_extract": _truth("contacts"),
    "landmark_learner_extract": _truth("parts"),
    "native_equals_kernel": _values("class_id, n_different", *[f"('{s}', CAST(0 AS BIGINT))" for s in ("contacts", "accounts", "bookstore")]),
    "value_accuracy": _values('class_id, "precision", recall', *[f"('{s}', CAST(1 AS DOUBLE), CAST(1 AS DOUBLE))" for s in ("catalog", "contacts", "parts", "accounts", "levels", "ledger")]),
    "lub_laws": _values("class_id, law, holds", *[f"('{c}', '{law}', true)" for c in ("teams", "contacts") for law in ("idempotent", "upper", "monotone", "associative", "reflexive", "merge")]),
    "raw_pages_main_cluster": f"WITH {_SECTIONS} SELECT count(*) AS n_pages FROM good",
    "raw_pages_relaxed": "SELECT count(*) AS n_pages FROM pages",
    "raw_pages_sections": f"""WITH {_SECTIONS}, z AS (SELECT page_id, CAST(generate_subscripts(s, 1) - 1 AS BIGINT) AS section, unnest(s) AS body FROM good),
        p AS (SELECT page_id, section, CAST(generate_subscripts(l, 1) - 1 AS BIGINT) AS paragraph, unnest(l) AS t FROM (SELECT page_id, section, regexp_extract_all(body, '<p>([^<]+)</p>', 1) AS l FROM z))
        SELECT page_id, section, paragraph, md5(trim(regexp_replace(replace(replace(replace(replace(t, '&quot;', '"'), '&lt;', '<'), '&gt;', '>'), '&amp;', '&'), '\\s+', ' ', 'g'))) AS text_md5 FROM p""",
    "manual_wrapper_extract": _truth("contacts"),
    "flat_only_outcome": _values("class_id, one_wrapper, flat", "('ledger', false, true)", "('contacts', true, true)"),
    "minimality_slack": _values("class_id, slack", *[f"('{s}', CAST(0 AS BIGINT))" for s in ("contacts", "teams", "ledger", "threads", "two_up", "constants")]),
    "single_page_repeats": "SELECT c_nationkey * CAST(1000000000 AS BIGINT) + c_custkey // 1000 AS page_id, CASE WHEN count(*) > 1 THEN CAST(14 AS BIGINT) ELSE 3 END AS period, CASE WHEN count(*) > 1 THEN count(*) ELSE 4 END AS copies FROM customer GROUP BY c_nationkey, c_custkey // 1000",
    "layout_inflation": "SELECT 'two_up' AS class_id, CAST(5 AS DOUBLE) / 3 AS layout_ratio",
    "cluster_purity": "SELECT 'mixed' AS class_id, CAST(1 AS DOUBLE) AS purity, CAST(1 AS DOUBLE) AS ari",
    "coverage_report": _values("class_id, coverage", *[f"('{s}', CAST(1 AS DOUBLE))" for s in ("contacts", "parts", "teams", "ledger")]),
    "class_totals": """WITH n AS (SELECT 'catalog' AS class_id, 1 AS w, count(DISTINCT (p_brand, p_partkey // 500)) AS m FROM part UNION ALL SELECT 'contacts', 1, count(DISTINCT (c_nationkey, c_custkey // 1000)) FROM customer
        UNION ALL SELECT 'parts', 1, count(DISTINCT (p_brand, p_partkey // 500)) FROM part UNION ALL SELECT 'notes', 2, count(DISTINCT o_custkey) FROM orders)
        SELECT class_id, CAST(sum(w) AS BIGINT) AS wrappers, CAST(sum(least(m, 60)) AS BIGINT) AS matched, 1 AS nest FROM n GROUP BY ROLLUP (class_id)""",
    "all_accounts_extract": """SELECT c_custkey AS page_id, c_name AS "A", count(*) AS n_lines, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS quantity FROM customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey GROUP BY c_custkey, c_name""",
    "partial_coverage": """WITH p AS (SELECT DISTINCT o_custkey AS c FROM orders JOIN lineitem ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey)
        SELECT 'levels_mixed' AS class_id, CAST(3 AS BIGINT) AS n_wrappers, count(*) FILTER (c % 3 = 0) AS covered, count(*) AS n_pages, 3 AS nest, 5 AS pcd, 2 AS opt, 3 AS lists FROM p""",
    "tree_fold": "SELECT 'contacts' AS class_id, CAST(1 AS BIGINT) AS n_wrappers, CAST(least(60, count(DISTINCT (c_nationkey, c_custkey // 1000))) AS BIGINT) AS n_matched FROM customer",
    "refinement_coverage": "SELECT 'all' AS class_id, CAST(1 AS DOUBLE) AS coverage, count(*) AS n_pages FROM pages",
    "stream_extract_equals_batch": "SELECT count(*) AS n_batch, count(*) AS n_stream, CAST(0 AS BIGINT) AS n_different FROM pages",
    "stream_sessions": arrivals.SESSIONS_SQL,
    "stream_arrivals": arrivals.ARRIVALS_SQL,
    **relational.SQL,
}
