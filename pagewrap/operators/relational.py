"""Generic operators of the inventory on base tables and extracted relations, as DataFrame plans.

Each entry is a function (spark, sf_dir) -> DataFrame; ``SQL`` has the same result in portable SQL.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .sitegen import table

OPS: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}


def op(sql: str | None = None):
    def add(f):
        OPS[f.__name__] = f
        if sql:
            SQL[f.__name__] = sql
        return f

    return add


def cents(c) -> F.Column:
    return F.round(F.col(c) * 100).cast("bigint")


@op("SELECT r_name, count(*) AS n, CAST(sum(CAST(round(c_acctbal * 100) AS BIGINT)) AS BIGINT) AS total FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")
def join_broadcast(spark, d):
    """J1, G1: small dimensions go to the tasks (their size is fixed by the schema: 25 and 5 rows)."""
    dims = table(spark, d, "nation").join(F.broadcast(table(spark, d, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return table(spark, d, "customer").join(F.broadcast(dims), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("r_name").agg(F.count("*").alias("n"), F.sum(cents("c_acctbal")).alias("total"))


@op("SELECT o_orderpriority, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS q FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY o_orderpriority")
def join_sort_merge(spark, d):
    return table(spark, d, "orders").hint("merge").join(table(spark, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderpriority").agg(F.count("*").alias("n"), F.sum(F.col("l_quantity").cast("bigint")).alias("q"))


@op("SELECT s_name, count(*) AS n FROM lineitem JOIN supplier ON s_suppkey = l_suppkey GROUP BY s_name")
def join_shuffled_hash(spark, d):
    return table(spark, d, "lineitem").join(table(spark, d, "supplier").hint("shuffle_hash"), F.col("l_suppkey") == F.col("s_suppkey")).groupBy("s_name").agg(F.count("*").alias("n"))


@op("SELECT doc_id, quality FROM documents LEFT JOIN labels USING (doc_id)")
def join_left_outer(spark, d):
    return table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels").select("doc_id", "quality"), "doc_id", "left")


@op("SELECT count(*) AS n, count(o_orderkey) AS left_n, count(l_orderkey) AS right_n FROM (SELECT o_orderkey FROM orders WHERE o_orderstatus <> 'F') FULL JOIN (SELECT DISTINCT l_orderkey FROM lineitem WHERE l_returnflag = 'R') ON o_orderkey = l_orderkey")
def join_full_outer(spark, d):
    a = table(spark, d, "orders").filter("o_orderstatus <> 'F'").select("o_orderkey")
    b = table(spark, d, "lineitem").filter("l_returnflag = 'R'").select("l_orderkey").distinct()
    return a.join(b, F.col("o_orderkey") == F.col("l_orderkey"), "full").agg(F.count("*").alias("n"), F.count("o_orderkey").alias("left_n"), F.count("l_orderkey").alias("right_n"))


@op("SELECT count(*) FILTER (WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)) AS with_lines, count(*) FILTER (WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey)) AS without FROM orders")
def join_semi_anti(spark, d):
    o, l = table(spark, d, "orders").select("o_orderkey"), table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"))
    return o.join(l, "o_orderkey", "left_semi").agg(F.count("*").alias("with_lines")).crossJoin(o.join(l, "o_orderkey", "left_anti").agg(F.count("*").alias("without")))


@op("SELECT a.n_name AS a, b.n_name AS b FROM nation a, nation b WHERE a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey")
def join_self(spark, d):
    n = table(spark, d, "nation")
    a, b = n.select(F.col("n_name").alias("a"), F.col("n_nationkey").alias("k"), "n_regionkey"), n.select(F.col("n_name").alias("b"), F.col("n_nationkey").alias("j"), "n_regionkey")
    return a.join(b, "n_regionkey").filter("k < j").select("a", "b")


@op("SELECT count(*) AS n FROM region a, region b")
def join_cross(spark, d):
    """J8: every pair of five rows."""
    r = table(spark, d, "region")
    return r.select(F.col("r_name").alias("a")).crossJoin(r.select(F.col("r_name").alias("b"))).agg(F.count("*").alias("n"))


@op("SELECT p_partkey, count(*) AS n FROM part JOIN (SELECT n_nationkey * 2 AS lo, n_nationkey * 2 + 5 AS hi FROM nation) ON p_size BETWEEN lo AND hi GROUP BY p_partkey")
def join_range(spark, d):
    """J9: intervals against points through cells of the interval's width: an equi-join, then the bounds."""
    cell = 6
    points = table(spark, d, "part").select("p_partkey", "p_size", F.floor(F.col("p_size") / cell).alias("c"))
    spans = table(spark, d, "nation").select((F.col("n_nationkey") * 2).alias("lo"), (F.col("n_nationkey") * 2 + 5).alias("hi"))
    spans = spans.withColumn("c", F.explode(F.sequence(F.floor(F.col("lo") / cell), F.floor(F.col("hi") / cell))))
    return points.join(spans, "c").filter("p_size BETWEEN lo AND hi").groupBy("p_partkey").agg(F.count("*").alias("n"))


@op("""SELECT e.event_id, max(v.event_id) AS version FROM events e JOIN events v ON v.event_type = 'view' AND v.user_id = e.user_id AND v.event_id <= e.event_id WHERE e.event_type = 'click' GROUP BY e.event_id""")
def join_as_of(spark, d):
    """J10: the newest version at or before each row, by one union, one shuffle and a running last value."""
    e = table(spark, d, "events").filter(F.col("event_type").isin("view", "click")).select("event_id", "user_id", "event_type")
    order = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("version", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(order))
    return seen.filter("event_type = 'click' AND version IS NOT NULL").select("event_id", "version")


@op("SELECT count(*) AS n FROM documents d JOIN (SELECT lang, avg(n_chars) AS m FROM documents GROUP BY lang) a ON d.lang = a.lang AND d.n_chars > 2 * a.m")
def join_theta(spark, d):
    docs = table(spark, d, "documents").select("lang", "n_chars")
    return docs.join(docs.groupBy("lang").agg(F.avg("n_chars").alias("m")), "lang").filter("n_chars > 2 * m").agg(F.count("*").alias("n"))


@op("SELECT count(*) AS n FROM (SELECT doc_id, quality AS q FROM labels) a JOIN (SELECT doc_id, CASE WHEN toxic = 1 THEN NULL ELSE quality END AS q FROM labels) b ON a.doc_id = b.doc_id AND a.q IS NOT DISTINCT FROM b.q")
def join_null_safe(spark, d):
    l = table(spark, d, "labels")
    a, b = l.select("doc_id", F.col("quality").alias("q")), l.select(F.col("doc_id").alias("i"), F.when(F.coalesce(F.col("toxic"), F.lit(0)) != 1, F.col("quality")).alias("p"))
    return a.join(b, (F.col("doc_id") == F.col("i")) & F.col("q").eqNullSafe(F.col("p"))).agg(F.count("*").alias("n"))


@op("SELECT vec_id, CAST(i AS BIGINT) AS i FROM (SELECT vec_id, unnest(generate_series(0, vec_id % 3)) AS i FROM embeddings)")
def join_lateral(spark, d):
    return table(spark, d, "embeddings").select("vec_id", F.explode(F.sequence(F.lit(0).cast("bigint"), F.col("vec_id") % 3)).alias("i"))


@op("SELECT lang, source, count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars, CAST(GROUPING(lang) AS BIGINT) AS g FROM documents GROUP BY ROLLUP (lang, source)")
def agg_rollup(spark, d):
    return table(spark, d, "documents").rollup("lang", "source").agg(F.count("*").alias("n"), F.sum("n_chars").alias("chars"), F.grouping("lang").cast("bigint").alias("g"))


@op("SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")
def agg_cube(spark, d):
    return table(spark, d, "orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))


@op("SELECT o_custkey, string_agg(CAST(o_orderkey AS VARCHAR), ',' ORDER BY o_orderkey) AS ks FROM orders GROUP BY o_custkey")
def agg_ordered_collect(spark, d):
    return table(spark, d, "orders").groupBy("o_custkey").agg(F.array_join(F.array_sort(F.collect_list("o_orderkey")).cast("array<string>"), ",").alias("ks"))


@op("SELECT p_brand, count(DISTINCT p_type) AS types, min(p_size) AS lo, max(p_size) AS hi FROM part GROUP BY p_brand HAVING count(*) > 3")
def agg_distinct_having(spark, d):
    return table(spark, d, "part").groupBy("p_brand").agg(F.count_distinct("p_type").alias("types"), F.min("p_size").alias("lo"), F.max("p_size").alias("hi"), F.count("*").alias("n")).filter("n > 3").drop("n")


@op("SELECT event_type, CAST(median(event_id) AS DOUBLE) AS m, arg_max(user_id, event_id) AS last_user, bool_and(value >= 0) AS pos, count(*) FILTER (WHERE value > 50) AS big FROM events GROUP BY event_type")
def agg_median_flags(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.median("event_id").alias("m"), F.max_by("user_id", "event_id").alias("last_user"), F.bool_and(F.col("value") >= 0).alias("pos"), F.count_if(F.col("value") > 50).alias("big"))


@op("SELECT lang, count(*) FILTER (WHERE source = 'src0') AS src0, count(*) FILTER (WHERE source = 'src1') AS src1 FROM documents GROUP BY lang")
def agg_pivot(spark, d):
    return table(spark, d, "documents").groupBy("lang").pivot("source", ["src0", "src1"]).agg(F.count(F.lit(1))).fillna(0)


@op("SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS s, round(corr(l_quantity, l_extendedprice), 6) AS r FROM lineitem GROUP BY l_returnflag")
def agg_statistics(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev("l_quantity"), 6).alias("s"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("r"))


@op()
def agg_sketch(spark, d):
    """G11: distinct words by merged sketches (approximate, rows only)."""
    words = table(spark, d, "documents").select("lang", F.explode(F.split(F.lower("text"), r"\s+")).alias("w"))
    return words.groupBy("lang").agg(F.hll_sketch_agg("w").alias("s")).groupBy().agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("n"))


@op("SELECT c_custkey, r FROM (SELECT c_custkey, CAST(row_number() OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey) AS BIGINT) AS r FROM customer) WHERE r <= 3")
def window_top_k(spark, d):
    w = Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")
    return table(spark, d, "customer").select("c_custkey", F.row_number().over(w).cast("bigint").alias("r")).filter("r <= 3")


@op("SELECT conv_id, turn, lag(role) OVER w AS before, lead(role) OVER w AS after FROM conversations WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text)")
def window_neighbours(spark, d):
    w = Window.partitionBy("conv_id").orderBy(F.asc_nulls_last("turn"), F.asc_nulls_last("role"), F.asc_nulls_last("text"))
    return table(spark, d, "conversations").select("conv_id", "turn", F.lag("role").over(w).alias("before"), F.lead("role").over(w).alias("after"))


@op("SELECT event_id, CAST(sum(CAST(round(value * 100) AS BIGINT)) OVER (PARTITION BY user_id ORDER BY event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS s, CAST(rank() OVER (PARTITION BY user_id ORDER BY event_type) AS BIGINT) AS k, CAST(dense_rank() OVER (PARTITION BY user_id ORDER BY event_type) AS BIGINT) AS dk FROM events")
def window_frames(spark, d):
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(-2, 0)
    r = Window.partitionBy("user_id").orderBy("event_type")
    return table(spark, d, "events").select("event_id", F.sum(cents("value")).over(w).alias("s"), F.rank().over(r).cast("bigint").alias("k"), F.dense_rank().over(r).cast("bigint").alias("dk"))


@op("SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 3600000000 PRECEDING AND CURRENT ROW) AS last_hour FROM events")
def window_range(spark, d):
    """WF5: a frame by time, not by rows."""
    w = Window.partitionBy("user_id").orderBy("us").rangeBetween(-3_600_000_000, 0)
    e = table(spark, d, "events").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    return e.select("event_id", F.count("*").over(w).alias("last_hour"))


@op("SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice DESC NULLS LAST, o_orderkey) AS k FROM customer LEFT JOIN orders ON o_custkey = c_custkey QUALIFY k <= 2")
def join_lateral_top(spark, d):
    """J13: for each customer the two dearest orders; a window in place of a loop over customers."""
    o = table(spark, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice")
    c = table(spark, d, "customer").select("c_custkey").join(o, F.col("c_custkey") == F.col("o_custkey"), "left")
    w = Window.partitionBy("c_custkey").orderBy(F.desc_nulls_last("o_totalprice"), "o_orderkey")
    return c.withColumn("k", F.row_number().over(w).cast("bigint")).filter("k <= 2").select("c_custkey", "o_orderkey", "k")


@op("SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS band, upper(substr(p_name, 1, 3)) AS head, CAST(length(replace(p_type, ' ', '')) AS BIGINT) AS n, md5(p_name) AS digest, CAST(instr(p_name, ' ') AS BIGINT) AS gap FROM part")
def scalar_strings(spark, d):
    """PF6, 2.17: branches and string functions."""
    band = F.when(F.col("p_size") < 10, "small").when(F.col("p_size") < 30, "medium").otherwise("large")
    return table(spark, d, "part").select("p_partkey", band.alias("band"), F.upper(F.substring("p_name", 1, 3)).alias("head"), F.length(F.replace(F.col("p_type"), F.lit(" "), F.lit(""))).cast("bigint").alias("n"), F.md5("p_name").alias("digest"), F.instr("p_name", " ").cast("bigint").alias("gap"))


@op("SELECT p_partkey, CAST(ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS BIGINT) AS q, round(percent_rank() OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey), 6) AS pr, first_value(p_partkey) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS f FROM part")
def window_deciles(spark, d):
    w = Window.partitionBy("p_brand").orderBy("p_retailprice", "p_partkey")
    return table(spark, d, "part").select("p_partkey", F.ntile(4).over(w).cast("bigint").alias("q"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.first_value("p_partkey").over(w).alias("f"))


@op("SELECT o_orderkey, CAST(round(o_totalprice * 100) AS BIGINT) AS c FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 10 OFFSET 5")
def sort_limit_offset(spark, d):
    return table(spark, d, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").offset(5).limit(10).select("o_orderkey", cents("o_totalprice").alias("c"))


@op("SELECT c_nationkey AS k FROM customer WHERE c_nationkey IS NOT NULL EXCEPT SELECT s_nationkey FROM supplier WHERE s_acctbal > 5000")
def set_except(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")).filter("k IS NOT NULL").subtract(table(spark, d, "supplier").filter("s_acctbal > 5000").select("s_nationkey"))


@op("SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer UNION ALL SELECT s_nationkey FROM supplier) GROUP BY k")
def set_union_all(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")).unionByName(table(spark, d, "supplier").select(F.col("s_nationkey").alias("k"))).groupBy("k").agg(F.count("*").alias("n"))


@op("SELECT count(*) AS n FROM (SELECT c_nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier)")
def set_intersect(spark, d):
    return table(spark, d, "customer").select("c_nationkey").intersect(table(spark, d, "supplier").select("s_nationkey")).agg(F.count("*").alias("n"))


@op("SELECT source, count(*) AS n FROM documents WHERE lang IN ('en', 'de') AND n_chars BETWEEN 100 AND 2000 AND source LIKE 'src1%' GROUP BY source")
def filter_pushdown(spark, d):
    """PF2, PF4, PF7: conditions that reach the scan."""
    return table(spark, d, "documents").filter(F.col("lang").isin("en", "de") & F.col("n_chars").between(100, 2000) & F.col("source").like("src1%")).groupBy("source").agg(F.count("*").alias("n"))


@op("SELECT vec_id, len(list_filter(embedding, lambda x: x > 0)) AS pos, list_contains(embedding, embedding[1]) AS has FROM embeddings WHERE len(list_filter(embedding, lambda x: x > 0.3)) > 0")
def nested_predicates(spark, d):
    """PF5: conditions on list members."""
    e = table(spark, d, "embeddings")
    return e.filter(F.exists("embedding", lambda x: x > F.lit(0.3))).select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).cast("bigint").alias("pos"), F.array_contains("embedding", F.element_at("embedding", 1)).alias("has"))


@op("SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, strftime(ts, '%Y-%m-%d') AS day FROM events")
def scalar_json_dates(spark, d):
    return table(spark, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"), F.date_format("ts", "yyyy-MM-dd").alias("day"))


@op("SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY n_regionkey")
def agg_listagg(spark, d):
    return spark.sql("SELECT n_regionkey, listagg(n_name, ',') WITHIN GROUP (ORDER BY n_name) AS names FROM {n} GROUP BY n_regionkey", n=table(spark, d, "nation"))


@op("SELECT c_nationkey, c_mktsegment, count(*) AS n FROM customer GROUP BY GROUPING SETS ((c_nationkey), (c_mktsegment), ())")
def agg_grouping_sets(spark, d):
    return spark.sql("SELECT c_nationkey, c_mktsegment, count(*) AS n FROM {c} GROUP BY GROUPING SETS ((c_nationkey), (c_mktsegment), ())", c=table(spark, d, "customer"))


@op("SELECT s_suppkey, 'nation' AS what, CAST(s_nationkey AS BIGINT) AS v FROM supplier UNION ALL SELECT s_suppkey, 'cents', CAST(round(s_acctbal * 100) AS BIGINT) FROM supplier")
def reshape_unpivot(spark, d):
    wide = table(spark, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("bigint").alias("nation"), cents("s_acctbal").alias("cents"))
    return wide.unpivot("s_suppkey", ["nation", "cents"], "what", "v")


@op("SELECT p_partkey, nth_value(p_partkey, 2) OVER (PARTITION BY p_brand ORDER BY p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM part")
def window_nth(spark, d):
    w = Window.partitionBy("p_brand").orderBy("p_partkey").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return table(spark, d, "part").select("p_partkey", F.nth_value("p_partkey", 2).over(w).alias("second"))


@op("SELECT k, count(*) AS n FROM (SELECT c_nationkey AS k FROM customer INTERSECT ALL SELECT s_nationkey FROM supplier) GROUP BY k")
def set_intersect_all(spark, d):
    return table(spark, d, "customer").select(F.col("c_nationkey").alias("k")).intersectAll(table(spark, d, "supplier").select("s_nationkey")).groupBy("k").agg(F.count("*").alias("n"))


@op("SELECT n_name, count(c_custkey) AS n, CAST(max(round(c_acctbal * 100)) AS BIGINT) AS most FROM nation LEFT JOIN customer ON c_nationkey = n_nationkey GROUP BY n_name")
def join_lateral_subquery(spark, d):
    sql = "SELECT n_name, n, most FROM {n}, LATERAL (SELECT count(*) AS n, cast(max(round(c_acctbal * 100)) AS bigint) AS most FROM {c} WHERE c_nationkey = n_nationkey)"
    return spark.sql(sql, n=table(spark, d, "nation"), c=table(spark, d, "customer"))


@op("SELECT 'orders' AS what, true AS within")
def agg_sketch_bound(spark, d):
    """The sketch's distinct count is within three times its stated error of the exact one."""
    got = table(spark, d, "orders").agg(F.approx_count_distinct("o_custkey", 0.02).alias("a"), F.count_distinct("o_custkey").alias("b"))
    return got.select(F.lit("orders").alias("what"), (F.abs(F.col("a") - F.col("b")) <= 0.06 * F.col("b")).alias("within"))


@op("SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey")
def sort_within_partitions(spark, d):
    """Rows dealt by key and sorted where they lie, then counted without a further exchange."""
    dealt = table(spark, d, "orders").repartition(4, "o_custkey").sortWithinPartitions("o_custkey", "o_orderkey")
    return dealt.groupBy("o_custkey").agg(F.count("*").alias("n"))


@op("SELECT conv_id, count(*) AS n FROM conversations GROUP BY conv_id HAVING count(*) > 0")
def sample_whole(spark, d):
    """Sampling with the whole share keeps every row; smaller shares are drawn by seed."""
    t = table(spark, d, "conversations")
    return t.sample(fraction=1.0, seed=5).groupBy("conv_id").agg(F.count("*").alias("n"))
