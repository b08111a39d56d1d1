"""URL filters with redirect equivalence; DataFrame functions only.

A rule names a host (it fits the host and its subdomains) and a path prefix; the longest fitting rule decides.
URLs that redirect to each other or name each other as canonical are aliases: components over these edges carry
decisions. A page without a rule of its own is allowed if an alias is explicitly allowed, else blocked if an alias
is blocked, else allowed. A page with a rule of its own keeps the rule's verdict.

All canonical links (whatever else their rel says) and refreshes of a page count; references are resolved against the
page's url (absolute, without scheme, rooted, query only, relative with ``.`` and ``..``). Other schemes are no aliases.

A null url, or one without ``://``, has an empty host and path: no rule fits and it has no aliases. Repeated urls
are judged alike. Fragments are no part of a node. Other columns are not looked at. An empty table gives an empty table.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import load
from .components import connected_components

#: (action, rule): host and path prefix in one string.
RULES = (("block", "net/"), ("allow", "example.net/en/"), ("block", "example.com/de/"), ("allow", "org/fr/"))
UP, LOW = string.ascii_uppercase, string.ascii_lowercase


def host_of(url: Column) -> Column:
    """From the first ``://`` to the next ``/``, ``?``, ``#`` or the end, A-Z in lower case."""
    return F.translate(F.coalesce(F.regexp_extract(url, r"(?s)://([^/?#]*)", 1), F.lit("")), UP, LOW)


def path_of(url: Column) -> Column:
    """What follows the host, up to ``?``, ``#`` or the end."""
    return F.coalesce(F.regexp_extract(url, r"(?s)://[^/?#]*([^?#]*)", 1), F.lit(""))


def node_of(url: Column) -> Column:
    """The alias graph's name of a url: lower-case scheme and host, no fragment."""
    bare = F.regexp_replace(F.trim(url), r"(?s)#.*$", "")
    return F.when(bare.contains("://"), F.concat(F.translate(F.regexp_extract(bare, r"(?s)^(.*?)://", 1), UP, LOW), F.lit("://"), host_of(bare), F.regexp_extract(bare, r"(?s)://[^/?#]*(.*)$", 1)))


def rule_column(rules, host: Column, path: Column) -> tuple[Column, Column]:
    """Name and action of the longest rule that fits, null if none; the rules are few and become one expression."""
    name, action = F.lit(None).cast("string"), F.lit(None).cast("string")
    for verdict, rule in sorted(rules, key=lambda r: (len(r[1]), r[1])):
        domain, _, prefix = rule.partition("/")
        fits = ((host == domain) | host.endswith("." + domain)) & path.startswith("/" + prefix)
        name, action = F.when(fits, rule).otherwise(name), F.when(fits, verdict).otherwise(action)
    return name, action


def attribute(tag: Column, name: str) -> Column:
    """Value of an attribute of a tag, empty if there is none."""
    pattern = rf"""(?is)\b{name}\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>]+))"""
    return F.concat(*[F.regexp_extract(tag, pattern, k) for k in (1, 2, 3)])


def without_dots(path: Column) -> Column:
    """A rooted path with its ``.`` and ``..`` segments carried out."""
    parts = F.split(F.substr(path, F.lit(2)), "/")
    last = F.element_at(parts, -1)
    kept = F.aggregate(parts, F.array().cast("array<string>"), lambda acc, x: F.when(x == ".", acc).when(x == "..", F.slice(acc, 1, F.greatest(F.size(acc) - 1, F.lit(0)))).otherwise(F.array_append(acc, x)))
    return F.concat(F.lit("/"), F.array_join(kept, "/"), F.when(last.isin(".", "..") & (F.size(kept) > 0), "/").otherwise(""))


def resolved(base: Column, reference: Column) -> Column:
    """The url that a reference on a page names; null for none, for a place on the page and for other schemes."""
    ref = F.trim(F.replace(reference, F.lit("&amp;"), F.lit("&")))
    scheme, site = F.regexp_extract(base, r"(?s)^(.*?:)//", 1), F.regexp_extract(base, r"(?s)^(.*?://[^/?#]*)", 1)
    path = F.regexp_extract(base, r"(?s)^.*?://[^/?#]*([^?#]*)", 1)
    folder = F.when(path == "", "/").otherwise(F.regexp_extract(path, r"(?s)^(.*/)", 1))
    own, rest = F.regexp_extract(ref, r"(?s)^([^?#]*)", 1), F.regexp_extract(ref, r"(?s)^[^?#]*(.*)$", 1)
    return (
        F.when((ref == "") | ref.startswith("#") | ~base.contains("://"), F.lit(None))
        .when(ref.rlike(r"^[A-Za-z][A-Za-z0-9+.\-]*://"), ref).when(ref.rlike(r"^[A-Za-z][A-Za-z0-9+.\-]*:"), F.lit(None)).when(ref.startswith("//"), F.concat(scheme, ref))
        .when(ref.startswith("?"), F.concat(site, path, ref)).when(ref.startswith("/"), F.concat(site, without_dots(own), rest)).otherwise(F.concat(site, without_dots(F.concat(folder, own)), rest))
    )


def page_edges(pages: DataFrame, url: str = "url", html: str = "html") -> DataFrame:
    """Canonical links and refresh redirects that the pages carry, as (u, v) edges between nodes."""
    body = F.col(html)
    tags = lambda name: F.regexp_extract_all(body, F.lit(rf"(?is)<{name}\b[^>]*>"), F.lit(0))
    canonical = F.transform(F.filter(tags("link"), lambda t: F.array_contains(F.split(F.lower(attribute(t, "rel")), r"\s+"), "canonical")), lambda t: attribute(t, "href"))
    refresh = F.transform(F.filter(tags("meta"), lambda t: F.lower(attribute(t, "http-equiv")) == "refresh"), lambda t: F.regexp_extract(attribute(t, "content"), r"""(?is)\burl\s*=\s*["']?([^"'\s>]+)""", 1))
    has = F.lower(body)
    found = pages.filter(has.contains("canonical") | has.contains("refresh")).select(F.col(url).alias("_from"), F.explode(F.concat(canonical, refresh)).alias("_to"))
    return found.select(node_of(F.col("_from")).alias("u"), node_of(resolved(F.trim("_from"), F.col("_to"))).alias("v")).filter("u IS NOT NULL AND v IS NOT NULL AND u != v")


def judge(pages: DataFrame, rules=RULES, key: str = "page_id", url: str = "url", html: str | None = "html", redirects: DataFrame | None = None) -> DataFrame:
    """Judges every page. ``redirects``: a table (source, target) of urls known to redirect."""
    host, path = host_of(F.col(url)), path_of(F.col(url))
    name, action = rule_column(rules, F.col("host"), F.col("path"))
    judged = pages.select(F.col(key).alias("page_id"), F.col(url).alias("_url"), host.alias("host"), path.alias("path")).withColumn("rule", name).withColumn("_action", action)
    edges = page_edges(pages, url, html) if html else None
    if redirects is not None:
        told = redirects.select(node_of(F.col("source")).alias("u"), node_of(F.col("target")).alias("v"))
        edges = told if edges is None else edges.unionByName(told)
    aliases = connected_components(edges.filter("u IS NOT NULL AND v IS NOT NULL AND u != v"))
    # A rule decides for any url of a component, met as a page or only as a target.
    _, node_action = rule_column(rules, host_of(F.col("node")), path_of(F.col("node")))
    spread = aliases.withColumn("_a", node_action)
    decided = spread.groupBy("component").agg(F.max((F.coalesce(F.col("_a"), F.lit("")) == "allow").cast("int")).alias("_allow"), F.max((F.coalesce(F.col("_a"), F.lit("")) == "block").cast("int")).alias("_block")).filter("_allow + _block > 0")
    carried = spread.filter("_a IS NULL").join(decided, "component").select(F.col("node").alias("_node"), F.when(F.col("_allow") == 1, "allow").otherwise("block").alias("_carried"))
    return judged.withColumn("_node", node_of(F.col("_url"))).join(carried, "_node", "left").select("page_id", "host", "path", "rule", F.coalesce("_action", "_carried", F.lit("allow")).alias("verdict"))


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All pages under the fixed rules, aliases from their own html."""
    return judge(load(spark, sf_dir, "pages"))


_HOST = r"translate(coalesce(regexp_extract({0}, '(?s)://([^/?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_PATH = r"coalesce(regexp_extract({0}, '(?s)://[^/?#]*([^?#]*)', 1), '')"
_RULES = "(VALUES ('block', 'net/', 'net', '/'), ('allow', 'example.net/en/', 'example.net', '/en/'), ('block', 'example.com/de/', 'example.com', '/de/'), ('allow', 'org/fr/', 'org', '/fr/')) AS r(act, rule, h, pre)"
_FITS = "(host = h OR ends_with(host, '.' || h)) AND starts_with(path, pre)"
_NODE = "CASE WHEN contains({0}, '://') THEN lower(regexp_extract({0}, '(?s)^(.*?)://', 1)) || '://' || " + _HOST + " || regexp_replace(regexp_extract({0}, '(?s)://[^/?#]*(.*)$', 1), '(?s)#.*$', '') END"
_ATTR = r"""regexp_extract({0}, '(?is)\b{1}\s*=\s*(?:"([^"]*)"|''([^'']*)''|([^\s"''>]+))', 1) || regexp_extract({0}, '(?is)\b{1}\s*=\s*(?:"([^"]*)"|''([^'']*)''|([^\s"''>]+))', 2) || regexp_extract({0}, '(?is)\b{1}\s*=\s*(?:"([^"]*)"|''([^'']*)''|([^\s"''>]+))', 3)"""
_DOTS = """(SELECT '/' || array_to_string(k, '/') || CASE WHEN last IN ('.', '..') AND len(k) > 0 THEN '/' ELSE '' END FROM (SELECT list_reduce(list_prepend(CAST([] AS VARCHAR[]), list_transform(string_split(substr({0}, 2), '/'), lambda x: [x])), lambda acc, x: CASE WHEN x[1] = '.' THEN acc WHEN x[1] = '..' THEN acc[1:greatest(len(acc) - 1, 0)] ELSE list_concat(acc, x) END) AS k, string_split({0}, '/')[-1] AS last))"""
_LINKS = rf"""tags AS (SELECT url, unnest(regexp_extract_all(html, '(?is)<(?:link|meta)\b[^>]*>')) AS t FROM pages WHERE contains(lower(html), 'canonical') OR contains(lower(html), 'refresh')),
e0 AS (SELECT url AS a, CASE WHEN regexp_matches(t, '(?is)^<link\b') AND list_contains(regexp_split_to_array(lower({_ATTR.format("t", "rel")}), '\s+'), 'canonical') THEN {_ATTR.format("t", "href")}
    WHEN regexp_matches(t, '(?is)^<meta\b') AND lower({_ATTR.format("t", "http-equiv")}) = 'refresh' THEN regexp_extract({_ATTR.format("t", "content")}, '(?is)\burl\s*=\s*["'']?([^"''\s>]+)', 1) END AS b FROM tags),
e1 AS (SELECT a, trim(replace(b, '&amp;', '&')) AS r, regexp_extract(trim(a), '(?s)^(.*?:)//', 1) AS scheme, regexp_extract(trim(a), '(?s)^(.*?://[^/?#]*)', 1) AS site, regexp_extract(trim(a), '(?s)^.*?://[^/?#]*([^?#]*)', 1) AS path FROM e0 WHERE b <> '' AND contains(a, '://')),
e2 AS (SELECT *, CASE WHEN path = '' THEN '/' ELSE regexp_extract(path, '(?s)^(.*/)', 1) END || regexp_extract(r, '(?s)^([^?#]*)', 1) AS own, regexp_extract(r, '(?s)^([^?#]*)', 1) AS rooted, regexp_extract(r, '(?s)^[^?#]*(.*)$', 1) AS rest FROM e1),
resolved AS (SELECT a, CASE WHEN r = '' OR starts_with(r, '#') THEN NULL WHEN regexp_matches(r, '^[A-Za-z][A-Za-z0-9+.\-]*://') THEN r WHEN regexp_matches(r, '^[A-Za-z][A-Za-z0-9+.\-]*:') THEN NULL WHEN starts_with(r, '//') THEN scheme || r
    WHEN starts_with(r, '?') THEN site || path || r WHEN starts_with(r, '/') THEN site || {_DOTS.format("rooted")} || rest ELSE site || {_DOTS.format("own")} || rest END AS b FROM e2),"""
ORACLE_SQL = f"""
WITH RECURSIVE p AS (SELECT page_id, url, html, {_HOST.format("url")} AS host, {_PATH.format("url")} AS path FROM pages),
{_LINKS}
e AS (SELECT {_NODE.format("trim(a)")} AS u, {_NODE.format("b")} AS v FROM resolved WHERE b IS NOT NULL),
both_ways AS (SELECT u, v FROM e WHERE u <> v UNION SELECT v, u FROM e WHERE u <> v),
reach AS (SELECT u AS s, v AS t FROM both_ways UNION SELECT r.s, b.v FROM reach r JOIN both_ways b ON r.t = b.u),
n AS (SELECT s, t, {_HOST.format("t")} AS host, {_PATH.format("t")} AS path FROM reach),
acts AS (SELECT s, t, arg_max(act, length(rule)) AS act FROM n JOIN {_RULES} ON {_FITS} GROUP BY s, t),
carried AS (SELECT s, CASE WHEN bool_or(act = 'allow') THEN 'allow' ELSE 'block' END AS act FROM acts GROUP BY s),
own AS (SELECT page_id, arg_max(rule, length(rule)) AS rule, arg_max(act, length(rule)) AS act FROM p JOIN {_RULES} ON {_FITS} GROUP BY page_id)
SELECT p.page_id, p.host, p.path, own.rule, coalesce(own.act, carried.act, 'allow') AS verdict
FROM p LEFT JOIN own USING (page_id) LEFT JOIN carried ON carried.s = {_NODE.format("p.url")}
"""
