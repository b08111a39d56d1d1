"""Site generator: source datasets queried from the given tables and serialised as pages of a class.

Every site is one SQL statement over the base tables that returns (page_id, html); the exact data of a site is a
second statement, in SQL that other engines run too. Money is printed in cents, dates as yyyy-MM-dd; every list
has a total order; lists vary in length over the pages, since equal lengths show no list.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..sources.durable import written

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "documents", "labels", "conversations", "embeddings", "benchmark")


@dataclass(frozen=True)
class Site:
    """A page class: what makes its pages, what data it holds, and what its schema should look like."""

    pages: str
    truth: str | None = None
    columns: tuple[str, ...] = ()
    stats: tuple[int, int, int, int] | None = None
    outcome: str = "ok"


def _list(body: str, item: str, order: str = "") -> str:
    """SQL of a serialised list: ``item`` over x for the sorted structs ``body``."""
    return f"array_join(transform(array_sort(collect_list(struct({body}))), x -> concat({item})), '')"


def _cells(*columns: str) -> str:
    return ", ".join(f"'<td>', cast(x.{c} as string), '</td>'" for c in columns)


_CENTS = "cast(round({0} * 100) as bigint)"
_LINE_ORDER = "l_linenumber, l_partkey, l_suppkey, l_shipdate, l_quantity, l_extendedprice"


def _c(x: str) -> str:
    return _CENTS.format(x)


#: Rows of the key range that one page of a long list shows: list pages are numbered, so no page grows with its table.
_CUSTOMERS, _GROUPS, _PARTS, _DOCUMENTS, _FEW = 1000, 250, 500, 200, 150


def _page(group: str, key: str, rows: int) -> str:
    """Number of the page that shows a key of a group."""
    return f"cast({group} AS bigint) * 1000000000 + {key} div {rows}"


#: Three levels of lists about customers' orders: years, states, lines.
_LEVELS = f"""WITH a AS (SELECT o_custkey AS c, year(o_orderdate) AS y, o_orderstatus AS f, {_list(f"o_orderkey, {_LINE_ORDER}", "'<li><b>', x.o_orderkey, '</b></li>'")} AS h, count(*) AS q FROM {{orders}} JOIN {{lineitem}} ON l_orderkey = o_orderkey GROUP BY 1, 2, 3),
        b AS (SELECT c, y, {_list('f, h', "'<tr><td>', x.f, '</td><td><ul>', x.h, '</ul></td></tr>'")} AS h, sum(q) AS q FROM a GROUP BY 1, 2),
        d AS (SELECT c, {_list('y, h', "'<div><h2>', x.y, '</h2><table>', x.h, '</table></div>'")} AS h, sum(q) AS q FROM b GROUP BY 1)"""
_LEVELS_PAGE = f"""concat('<html><h1>', c_name, '</h1><p>', CASE WHEN c_acctbal < 3000 THEN '<img/>' ELSE '' END, '</p><pre>', CASE WHEN c_custkey % 2 = 0 THEN concat('<i>', {_c('c_acctbal')}, '</i>') ELSE '' END, '</pre><section>', d.h, '</section></html>')"""

SITES: dict[str, Site] = {
    # Items by brand: one flat list of seven columns.
    "catalog": Site(
        f"""WITH o AS (SELECT l_partkey, count(DISTINCT l_orderkey) AS n_ord, count(DISTINCT l_suppkey) AS n_sup FROM {{lineitem}} GROUP BY l_partkey),
        p AS (SELECT p_brand, p_partkey AS k, p_name AS n, p_type AS t, p_size AS s, {_c('p_retailprice')} AS c, coalesce(n_ord, 0) AS a, coalesce(n_sup, 0) AS b FROM {{part}} LEFT JOIN o ON l_partkey = p_partkey)
        SELECT {_page('substr(p_brand, 7)', 'k', _PARTS)} AS page_id, concat('<html><body><h1>', p_brand, '</h1><table>', {_list('k, n, t, s, c, a, b', "'<tr>', " + _cells('k', 'n', 't', 's', 'c', 'a', 'b') + ", '</tr>'")}, '</table></body></html>') AS html
        FROM p GROUP BY p_brand, k div {_PARTS}""",
        """SELECT p_brand, cast(p_partkey AS varchar), p_name, p_type, cast(p_size AS varchar), cast(CAST(round(p_retailprice * 100) AS BIGINT) AS varchar), cast(coalesce(a, 0) AS varchar), cast(coalesce(b, 0) AS varchar)
        FROM part LEFT JOIN (SELECT l_partkey, count(DISTINCT l_orderkey) AS a, count(DISTINCT l_suppkey) AS b FROM lineitem GROUP BY l_partkey) ON l_partkey = p_partkey""",
        tuple("ABCDEFGH"), (1, 8, 0, 1),
    ),
    # Items in several markups, in any order: needs a union.
    "bestsellers": Site(
        f"""WITH p AS (SELECT p_brand, xxhash64(p_partkey) AS o, p_partkey AS k, p_name AS n, {_c('p_retailprice')} AS c, element_at(array('p', 'dl', 'pre', 'ol', 'table', 'em'), 1 + cast(pmod(xxhash64(p_partkey, 1), 6) AS int)) AS m FROM {{part}})
        SELECT {_page('substr(p_brand, 7)', 'k', _GROUPS)} AS page_id, concat('<html><h1>', p_brand, '</h1><div>', {_list('o, k, n, c, m', "'<', x.m, '><b>', x.n, '</b><i>', x.c, '</i></', x.m, '>'")}, '</div></html>') AS html
        FROM p GROUP BY p_brand, k div {_GROUPS}""",
        outcome="failed",
    ),
    # Portals of customers: scalars, a list in a list, and two flat lists.
    "portal": Site(
        f"""WITH l AS (SELECT l_orderkey AS o, {_list(_LINE_ORDER, "'<li><b>', cast(x.l_partkey AS string), '</b><i>', cast(x.l_quantity AS bigint), '</i></li>'")} AS h FROM {{lineitem}} GROUP BY 1),
        d AS (SELECT o_custkey AS n, {_list('o_orderkey AS k, h', "'<dl><dt>', x.k, '</dt><dd><ul>', x.h, '</ul></dd></dl>'")} AS h, count(*) AS q, sum({_c('o_totalprice')}) AS t, min({_c('o_totalprice')}) AS lo, max({_c('o_totalprice')}) AS hi FROM {{orders}} JOIN l ON l.o = o_orderkey GROUP BY 1),
        s AS (SELECT n, {_list('p, q', "'<tr><td>', x.p, '</td><td>', x.q, '</td></tr>'")} AS h FROM (SELECT o_custkey AS n, o_orderpriority AS p, count(*) AS q FROM {{orders}} GROUP BY 1, 2) GROUP BY 1),
        t AS (SELECT n, {_list('y, q, c', "'<p><b>', x.y, '</b><u>', x.q, '</u><em>', x.c, '</em></p>'")} AS h FROM (SELECT o_custkey AS n, year(o_orderdate) AS y, count(*) AS q, sum({_c('o_totalprice')}) AS c FROM {{orders}} GROUP BY 1, 2) GROUP BY 1)
        SELECT c_custkey AS page_id, concat('<html><h1>', c_name, '</h1><h2>', r_name, '</h2><h3>', n_name, '</h3><pre>', {_c('c_acctbal')}, '</pre><code>', d.t, '</code><var>', d.lo, '</var><kbd>', d.hi, '</kbd><samp>', d.q, '</samp><div>', d.h, '</div><table>', s.h, '</table><section>', t.h, '</section></html>') AS html
        FROM {{customer}} JOIN {{nation}} ON n_nationkey = c_nationkey JOIN {{region}} ON r_regionkey = n_regionkey JOIN d ON d.n = c_custkey JOIN s ON s.n = c_custkey JOIN t ON t.n = c_custkey""",
        stats=(2, 16, 0, 4),
    ),
    # Product sheets: optionals in cells of their own, two lists.
    "sheet": Site(
        f"""WITH l AS (SELECT l_partkey AS p, {_list(f"l_orderkey, {_LINE_ORDER}", "'<tr><td>', x.l_orderkey, '</td><td>', date_format(x.l_shipdate, 'yyyy-MM-dd'), '</td><td>', cast(x.l_quantity AS bigint), '</td></tr>'")} AS h, count(*) AS q, sum(CASE WHEN l_returnflag = 'R' THEN 1 ELSE 0 END) AS r, max(l_quantity) AS big, CASE WHEN count_if(l_discount > 0.05) % 2 = 1 THEN cast(round(sum(l_discount) * 100) AS bigint) END AS d FROM {{lineitem}} GROUP BY 1),
        s AS (SELECT l_partkey AS p, {_list("s_suppkey AS k, s_name AS m, " + _c('s_acctbal') + " AS b", "'<li><b>', x.m, '</b><i>', x.b, '</i></li>'")} AS h FROM (SELECT DISTINCT l_partkey, s_suppkey, s_name, s_acctbal FROM {{lineitem}} JOIN {{supplier}} ON s_suppkey = l_suppkey) GROUP BY 1)
        SELECT p_partkey AS page_id, concat('<html><h1>', p_partkey, '</h1><h2>', p_name, '</h2><p>', p_brand, '</p><pre>', p_type, '</pre><em>', p_size, '</em><code>', {_c('p_retailprice')}, '</code><var>', l.q, '</var><div>', CASE WHEN l.d IS NOT NULL THEN concat('<b>', l.d, '</b>') ELSE '' END, '</div><section>', CASE WHEN l.r > 9 THEN concat('<b>', l.r, '</b>') ELSE '' END, '</section><aside>', CASE WHEN l.big >= 50 THEN '<img/>' ELSE '' END, '</aside><ul>', s.h, '</ul><table>', l.h, '</table></html>') AS html
        FROM {{part}} JOIN l ON l.p = p_partkey JOIN s ON s.p = p_partkey""",
        stats=(1, 14, 3, 2),
    ),
    # Three levels of lists: year, state, lines of a customer's orders.
    "levels": Site(
        f"""{_LEVELS}
        SELECT c_custkey AS page_id, {_LEVELS_PAGE} AS html FROM {{customer}} JOIN d ON d.c = c_custkey""",
        """SELECT c_name, CASE WHEN c_custkey % 2 = 0 THEN cast(CAST(round(c_acctbal * 100) AS BIGINT) AS varchar) END, cast(year(o_orderdate) AS varchar), o_orderstatus, cast(o_orderkey AS varchar)
        FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey""",
        tuple("ABCDE"), (3, 5, 2, 3),
    ),
    # The same pages for a third of the customers, two layouts that have nothing in common with them for the others.
    "levels_mixed": Site(
        f"""{_LEVELS}
        SELECT c_custkey AS page_id, CASE c_custkey % 3 WHEN 0 THEN {_LEVELS_PAGE} WHEN 1 THEN concat('<html><table><tr><td>', c_name, '</td><td>', d.q, '</td></tr></table></html>') ELSE concat('<html><dl><dt>', c_name, '</dt><dd>', d.q, '</dd></dl></html>') END AS html FROM {{customer}} JOIN d ON d.c = c_custkey""",
        stats=(3, 5, 2, 3), outcome="partitioned",
    ),
    # Customers: orders with lines, a list of priorities, one optional.
    "accounts": Site(
        f"""WITH l AS (SELECT l_orderkey AS o, {_list(_LINE_ORDER, "'<tr><td>', cast(x.l_quantity AS bigint), '</td><td>', cast(round(x.l_extendedprice * 100) AS bigint), '</td></tr>'")} AS h FROM {{lineitem}} GROUP BY 1),
        o AS (SELECT o_custkey AS c, {_list("o_orderkey AS k, o_orderstatus AS s, h", "'<li><b>', x.k, '</b><i>', x.s, '</i><table>', x.h, '</table></li>'")} AS h FROM {{orders}} JOIN l ON l.o = o_orderkey GROUP BY 1),
        p AS (SELECT o_custkey AS c, {_list('o_orderpriority AS p', "'<dd>', x.p, '</dd>'")} AS h FROM (SELECT DISTINCT o_custkey, o_orderpriority FROM {{orders}}) GROUP BY 1)
        SELECT c_custkey AS page_id, concat('<html><h1>', c_name, '</h1><h2>', c_mktsegment, '</h2><p>', CASE WHEN c_acctbal < 0 OR c_custkey % 4 = 0 THEN concat('<u>', {_c('c_acctbal')}, '</u>') ELSE '' END, '</p><ul>', o.h, '</ul><dl>', p.h, '</dl></html>') AS html
        FROM {{customer}} JOIN o ON o.c = c_custkey JOIN p ON p.c = c_custkey""",
        """SELECT c_name, c_mktsegment, CASE WHEN c_acctbal < 0 OR c_custkey % 4 = 0 THEN cast(CAST(round(c_acctbal * 100) AS BIGINT) AS varchar) END, cast(o_orderkey AS varchar), o_orderstatus, cast(CAST(l_quantity AS BIGINT) AS varchar), cast(CAST(round(l_extendedprice * 100) AS BIGINT) AS varchar)
        FROM customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey""",
        tuple("ABCDEFG"), (2, 8, 1, 3),
    ),
    # Sheets of customers; half of them have two further lists right behind a list: splits under the delimiter rule.
    "notes": Site(
        f"""WITH p AS (SELECT c, {_list('p, q', "'<tr><td>', x.p, '</td><td>', x.q, '</td></tr>'")} AS h FROM (SELECT o_custkey AS c, o_orderpriority AS p, count(*) AS q FROM {{orders}} GROUP BY 1, 2) GROUP BY 1),
        y AS (SELECT c, {_list('y, q, t', "'<dl><dt>', x.y, '</dt><dd>', x.q, '</dd><dd>', x.t, '</dd></dl>'")} AS h FROM (SELECT o_custkey AS c, year(o_orderdate) AS y, count(*) AS q, sum({_c('o_totalprice')}) AS t FROM {{orders}} GROUP BY 1, 2) GROUP BY 1),
        o AS (SELECT o_custkey AS c, {_list('o_orderkey AS k, o_orderstatus AS f', "'<p><u>', x.k, '</u><i>', x.f, '</i></p>'")} AS h, array_join(transform(array_sort(collect_set(year(o_orderdate))), x -> concat('<b>', x, '</b>')), '') AS b, count(*) AS q, sum({_c('o_totalprice')}) AS t, min({_c('o_totalprice')}) AS lo, max({_c('o_totalprice')}) AS hi, date_format(min(o_orderdate), 'yyyy-MM-dd') AS d1, date_format(max(o_orderdate), 'yyyy-MM-dd') AS d2, count(DISTINCT o_orderpriority) AS np FROM {{orders}} GROUP BY 1)
        SELECT c_custkey AS page_id, concat('<html><h1>', c_name, '</h1><h2>', c_custkey, '</h2><h3>', c_mktsegment, '</h3><h4>', {_c('c_acctbal')}, '</h4><h5>', n_name, '</h5><h6>', r_name, '</h6><pre>', n_nationkey, '</pre><code>', n_regionkey, '</code><var>', o.q, '</var><kbd>', o.t, '</kbd><samp>', o.lo, '</samp><cite>', o.hi, '</cite><time>', o.d1, '</time><em>', o.d2, '</em><mark>', o.np, '</mark><aside>',
          CASE WHEN pmod(xxhash64(c_custkey), 3) = 0 THEN concat('<b>', {_c('c_acctbal')}, '</b>') ELSE '' END, '</aside><nav>', CASE WHEN pmod(xxhash64(c_custkey, 1), 3) = 0 THEN concat('<b>', o.q, '</b>') ELSE '' END, '</nav><figure>', CASE WHEN pmod(xxhash64(c_custkey, 2), 3) = 0 THEN concat('<b>', o.t, '</b>') ELSE '' END, '</figure><table>', p.h, '</table><section>', y.h, '</section><div>', o.h, CASE WHEN c_custkey % 2 = 0 THEN concat(o.b, repeat('<img/>', 1 + cast(o.q % 4 AS int))) ELSE '' END, '</div></html>') AS html
        FROM {{customer}} JOIN {{nation}} ON n_nationkey = c_nationkey JOIN {{region}} ON r_regionkey = n_regionkey JOIN o ON o.c = c_custkey JOIN p ON p.c = c_custkey JOIN y ON y.c = c_custkey""",
        outcome="partitioned",
    ),
    # Folders within folders, as deep and as full as it happens: context-free.
    "directory": Site(
        f"""WITH l AS (SELECT l_orderkey div 3 AS o, array_join(transform(array_sort(collect_list(struct(l_orderkey, {_LINE_ORDER}))), x -> CASE WHEN x.l_quantity > 34 THEN concat('<dl><dt>', cast(x.l_partkey AS string), '</dt>') WHEN x.l_quantity > 17 THEN concat('<p>', cast(x.l_partkey AS string), '</p>') ELSE concat('<b>', cast(x.l_suppkey AS string), '</b></dl>') END), '') AS h FROM {{lineitem}} GROUP BY 1)
        SELECT o AS page_id, concat('<html><h1>', o, '</h1><dl>', h, '</html>') AS html FROM l""",
        outcome="failed",
    ),
    # Two records per table row; an odd count leaves the last two cells empty.
    "two_up": Site(
        f"""WITH c AS (SELECT c_nationkey AS n, c_custkey div {_PARTS} AS g, c_name AS a, {_c('c_acctbal')} AS b, row_number() OVER (PARTITION BY c_nationkey, c_custkey div {_PARTS} ORDER BY c_custkey) - 1 AS i FROM {{customer}}),
        r AS (SELECT n, g, i div 2 AS i, max(CASE WHEN i % 2 = 0 THEN concat('<td>', a, '</td><td>', b, '</td>') END) AS x, max(CASE WHEN i % 2 = 1 THEN concat('<td>', a, '</td><td>', b, '</td>') END) AS y FROM c GROUP BY n, g, i div 2)
        SELECT cast(n_nationkey AS bigint) * 1000000000 + g AS page_id, concat('<html><h1>', n_name, '</h1><table>', {_list('i, x, y', "'<tr>', x.x, coalesce(x.y, '<td></td><td></td>'), '</tr>'")}, '</table></html>') AS html FROM {{nation}} JOIN r ON r.n = n_nationkey GROUP BY n_nationkey, n_name, g""",
        """SELECT n_name, c_name, cast(CAST(round(c_acctbal * 100) AS BIGINT) AS varchar) FROM nation JOIN customer ON c_nationkey = n_nationkey""",
        ("A", "B", "C"), (1, 5, 2, 1),
    ),
    # A list of names in a list, with an optional constant badge.
    "teams": Site(
        f"""WITH c AS (SELECT c_nationkey AS n, c_custkey div {_GROUPS} AS p, c_mktsegment AS g, {_list('c_custkey AS k, c_name AS m', "'<li>', x.m, '</li>'")} AS h, min(c_acctbal) AS b FROM {{customer}} GROUP BY 1, 2, 3)
        SELECT cast(n AS bigint) * 1000000000 + p AS page_id, concat('<html><div>', {_list('g, h, b', "'<dl><dt>', x.g, '</dt><dd>', CASE WHEN x.b < 0 THEN '<img/>' ELSE '' END, '</dd><dd><ul>', x.h, '</ul></dd></dl>'")}, '</div></html>') AS html FROM c GROUP BY n, p""",
        """SELECT c_mktsegment, c_name FROM customer""",
        ("A", "B"), (2, 2, 1, 2),
    ),
    # Flat records of four columns.
    "contacts": Site(
        f"""SELECT {_page('c_nationkey', 'c_custkey', _CUSTOMERS)} AS page_id, concat('<html><table>', {_list("c_custkey AS k, c_name AS n, " + _c('c_acctbal') + " AS b, c_mktsegment AS g", "'<tr>', " + _cells('n', 'k', 'b', 'g') + ", '</tr>'")}, '</table></html>') AS html FROM {{customer}} GROUP BY c_nationkey, c_custkey div {_CUSTOMERS}""",
        """SELECT c_name, cast(c_custkey AS varchar), cast(CAST(round(c_acctbal * 100) AS BIGINT) AS varchar), c_mktsegment FROM customer""",
        tuple("ABCD"), (1, 4, 0, 1),
    ),
    # Flat records of six columns.
    "parts": Site(
        f"""SELECT {_page('substr(p_brand, 7)', 'p_partkey', _PARTS)} AS page_id, concat('<html><table>', {_list("p_partkey AS k, p_name AS n, p_brand AS r, p_type AS t, p_size AS s, " + _c('p_retailprice') + " AS c", "'<tr>', " + _cells('k', 'n', 'r', 't', 's', 'c') + ", '</tr>'")}, '</table></html>') AS html FROM {{part}} GROUP BY p_brand, p_partkey div {_PARTS}""",
        """SELECT cast(p_partkey AS varchar), p_name, p_brand, p_type, cast(p_size AS varchar), cast(CAST(round(p_retailprice * 100) AS BIGINT) AS varchar) FROM part""",
        tuple("ABCDEF"), (1, 6, 0, 1),
    ),
    # Five fields, one of them optional.
    "reviews": Site(
        f"""WITH d AS (SELECT source, lang, doc_id, n_chars, md5(coalesce(text, '')) AS m, quality FROM {{documents}} LEFT JOIN {{labels}} USING (doc_id))
        SELECT xxhash64(source, lang, doc_id div {_DOCUMENTS}) AS page_id, concat('<html><table>', """ + _list("doc_id AS k, n_chars AS n, m, quality AS q, source AS s", "'<tr>', " + _cells('s', 'k', 'n', 'm') + ", '<td>', coalesce(concat('q', x.q), ''), '</td></tr>'") + f""", '</table></html>') AS html FROM d GROUP BY source, lang, doc_id div {_DOCUMENTS}""",
        """SELECT source, cast(doc_id AS varchar), cast(n_chars AS varchar), md5(coalesce(text, '')), CASE WHEN quality IS NOT NULL THEN concat('q', quality) END FROM documents LEFT JOIN labels USING (doc_id)""",
        tuple("ABCDE"), (1, 5, 1, 1),
    ),
    # Six fields in several orders, one of them optional: needs a disjunction.
    "orders_vary": Site(
        f"""WITH c AS (SELECT xxhash64(c_custkey) AS o, c_custkey AS k, c_nationkey AS a, c_mktsegment AS g, array(concat('<b>', c_name, '</b>'), concat('<i>', c_custkey, '</i>'), concat('<u>', {_c('c_acctbal')}, '</u>'), concat('<em>', c_nationkey, '</em>'), concat('<code>', c_mktsegment, '</code>'), CASE WHEN c_acctbal < 5000 THEN concat('<var>', {_c('c_acctbal / 2')}, '</var>') ELSE '' END) AS f FROM {{customer}}),
        r AS (SELECT *, concat('<p>', array_join(transform(array_sort(transform(f, (x, i) -> struct(xxhash64(k, i) AS h, x AS x))), z -> z.x), ''), '</p>') AS x FROM c)
        SELECT {_page('a', 'k', _FEW)} AS page_id, concat('<html><div>', {_list('o, k, x', 'x.x')}, '</div></html>') AS html FROM r GROUP BY a, k div {_FEW}""",
        outcome="failed",
    ),
    # A list in a list with an optional.
    "ledger": Site(
        f"""WITH l AS (SELECT l_orderkey AS o, {_list(_LINE_ORDER + ', l_returnflag', "'<li><b>', cast(x.l_partkey AS string), '</b><i>', CASE WHEN x.l_returnflag = 'R' THEN '<img/>' ELSE '' END, '</i></li>'")} AS h FROM {{lineitem}} GROUP BY 1)
        SELECT o_custkey AS page_id, concat('<html><h1>', o_custkey, '</h1><div>', {_list('o_orderkey AS k, h', "'<p><b>', x.k, '</b></p><ul>', x.h, '</ul>'")}, '</div></html>') AS html FROM {{orders}} JOIN l ON l.o = o_orderkey GROUP BY o_custkey""",
        """SELECT cast(o_custkey AS varchar), cast(o_orderkey AS varchar), cast(l_partkey AS varchar) FROM orders JOIN lineitem ON l_orderkey = o_orderkey""",
        ("A", "B", "C"), (2, 3, 1, 2),
    ),
    # The bookstore shape: scalar, list of (field, list of (optional, field, field), field).
    "bookstore": Site(
        f"""WITH l AS (SELECT l_orderkey AS o, {_list(_LINE_ORDER + ', l_returnflag', "'<tr><td>', CASE WHEN x.l_returnflag <> 'N' THEN x.l_returnflag ELSE '' END, '</td><td>', cast(x.l_partkey AS string), '</td><td>', date_format(x.l_shipdate, 'yyyy-MM-dd'), '</td></tr>'")} AS h FROM {{lineitem}} GROUP BY 1)
        SELECT c_custkey AS page_id, concat('<html><h1>', c_name, '</h1><ul>', {_list("o_orderkey AS k, h, " + _c('o_totalprice') + " AS t", "'<li><b>', x.k, '</b><table>', x.h, '</table><i>', x.t, '</i></li>'")}, '</ul></html>') AS html FROM {{customer}} JOIN {{orders}} ON o_custkey = c_custkey JOIN l ON l.o = o_orderkey GROUP BY c_custkey, c_name""",
        """SELECT c_name, cast(o_orderkey AS varchar), CASE WHEN l_returnflag <> 'N' THEN l_returnflag END, cast(l_partkey AS varchar), strftime(l_shipdate, '%Y-%m-%d'), cast(CAST(round(o_totalprice * 100) AS BIGINT) AS varchar)
        FROM customer JOIN orders ON o_custkey = c_custkey JOIN lineitem ON l_orderkey = o_orderkey""",
        tuple("ABCDEF"), (2, 6, 1, 2),
    ),
    # Threads: turns, and an optional system turn in a place of its own.
    "threads": Site(
        f"""SELECT conv_id AS page_id, concat('<html><div>', max(CASE WHEN role = 'system' THEN concat('<b>', md5(text), '</b>') ELSE '' END), '</div><table>', array_join(transform(array_sort(collect_list(CASE WHEN role <> 'system' THEN struct(turn, role, md5(text) AS m) END)), x -> concat('<tr><td>', x.role, '</td><td>', x.m, '</td></tr>')), ''), '</table></html>') AS html
        FROM {{conversations}} WHERE role IS NOT NULL GROUP BY conv_id""",
        """SELECT s.m, c.role, md5(c.text) FROM conversations c LEFT JOIN (SELECT conv_id, max(md5(text)) AS m FROM conversations WHERE role = 'system' GROUP BY conv_id) s USING (conv_id) WHERE c.role <> 'system'""",
        ("A", "B", "C"), (1, 3, 1, 1),
    ),
    # Long lists of one field.
    "vectors": Site(
        """SELECT vec_id AS page_id, concat('<html><h1>', vec_id, '</h1><table><tr>', array_join(transform(filter(embedding, x -> x > 0), x -> concat('<td>', cast(floor(cast(x AS double) * 1000000) AS bigint), '</td>')), ''), '</tr></table></html>') AS html FROM {embeddings}""",
        """SELECT cast(vec_id AS varchar), cast(CAST(floor(CAST(x AS DOUBLE) * 1000000) AS BIGINT) AS varchar) FROM (SELECT vec_id, unnest(list_filter(embedding, lambda x: x > 0)) AS x FROM embeddings)""",
        ("A", "B"), (1, 2, 0, 1),
    ),
    # A shared passage that must stay constant.
    "constants": Site(
        f"""SELECT {_page('c_nationkey', 'c_custkey', _CUSTOMERS)} AS page_id, concat('<html><p>', (SELECT md5(max(text)) FROM {{benchmark}}), '</p><table>', {_list("c_custkey AS k, c_name AS n", "'<tr>', " + _cells('n', 'k') + ", '</tr>'")}, '</table></html>') AS html FROM {{customer}} GROUP BY c_nationkey, c_custkey div {_CUSTOMERS}""",
        """SELECT c_name, cast(c_custkey AS varchar) FROM customer""",
        ("A", "B"), (1, 2, 0, 1),
    ),
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def render(spark: SparkSession, sf_dir: str, site: str) -> DataFrame:
    """Pages (class_id, page_id, url, html) of a site."""
    sql = SITES[site].pages
    used = {t: table(spark, sf_dir, t) for t in TABLES if f"{{{t}}}" in sql}
    made = spark.sql(sql, **used)
    return made.select(F.lit(site).alias("class_id"), F.col("page_id").cast("bigint").alias("page_id"), F.concat(F.lit(f"http://site.example/{site}/"), F.col("page_id").cast("string")).alias("url"), "html")


def rendered(spark: SparkSession, sf_dir: str, site: str) -> DataFrame:
    """The pages of a site, made once."""
    return written(render(spark, sf_dir, site), site)


def add_noise(pages: DataFrame, unclosed: int = 0, cut: int = 0, banner: int = 0) -> DataFrame:
    """Damages every n-th page by key hash: cells left open, page end missing, a banner after the title."""
    hit = lambda n: F.pmod(F.xxhash64("page_id"), F.lit(n)) == 0
    html = F.col("html")
    if unclosed:
        html = F.when(hit(unclosed), F.regexp_replace(html, "</(td|li|dd|p)>", "")).otherwise(html)
    if cut:
        html = F.when(hit(cut), F.regexp_replace(html, r"(</body>)?</html>$", "")).otherwise(html)
    if banner:
        html = F.when(hit(banner), F.regexp_replace(html, r"</h1>", "</h1><img/>")).otherwise(html)
    return pages.withColumn("html", html)


#: Where the values of a site's pages stand, as the generator put them: a pattern of a record and one of each value in it.
GOLD = {
    "contacts": (r"<tr>.*?</tr>", [rf"<tr>(?:<td>[^<]*</td>){{{i}}}<td>([^<]+)</td>" for i in range(4)]),
    "parts": (r"<tr>.*?</tr>", [rf"<tr>(?:<td>[^<]*</td>){{{i}}}<td>([^<]+)</td>" for i in range(6)]),
    "reviews": (r"<tr>.*?</tr>", [rf"<tr>(?:<td>[^<]*</td>){{{i}}}<td>([^<]+)</td>" for i in range(5)]),
    "orders_vary": (r"<p>.*?</p>", [rf"<{t}>([^<]+)</{t}>" for t in ("b", "i", "u", "em", "code", "var")]),
}


def gold_spans(site: str, page: str) -> list[list[tuple[int, int] | None]]:
    """Places of the values of a page, record by record; None for a missing value. In ledgers, whose records lie in
    lists, each line has the values of its order and of its page too."""
    out = []
    if site == "ledger":
        head = re.search(r"<h1>([^<]+)</h1>", page)
        for order in re.finditer(r"<p><b>([^<]+)</b></p><ul>(.*?)</ul>", page):
            out += [[head.span(1), order.span(1), tuple(order.start(2) + x for x in line.span(1))] for line in re.finditer(r"<li><b>([^<]+)</b>", order[2])]
        return out
    record, values = GOLD[site]
    for r in re.finditer(record, page):
        found = [re.search(v, r[0]) for v in values]
        out.append([(r.start() + m.start(1), r.start() + m.end(1)) if m else None for m in found])
    return out
