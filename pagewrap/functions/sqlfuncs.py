"""Functions for SQL: token lists, membership, wrapper texts and types, matches and extraction.

``register_all(spark)`` makes them known to a session.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import AnalyzeArgument, AnalyzeResult, pandas_udf, udtf
from pyspark.sql.types import ArrayType, BooleanType, IntegerType, StringType, StructType

from ..kernel import match, parse, tree, ufre
from ..operators.extract import result_schema

INT, TEXT = IntegerType(), StringType()
TOKEN = ArrayType(StructType().add("pos", INT).add("kind", TEXT).add("name", TEXT).add("text", TEXT))
TOKEN_ROW = StructType().add("pos", INT).add("kind", TEXT).add("name", TEXT).add("text", TEXT).add("depth", INT)
TRACE_ROW = StructType().add("seq", INT).add("depth", INT).add("kind", TEXT).add("w_pos", INT).add("s_pos", INT).add("w_tok", TEXT).add("s_tok", TEXT).add("resolution", TEXT).add("side", TEXT).add("cand_rank", INT)
STATS = StructType().add("nest", INT).add("pcd", INT).add("opt", INT).add("lists", INT)
_KINDS = {"<": "OPEN", "/": "CLOSE", "!": "VOID", "t": "TEXT"}


def _rows(tokens):
    return [{"pos": i, "kind": _KINDS[k], "name": "" if k == "t" else v, "text": v if k == "t" else None} for i, (k, v) in enumerate(tokens, 1)]


@pandas_udf(TOKEN)
def normalize_html(html: pd.Series) -> pd.Series:
    """Balanced tokens of a page: tags closed and nested, strings decoded and folded."""
    return html.map(lambda h: _rows(tree.tokens_of(h)))


@pandas_udf(BooleanType())
def wrapper_accepts(html: pd.Series, wrapper: pd.Series) -> pd.Series:
    """Whether a wrapper (JSON) accepts a page."""
    known: dict[str, parse.Parser] = {}

    def one(h, w):
        if w is None:
            return None
        if w not in known:
            known[w] = parse.Parser(ufre.from_json(w))
        return known[w].accepts(tree.page_tree(h))

    return pd.Series([one(h, w) for h, w in zip(html, wrapper, strict=True)])


@pandas_udf(TEXT)
def ufre_text(wrapper: pd.Series) -> pd.Series:
    return wrapper.map(lambda w: None if w is None else ufre.to_text(ufre.from_json(w)))


@pandas_udf(TEXT)
def ufre_type(wrapper: pd.Series) -> pd.Series:
    return wrapper.map(lambda w: None if w is None else ufre.type_of(ufre.from_json(w)))


@pandas_udf(STATS)
def schema_stats(wrapper: pd.Series) -> pd.DataFrame:
    return pd.DataFrame([ufre.stats(ufre.from_json(w)) for w in wrapper])


@pandas_udf(TEXT)
def lub_agg(html: pd.Series) -> str:
    """Wrapper (JSON) of a group of pages, folded in order of their text; null if one does not fit. For bounded groups."""
    pages = [tree.page_tree(h) for h in sorted(html.dropna())]
    now = pages[0] if pages else ()
    for page in pages[1:]:
        now = match.generalize(now, page).wrapper
        if now is None:
            return None
    return ufre.to_json(now)


@udtf(returnType=TOKEN_ROW)
class HtmlTokens:
    """One row per balanced token of a page."""

    def eval(self, html: str):
        depth = 0
        for row in _rows(tree.tokens_of(html)):
            depth -= row["kind"] == "CLOSE"
            yield row["pos"], row["kind"], row["name"], row["text"], depth
            depth += row["kind"] == "OPEN"


@udtf(returnType=TRACE_ROW)
class MatchTrace:
    """One row per mismatch of a match of two pages."""

    def eval(self, page_a: str, page_b: str):
        for t in match.generalize(tree.page_tree(page_a), tree.page_tree(page_b)).trace:
            yield tuple(t[k] for k in ("seq", "depth", "kind", "w_pos", "s_pos", "w_tok", "s_tok", "resolution", "side", "cand_rank"))


@udtf
class ExtractWith:
    """Columns from the wrapper's own type: ``LATERAL extract_with('<json>', html)``."""

    @staticmethod
    def analyze(wrapper: AnalyzeArgument, html: AnalyzeArgument) -> AnalyzeResult:
        if not wrapper.isConstantExpression or wrapper.value is None:
            raise ValueError("the wrapper must be a constant")
        if html.dataType != StringType():
            raise ValueError("the page must be a string")
        return AnalyzeResult(result_schema(ufre.from_json(wrapper.value)))

    def eval(self, wrapper: str, html: str):
        w = ufre.from_json(wrapper)
        got = parse.extract(w, tree.page_tree(html))
        if got is not None:
            yield tuple(got[m[1]] for m in ufre.Shape(w).members)


def register_all(spark: SparkSession) -> None:
    for name, f in (("normalize_html", normalize_html), ("wrapper_accepts", wrapper_accepts), ("ufre_text", ufre_text), ("ufre_type", ufre_type), ("ufre_stats", schema_stats), ("lub_agg", lub_agg)):
        spark.udf.register(name, f)
    for name, f in (("html_tokens", HtmlTokens), ("match_trace", MatchTrace), ("extract_with", ExtractWith)):
        spark.udtf.register(name, f)


def normalized(html: Column) -> Column:
    return normalize_html(F.coalesce(html, F.lit("")))
