"""Lexing and symbol functions as Column expressions; everything here stays in the JVM."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

# What is no content, the two alternatives of a lexeme, and void tags of the HTML standard.
SKIP = r"(?is)<!--.*?-->|<(script|style)\b[^>]*>.*?</\1>|<![^>]*>"
LEXEME = r"<[^>]+>|[^<]+"
VOID = ("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "param", "source", "track", "wbr")


def lex(html: Column) -> Column:
    """All lexemes of the page as it is: tags and strings."""
    return F.regexp_extract_all(html, F.lit(LEXEME), F.lit(0))


def content_lexemes(html: Column) -> Column:
    """Lexemes without scripts, styles, comments and declarations; blank strings dropped."""
    bare = F.regexp_replace(F.coalesce(html, F.lit("")), SKIP, "")
    return F.filter(lex(bare), lambda x: F.length(F.trim(x)) > 0)


def typed_tokens(lexemes: Column) -> Column:
    """``array<struct<pos,kind,name,text>>`` with kinds OPEN, CLOSE, VOID, TEXT."""

    def one(x: Column, i: Column) -> Column:
        name = F.lower(F.regexp_extract(x, r"^</?\s*([A-Za-z][A-Za-z0-9]*)", 1))
        kind = F.when(~x.startswith("<"), "TEXT").when(x.startswith("</"), "CLOSE").when(x.endswith("/>") | name.isin(*VOID), "VOID").otherwise("OPEN")
        text = F.when(x.startswith("<"), F.lit(None)).otherwise(F.trim(F.regexp_replace(x, r"\s+", " ")))
        return F.struct((i + 1).cast("int").alias("pos"), kind.alias("kind"), name.alias("name"), text.cast("string").alias("text"))

    return F.transform(lexemes, one)


def decode_entities(text: Column) -> Column:
    """The five references that generated pages use."""
    for code, char in (("&lt;", "<"), ("&gt;", ">"), ("&quot;", '"'), ("&#39;", "'"), ("&amp;", "&")):
        text = F.replace(text, F.lit(code), F.lit(char))
    return text


def clean_text(tokens: Column) -> Column:
    """Strings decoded, white space folded, blank ones dropped."""
    folded = F.transform(tokens, lambda t: t.withField("text", F.when(t["kind"] == "TEXT", F.trim(F.regexp_replace(decode_entities(t["text"]), r"\s+", " ")))))
    return F.filter(folded, lambda t: (t["kind"] != "TEXT") | (F.length(t["text"]) > 0))


def restrict(html: Column, start: str, end: str) -> Column:
    """From the first ``start`` to the next ``end``, both included; null if ``start`` is missing."""
    tail = F.substr(html, F.instr(html, start), F.length(html))
    stop = F.instr(tail, end)
    return F.when(F.instr(html, start) > 0, F.when(stop > 0, F.substr(tail, F.lit(1), stop + len(end) - 1)).otherwise(tail))


def token_table(pages: DataFrame, key: str = "page_id", html: str = "html") -> DataFrame:
    """One row per token, with the depth at which it stands (as the page nests, unrepaired)."""
    rows = pages.select(key, F.inline_outer(typed_tokens(content_lexemes(F.col(html)))))
    step = F.when(F.col("kind") == "OPEN", 1).when(F.col("kind") == "CLOSE", -1).otherwise(0)
    order = Window.partitionBy(key).orderBy("pos").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("depth", (F.sum(step).over(order) - F.when(F.col("kind") == "OPEN", 1).otherwise(0)).cast("int"))


def depth_profile(tokens: Column) -> Column:
    """Greatest depth of a token array without leaving the row."""
    start = F.struct(F.lit(0).alias("now"), F.lit(0).alias("most"))

    def step(acc: Column, t: Column) -> Column:
        now = acc["now"] + F.when(t["kind"] == "OPEN", 1).when(t["kind"] == "CLOSE", -1).otherwise(0)
        return F.struct(now.alias("now"), F.greatest(acc["most"], now).alias("most"))

    return F.aggregate(tokens, start, step, lambda acc: acc["most"])


def symbol_string(html: Column) -> Column:
    """A page as tag names and ``#``, runs of one closed element folded: its shape."""
    return F.array_join(F.transform(typed_tokens(content_lexemes(html)), lambda t: F.when(t["kind"] == "TEXT", "#").when(t["kind"] == "CLOSE", F.concat(F.lit("/"), t["name"])).otherwise(t["name"])), " ")


def shape(html: Column) -> Column:
    """Hash of the page's collapsed symbol string: pages of one template mostly share it."""
    one = F.regexp_replace(symbol_string(html), r"(\b\w+ # /\w+)( \1)+", "$1+")
    return F.md5(F.regexp_replace(one, r"(\b[\w+ #/]{3,120}?)( \1)+", "$1*"))


def encode(tokens: Column, dictionary: Column) -> Column:
    """A page as a string with one character per token: ``dictionary`` maps token text to a character, others become U+FFFD."""
    return F.array_join(F.transform(tokens, lambda t: F.coalesce(F.element_at(dictionary, F.concat_ws("", t["kind"], F.lit(":"), t["name"])), F.lit("�"))), "")


def dictionary(tokens: DataFrame) -> DataFrame:
    """One map per class: kind and name to a character, in order of first use; columns class_id, tokens."""
    names = tokens.select("class_id", F.explode("tokens").alias("t")).select("class_id", F.concat_ws("", "t.kind", F.lit(":"), "t.name").alias("k")).distinct()
    ranked = names.withColumn("n", F.row_number().over(Window.partitionBy("class_id").orderBy("k")))
    return ranked.groupBy("class_id").agg(F.map_from_entries(F.collect_list(F.struct("k", F.expr("decode(unhex(lpad(hex(n + 19968), 4, '0')), 'UTF-16BE')")))).alias("dictionary"))
