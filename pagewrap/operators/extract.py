"""Data extraction: pages and a wrapper in, nested rows out; flat, normalised and HTML forms; native compilation.

Extraction is a map-only job. The kernel form parses page trees in Arrow batches; the native form compiles the
wrapper to regular expressions over the page in canonical spelling, so that unused columns prune away.
"""

from __future__ import annotations

import re

import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_schema
from pyspark.sql.types import ArrayType, BooleanType, StringType, StructType

from ..kernel import parse, tree, ufre
from ..kernel.match import alike, heads
from ..kernel.tree import Node


def _struct(members) -> StructType:
    out = StructType()
    for kind, name, _, inner in members:
        out.add(name, StringType() if kind == "field" else BooleanType() if kind == "flag" else ArrayType(_struct(inner)))
    return out


def result_schema(wrapper: tuple[Node, ...]) -> StructType:
    """The wrapper's nested type."""
    return _struct(ufre.Shape(wrapper).members)


def extract(pages: DataFrame, wrapper: tuple[Node, ...] | str, tokens: tree.Policy = tree.Policy(), keep: tuple[str, ...] = ("page_id",), rejected: bool = False) -> DataFrame:
    """One nested row per accepted page, under anonymous labels. rejected: other pages stay, with nulls and accepted = false."""
    w = ufre.from_json(wrapper) if isinstance(wrapper, str) else wrapper
    kept = pages.select(*keep).schema
    schema = StructType([*kept.fields, *result_schema(w).fields])
    if rejected:
        schema = schema.add("accepted", "boolean")
    target = to_arrow_schema(schema)
    source = ufre.to_json(w)

    def run(batches):
        parser = parse.Parser(ufre.from_json(source))
        for batch in batches:
            records = [parser.record(tree.page_tree(h, tokens)) for h in batch.column("html").to_pylist()]
            rows = [i for i, r in enumerate(records) if rejected or r is not None]
            taken = batch.take(pa.array(rows, pa.int64()))
            columns = []
            for f in target:
                if f.name in keep:
                    columns.append(taken.column(f.name).cast(f.type))
                elif f.name == "accepted" and rejected:
                    columns.append(pa.array([records[i] is not None for i in rows], pa.bool_()))
                else:
                    columns.append(pa.array([(records[i] or {}).get(f.name) for i in rows], f.type))
            yield pa.RecordBatch.from_arrays(columns, schema=target)

    return pages.select(*keep, "html").mapInArrow(run, schema)


def flatten(df: DataFrame, path: list[str] | None = None) -> DataFrame:
    """One row per innermost record along a chain of lists (by default the first list at each level), outer values repeated; places in ``<list>_pos``."""
    while True:
        lists = [f for f in df.schema.fields if isinstance(f.dataType, ArrayType) and isinstance(f.dataType.elementType, StructType)]
        lists = [f for f in lists if path is None or f.name in path]
        if not lists:
            return df
        name = lists[0].name
        inner = [f.name for f in lists[0].dataType.elementType.fields]
        df = df.select(*[c for c in df.columns if c != name], F.posexplode_outer(name).alias(f"{name}_pos", "_item"))
        df = df.select(*[c for c in df.columns if c != "_item"], *[F.col("_item")[c].alias(c) for c in inner])


def to_relations(df: DataFrame, keys: tuple[str, ...] = ("page_id",), name: str = "page") -> dict[str, DataFrame]:
    """One table per list: the parent's keys, the place in the list, and the list's own fields."""
    out, todo = {}, [(name, df, list(keys))]
    while todo:
        label, table, held = todo.pop(0)
        lists = [f for f in table.schema.fields if isinstance(f.dataType, ArrayType)]
        out[label] = table.select(*[c for c in table.columns if c not in {f.name for f in lists}])
        for f in lists:
            part = table.select(*held, F.posexplode(f.name).alias(f"{f.name}_pos", "_item"))
            todo.append((f.name, part.select(*held, f"{f.name}_pos", "_item.*"), [*held, f"{f.name}_pos"]))
    return out


def rename(df: DataFrame, names: dict[str, str]) -> DataFrame:
    """Gives fields names of one's own, at every depth."""

    def kind(t):
        if isinstance(t, StructType):
            return StructType([type(f)(names.get(f.name, f.name), kind(f.dataType), f.nullable) for f in t.fields])
        return ArrayType(kind(t.elementType), t.containsNull) if isinstance(t, ArrayType) else t

    return df.select([F.col(f.name).cast(kind(f.dataType)).alias(names.get(f.name, f.name)) for f in df.schema.fields])


def extractable(pages: DataFrame, wrapper, tokens: tree.Policy = tree.Policy()) -> DataFrame:
    """Whether the wrapper accepts all pages, and the share that it does."""
    return extract(pages, wrapper, tokens, rejected=True).agg(F.bool_and("accepted").alias("extracted"), F.avg(F.col("accepted").cast("double")).alias("coverage"), F.count("*").alias("n_pages"))


def unpivot_periodic(df: DataFrame, list_name: str, columns: list[str], period: int, drop_empty: bool = True) -> DataFrame:
    """A layout list whose rows hold several logical records side by side becomes the list of these records."""
    names = columns[:period]
    pieces = [columns[k : k + period] for k in range(0, len(columns), period)]
    rows = F.flatten(F.transform(F.col(list_name), lambda r: F.array(*[F.struct(*[r[c].alias(n) for c, n in zip(p, names, strict=True)]) for p in pieces])))
    if drop_empty:
        rows = F.filter(rows, lambda r: F.coalesce(*[r[n] for n in names]).isNotNull())
    return df.withColumn(list_name, rows)


def retype(df: DataFrame, columns: list[str] | None = None) -> DataFrame:
    """String columns as the first of bigint, decimal, date, timestamp, boolean that takes all their values; one pass decides."""
    columns = columns or [f.name for f in df.schema.fields if f.dataType.simpleString() == "string"]
    kinds = ["bigint", "decimal(18,2)", "date", "timestamp", "boolean"]
    shape = {"bigint": r"^-?\d{1,18}$", "decimal(18,2)": r"^-?\d{1,16}(\.\d{1,2})?$"}
    ok = lambda c, k: F.bool_and(F.coalesce(F.col(c).isNull() | ((F.col(c).rlike(shape[k]) if k in shape else F.lit(True)) & F.col(c).try_cast(k).isNotNull()), F.lit(True)))
    if not columns:
        return df
    fits = df.agg(*[ok(c, k).alias(f"{c}|{k}") for c in columns for k in kinds]).first().asDict()
    chosen = {c: next((k for k in kinds if fits[f"{c}|{k}"]), "string") for c in columns}
    return df.select([F.col(c).try_cast(chosen[c]).alias(c) if c in chosen else F.col(c) for c in df.columns])


# -- native form -------------------------------------------------------------------------------------------------------


def canonical_page(html: Column) -> Column:
    """A well-formed page without attributes, comments, scripts and blank strings."""
    bare = F.regexp_replace(F.coalesce(html, F.lit("")), r"(?is)<!--.*?-->|<(script|style)\b[^>]*>.*?</\1>|<![^>]*>", "")
    plain = F.regexp_replace(bare, r"<(/?[A-Za-z][A-Za-z0-9]*)\b[^>]*?(/?)>", "<$1$2>")
    void = F.regexp_replace(plain, r"<(area|base|br|col|embed|hr|img|input|link|meta|source|track|wbr)/?>", "<$1/>")
    return F.regexp_replace(F.regexp_replace(void, r"\s+", " "), r" ?(<[^>]+>) ?", "$1")


def _escape(text: str) -> str:
    return re.sub(r"([\\.\[\]{}()*+?^$|#\-])", r"\\\1", text.replace("&", "&amp;").replace("<", "&lt;").replace(">", "&gt;"))


def _regex(nodes: tuple[Node, ...], capture: bool) -> str:
    """Pattern of nodes; capture: groups for this level's fields and lists."""
    out = []
    for n in nodes:
        if n.kind == "E":
            name = n.label.split(" ")[0]
            out.append(f"<{name}>{_regex(n.kids, capture)}</{name}>")
        elif n.kind == "V":
            out.append(f"<{n.label.split(' ')[0]}/>")
        elif n.kind == "T":
            out.append(_escape(n.label))
        elif n.kind == "F":
            out.append("([^<]++)" if capture else "[^<]++")
        elif n.kind == "O":
            out.append(f"(?:{_regex(n.kids, capture)})?")
        else:
            # Possessive: the engine loops, where a list that may give back would use a stack frame for each item.
            body = f"(?:{_regex(n.kids, False)})++"
            out.append(f"({body})" if capture and parse._has(n.kids) else body)
    return "".join(out)


def gives_back(nodes: tuple[Node, ...], follow: list[Node] | None = None) -> bool:
    """Whether a list may have to leave to what follows something that looks like its own items."""
    for i, n in enumerate(nodes):
        after, rest = [], nodes[i + 1 :]
        for k in rest:
            after += heads(k)
            if k.kind != "O":
                break
        if all(k.kind == "O" for k in rest):
            after += follow or []
        if n.kind == "P" and any(alike(a, b) for a in heads(n) for b in after):
            return True
        if n.kids and gives_back(n.kids, None if n.kind == "E" else after + (heads(n) if n.kind == "P" else [])):
            return True
    return False


def _lists(nodes: tuple[Node, ...]):
    for n in nodes:
        if n.kind == "P":
            yield n
        else:
            yield from _lists(n.kids)


def _compiled(nodes: tuple[Node, ...], members, page: Column, pattern: str) -> list[Column]:
    """Columns of one level: fields by group, lists by the region they cover."""
    from ..functions.lex import decode_entities

    bodies = [n for n in _lists(nodes) if parse._has(n.kids)]
    out, group = [], 0
    for kind, name, _, inner in members:
        group += 1
        region = F.nullif(F.regexp_extract(page, pattern, group), F.lit(""))
        if kind == "field":
            out.append(decode_entities(region).alias(name))
        else:
            body = bodies.pop(0).kids
            one = _regex(body, True)
            items = F.regexp_extract_all(region, F.lit(_regex(body, False)), F.lit(0))
            out.append(F.transform(items, _record(body, inner, f"^{one}$")).alias(name))
    return out


def _record(nodes: tuple[Node, ...], members, pattern: str):
    return lambda item: F.struct(*_compiled(nodes, members, item, pattern))


def compile_columns(wrapper: tuple[Node, ...], page: Column) -> list[Column]:
    """The wrapper as expressions over a canonical page."""
    return _compiled(wrapper, ufre.Shape(wrapper).members, page, f"^{_regex(wrapper, True)}$")


def extract_native(pages: DataFrame, wrapper: tuple[Node, ...] | str, keep: tuple[str, ...] = ("page_id",)) -> DataFrame:
    """Same rows as ``extract``, without Python, for well-formed pages whose references are those that ``decode_entities`` knows.

    Lists take all they can; wrappers whose lists would have to give items back have no native form (ValueError).
    """
    w = ufre.from_json(wrapper) if isinstance(wrapper, str) else wrapper
    if gives_back(w):
        raise ValueError("a list of this wrapper may end in more than one place: use extract")
    page = pages.select(*keep, canonical_page(F.col("html")).alias("_page")).filter(F.col("_page").rlike(f"^{_regex(w, False)}$"))
    return page.select(*keep, *compile_columns(w, F.col("_page")))


def accepts_native(page: Column, wrapper: tuple[Node, ...]) -> Column:
    """Membership of a canonical page, by regular expression."""
    return page.rlike(f"^{_regex(wrapper, False)}$")
