"""Class-level inference: from the pages of a class to its wrappers.

Only a bounded sample per class reaches Python: ids are ranked by hash within their class without the pages' text
(the rank filter becomes a group limit before the shuffle), and the text of the winners is joined back: with few
winners by sending them to the pages, without a shuffle of any text. Pages then meet wrappers with the registry
broadcast behind a check of its size.
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.lex import shape
from ..kernel import lattice, match, parse, tree, ufre
from ..sources.durable import written

REGISTRY = (
    "class_id string, wrapper_id int, ufre string, type string, schema_text string, n_pages int, n_wrappers int, n_matched int, nest int, pcd int, opt int, lists int, "
    "match_ms double, matches int, last_change_at int, mismatches int, candidates_tried int, and_nodes int, or_nodes int, backtracks int, max_depth int, peak_trail int, budget_exceeded boolean, page_ids array<bigint>"
)
#: Registries up to this size are sent to every task; larger ones are joined by class.
BROADCAST_BYTES = 64 << 20
#: Sampled ids up to this number are sent to every task (some 40 bytes each), so that the pages' text is not
#: shuffled to find them; more are joined.
BROADCAST_IDS = 1_000_000


@dataclass(frozen=True)
class Plan:
    """How wrappers are inferred. seed_order: hash, shortest, longest, given (by page id), shape (common shapes first)."""

    sample: int = 20
    seed_order: str = "hash"
    patience: int | None = None
    max_wrappers: int | None = None
    policy: match.Policy = match.STRICT
    tokens: tree.Policy = field(default_factory=tree.Policy)


def sample_per_class(pages: DataFrame, plan: Plan = Plan()) -> DataFrame:
    """At most ``plan.sample`` pages of each class, with their order ``_rank``."""
    by_shape = plan.seed_order == "shape"
    size = F.length(F.coalesce("html", F.lit("")))
    first = {"shortest": [F.col("_size")], "longest": [F.col("_size").desc()], "given": []}.get(plan.seed_order, [F.xxhash64("page_id")])
    ids = pages.select("class_id", "page_id", size.alias("_size"), *([shape(F.col("html")).alias("_shape")] if by_shape else []))
    ranked = ids.withColumn("_rank", F.row_number().over(Window.partitionBy("class_id").orderBy(*first, "page_id"))).filter(F.col("_rank") <= plan.sample)
    if by_shape:  # the sample is any pages; those of common shapes come first
        common = ids.groupBy("class_id", "_shape").agg(F.count("*").alias("_n"))
        order = Window.partitionBy("class_id").orderBy(F.col("_n").desc(), "_shape", "_rank")
        ranked = ranked.join(common, ["class_id", "_shape"]).withColumn("_rank", F.row_number().over(order))
    winners = ranked.select("class_id", "page_id", "_rank")
    few = winners.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS
    return pages.select("class_id", "page_id", "html").join(F.broadcast(winners) if few else winners, ["class_id", "page_id"])


def fold(pages: list[tuple[int, tuple]], plan: Plan) -> list[dict]:
    """Wrappers of a list of page trees in order: each page goes to the first wrapper that takes it, or starts one."""
    found: list[dict] = []
    for page_id, page in pages:
        for w in sorted(found, key=lambda x: -len(x["ids"])):
            if plan.patience is not None and w["matches"] - w["last_change"] >= plan.patience and len(w["ids"]) > 1:
                if parse.accepts(w["wrapper"], page):
                    w["ids"].append(page_id)
                    break
            began = time.perf_counter_ns()
            out = match.generalize(w["wrapper"], page, plan.policy)
            w["ns"] += time.perf_counter_ns() - began
            w["spent"] |= out.budget_exceeded
            for k, v in out.counters.items():
                w["counters"][k] = max(w["counters"].get(k, 0), v) if k in ("max_depth", "peak_trail") else w["counters"].get(k, 0) + v
            if out.wrapper is None:
                continue
            w["matches"] += 1
            w["mismatches"] += len(out.trace)
            if out.wrapper != w["wrapper"]:
                w["wrapper"], w["last_change"] = out.wrapper, w["matches"]
            w["ids"].append(page_id)
            break
        else:
            if plan.max_wrappers is None or len(found) < plan.max_wrappers:
                found.append({"wrapper": page, "ids": [page_id], "ns": 0, "matches": 0, "last_change": 0, "mismatches": 0, "counters": {}, "spent": False})
    return found


def registry_rows(class_id: str, n_pages: int, found: list[dict]) -> pd.DataFrame:
    rows = []
    for k, w in enumerate(sorted(found, key=lambda x: -len(x["ids"]))):
        c = w["counters"]
        rows.append({
            "class_id": class_id, "wrapper_id": k, "ufre": ufre.to_json(w["wrapper"]), "type": ufre.type_of(w["wrapper"]), "schema_text": ufre.schema_text(w["wrapper"]), "n_pages": n_pages, "n_wrappers": len(found), "n_matched": len(w["ids"]), **ufre.stats(w["wrapper"]),
            "match_ms": w["ns"] / 1e6, "matches": w["matches"], "last_change_at": w["last_change"], "mismatches": w["mismatches"], "candidates_tried": c.get("candidates_tried", 0), "and_nodes": c.get("and_nodes", 0), "or_nodes": c.get("or_nodes", 0),
            "backtracks": c.get("backtracks", 0), "max_depth": c.get("max_depth", 0), "peak_trail": c.get("peak_trail", 0), "budget_exceeded": w["spent"], "page_ids": w["ids"],
        })
    return pd.DataFrame(rows)


def induce(pages: DataFrame, plan: Plan = Plan()) -> DataFrame:
    """Registry rows (one per wrapper) of every class of ``pages(class_id, page_id, html)``."""

    def kernel(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(["_rank", "page_id"])
        trees = [(int(i), tree.page_tree(h, plan.tokens, plan.policy.flat)) for i, h in zip(group["page_id"], group["html"], strict=True)]
        return registry_rows(key[0], len(trees), fold(trees, plan))

    return sample_per_class(pages, plan).groupBy("class_id").applyInPandas(kernel, REGISTRY)


def induce_tree(pages: DataFrame, plan: Plan = Plan(), parts: int = 4) -> DataFrame:
    """For classes with many sampled pages: parts are folded side by side, then their wrappers are merged pairwise."""

    def part_kernel(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        group = group.sort_values(["_rank", "page_id"])
        return registry_rows(key[0], len(group), fold([(int(i), tree.page_tree(h, plan.tokens)) for i, h in zip(group["page_id"], group["html"], strict=True)], plan))

    def merge_kernel(key: tuple, group: pd.DataFrame) -> pd.DataFrame:
        found: list[dict] = []
        for row in group.sort_values("n_matched", ascending=False).itertuples():
            w = ufre.from_json(row.ufre)
            for f in found:
                merged = f["wrapper"] if lattice.includes(f["wrapper"], w) else lattice.merge_wrappers(f["wrapper"], w, plan.policy)
                if merged is not None:
                    f["wrapper"] = merged
                    f["ids"] += list(row.page_ids)
                    f["ns"] += row.match_ms * 1e6
                    break
            else:
                found.append({"wrapper": w, "ids": list(row.page_ids), "ns": row.match_ms * 1e6, "matches": row.matches, "last_change": row.last_change_at, "mismatches": row.mismatches, "counters": {}, "spent": row.budget_exceeded})
        return registry_rows(key[0], int(group["n_matched"].sum()), found)

    dealt = sample_per_class(pages, plan).withColumn("_part", F.col("_rank") % parts)
    return dealt.groupBy("class_id", "_part").applyInPandas(part_kernel, REGISTRY).groupBy("class_id").applyInPandas(merge_kernel, REGISTRY)


def wrappers_of(registry: DataFrame) -> dict[str, list[tuple[int, str]]]:
    """Wrappers by class on the driver; refused beyond ``BROADCAST_BYTES``."""
    size = registry.agg(F.sum(F.length("ufre"))).first()[0] or 0
    if size > BROADCAST_BYTES:
        raise ValueError(f"a registry of {size} bytes is joined by class, not sent to every task")
    out: dict[str, list[tuple[int, str]]] = {}
    for r in registry.select("class_id", "wrapper_id", "ufre").orderBy("class_id", "wrapper_id").collect():
        out.setdefault(r.class_id, []).append((r.wrapper_id, r.ufre))
    return out


def cluster(pages: DataFrame, registry: DataFrame, tokens: tree.Policy = tree.Policy()) -> DataFrame:
    """Per page the first wrapper of its class that accepts it; wrapper_id null if none does. A map-only job for
    registries of bounded size, a join by class otherwise."""
    schema = "class_id string, page_id bigint, wrapper_id int"

    def first(options, html) -> int | None:
        page = tree.page_tree(html, tokens)
        return next((k for k, w in options if w.accepts(page)), None)

    try:
        known = wrappers_of(registry)
    except ValueError:
        packed = registry.groupBy("class_id").agg(F.sort_array(F.collect_list(F.struct("wrapper_id", "ufre"))).alias("_w"))

        def joined(batches):
            for b in batches:
                ids = [first([(x["wrapper_id"], parse.Parser(ufre.from_json(x["ufre"]))) for x in w] if w is not None else [], h) for w, h in zip(b["_w"], b["html"], strict=True)]
                yield pd.DataFrame({"class_id": b["class_id"], "page_id": b["page_id"], "wrapper_id": pd.array(ids, "Int32")})

        return pages.select("class_id", "page_id", "html").join(packed, "class_id", "left").mapInPandas(joined, schema)
    shared = pages.sparkSession.sparkContext.broadcast(known)

    def run(batches):
        parsed = {c: [(k, parse.Parser(ufre.from_json(u))) for k, u in ws] for c, ws in shared.value.items()}
        for b in batches:
            ids = [first(parsed.get(c, []), h) for c, h in zip(b["class_id"], b["html"], strict=True)]
            yield pd.DataFrame({"class_id": b["class_id"], "page_id": b["page_id"], "wrapper_id": pd.array(ids, "Int32")})

    return pages.select("class_id", "page_id", "html").mapInPandas(run, schema)


#: Wrappers for each page from which on a class counts as one that could not be wrapped.
FAILED = 0.5


def verdict(registry: DataFrame) -> DataFrame:
    """Per class: ok (one wrapper), failed (wrappers in the order of the pages), else partitioned; and whether a search gave up
    on its budget, so that a wrapper may have been missed."""
    per = registry.groupBy("class_id").agg(F.max("n_pages").alias("n_pages"), F.count("*").alias("n_wrappers"), F.max("n_matched").alias("largest"), F.max("budget_exceeded").alias("gave_up"))
    return per.withColumn("verdict", F.when(F.col("n_wrappers") == 1, "ok").when(F.col("n_wrappers") >= FAILED * F.col("n_pages"), "failed").otherwise("partitioned"))


def induce_refine(pages: DataFrame, plan: Plan = Plan(), rounds: int = 3) -> tuple[DataFrame, DataFrame]:
    """Registry and assignment: pages that no wrapper takes are sampled again, at most so many rounds."""
    spark = pages.sparkSession
    registry, left, offset = None, pages, 0
    for _ in range(rounds):
        more = written(induce(left, plan).withColumn("wrapper_id", F.col("wrapper_id") + offset), "registry")
        registry = more if registry is None else registry.unionByName(more)
        assigned = cluster(pages, registry, plan.tokens)
        left = pages.join(assigned.filter("wrapper_id IS NULL").select("class_id", "page_id"), ["class_id", "page_id"], "left_semi")
        offset += 1000
        if left.isEmpty():
            break
    return registry, cluster(pages, registry, plan.tokens) if registry is not None else spark.createDataFrame([], "class_id string, page_id bigint, wrapper_id int")


def assign_class(pages: DataFrame, mode: str = "host") -> DataFrame:
    """Adds ``class_id``: host, host and url pattern, or structural shape of the page."""
    host = F.coalesce(F.parse_url("url", F.lit("HOST")), F.lit(""))
    pattern = F.regexp_replace(F.coalesce(F.parse_url("url", F.lit("PATH")), F.lit("")), r"\d+", "N")
    return pages.withColumn("class_id", {"host": host, "pattern": F.concat_ws("", host, pattern), "shape": shape(F.col("html")), "one": F.lit("all")}[mode])
