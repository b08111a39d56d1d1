"""Cost and accuracy measures over registries, extractions and truths."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def class_report(registry: DataFrame) -> DataFrame:
    """Per wrapper: pages of the class, wrappers, pages matched, schema figures, matching time, convergence, search counters."""
    tried = F.when(F.col("and_nodes") > 0, F.col("candidates_tried") / F.col("and_nodes")).otherwise(0.0)
    return registry.select("class_id", "wrapper_id", "n_pages", "n_wrappers", "n_matched", "nest", "pcd", "opt", "lists", "match_ms", (F.col("match_ms") / F.greatest("n_matched", F.lit(1))).alias("ms_per_page"), "last_change_at", tried.alias("cand_per_mismatch"), "and_nodes", "or_nodes", "backtracks", "max_depth", "peak_trail", (F.col("n_matched") / F.col("n_pages")).alias("coverage"))


def class_totals(registry: DataFrame) -> DataFrame:
    """Per class and over all: wrappers, pages covered, total time."""
    return registry.rollup("class_id").agg(F.count("*").alias("wrappers"), F.sum("n_matched").alias("matched"), F.sum("match_ms").alias("match_ms"), F.max("nest").alias("nest"), F.percentile_approx("candidates_tried", 0.5).alias("median_candidates"))


def value_f1(found: DataFrame, truth: DataFrame) -> DataFrame:
    """Precision, recall and F1 of rows as bags; both sides have the same columns."""
    names = found.columns
    a = found.groupBy(*names).agg(F.count("*").alias("_a"))
    b = truth.select(*names).groupBy(*names).agg(F.count("*").alias("_b"))
    on = None
    for c in names:
        on = a[c].eqNullSafe(b[c]) if on is None else on & a[c].eqNullSafe(b[c])
    sums = a.join(b, on, "full").agg(F.sum(F.least(F.coalesce("_a", F.lit(0)), F.coalesce("_b", F.lit(0)))).alias("hit"), F.sum(F.coalesce("_a", F.lit(0))).alias("found"), F.sum(F.coalesce("_b", F.lit(0))).alias("true"))
    precision, recall = F.col("hit") / F.greatest("found", F.lit(1)), F.col("hit") / F.greatest("true", F.lit(1))
    return sums.select(precision.alias("precision"), recall.alias("recall"), F.when(precision + recall > 0, 2 * precision * recall / (precision + recall)).otherwise(0.0).alias("f1"))


def coverage(assignment: DataFrame) -> DataFrame:
    """Share of each class's pages that some wrapper accepts."""
    return assignment.groupBy("class_id").agg(F.avg(F.col("wrapper_id").isNotNull().cast("double")).alias("coverage"), F.count("*").alias("n_pages"))


def purity(assignment: DataFrame, labels: DataFrame) -> DataFrame:
    """Share of pages whose wrapper's commonest template is their own; labels: (page_id, template)."""
    joined = assignment.join(labels, "page_id").groupBy("class_id", "wrapper_id", "template").agg(F.count("*").alias("n"))
    best = joined.groupBy("class_id", "wrapper_id").agg(F.max("n").alias("top"), F.sum("n").alias("n"))
    return best.groupBy("class_id").agg((F.sum("top") / F.sum("n")).alias("purity"))


def adjusted_rand(assignment: DataFrame, labels: DataFrame) -> DataFrame:
    """Adjusted Rand index of wrappers against templates, per class; 1 where both sides have one group alone."""
    cells = assignment.join(labels, "page_id").groupBy("class_id", "wrapper_id", "template").agg(F.count("*").alias("n"))
    pairs = lambda n: n * (n - 1) / 2
    side = lambda c: cells.groupBy("class_id", c).agg(F.sum("n").alias("n")).groupBy("class_id").agg(F.sum(pairs(F.col("n"))).alias(c))
    whole = cells.groupBy("class_id").agg(F.sum(pairs(F.col("n"))).alias("both"), pairs(F.sum("n")).alias("every"))
    expected = F.col("wrapper_id") * F.col("template") / F.greatest("every", F.lit(1))
    most = (F.col("wrapper_id") + F.col("template")) / 2
    return whole.join(side("wrapper_id"), "class_id").join(side("template"), "class_id").select("class_id", F.when(most == expected, 1.0).otherwise((F.col("both") - expected) / (most - expected)).alias("ari"))


def type_equal(a: str, b: str) -> bool:
    """Whether two nested types agree but for the names of their members."""
    import re

    return re.sub(r"\w+:", ":", a) == re.sub(r"\w+:", ":", b)
