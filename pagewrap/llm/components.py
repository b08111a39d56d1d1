"""Connected components over edge tables of any size, with DataFrame operations only.

Alternating large-star and small-star steps: every node hooks its larger neighbours to the smallest node it sees.
A step is an aggregation and a join by node; its result is a written table, so a lost executor repeats one step.
Works on any orderable key type. Null keys and self-loops are no edges.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch


def _star(edges: DataFrame, large: bool, scratch: Scratch) -> DataFrame:
    both = edges.select("u", "v").unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v"))) if large else edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    # Written first: the join then reads two exchanges, and Spark splits a hub's rows over tasks.
    lows = scratch.save(both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("m", "u")))
    if large:
        return both.filter("v > u").join(lows, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u != v").distinct()
    return both.join(lows, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).union(lows.select("u", F.col("m").alias("v"))).filter("u != v").distinct()


def connected_components(edges: DataFrame, u: str = "u", v: str = "v", max_rounds: int = 60) -> DataFrame:
    """Returns (node, component) for every node that has an edge; component is the smallest node reachable."""
    spark: SparkSession = edges.sparkSession
    scratch = Scratch(spark, "components")
    now = scratch.save(edges.select(F.col(u).alias("u"), F.col(v).alias("v")).filter("u != v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct())
    sign = lambda df: df.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    before = sign(now)
    for _ in range(max_rounds if before[0] else 0):
        large = scratch.save(_star(now, True, scratch))
        scratch.drop(now)
        now = scratch.save(_star(large, False, scratch))
        scratch.keep_only(now)
        after = sign(now)
        if after == before:
            break
        before = after
    else:
        if before[0]:
            raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(now.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
