"""Pages that keep arriving: extraction with a registry, online inference, deduplication, drift and sessions.

Streams read files; every pipeline here also runs with ``trigger(availableNow=True)``, which makes its result that
of a batch over the same files.
"""

from __future__ import annotations

import json
import uuid
from collections.abc import Iterator
from dataclasses import replace

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..kernel import match, parse, tree, ufre
from ..operators import extract, induce
from ..operators.sitegen import table
from ..sources.durable import shared_dir

PAGES = "class_id string, page_id bigint, url string, html string"


def stream_pages(spark: SparkSession, path: str, schema: str = PAGES, files_per_batch: int | None = None) -> DataFrame:
    """Pages from Parquet files as they are added to a folder."""
    reader = spark.readStream.schema(schema)
    return (reader.option("maxFilesPerTrigger", files_per_batch) if files_per_batch else reader).parquet(path)


def extract_stream(pages: DataFrame, wrapper: str) -> DataFrame:
    """Continuous extraction with a known wrapper: stateless, append mode."""
    return extract.extract(pages, wrapper, rejected=True)


def assign_stream(pages: DataFrame, registry: DataFrame) -> DataFrame:
    """Continuous assignment to the wrappers of a registry; null where none accepts."""
    return induce.cluster(pages, registry)


def refreshing(pages: DataFrame, registry_path: str, sink_path: str, checkpoint: str):
    """Each micro-batch reads the registry anew, so that new wrappers take effect without a restart."""

    def batch(df: DataFrame, n: int) -> None:
        registry = df.sparkSession.read.parquet(registry_path)
        induce.cluster(df, registry).withColumn("batch", F.lit(n)).write.mode("append").parquet(sink_path)

    return pages.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint)


def online_inference(pages: DataFrame, policy: match.Policy = match.STRICT, max_wrappers: int = 20) -> DataFrame:
    """Keeps each class's wrappers as state: a page is accepted, generalises a wrapper, or starts one.

    Returns per class and batch the wrappers so far and what happened; update mode.
    """
    state = "wrappers string"
    out = "class_id string, n_wrappers int, accepted bigint, generalized bigint, started bigint, dropped bigint, wrappers string"

    def step(key: tuple, batches: Iterator[pd.DataFrame], held: GroupState) -> Iterator[pd.DataFrame]:
        known = [ufre.from_json(w) for w in json.loads(held.get[0])] if held.exists else []
        counts = dict.fromkeys(("accepted", "generalized", "started", "dropped"), 0)
        for b in batches:
            for html in b.sort_values("page_id")["html"]:
                page = tree.page_tree(html)
                if any(parse.accepts(w, page) for w in known):
                    counts["accepted"] += 1
                    continue
                for i, w in enumerate(known):
                    found = match.generalize(w, page, policy).wrapper
                    if found is not None:
                        known[i] = found
                        counts["generalized"] += 1
                        break
                else:
                    if len(known) < max_wrappers:
                        known.append(page)
                        counts["started"] += 1
                    else:
                        counts["dropped"] += 1
        packed = json.dumps([ufre.to_json(w) for w in known])
        held.update((packed,))
        yield pd.DataFrame([{"class_id": key[0], "n_wrappers": len(known), **counts, "wrappers": packed}])

    return pages.groupBy("class_id").applyInPandasWithState(step, out, state, "update", GroupStateTimeout.NoTimeout)


def deduplicated(pages: DataFrame, time: str = "ts", delay: str = "1 hour") -> DataFrame:
    """The same page again within the watermark is dropped."""
    return pages.withColumn("_d", F.xxhash64("html")).withWatermark(time, delay).dropDuplicatesWithinWatermark(["class_id", "_d"]).drop("_d")


def drift(assigned: DataFrame, time: str = "ts", window: str = "1 hour", delay: str = "1 hour", limit: float = 0.2) -> DataFrame:
    """Windows in which more than ``limit`` of a class's pages are rejected: the template changed."""
    share = F.avg(F.col("wrapper_id").isNull().cast("double"))
    return assigned.withWatermark(time, delay).groupBy("class_id", F.window(time, window)).agg(share.alias("rejected"), F.count("*").alias("n")).filter(F.col("rejected") > limit)


def fetch_join(pages: DataFrame, log: DataFrame, delay: str = "1 hour", within: str = "10 minutes") -> DataFrame:
    """Stream-stream interval join of pages (ts) with crawl-log events (page_id, event_ts)."""
    p = pages.withWatermark("ts", delay)
    e = log.select(F.col("page_id").alias("_page"), "event_ts").withWatermark("event_ts", delay)
    return p.join(e, F.expr(f"page_id = _page AND event_ts BETWEEN ts AND ts + INTERVAL {within}")).drop("_page")


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).groupBy("user_id", F.session_window("ts", gap)).agg(F.count("*").alias("n"))


def run_once(df: DataFrame, name: str = "stream", mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Runs a stream over what is there and returns what it wrote to files: rows in append mode, all updates otherwise."""
    spark = df.sparkSession
    at = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    writer = df.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint or f"{at}/state")
    if mode == "append":
        writer.format("parquet").option("path", f"{at}/out").start().awaitTermination()
    else:
        writer.foreachBatch(lambda rows, _: rows.write.mode("append").parquet(f"{at}/out")).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{at}/out")


def stream_equals_batch(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The raw pages extracted as a stream and as a batch, compared."""
    from ..plans.experiments import RAW_PLAN, raw_pages

    pages = raw_pages(spark, sf_dir)
    w = induce.induce(pages, replace(RAW_PLAN, policy=match.RELAXED)).filter("wrapper_id = 0").select("ufre").first().ufre
    source = spark.readStream.schema("page_id bigint, url string, html string").parquet(f"{sf_dir}/pages.parquet*")
    streamed = run_once(extract_stream(source, w).select("page_id", F.to_json(F.struct("*")).alias("j")))
    batch = extract_stream(pages, w).select("page_id", F.to_json(F.struct("*")).alias("j"))
    counts = batch.agg(F.count("*").alias("n_batch")).crossJoin(streamed.agg(F.count("*").alias("n_stream")))
    return counts.crossJoin(batch.exceptAll(streamed).unionByName(streamed.exceptAll(batch)).agg(F.count("*").alias("n_different")))


def session_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sessions per user (gap of half an hour), by the stream over all events; an event at the end of time closes the last ones."""
    events = table(spark, sf_dir, "events").select("user_id", F.col("ts").cast("timestamp").alias("ts"))
    last = spark.sql("SELECT CAST(-1 AS BIGINT) AS user_id, TIMESTAMP '2200-01-01 00:00:00' AS ts")
    at = f"{shared_dir(spark)}/events-{uuid.uuid4().hex}"
    events.unionByName(last).write.parquet(at)
    closed = run_once(sessions(spark.readStream.schema(events.schema).parquet(at)).select("user_id", "n"))
    return closed.filter("user_id >= 0").groupBy("user_id").agg(F.count("*").alias("n_sessions"), F.max("n").alias("longest"))


def arrival_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Raw pages as they arrive, each at the time of the event with its number: arrivals a day, by the stream with a watermark."""
    events = table(spark, sf_dir, "events").select(F.col("event_id").alias("page_id"), "ts")
    arrived = table(spark, sf_dir, "pages").select("page_id").join(events, "page_id").select("page_id", F.date_format("ts", "yyyy-MM-dd").alias("day"), F.col("ts").cast("timestamp").alias("ts"))
    last = spark.sql("SELECT CAST(-1 AS BIGINT) AS page_id, '' AS day, TIMESTAMP '2200-01-01 00:00:00' AS ts")
    at = f"{shared_dir(spark)}/arrivals-{uuid.uuid4().hex}"
    arrived.unionByName(last).write.parquet(at)
    stream = spark.readStream.schema(arrived.schema).parquet(at).withWatermark("ts", "1 hour")
    hours = run_once(stream.groupBy(F.window("ts", "1 hour"), "day").agg(F.count("*").alias("n")).select("day", "n"))
    return hours.filter("day != ''").groupBy("day").agg(F.sum("n").alias("n"))


ARRIVALS_SQL = "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS n FROM pages JOIN events ON event_id = page_id GROUP BY 1"
SESSIONS_SQL = """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS i FROM e),
c AS (SELECT user_id, i, count(*) AS n FROM s GROUP BY user_id, i)
SELECT user_id, count(*) AS n_sessions, max(n) AS longest FROM c GROUP BY user_id"""
