"""Sources and sinks: tables, HTML files, datasets by class, registries with versions, HTML reports, a site data source."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader
from pyspark.sql.types import ArrayType, StructType


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None) -> DataFrame:
    """One of the given tables, pruned to the columns asked for."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    return df.select(*columns) if columns else df


def read_html_dir(spark: SparkSession, path: str, class_id: str = "files") -> DataFrame:
    """Pages from HTML files: one row per file, page ids by hash of the path."""
    files = spark.read.format("binaryFile").option("pathGlobFilter", "*.htm*").option("recursiveFileLookup", "true").load(path)
    return files.select(F.lit(class_id).alias("class_id"), F.xxhash64("path").alias("page_id"), F.col("path").alias("url"), F.decode("content", "UTF-8").alias("html"))


def read_any(spark: SparkSession, path: str, kind: str, schema: str, **options) -> DataFrame:
    """json, csv, orc or parquet under an explicit schema: no pass for inference."""
    return spark.read.format(kind).schema(schema).options(**options).load(path)


def write_any(df: DataFrame, path: str, kind: str = "parquet", mode: str = "overwrite", partition_by: list[str] | None = None, **options) -> None:
    out = df.write.format(kind).mode(mode).options(**options)
    (out.partitionBy(*partition_by) if partition_by else out).save(path)


def write_dataset(df: DataFrame, path: str, mode: str = "overwrite") -> None:
    """Parquet by class: later reads of a class read that class only."""
    df.repartition("class_id").write.mode(mode).partitionBy("class_id").parquet(path)


def save_table(df: DataFrame, name: str, buckets: int | None = None, by: str = "class_id") -> None:
    """A catalog table; bucketed by class, joins with registries need no shuffle of the pages."""
    out = df.write.mode("overwrite")
    (out.bucketBy(buckets, by).sortBy(by) if buckets else out).saveAsTable(name)


def write_jdbc(df: DataFrame, url: str, name: str, properties: dict[str, str], mode: str = "append") -> None:
    """Flat rows into a relational database; needs the driver's jar."""
    df.write.jdbc(url, name, mode, properties)


def sample_pages(pages: DataFrame, n: int, seed: int = 0) -> DataFrame:
    """At most n pages of each class, the same ones at any partitioning."""
    w = Window.partitionBy("class_id").orderBy(F.xxhash64("page_id", F.lit(seed)), "page_id")
    return pages.withColumn("_r", F.row_number().over(w)).filter(F.col("_r") <= n).drop("_r")


class Registry:
    """Wrappers of classes as an append-only Parquet table; the newest version of a class counts."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def save(self, registry: DataFrame, version: int) -> None:
        registry.withColumn("version", F.lit(version).cast("bigint")).write.mode("append").parquet(self.path)

    def load(self, version: int | None = None) -> DataFrame:
        """The wrappers of each class's newest version (up to ``version``)."""
        rows = self.spark.read.parquet(self.path)
        rows = rows if version is None else rows.filter(F.col("version") <= version)
        newest = Window.partitionBy("class_id")
        return rows.withColumn("_v", F.max("version").over(newest)).filter("version = _v").drop("_v")

    def merge(self, registry: DataFrame, version: int) -> DataFrame:
        """Adds the classes that the newest version lacks."""
        fresh = registry.join(self.load().select("class_id").distinct(), "class_id", "left_anti")
        self.save(fresh, version)
        return self.load()


def _cell(c: str) -> F.Column:
    text = F.coalesce(F.col(c).cast("string"), F.lit(""))
    for a, b in (("&", "&amp;"), ("<", "&lt;"), (">", "&gt;")):
        text = F.replace(text, F.lit(a), F.lit(b))
    return F.concat(F.lit("<td>"), F.substring(text, 1, 80), F.lit("</td>"))


def write_html_report(df: DataFrame, path: str) -> None:
    """Rows as an HTML table, one part per partition; long values are cut for reading."""
    flat = [f.name for f in df.schema.fields if not isinstance(f.dataType, (ArrayType, StructType))]
    row = F.concat(F.lit("<tr>"), *[_cell(c) for c in flat], F.lit("</tr>"))
    df.select(row.alias("value")).write.mode("overwrite").text(path)


class _Slice(InputPartition):
    def __init__(self, start: int, stop: int):
        self.start, self.stop = start, stop


def _page(i: int) -> tuple[str, int, str, str]:
    items = "".join(f"<li><b>item {i}-{k}</b><i>{i * 7 + k}</i></li>" for k in range(1 + i % 4))
    return "demo", i, f"http://site.example/demo/{i}", f"<html><h1>Page {i}</h1><ul>{items}</ul></html>"


class SiteReader(DataSourceReader):
    def __init__(self, n: int, parts: int):
        self.n, self.parts = n, parts

    def partitions(self):
        step = -(-self.n // self.parts)
        return [_Slice(a, min(a + step, self.n)) for a in range(0, self.n, step)]

    def read(self, partition: _Slice) -> Iterator[tuple]:
        yield from map(_page, range(partition.start, partition.stop))


class SiteStream(SimpleDataSourceStreamReader):
    def __init__(self, n: int, step: int):
        self.n, self.step = n, step

    def initialOffset(self) -> dict:
        return {"at": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        stop = min(start["at"] + self.step, self.n)
        return iter([_page(i) for i in range(start["at"], stop)]), {"at": stop}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return iter([_page(i) for i in range(start["at"], end["at"])])

    def commit(self, end: dict) -> None:
        pass


class SiteSource(DataSource):
    """``spark.read.format("pagewrap_site").option("pages", n)``: pages of a small site, as a batch or a stream."""

    @classmethod
    def name(cls) -> str:
        return "pagewrap_site"

    def schema(self) -> str:
        return "class_id string, page_id bigint, url string, html string"

    def reader(self, schema) -> SiteReader:
        return SiteReader(int(self.options.get("pages", 100)), int(self.options.get("partitions", 4)))

    def simpleStreamReader(self, schema) -> SiteStream:
        return SiteStream(int(self.options.get("pages", 100)), int(self.options.get("step", 25)))
