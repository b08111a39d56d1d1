"""Shared plumbing of the corpus operators: table access, durable intermediates, Arrow maps.

Durable intermediates are Parquet tables in the folder that ``spark.checkpoint.dir`` names, which the
driver and every executor can reach; a lost executor therefore never costs more than its own tasks. An operator
deletes its tables but those that its result reads; these go when the application ends.
"""

from __future__ import annotations

import ctypes
import gc
import tempfile
import uuid
from collections.abc import Callable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    """Reads one of the given tables."""
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder for intermediates: what ``spark.checkpoint.dir`` says; where it is unset, and driver and executors
    are one process, a new local one."""
    named = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    held = spark.sparkContext.getCheckpointDir()
    if held is None:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors reach")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="pagewrap-"))
        held = spark.sparkContext.getCheckpointDir()
    return held.rstrip("/")


class Scratch:
    """Written tables of one operator run; ``drop`` removes those that nothing lazy reads any more."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.root, self._n = spark, f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}", 0
        self.files().deleteOnExit(self._hadoop(self.root))

    def _hadoop(self, path: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path(path)

    def files(self):
        return self._hadoop(self.root).getFileSystem(self.spark._jsc.hadoopConfiguration())

    def path(self, name: str = "") -> str:
        self._n += 1
        return f"{self.root}/{self._n:03d}{name}"

    def save(self, df: DataFrame, name: str = "", partition_by: list[str] | None = None) -> DataFrame:
        """Writes the rows and returns a reader of them: the lineage ends here."""
        path = self.path(name)
        out = df.write.option("compression", "zstd")
        (out.partitionBy(*partition_by) if partition_by else out).parquet(path)
        back = self.spark.read.schema(df.schema).parquet(path)
        back._scratch_path = path
        return back

    def release(self) -> None:
        """Lets Spark delete the shuffle files of plans that nothing refers to any more, and gives back what the driver's Python has freed."""
        give_back()
        self.spark._jvm.System.gc()

    def drop(self, df: DataFrame) -> None:
        """Deletes a table that ``save`` wrote."""
        self.files().delete(self._hadoop(df._scratch_path), True)

    def keep_only(self, *tables: DataFrame) -> None:
        """Deletes all tables of this run but these."""
        kept = {t._scratch_path.rsplit("/", 1)[1] for t in tables}
        root = self._hadoop(self.root)
        for status in self.files().listStatus(root) if self.files().exists(root) else ():
            if status.getPath().getName() not in kept:
                self.files().delete(status.getPath(), True)


def give_back() -> None:
    """Returns freed memory of this Python process to the system: workers outlive their tasks, the driver its operators."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except OSError:
        pass


def arrow_map(df: DataFrame, fn: Callable[[pa.RecordBatch], pa.RecordBatch | None], schema: str, barrier: bool = False) -> DataFrame:
    """Applies ``fn`` to every non-empty Arrow batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                out = fn(batch)
                if out is not None and out.num_rows:
                    yield out
                out = None
        give_back()

    return df.mapInArrow(run, schema, barrier)


def utf8_rows(column: pa.Array | pa.ChunkedArray) -> list[bytes]:
    """The texts as UTF-8 bytes, null as empty."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    return [x or b"" for x in column.cast(pa.large_binary() if pa.types.is_large_string(column.type) else pa.binary()).to_pylist()]


def str_rows(column: pa.Array) -> list[str]:
    """The texts as str, null as empty."""
    return [x or "" for x in column.to_pylist()]
