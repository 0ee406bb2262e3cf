"""Helpers shared by the operators: table access, shared storage, size-checked broadcasts."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The white space that ends a word, as a character class of Java and RE2 expressions.
SPACE = r"[\x20\x09-\x0D]"
WORD = r"[^\x20\x09-\x0D]"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: the cluster's, else the warehouse; in local mode one of our own."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        return f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_scratch"
    own = getattr(shared_dir, "own", None)
    if own is None:
        own = shared_dir.own = tempfile.mkdtemp(prefix="tdroute-")
        atexit.register(shutil.rmtree, own, ignore_errors=True)
    return own


class Scratch:
    """Written tables of one run. They cut lineage, and a lost executor loses none of them."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.root = spark, f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"

    def path(self, name: str) -> str:
        return f"{self.root}/{name}"

    def keep(self, df: DataFrame, name: str) -> DataFrame:
        """Writes df once and returns what was written."""
        path = self.path(name)
        df.write.mode("overwrite").option("compression", "zstd").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, name: str = "") -> None:
        """Removes a table that no later step reads, or all of them."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self.path(name) if name else self.root)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)


def release_shuffles(spark: SparkSession) -> None:
    """Shuffle files go once the driver's garbage is collected; between the steps of a long job that is worth asking for."""
    import gc
    import time

    for _ in range(2):  # what the first round finds unused is removed by the second
        gc.collect()
        spark.sparkContext._jvm.System.gc()
        time.sleep(0.5)


def broadcast_if_small(df: DataFrame, max_rows: int = 50_000) -> DataFrame:
    """A broadcast hint for a table counted to have max_rows or fewer; otherwise the join shuffles."""
    return F.broadcast(df) if df.limit(max_rows + 1).count() <= max_rows else df


def sliced(batches: Iterator[pa.RecordBatch], rows: int) -> Iterator[pa.RecordBatch]:
    """The batches in slices of so many rows, since texts take much more room as Python objects."""
    for b in batches:
        for at in range(0, b.num_rows, rows):
            yield b.slice(at, rows)


def text_or_empty(name: str = "text"):
    return F.coalesce(F.col(name), F.lit(""))


def n_words(text):
    """Number of runs of non-space characters, without a Python worker."""
    parts = F.split(text, f"{SPACE}+", -1)
    ends = F.when(F.element_at(parts, 1) == "", 1).otherwise(0) + F.when(
        (F.element_at(parts, -1) == "") & (F.size(parts) > 1), 1
    ).otherwise(0)
    return (F.size(parts) - ends).cast("long")
