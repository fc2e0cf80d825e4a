"""What the corpus operators share: the shared folder for cut lineage, shipping of the package, column hygiene."""

from __future__ import annotations

import os
import tempfile
import uuid
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

REPO_ROOT = str(Path(__file__).resolve().parents[2])


#: Whole texts that go to a Python worker at once; a bound on the memory of a batch (the session's own, if smaller, stays).
BATCH_ROWS = 2000


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package even where it isn't installed (a source checkout), and send them small batches."""
    if not 0 < int(spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")) <= BATCH_ROWS:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(BATCH_ROWS))
    have = os.environ.get("PYTHONPATH", "").split(os.pathsep)
    env = spark.sparkContext.environment
    if REPO_ROOT not in have and "PYTHONPATH" not in env:
        env["PYTHONPATH"] = REPO_ROOT


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share; a private local one only where none is configured (tests)."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        found = "file://" + str(Path(tempfile.gettempdir()).resolve() / "hotregion-checkpoints")
    return found.rstrip("/")


class Staged:
    """Tables written to the shared folder by one operator run; they cut lineage and survive lost executors."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
        self.n = 0

    def write(self, df: DataFrame, codec: str = "zstd", level: int = 3) -> DataFrame:
        """Write df as Parquet (level: of zstd) and return the table read back (with its schema, so no inference job runs)."""
        self.n += 1
        path = f"{self.root}/{self.n}"
        df.write.option("compression", codec).option("parquet.compression.codec.zstd.level", level).parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def drop(self, n: int) -> None:
        """Delete the n-th table; only for tables that no returned plan reads."""
        jvm = self.spark.sparkContext._jvm
        path = jvm.org.apache.hadoop.fs.Path(f"{self.root}/{n}")
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def as_bytes(docs: DataFrame, *more: str) -> DataFrame:
    """doc_id and the UTF-8 bytes of text (null: null), plus named columns; nothing else reaches the scan."""
    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").cast("binary").alias("text"), *more)
