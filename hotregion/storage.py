"""Tables in the shared folder (spark.checkpoint.dir) that cut lineage between rounds, and shipping of this package."""

from __future__ import annotations

import os
import tempfile
import uuid
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

ROOT = str(Path(__file__).resolve().parents[1])


def ship(spark: SparkSession) -> None:
    """Let Python workers import this package from a source checkout."""
    env = spark.sparkContext.environment
    if ROOT not in os.environ.get("PYTHONPATH", "").split(os.pathsep) and "PYTHONPATH" not in env:
        env["PYTHONPATH"] = ROOT


class Workspace:
    """A folder of one query's intermediate tables; close() deletes it."""

    def __init__(self, spark: SparkSession):
        found = spark.conf.get("spark.checkpoint.dir", None) or "file://" + str(Path(tempfile.gettempdir()).resolve() / "hotregion-work")
        self.spark, self.path, self.n = spark, f"{found.rstrip('/')}/regions-{uuid.uuid4().hex}", 0

    def keep(self, df: DataFrame) -> DataFrame:
        self.n += 1
        path = f"{self.path}/{self.n}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def close(self) -> None:
        path = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(self.path)
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def _file(spark: SparkSession, path: str):
    own = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return own, own.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def write_text(spark: SparkSession, path: str, text: str) -> None:
    """A small file on whatever file system the path names; it appears whole or not at all."""
    own, fs = _file(spark, path)
    part, _ = _file(spark, f"{path}.{uuid.uuid4().hex}.part")
    out = fs.create(part, True)
    out.write(bytearray(text.encode()))
    out.close()
    fs.delete(own, False)
    fs.rename(part, own)


def read_text(spark: SparkSession, path: str) -> str:
    own, fs = _file(spark, path)
    stream = fs.open(own)
    try:
        return bytes(stream.readAllBytes()).decode()
    finally:
        stream.close()


def names(spark: SparkSession, path: str) -> list[str]:
    """Names in a folder; none if it isn't there."""
    own, fs = _file(spark, path)
    return sorted(s.getPath().getName() for s in fs.listStatus(own)) if fs.exists(own) else []


def delete(spark: SparkSession, path: str) -> None:
    own, fs = _file(spark, path)
    fs.delete(own, True)
