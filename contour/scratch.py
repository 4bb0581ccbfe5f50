"""Shared scratch tables: cut lineage in a folder every executor can read."""

from __future__ import annotations

import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_dir(spark: SparkSession) -> str:
    """The cluster's shared folder (spark.checkpoint.dir); only where it is unset and Spark runs in one process, as in local tests, a folder of our own."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if spark.sparkContext.getCheckpointDir() is None:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="contour-"))
    return spark.sparkContext.getCheckpointDir().rstrip("/")


class Scratch:
    """Parquet tables that survive a lost executor; each is written once and read back."""

    def __init__(self, spark: SparkSession, name: str = "work"):
        self.spark = spark
        self.root = f"{shared_dir(spark)}/contour-{name}-{uuid.uuid4().hex}"
        self.count = 0

    def save(self, df: DataFrame, *partition_by: str) -> DataFrame:
        path = f"{self.root}/{self.count}"
        self.count += 1
        writer = df.write.mode("overwrite")
        (writer.partitionBy(*partition_by) if partition_by else writer).parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path) if not partition_by else self.spark.read.parquet(path)
        out._contour_path = path
        return out

    def drop(self, *tables: DataFrame) -> None:
        """Delete tables that no later plan reads, and let the driver forget the shuffles that made them."""
        for table in tables:
            _filesystem(self.spark, table._contour_path).delete(_path(self.spark, table._contour_path), True)
        self.spark.sparkContext._jvm.System.gc()

    def close(self) -> None:
        """Delete all of this scratch's tables."""
        _filesystem(self.spark, self.root).delete(_path(self.spark, self.root), True)


def _path(spark: SparkSession, path: str):
    return spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)


def _filesystem(spark: SparkSession, path: str):
    return _path(spark, path).getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def exists(table: DataFrame) -> bool:
    """Is a saved table still where it was written?"""
    path, spark = table._contour_path, table.sparkSession
    return bool(_filesystem(spark, path).exists(_path(spark, f"{path}/_SUCCESS")))
