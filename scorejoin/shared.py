"""Stored intermediate tables in the folder that all executors share."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession


def shared_root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``. Only on one machine, where it is unset, a local folder: elsewhere the
    executors would not find each other's files there, so that is an error."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    if not spark.conf.get("spark.master", "local").startswith("local") or spark.conf.get("spark.master", "").startswith("local-cluster"):
        raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
    return "file://" + os.path.join(tempfile.gettempdir(), "scorejoin-shared")


def drop_at_exit(spark: SparkSession, path: str) -> None:
    """Have the driver delete ``path`` when it ends: results that are not yet read need it until then."""
    jvm = spark._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(where)


def stored(df: DataFrame, name: str, by: str | None = None) -> DataFrame:
    """``df`` written once and read again, so that iterations keep short plans and survive the loss
    of an executor; ``by`` names a column of few values that gets a folder for each, for pruning."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/scorejoin/{name}-{uuid.uuid4().hex}"
    writer = df.write.partitionBy(by) if by else df.write
    writer.parquet(path)
    drop_at_exit(spark, path)
    return spark.read.schema(df.schema).parquet(path)
