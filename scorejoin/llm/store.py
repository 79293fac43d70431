"""Shared-folder tables and size-checked joins used by the training-data operators."""

from __future__ import annotations

import os
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: A list of 64-bit ids up to this length (about 16 MB) may be broadcast; longer ones are shuffled.
BROADCAST_IDS = 2_000_000


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor and the driver can reach, from ``spark.checkpoint.dir``.

    Only where the setting is missing on one machine (tests) a temporary folder is made; on a cluster
    executors would not find each other's files there, so that is an error.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        master = spark.conf.get("spark.master", "local")
        if not master.startswith("local") or master.startswith("local-cluster"):
            raise ValueError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        found = "file://" + os.path.join(tempfile.gettempdir(), "scorejoin-shared")
    return found.rstrip("/") + "/scorejoin"


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` once as Parquet into the shared folder and return a scan of it.

    Cuts the lineage: a lost executor costs the tasks it ran, not the table. The driver deletes the
    table when it ends, as results that are not yet read need it until then.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).deleteOnExit(where)
    return spark.read.schema(df.schema).parquet(path)


def _few(ids: DataFrame) -> bool:
    return ids.limit(BROADCAST_IDS + 1).count() <= BROADCAST_IDS


def only_ids(df: DataFrame, ids: DataFrame, key: str, keep: bool = True) -> DataFrame:
    """Rows of ``df`` whose ``key`` is (or, with ``keep=False``, is not) among ``ids``.

    ``ids`` has the one column ``key`` and is already stored. It is counted; a short list is
    broadcast, so that texts are not shuffled, a longer one is joined by shuffle.
    """
    side = F.broadcast(ids) if _few(ids) else ids
    return df.join(side, key, "left_semi" if keep else "left_anti")
