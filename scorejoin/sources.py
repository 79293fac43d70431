"""Readers, sinks and a generator of point sets."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

POINT_SCHEMA = "id BIGINT, cls STRING, x DOUBLE, y DOUBLE, p DOUBLE"
FORMATS = ("parquet", "csv", "json", "orc")


def read_points(spark: SparkSession, path: str, fmt: str = "parquet", schema: str = POINT_SCHEMA) -> DataFrame:
    """Points from files with a declared schema (no inference pass); only used columns are read."""
    if fmt not in FORMATS:
        raise ValueError(f"fmt must be one of {FORMATS}")
    reader = spark.read.schema(schema)
    return (reader.option("header", True) if fmt == "csv" else reader).format(fmt).load(path)


def write_pairs(pairs: DataFrame, path: str, fmt: str = "parquet", mode: str = "errorifexists") -> None:
    if fmt not in (*FORMATS, "noop"):
        raise ValueError("unknown format")
    writer = pairs.write.mode("overwrite" if fmt == "noop" else mode).format(fmt)
    (writer.option("header", True) if fmt == "csv" else writer).save(*([] if fmt == "noop" else [path]))


def write_clustered(points: DataFrame, path: str, width: float, bands: int = 8, partitions: int | None = None) -> None:
    """A layout for repeated joins: a folder for each band of ln p, inside it files in ranges of x. A
    floor on p skips folders, a range of x skips files by their statistics."""
    band = F.least(F.floor(-F.log2("p")), F.lit(bands - 1)).cast("int")
    df = points.withColumn("p_band", band).withColumn("cell", F.floor(F.col("x") / F.lit(float(width))).cast("long"))
    spread = df.repartitionByRange(partitions, "p_band", "cell") if partitions else df.repartitionByRange("p_band", "cell")
    spread.sortWithinPartitions("p_band", "cell", "x").write.partitionBy("p_band").parquet(path)


def read_clustered(spark: SparkSession, path: str, floor: float = 0.0) -> DataFrame:
    """Points of a clustered layout with p >= floor; folders below the floor are not listed."""
    import math

    df = spark.read.parquet(path)
    return df.where((F.col("p_band") <= math.floor(-math.log2(floor))) & (F.col("p") >= floor)) if floor > 0 else df


def save_bucketed(df: DataFrame, table: str, key: str, buckets: int) -> None:
    """A table bucketed by a join key, so that repeated joins on it do not shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


class _Part(InputPartition):
    def __init__(self, first: int, last: int):
        self.first, self.last = first, last


class _Reader(DataSourceReader):
    def __init__(self, options: dict):
        self.rows, self.parts = int(options.get("rows", 1000)), int(options.get("partitions", 4))
        self.clusters, self.seed, self.extent = int(options.get("clusters", 10)), int(options.get("seed", 1)), float(options.get("extent", 1000))

    def partitions(self):
        step = max(1, -(-self.rows // self.parts))
        return [_Part(i, min(i + step, self.rows)) for i in range(0, self.rows, step)]

    def read(self, part):
        centres = random.Random(self.seed)
        spots = [(centres.uniform(0, self.extent), centres.uniform(0, self.extent)) for _ in range(self.clusters)]
        for i in range(part.first, part.last):
            r = random.Random(self.seed * 1_000_003 + i)
            x, y = spots[r.randrange(self.clusters)]
            yield i, "AB"[r.randrange(2)], r.gauss(x, self.extent / 50), r.gauss(y, self.extent / 50), max(r.random() ** 3, 1e-9)


class ProbPoints(DataSource):
    """``format("probpoints")``: clustered points of two classes, the same for a seed however many
    partitions are read. Options rows, partitions, clusters, seed, extent."""

    @classmethod
    def name(cls) -> str:
        return "probpoints"

    def schema(self) -> str:
        return POINT_SCHEMA

    def reader(self, schema) -> DataSourceReader:
        return _Reader(self.options)


def register(spark: SparkSession) -> None:
    spark.dataSource.register(ProbPoints)
