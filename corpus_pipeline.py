"""A corpus from raw documents to packed sequences, one operator a stage.

Every stage reads what the one before it has written and works on all of it. Edge cases are those
of the operators; an empty table passes through all stages. Rows with a null doc_id pass the first
four stages and are packed as any other.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from scorejoin.llm import decontaminate, near_dup, packing, pii, quality_model
from scorejoin.llm.store import materialize


def _quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the ordinal model keeps."""
    rated = quality_model.grades(spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality_model.keep(docs, quality_model.train(docs, rated))


def _near_dup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near copies (see ``NEAR``), that of the smallest doc_id."""
    return near_dup.deduplicate(docs, NEAR)


def _decontaminate(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without a benchmark passage."""
    return decontaminate.remove(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def _pii(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, with personal data masked."""
    return pii.mask(docs)


def _pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of the documents and their places in sequences."""
    return packing.pack(docs)


#: Near copies of the pipeline: 0.8 or more of the shingles of five words in common, not 0.85 as in
#: op1. At 0.8, fewer than 12 of 32 coordinates agree with probability 3e-8.
NEAR = near_dup.NearDup(percent=80, matches=12)

STAGES = [("quality classifier", _quality), ("near-duplicates", _near_dup), ("benchmark decontamination", _decontaminate), ("personal data", _pii), ("packing", _pack)]

#: The first and the last stage have no SQL form; tests hold the pipeline against plain Python.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages on ``documents``; every result but the last is stored and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for number, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if number < len(STAGES) - 1:
            docs = materialize(docs, f"stage{number}")
    return docs
