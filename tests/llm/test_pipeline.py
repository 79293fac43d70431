import collections

import corpus_pipeline
from pyspark.sql import functions as F
from test_operators import SCHEMA, brute_components, family

from scorejoin.llm import near_dup, pii, quality_model

SF = "/root/testdata/sf0.001"


def test_stages_follow_each_other(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns = docs.columns
    now = docs
    for name, stage in corpus_pipeline.STAGES[:-1]:
        nxt = stage(spark, now, SF)
        assert nxt.columns == columns, name
        assert nxt.select("doc_id").exceptAll(now.select("doc_id")).count() == 0
        now = nxt.cache()
    # What the stages must have done, by plain means on their own inputs.
    rated = quality_model.grades(spark.read.parquet(f"{SF}/labels.parquet"))
    good = quality_model.keep(docs, quality_model.train(docs, rated))
    least = near_dup.find(good).where("kept").select("doc_id")
    assert now.select("doc_id").exceptAll(least).count() == 0
    assert pii.find(now).agg(F.sum(F.col("n_email") + F.col("n_ip") + F.col("n_card") + F.col("n_phone"))).first()[0] == 0
    rows = corpus_pipeline.run(spark, SF).collect()
    assert {r.doc_id for r in rows} == {r.doc_id for r in now.collect()}
    room = collections.Counter()
    for r in rows:
        room[r.sequence_id] += r.length
    assert max(room.values()) <= 2048


def test_near_copies_of_four_fifths_are_removed(spark):
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    words = [f"w{i}" for i in range(220)]
    # Three to five changed words far apart: similarities of 0.87, 0.83 and 0.79.
    for n in (3, 4, 5):
        base = [f"n{n}{w}" for w in words]
        docs[20_000 + 2 * n] = " ".join(base)
        docs[20_001 + 2 * n] = " ".join("x" + w if i % 40 == 20 and i // 40 < n else w for i, w in enumerate(base))
    docs |= {30_000 + i: t for i, t in enumerate(family(7, 150, 130, 12) + family(8, 60, 60, 4))}
    df = spark.createDataFrame([(i, t, None, None, None) for i, t in docs.items()], SCHEMA)
    label, _ = brute_components(docs, 80)
    stage = dict(corpus_pipeline.STAGES)["near-duplicates"]
    got = {r.doc_id for r in stage(spark, df, SF).collect()}
    assert got == {i for i, x in label.items() if i == x}
    assert {20_007, 20_009, 20_011} & got == {20_011}


def test_empty_corpus(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet").limit(0)
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF)
    assert docs.count() == 0
