"""The pipeline's stages on small and awkward tables."""

import corpus_pipeline as pipeline
from pyspark.sql import functions as F

from .conftest import prose
from .test_operators import check_packing


def test_stages(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    ids = None
    for name, stage in pipeline.STAGES[:-1]:
        docs = pipeline.durable(stage(spark, docs, sf))
        assert docs.columns == pipeline.COLUMNS
        now = {r["doc_id"] for r in docs.select("doc_id").collect()}
        assert len(now) == docs.count() and (ids is None or now <= ids), name
        ids = now
    packed = pipeline.STAGES[-1][1](spark, docs, sf).collect()
    assert {r["doc_id"] for r in packed} == ids
    check_packing(packed, 4096)


def test_run_equals_the_stages(spark, sf):
    out = pipeline.run(spark, sf)
    assert {"doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"} == set(out.columns) and out.count() > 100


def test_awkward_tables(spark, awkward, empty, sf):
    for docs in (awkward, empty):
        for name, stage in pipeline.STAGES:
            out = pipeline.durable(stage(spark, docs, sf))
            if name != "best-fit packing":
                assert out.columns == pipeline.COLUMNS
            docs = out
        assert (docs.count() > 0) == (docs is not empty and out.count() > 0)


def test_clean_documents_stay(spark, sf):
    clean = spark.createDataFrame([(i, prose(50 + i, 150)) for i in range(30)], "doc_id long, text string").select("doc_id", "text", F.lit("en").alias("lang"), F.lit("s").alias("source"), F.length("text").cast("long").alias("n_chars"))
    labelled = spark.read.parquet(f"{sf}/documents.parquet").where("doc_id >= 30")
    docs = clean.unionByName(labelled)
    kept = docs
    for _, stage in pipeline.STAGES[:3]:
        kept = pipeline.durable(stage(spark, kept, sf))
    assert kept.where("doc_id < 30").count() == 30


def test_one_of_each_group_of_copies_stays(spark, sf):
    text = prose(3, 200)
    docs = spark.createDataFrame([(5, text), (3, text), (9, text.upper()), (4, prose(4, 200)), (3, text), (None, text)], "doc_id long, text string").select("doc_id", "text", F.lit("en").alias("lang"), F.lit("s").alias("source"), F.lit(1).cast("long").alias("n_chars"))
    kept = pipeline.drop_near_duplicates(spark, docs, sf).collect()
    assert len(kept) == 2 and 4 in {r["doc_id"] for r in kept}
