"""The corpus pipeline: toxicity, near duplicates, repeated passages, mixing, packing.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame, which ``run`` writes as a table and reads again as the next
stage's documents.  All but the last return the columns of documents; all work on every row they are given.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from foldgraph.llm import best_fit_packing, jaccard_join, source_mixing, suffix_dedup, toxicity
from foldgraph.llm.common import durable, forget, small, table

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose toxicity score is under the threshold.

    Null and empty texts have a score as any other, repeated rows one each; an empty table gives an empty table.
    """
    model = toxicity.learn(docs, table(spark, sf_dir, "labels"))
    scored = toxicity.score(docs, model, COLUMNS)
    return scored.where(F.col("score") < toxicity.THRESHOLD).select(COLUMNS)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each component of near duplicates the document with the least id; documents without words all stay.

    Where an id is null or repeated the first row in the order of (doc_id, text) stays.
    """
    numbered = suffix_dedup.keyed(docs.select(COLUMNS))
    found = durable(jaccard_join.near_duplicates(numbered.select("doc", "text")))
    others = found.where("label <> doc").select("doc")
    few = F.broadcast(others) if small(others, jaccard_join.BROADCAST_IDS) else others
    return numbered.join(few, "doc", "left_anti").select(COLUMNS)


def drop_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the bytes that repeat earlier ones; a cut character goes whole.

    Null texts become empty.  Of rows with one id, or none, the order of (doc_id, text) says which is the earlier; all stay.
    """
    out = suffix_dedup.remove_repeats(docs, [c for c in COLUMNS if c != "text"], with_text=True)
    return out.withColumn("text", F.col("kept_text")).withColumn("n_chars", F.length("text").cast("long")).select(COLUMNS)


def mix_to_targets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents by their fitted rates, none repeated: whole from ``WHOLE`` on, else with that chance by a hash of id and text.

    Equal rows stay or go together; nulls are hashed as they are; an empty table gives an empty table.
    """
    rows, _ = source_mixing.mix_documents(docs, table(spark, sf_dir, "labels"), COLUMNS, repeat=False)
    chance = F.pmod(F.xxhash64("doc_id", "text"), F.lit(1 << 20)) / F.lit(float(1 << 20))
    return rows.where((F.col("rate") >= source_mixing.WHOLE) | (chance < F.col("rate"))).select(COLUMNS)


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The pieces of all documents with their places in sequences; a null or empty text is the one closing token."""
    return best_fit_packing.pack(durable(best_fit_packing.pieces(docs)))


STAGES = [
    ("toxicity", drop_toxic),
    ("n-gram Jaccard join", drop_near_duplicates),
    ("suffix-array dedup", drop_repeats),
    ("mixing sources to target weights", mix_to_targets),
    ("best-fit packing", pack),
]

ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The last stage's rows; a stage's table is deleted once the next has been written."""
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        done = durable(stage(spark, docs, sf_dir))
        if k:
            forget(docs)
        docs = done
    return docs
