"""From documents to packed training sequences, in five stages.

Each stage takes (spark, docs, sf_dir) and works on all that its predecessor kept; all but the last return the columns of documents.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from segmdl.llm import op1_packing, op2_jaccard, op4_mixing, op9_suffix_dedup, op10_cotraining
from segmdl.llm.common import Scratch, cleaned, table, without_ids
from segmdl.llm.queries import PATHS


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without the documents that the co-trained classifier rejects."""
    judged = op10_cotraining.cotrained_quality(docs, table(spark, sf_dir, "labels"))
    return without_ids(docs, "doc_id", Scratch(spark, "rejected").save(judged.where("not kept").select("doc_id"), "ids"))


def ngram_jaccard_join(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each group of near copies the document with the smallest id; of copies without ids one."""
    return op2_jaccard.without_near_copies(docs)


def suffix_array_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Without strings of 400 bytes and passages of 50 words that repeat; n_chars follows. A document without text left goes."""
    cut = op9_suffix_dedup.without_repeats(docs)
    if "n_chars" in cut.columns:
        cut = cut.withColumn("n_chars", F.when(F.col("text").isNotNull(), F.length("text")).otherwise(F.col("n_chars")).cast("long"))
    return cut.where(F.col("text").isNull() | (F.col("text") != ""))


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Every document as often as the target mix of sources takes it."""
    return op4_mixing.mixed_rows(docs)


def best_fit_packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of tokens with their places in sequences."""
    return op1_packing.pack_documents(docs, PATHS)


STAGES = [
    ("quality classifier", quality_classifier),
    ("n-gram Jaccard join", ngram_jaccard_join),
    ("suffix-array dedup", suffix_array_dedup),
    ("mixing sources", mix_sources),
    ("best-fit packing", best_fit_packing),
]

#: The first stage is a trained model and the last a tokenizer: no SQL says that; tests hold the stages against plain versions.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each stage's rows are a written table before the next reads them. Only the last one's tables stay, as the result is lazy."""
    scratch = Scratch(spark, "pipeline")
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES[:-1]):
        with cleaned(spark):
            docs = scratch.save(stage(spark, docs, sf_dir), f"stage-{k}")
        if k:
            scratch.drop(f"stage-{k - 1}")
    return STAGES[-1][1](spark, docs, sf_dir)
