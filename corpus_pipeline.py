"""Corpus pipeline: toxicity, line dedup, near-dedup by SimHash and shingles, substring dedup, packing.

Every stage takes all that the one before kept; all but the last give back the columns of documents.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from valuelink.llm import lines, packing, shingles, substring, toxicity
from valuelink.llm.common import NULL_ID, ensure_checkpoint_dir, like, read
from valuelink.llm.queries import tokenizer_path

#: SQL has no SimHash, no logistic regression and no tokenizer; tests/llm compares with brute force.
ORACLE_SQL = None


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents scored under 0.5 by a model of the labelled documents stay, unchanged; without a model all do."""
    model = toxicity.train(docs, read(spark, sf_dir, "labels"))
    return like(toxicity.score(docs, model, rest=True).where("score < 0.5"), docs, "text") if model else docs


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents stay; lines that three or more share remain in the largest doc_id alone."""
    return like(lines.drop_lines(docs, rest=True), docs, "kept")


def dedup_near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of each class of documents whose five-word shingles are similar (0.8 or more) one row stays, unchanged.

    SimHash finds copies first, bands of MinHash what it leaves apart, and the shingles decide. It is the row with the
    smallest id, a null id before all others; of several texts under that id, the text of the smallest digest. Unlike
    texts are told apart whatever their ids. Of rows equal in id and text one stays.
    """
    near = shingles.near_classes(docs, size=5)
    stay = near.groupBy("component").agg(F.min(F.struct(F.coalesce("doc_id", F.lit(NULL_ID)).alias("stay_id"), F.col("k").alias("stay_k"))).alias("s")).select("s.*")
    rows = docs.withColumns({"row_id": F.coalesce(F.col("doc_id").cast("long"), F.lit(NULL_ID)), "row_k": F.xxhash64(F.coalesce("text", F.lit("")))})
    one = rows.join(stay, (F.col("row_id") == F.col("stay_id")) & (F.col("row_k") == F.col("stay_k"))).dropDuplicates(["row_id", "row_k"])
    return one.select(*docs.columns)


def dedup_substrings(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents stay; words in windows of 50 that a smaller doc_id holds go, if any go the rest is joined by spaces."""
    cleaned = substring.remove_repeats(docs, rest=True).withColumn("clean", F.when(F.col("n_removed") > 0, F.col("kept")).otherwise(F.col("text")))
    return like(cleaned, docs, "clean")


def pack_sequences(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their place in sequences of 2048 tokens."""
    return packing.pack(docs, tokenizer_path("word_bpe_49k.json"))


STAGES: list[tuple[str, Callable]] = [("toxicity", drop_toxic), ("line_dedup", dedup_lines), ("near_dedup", dedup_near), ("substring_dedup", dedup_substrings), ("packing", pack_sequences)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each written as Parquet to the shared checkpoint folder and read again.

    The result reads from there, so the last folder stays until the checkpoint folder is cleaned.
    """
    ensure_checkpoint_dir(spark)
    base = f"{spark.sparkContext.getCheckpointDir()}/pipeline-{uuid.uuid4().hex}"
    docs = read(spark, sf_dir, "documents")
    for i, (name, stage) in enumerate(STAGES):
        stage(spark, docs, sf_dir).write.parquet(f"{base}/{i}-{name}")
        docs = spark.read.parquet(f"{base}/{i}-{name}")
    return docs
