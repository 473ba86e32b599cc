"""Stages of the corpus pipeline: each takes (spark, docs, sf_dir) and works on all rows that the stage before it kept; all but the last return the columns of documents."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import minhash, mixing, packing, paragraphs, quality, tokens
from .text import written


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Drops the documents that the quality ranking rejects."""
    model = quality.learn(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return quality.keep_good(docs, model)


def one_of_each_group(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Keeps one document of each group of near-duplicates; rows are told apart by id and text."""
    return minhash.keep_one(docs)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Cuts repeated paragraphs and passages out of the texts; all documents stay."""
    rows = paragraphs.dedup_substrings(docs)
    return rows.withColumn("n_chars", F.when(F.col("removed_words") > 0, F.char_length("text").cast("long")).otherwise(F.col("n_chars"))).select(*docs.columns)


def mixed_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Repeats and leaves out documents, so that sources come near their target weights; a document is taken at most twice."""
    return mixing.mixed(docs)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token sequences of at most 2048 ids: a row for each piece of a document (a document that is taken twice has two)."""
    return packing.best_fit_pack(tokens.token_pieces(docs, tokens.byte_bpe(), 2048), 2048)


STAGES = [
    ("quality classifier", good_documents),
    ("MinHash near-dedup", one_of_each_group),
    ("substring dedup", without_repeats),
    ("mixing sources to target weights", mixed_sources),
    ("best-fit packing", packed),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents; each result is written as Parquet to the shared folder and read back as the next one's docs."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for k, (_, stage) in enumerate(STAGES):
        docs = stage(spark, docs, sf_dir)
        if k + 1 < len(STAGES):
            docs = written(docs, f"stage-{k}")
    return docs
