"""Queries op1 to op10 and pipeline, with SQL twins where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import html_blocks, line_frequency, minhash, mixing, packing, paragraphs, quality, tokens, topk, training_order, warc
from .text import shared_dir
from .tokens import byte_bpe


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op10_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(table(spark, sf_dir, "documents"))


def op1_warc_derivatives(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = warc.derivatives(warc.responses(table(spark, sf_dir, "pages")))
    return rows.withColumnRenamed("source_id", "page_id").withColumn("block", F.decode("block", "utf-8")).drop("record")


def op2_best_fit_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    pieces = tokens.token_pieces(table(spark, sf_dir, "documents"), byte_bpe(), 2048)
    return packing.best_fit_pack(pieces, 2048)


def op3_quality_ranking(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = quality.learn(docs, table(spark, sf_dir, "labels"))
    rows = quality.scored(docs.select("doc_id", "text"), model)
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 5 == 0, F.lit(False))
    return rows.select("doc_id", held_out.alias("held_out"), "score", (F.col("score") >= model.cut).cast("int").alias("predicted"))


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return paragraphs.dedup_substrings(table(spark, sf_dir, "documents").select("doc_id", "text"))


def op5_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix_sources(table(spark, sf_dir, "documents")).select("doc_id", "size", "source_size", "target", "taken")


def op6_training_order(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The shards are written below the shared folder; the rows are read from them."""
    stream = training_order.token_stream(training_order.in_file_order(table(spark, sf_dir, "documents")), byte_bpe(), 2048)
    path = shared_dir(spark, "shards")
    index = training_order.write_training_order(stream, path, 2048, key=20240607, stride_bytes=4096)
    rows = training_order.read_shards(index, path)
    return rows.select("slot", "shard", "byte_offset", "sequence", "first_doc", "tokens", F.col("crc32").alias("ids_crc32"), "ids")


def op7_line_frequency(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_frequency.line_frequency(table(spark, sf_dir, "documents"), F.col("source"))


def op8_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_blocks.extract(table(spark, sf_dir, "pages"))


def op9_exact_top_k(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = topk.integer_vectors(table(spark, sf_dir, "embeddings"), "vec_id", "embedding")
    return topk.exact_top_k(vectors, F.col("vec_id") % 20 == 0, 20)


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def queries() -> dict:
    return {k: v for k, v in globals().items() if (k.startswith("op") and callable(v)) or k == "pipeline"}


def oracle_sql() -> dict[str, str]:
    return {"op5_source_mixing": mixing.MIX_SQL, "op7_line_frequency": line_frequency.LINE_SQL, "op9_exact_top_k": topk.TOPK_SQL}
