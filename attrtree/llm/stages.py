"""Stages of the corpus pipeline: (spark, docs, sf_dir) -> DataFrame, each on all documents that it gets.

All but the last keep the columns of `documents`; a null doc_id or text and repeated rows are treated as the operators say.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import decontaminate, near_dup, quality_model, substrings
from . import packing as packer
from .text import stored


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score reaches the threshold; the model learns from the labelled documents among these."""
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = quality_model.train(*quality_model.sample(docs, labels, "quality"))
    names = docs.columns
    return quality_model.scored(docs, model, name="_quality_score").where(F.col("_quality_score") >= quality_model.THRESHOLD).select(*names)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near duplicates, the one with the smallest doc_id (null last); repeated rows and ids are rows of their own."""
    rows = stored(docs.withColumn("_row", F.monotonically_increasing_id()), "near-rows")  # written, so that a row keeps its number
    turn = F.struct(F.col("doc_id").isNull().alias("no_id"), F.col("doc_id").cast("long").alias("id"), F.xxhash64("text").alias("hash"), "_row")
    found = near_dup.near_duplicates(rows, id_col="_row").select(F.col("doc_id").alias("_row"), "component_id")
    first = rows.select("_row", turn.alias("turn")).join(found, "_row").groupBy("component_id").agg(F.min("turn").alias("turn"))
    return rows.join(first.select(F.col("turn._row").alias("_row")), "_row", "left_semi").select(*docs.columns)


def repeated_passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents without the bytes of passages that stand elsewhere too; n_chars follows the text."""
    out = substrings.without_repeats(docs)
    return out.withColumn("n_chars", F.length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else out


def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that overlap with no benchmark item."""
    return decontaminate.without_leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents, packed; the workers keep fewer pre-tokens, as they have served the other stages too."""
    from attrtree import _tokenizer_assets

    return packer.pack(docs, _tokenizer_assets.path("word_bpe_49k.json"), known=250_000)
