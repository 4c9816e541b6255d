"""The corpus pipeline: stages that each call one operator of the training-data subpackage.

Every stage works on all rows that the one before it kept. Rejected documents go, of each group of near
duplicates the least id stays, the mix drops or repeats documents, and the last stage returns what was encoded.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def quality_classifier(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents whose quality score is 0.7 or more. The forest learns from labelled documents of the table, not of a stage."""
    from latentjoin.llm.quality_classifier import held_out, score_documents, train

    forest = train(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"), ~held_out())
    whole = docs.select(F.struct("*").alias("_row"), F.col("text").alias("_text"))
    return score_documents(whole, forest, id_col="_row", text_col="_text").where("predicted = 1").select("_row.*")


def quality_rules(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass the threshold table."""
    from latentjoin.llm.quality_rules import keep_good

    return keep_good(docs)


def near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each class of near duplicates."""
    from latentjoin.llm.minhash import without_duplicates

    return without_duplicates(docs)


def source_mixing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix of sources takes them."""
    from latentjoin.llm.mixing import mixed_documents

    return mixed_documents(docs)


def byte_bpe(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Number of tokens and digests of ids and of what they decode to, for each document of the mix."""
    from latentjoin import _tokenizer_assets

    from latentjoin.llm.byte_bpe import round_trip_digests

    return round_trip_digests(docs, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


STAGES = [
    ("quality classifier", quality_classifier),
    ("quality rules", quality_rules),
    ("near-duplicates", near_duplicates),
    ("source mixing", source_mixing),
    ("byte-level BPE", byte_bpe),
]
#: The classifier, the sketches and the encoder have no SQL form; tests compare with brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written as Parquet and read again before the next."""
    from latentjoin.llm.shared import stored

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = stored(stage(spark, docs, sf_dir), "stage")
    return STAGES[-1][1](spark, docs, sf_dir)
