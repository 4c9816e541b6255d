"""Queries of this subpackage, each over its whole table, with DuckDB SQL where SQL can express the result."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from latentjoin.llm import licenses, quality_rules


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Tokens and digests of ids and of what they decode to, of every text of ``documents``. Null texts are empty; long ones are encoded whole; a row in, a row out."""
    from latentjoin import _tokenizer_assets

    from latentjoin.llm.byte_bpe import round_trip_digests

    return round_trip_digests(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)


def op3_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Token files of ``documents`` in the order of doc_id, read back: start, length and checksum of every document. Null ids come first, null texts hold the end id alone."""
    from latentjoin import _tokenizer_assets

    from latentjoin.llm.token_files import read_documents, write_tokens

    folder, bases = write_tokens(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("byte_bpe_50k.json"), end_id=2)
    return read_documents(spark, folder, bases)


def op2_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Counts, base verdict and verdict of every text of ``documents``; null texts have no words and fail the base."""
    return quality_rules.apply_rules(_table(spark, sf_dir, "documents"), ["doc_id"])


def op7_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The mix of all ``documents``: sizes, targets, tilted rates and whole copies; rows that repeat share a decision and come back as often."""
    from pyspark.sql import functions as F

    from latentjoin.llm.mixing import mix, word_count

    mixed = mix(_table(spark, sf_dir, "documents"), word_count(F.col("text")))
    each = F.explode(F.sequence(F.lit(1), F.col("times").cast("int")))  # repeated rows share a decision and come back as often
    return mixed.select("doc_id", "size", "source_size", "target", "taken", "rate", "copies", each.alias("of_times"))


def op10_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Licences that lines, sentences, windows of lines, paragraphs or the whole of every text of ``documents`` match; none for null texts."""
    return licenses.scan(_table(spark, sf_dir, "documents"), ["doc_id"])


def op5_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Quality scores of every text of ``documents``, learnt from labelled ids that are not held out; null texts score as empty ones."""
    from pyspark.sql import functions as F

    from latentjoin.llm.quality_classifier import held_out, score_documents, train

    docs = _table(spark, sf_dir, "documents")
    forest = train(docs, _table(spark, sf_dir, "labels"), ~held_out())
    return score_documents(docs, forest).select("doc_id", F.coalesce(held_out(), F.lit(False)).alias("held_out"), "score", "predicted")


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Bytes and tokens of every text of ``documents``; null texts have none."""
    from latentjoin import _tokenizer_assets

    from latentjoin.llm.token_counts import token_counts

    return token_counts(_table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op9_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The class of every document of ``documents`` with an id: least id of those connected by similarities of 0.8 or more."""
    from latentjoin.llm.minhash import near_duplicates

    return near_duplicates(_table(spark, sf_dir, "documents"))


def op4_pitman_yor(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Base score and model score of every text of ``documents``, learnt from those not held out; a null text has its end alone."""
    from latentjoin.llm.pitman_yor import score_documents
    from latentjoin.llm.quality_classifier import held_out

    return score_documents(_table(spark, sf_dir, "documents"), held_out(parts=7, part=2))


def op8_nearest_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five nearest rows of ``embeddings`` of each row whose id is divisible by 50; unusable vectors take no part."""
    from latentjoin.llm.ann import nearest

    return nearest(_table(spark, sf_dir, "embeddings"))


QUERIES = {
    "op1_byte_bpe": op1_byte_bpe,
    "op2_quality_rules": op2_quality_rules,
    "op3_token_files": op3_token_files,
    "op4_pitman_yor": op4_pitman_yor,
    "op5_quality_classifier": op5_quality_classifier,
    "op6_token_counts": op6_token_counts,
    "op7_source_mixing": op7_source_mixing,
    "op8_nearest_vectors": op8_nearest_vectors,
    "op9_near_duplicates": op9_near_duplicates,
    "op10_license_scan": op10_license_scan,
}
ORACLE_SQL: dict[str, str] = {"op2_quality_rules": quality_rules.oracle(), "op10_license_scan": licenses.oracle()}
