"""A training-data pipeline of five of the operators: each stage's rows are written as Parquet and read by the next."""

from __future__ import annotations

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from digest_engine.llm import decontaminate, mixing, quality_lm, simhash, token_ids
from digest_engine.llm.common import shared_path, table
from digest_engine.llm.queries import END_ID, tokenizer_path


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the language model of trusted text does not reject."""
    return quality_lm.without_rejected(docs, table(spark, sf_dir, "labels"), pairs_from=1)


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near-duplicates."""
    return simhash.one_of_each_group(docs)


def decontaminated(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that hold no benchmark item."""
    return decontaminate.without_contaminated(docs, table(spark, sf_dir, "benchmark"))


def mix(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents in the order of the schedule: the order of the files and of the rows in them."""
    return mixing.mixed(docs)


def in_stored_order(docs: DataFrame) -> DataFrame:
    """doc_id and text in the order of the Parquet files and rows; of other sources, by doc_id."""
    try:
        placed = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("_metadata.file_name").alias("file"), F.col("_metadata.row_index").alias("at"))
    except AnalysisException:
        return token_ids.in_id_order(docs)
    # part-NNNNN, however many digits
    number = F.coalesce(F.regexp_extract("file", r"part-(\d+)", 1).try_cast("long"), F.lit(0))
    return placed.repartitionByRange(number, "file", "at").sortWithinPartitions(number, "file", "at").select("doc_id", "text")


def token_output(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token files in the mixed order; a row a document, read back from them."""
    # Python workers serve all stages: small slices, and the learned words go at the end
    return token_ids.tokenize_to_digests(in_stored_order(docs), tokenizer_path(), END_ID, slice_bytes=1 << 20, keep=False)


STAGES = [("quality classifier", quality), ("simhash near-dedup", near_dedup), ("benchmark decontamination", decontaminated), ("mixing to target weights", mix), ("token-id output", token_output)]

#: SQL cannot express the language model, the fingerprints or the tokenizer; tests/llm holds the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    for k, (_, stage) in enumerate(STAGES):
        path = shared_path(spark, f"stage{k}")
        stage(spark, docs, sf_dir).write.parquet(path)
        docs = spark.read.parquet(path)
    return docs
