"""The corpus pipeline: documents in, token digests out, in five stages.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet in the shared folder and read again as the next one's
docs. All but the last return the columns of documents. Counts and estimates of a stage are those of its own input.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulemill.llm import byte_bpe, decontaminate, near_dedup, quality, sanitize
from rulemill.llm.common import delete, documents, scratch_path
from rulemill.llm.queries import pattern, rank_file


def good_documents(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the quality rules keep."""
    return quality.keep_good(docs)


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The first document of each group of near-duplicates."""
    return near_dedup.drop_near_duplicates(docs)


def clean_of_benchmarks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that are not contaminated by the benchmark."""
    return decontaminate.drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def without_personal_data(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, personal data and revealing terms replaced in text; n_chars follows the new text."""
    clean = sanitize.sanitise(docs)
    return clean.withColumn("n_chars", F.char_length("text").cast(docs.schema["n_chars"].dataType)) if "n_chars" in docs.columns else clean


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token count and digests of each document."""
    return byte_bpe.encode_documents(docs, rank_file(), pattern())


STAGES = [
    ("quality rules", good_documents),
    ("MinHash near-dedup", one_of_each),
    ("benchmark decontamination", clean_of_benchmarks),
    ("PII", without_personal_data),
    ("byte-level BPE", encoded),
]

#: SQL cannot express the merges of the last stage; tests compare the whole with a brute-force version.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents."""
    docs, before = documents(spark, sf_dir), None
    for name, stage in STAGES:
        path = scratch_path(spark, "stage-" + "-".join(name.lower().split()))
        stage(spark, docs, sf_dir).write.parquet(path)
        if before:  # its successor is written
            delete(spark, before)
        docs, before = spark.read.parquet(path), path
    return docs
