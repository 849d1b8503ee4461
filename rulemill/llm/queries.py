"""The registered queries of the training-data operators, with production parameters, over whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rulemill.llm import byte_bpe, chat_collapse, decontaminate, near_dedup, quality, sanitize, sharding, toxicity, url_filter, warc
from rulemill.llm.common import documents

#: The rules of the url contract.
URL_RULES = [
    url_filter.Rule("com", "/en/", True),
    url_filter.Rule("example.com", "/en/7", False),
    url_filter.Rule("net", "/de/", True),
    url_filter.Rule("example.net", "/de/8", False),
    url_filter.Rule("org", "/es/", True),
]
#: The list of blocked canonical URLs: all pages of hosts with these labels, and those whose canonical URL has an MD5 that begins so (a
#: stand-in for a list of single pages, one in sixteen; it blocks every spelling of a page, not only the one listed).
SPAM_LABELS, LISTED_MD5 = ["casino-win", "free-bets", "cheap-pills"], "0"


def rank_file() -> str:
    from rulemill import _tokenizer_assets

    return _tokenizer_assets.path("byte_bpe_50k.tiktoken")


def pattern() -> str:
    from rulemill import _tokenizer_assets

    return _tokenizer_assets.PATTERN


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/labels.parquet"))


def op2_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.archive_round_trip(spark.read.parquet(f"{sf_dir}/pages.parquet"))


def op3_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.quality_verdicts(documents(spark, sf_dir))


def op4_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.encode_documents(documents(spark, sf_dir), rank_file(), pattern())


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.assign_shards(documents(spark, sf_dir))


def op6_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.contamination(documents(spark, sf_dir), spark.read.parquet(f"{sf_dir}/benchmark.parquet")).drop("k")


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(documents(spark, sf_dir))


def listed_urls(pages: DataFrame) -> DataFrame:
    """The list of the url query, see SPAM_LABELS."""
    host, path = url_filter.host_of(F.col("url")), url_filter.path_of(F.col("url"))
    spam = F.arrays_overlap(F.split(host, r"\."), F.array(*map(F.lit, SPAM_LABELS)))
    rows = pages.select(url_filter.canonical(host, path).alias("canonical_url"), spam.alias("spam")).where("canonical_url <> ''")
    return rows.where(F.col("spam") | F.md5(F.col("canonical_url").cast("binary")).startswith(LISTED_MD5)).select("canonical_url")


def op8_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url")
    return url_filter.filter_urls(pages, listed_urls(pages), URL_RULES)


def op9_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sanitize.find_personal_data(documents(spark, sf_dir))


def op10_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chat_collapse.collapse_conversations(spark.read.parquet(f"{sf_dir}/conversations.parquet"))


QUERIES = {f.__name__: f for f in (op1_toxicity, op2_warc, op3_quality, op4_byte_bpe, op5_sharding, op6_decontaminate, op7_near_dedup, op8_url_filter, op9_personal_data, op10_chat)}
