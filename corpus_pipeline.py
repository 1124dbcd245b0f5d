"""The corpus pipeline: quality classifier, exact dedup, near-dedup, benchmark decontamination, token encoding.

Each stage takes (spark, docs, sf_dir) and returns a DataFrame that is written as Parquet and read again as the next
stage's docs. All but the last return the columns of documents, whatever further columns there are, and keep rows as
they are; an empty table stays empty. Null texts count as empty: they have no words, no benchmark passage and no token, are
copies of one another, and are judged by the quality classifier like any text."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

from skyjoin.llm import byte_bpe, common, decontaminate, exact_dedup, near_dedup, quality
from skyjoin.ship import ship


def good_quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the co-trained classifier does not reject; it is fitted on docs and the given labels."""
    ship(spark)
    return quality.keep(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))


def without_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Of equal texts, the row of the largest doc_id."""
    ship(spark)
    return exact_dedup.keep(docs)


def without_near_copies(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Five-word shingles, similarity of 0.8 or more; of each component the least doc_id stays."""
    ship(spark)
    return near_dedup.keep(docs)


def without_benchmark(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents without any window of ten words (or a whole shorter item) of the benchmark."""
    ship(spark)
    return decontaminate.keep(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def encoded(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """doc_id, n_tokens, token_ids, and the digests of the ids and of the bytes that they decode to."""
    ship(spark)
    from skyjoin import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    return byte_bpe.digests(byte_bpe.encode(docs, path, _tokenizer_assets.PATTERN, round_trip=True), keep=("token_ids",))


STAGES = [
    ("quality", good_quality),
    ("exact_dedup", without_copies),
    ("near_dedup", without_near_copies),
    ("decontaminate", without_benchmark),
    ("encode", encoded),
]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over documents, each on what its predecessor kept; one row for each document that is left."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES[:-1]:
        docs = common.cut(stage(spark, docs, sf_dir), f"stage-{name}")
    return STAGES[-1][1](spark, docs, sf_dir)


#: SQL expresses neither the classifier's fit nor the encoding; tests compare the stages with brute force.
ORACLE_SQL = None
