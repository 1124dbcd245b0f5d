"""The registered queries of the text operators, over whole tables and whole texts."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..ship import shipped
from . import byte_bpe, decontaminate, exact_dedup, language_id, near_dedup, pii, quality, secrets, token_counts, warc

Query = Callable[[SparkSession, str], DataFrame]


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _docs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _table(spark, sf_dir, "documents")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return language_id.identify(_docs(spark, sf_dir))


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.classify(_docs(spark, sf_dir), _table(spark, sf_dir, "labels"))


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontaminate.contamination(_docs(spark, sf_dir), _table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


def op4_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.scan_secrets(_docs(spark, sf_dir))
    base = [r.kind for r in secrets.BASE]
    counts = [secrets.count_kind(k).alias(f"n_{k}") for k in base]
    return found.select("doc_id", *counts, F.sha2(secrets.joined("spans", base), 256).alias("base_sha256"), secrets.joined("spans").alias("spans"))


def op5_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from skyjoin import _tokenizer_assets

    path = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
    return byte_bpe.digests(byte_bpe.encode(_docs(spark, sf_dir), path, _tokenizer_assets.PATTERN, round_trip=True))


def op6_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.dedup(_docs(spark, sf_dir))


def op7_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from skyjoin import _tokenizer_assets

    return token_counts.count_tokens(_docs(spark, sf_dir), _tokenizer_assets.path("byte_bpe_50k.json"))


def op8_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.find_pii(_docs(spark, sf_dir))
    counts = [secrets.count_kind(k, "base").alias(f"n_{k}") for k in pii.KINDS]
    return found.select("doc_id", *counts, F.sha2(secrets.joined("base"), 256).alias("base_sha256"), secrets.joined("spans").alias("spans"))


def op9_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(_docs(spark, sf_dir), words=4)


def op10_warc(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.read(warc.write(_table(spark, sf_dir, "pages")))


def pipeline(spark: SparkSession, sf_dir: str) -> DataFrame:
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES: dict[str, Query] = {
    f.__name__: shipped(f)
    for f in (op1_language_id, op2_quality, op3_decontaminate, op4_secrets, op5_byte_bpe, op6_exact_dedup, op7_token_counts, op8_pii, op9_near_dedup, op10_warc, pipeline)
}
