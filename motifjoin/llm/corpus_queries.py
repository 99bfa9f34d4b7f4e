"""The corpus operators as registered queries, with production parameters, and their SQL where it can say the same."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe_codec, language_id, media, mixing, near_dedup, quality_classifier, quality_rules, sharding, substring_dedup, token_counts
from .common import documents
from .oracle_text import ORACLE_SQL as ORACLE_SQL

TOKEN_LIMIT = 2048


def tokenizer_path(name: str) -> str:
    from motifjoin import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    held = language_id.held_out("doc_id")
    model = language_id.train(docs.where(~held))
    return language_id.predict(docs, model, carry=[held.alias("held_out")])


def op2_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(documents(spark, sf_dir), tokenizer_path("word_bpe_49k.json"), TOKEN_LIMIT)


def op3_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_rules.judge(documents(spark, sf_dir))


def op4_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_dedup.near_duplicates(documents(spark, sf_dir))


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(documents(spark, sf_dir), 40)


def op6_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.mix(documents(spark, sf_dir)).drop("times", "source")


def op7_media(spark: SparkSession, sf_dir: str) -> DataFrame:
    read = media.from_png(media.to_png(documents(spark, sf_dir)), ["doc_id", "n_bytes"])
    return read.select(
        "doc_id",
        "n_bytes",
        F.octet_length("payload").cast("long").alias("payload_bytes"),
        F.sha2("payload", 256).alias("payload_sha256"),
        F.crc32(F.substring("payload", -64, 64)).alias("tail_crc32"),
        F.octet_length("png").cast("long").alias("media_bytes"),
        F.sha2("png", 256).alias("media_sha256"),
        "feature",
    )


def op8_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.remove_repeats(documents(spark, sf_dir))


def op9_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe_codec.encode_digests(documents(spark, sf_dir), tokenizer_path("byte_bpe_50k.json"))


def op10_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    return quality_classifier.classify(documents(spark, sf_dir), labels, F.col("source"), F.concat_ws("/", "source", "lang"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_language_id, op2_token_counts, op3_quality_rules, op4_near_dedup, op5_sharding, op6_mixing, op7_media, op8_substring_dedup, op9_bpe_codec, op10_quality_classifier)
}
