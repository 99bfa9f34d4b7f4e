"""A training-corpus pipeline of five stages: language, near duplicates, repeated passages, mix, tokens.

Each stage takes (spark, docs, sf_dir) and returns a table that is written as Parquet and read again for the next one; all
but the last return the columns of ``documents``.  A stage judges all rows its predecessor kept, and only them.

Rows are told apart by id and text together, null ids included: rows with equal id and different text are documents of
their own.  Rows equal in both are copies of one document, of which the stage on near duplicates keeps one.  Empty tables
pass through all stages; further columns of ``documents`` are dropped by the first.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from motifjoin.llm import bpe_codec, language_id, mixing, near_dedup, substring_dedup
from motifjoin.llm.common import settle, text_key
from motifjoin.llm.corpus_queries import tokenizer_path

COLUMNS = ["doc_id", "text", "lang", "source", "n_chars"]
#: Similarity of word shingles, in per cent, from which documents are near duplicates here.
NEAR_PER_CENT = 80


def language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which a language was found; ``lang`` is filled in where it is null.

    Only null texts and texts without any letter are rejected.  How sure the prediction is, and whether it contradicts a
    given ``lang``, rejects nothing.
    """
    held = language_id.held_out("doc_id")
    model = language_id.train(docs.where(~held))
    found = language_id.predict(docs, model, carry=[F.col("lang"), F.col("source"), F.col("n_chars")], with_text=True)
    found = found.where(F.col("lang_pred") != language_id.UNKNOWN)
    return found.select("doc_id", F.col("whole_text").alias("text"), F.coalesce("lang", "lang_pred").alias("lang"), "source", "n_chars")


def _matched(docs: DataFrame, side: DataFrame, on: list[str], how: str) -> DataFrame:
    """Documents (with their text's key) joined with ``side`` on columns that may be null."""
    side = side.withColumnsRenamed({c: f"side_{c}" for c in on})
    cond = F.lit(True)
    for c in on:
        cond &= F.col(c).eqNullSafe(F.col(f"side_{c}"))
    return docs.withColumn("key", text_key("text")).join(side, cond, how)


def near(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each group of near duplicates, and one row of each document."""
    found = near_dedup.near_duplicates(docs, per_cent=NEAR_PER_CENT, with_key=True).groupBy("doc_id", "key").agg(F.count(F.lit(1)).alias("copies"), F.max("leads").alias("leads"))
    found = settle(found.where("not leads or copies > 1"), "near-verdicts")
    single = _matched(docs, found, ["doc_id", "key"], "left_anti").select(*COLUMNS)
    # Rows that repeat id and text are few, and only they are grouped.
    again = _matched(docs, found.where("leads"), ["doc_id", "key"], "left_semi")
    order = Window.partitionBy("doc_id", "key").orderBy("lang", "source", "n_chars")
    return single.unionByName(again.withColumn("turn", F.row_number().over(order)).where("turn = 1").select(*COLUMNS))


def passages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts without words of passages that occurred before; untouched texts stay as they are, emptied ones go."""
    left = substring_dedup.remove_repeats(docs, carry=["lang", "source", "n_chars"], with_text=True).where("n_removed = 0 or n_removed < n_words")
    n_chars = F.when(F.col("n_removed") == 0, F.col("carry.n_chars")).otherwise(F.char_length("kept_text"))
    return left.select("doc_id", F.col("kept_text").alias("text"), "carry.lang", "carry.source", n_chars.cast("long").alias("n_chars"))


def mixture(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents as often as the mix takes them."""
    on = ["doc_id", "key", "source"]
    rows = docs.withColumn("key", text_key("text"))
    taken = mixing.mix(rows, carry=["key"]).groupBy(*on).agg(F.sum("times").alias("times"), F.count(F.lit(1)).alias("copies"))
    taken = settle(taken.where("times > 0"), "taken")
    joined = _matched(docs, taken, on, "inner").select(*COLUMNS, "key", "times", "copies")
    # Rows equal in id, text and source share what was taken of them.
    again = joined.where("copies > 1").withColumn("times", F.expr("times div copies + if(row_number() over (partition by doc_id, key, source order by lang, n_chars) <= times % copies, 1, 0)")).where("times > 0")
    both = joined.where("copies = 1").unionByName(again)
    return both.select(*COLUMNS, F.explode(F.sequence(F.lit(1).cast("long"), F.col("times"))).alias("copy")).drop("copy")


def tokens(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Token counts and digests of ids and decoded text, a row for each time a document is taken."""
    return bpe_codec.encode_digests(docs, tokenizer_path("byte_bpe_50k.json"))


STAGES = [("language_id", language), ("near_dedup", near), ("substring_dedup", passages), ("mixing", mixture), ("bpe_encode", tokens)]

#: SQL has no hyperdimensional vectors, minhashes or merges; tests hold the stages against brute force instead.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for name, stage in STAGES:
        docs = settle(stage(spark, docs, sf_dir), f"stage-{name}")
    return docs
