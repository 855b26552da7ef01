"""Corpus pipeline: toxic documents go, one of each group of near-duplicates stays, documents with benchmark passages go, secrets are
replaced, and the rest is encoded and decoded. Each stage takes what the one before kept.

Defined results: null and empty texts pass every filter (they have no words); rows with one id, or with a null one, are judged one by one;
repeated rows are copies of each other, so one of them stays.
"""

from __future__ import annotations

import os
import uuid

from umine import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from umine.llm import decontaminate, near_dup, secrets, tokens, toxicity
from umine.llm.common import cut, shared_folder, small_batches

#: The learnt and thresholded stages have no SQL form; tests hold the stages against brute force.
ORACLE_SQL = None
COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")
#: A document goes if its score is at least this.
TOXIC = 0.5
#: Percent of shared shingles from which on documents are near-duplicates.
SIMILAR = 80


def drop_toxic(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    small_batches(spark)
    model = toxicity.train_on(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return docs.select(*COLUMNS, toxicity.toxicity(model, "text", spark).alias("toxic_score")).where(F.col("toxic_score") < TOXIC).select(*COLUMNS)


def drop_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Word 5-shingles, similarity 0.8. Rows are told apart by a number of their own, so rows with one id (or none) are judged by their texts."""
    rows = _stored(spark, docs.select(F.monotonically_increasing_id().alias("row"), *COLUMNS))
    gone = near_dup.near_duplicates(rows, SIMILAR, id_col="row").where("not kept").select(F.col("doc_id").alias("row"))
    return _without(rows, gone, ["row"]).select(*COLUMNS)


def drop_leaks(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Rows that hold a benchmark item go, told by id and text."""
    found = decontaminate.leaks(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
    rows = docs.select(*COLUMNS, F.xxhash64("text").alias("text_hash"))
    return _without(rows, found, ["doc_id", "text_hash"]).select(*COLUMNS)


def redact_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return docs.select("doc_id", secrets.redacted("text").alias("text"), "lang", "source").select("doc_id", "text", "lang", "source", F.length("text").cast("long").alias("n_chars"))


def encode(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    tokenizer = tokens.Tokenizer(spark, os.fspath(_tokenizer_assets.path("word_bpe_49k.json")))
    return docs.select(*COLUMNS, tokenizer.digests("text").alias("d")).select("doc_id", "lang", "source", "n_chars", "d.*")


def _without(rows: DataFrame, gone: DataFrame, key: list[str], limit: int = 1_000_000) -> DataFrame:
    """Rows whose key is not among ``gone`` (nulls are equal); broadcast only up to a counted size."""
    gone = cut(gone.select(*key).distinct())
    small = gone.limit(limit + 1).count() <= limit
    same = [F.col(f"a.{k}").eqNullSafe(F.col(f"b.{k}")) for k in key]
    return rows.alias("a").join((F.broadcast(gone) if small else gone).alias("b"), same, "left_anti")


STAGES = [("toxicity", drop_toxic), ("near_duplicates", drop_near_duplicates), ("decontamination", drop_leaks), ("secrets", redact_secrets), ("tokens", encode)]


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``, each written to the shared checkpoint folder and read again."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES[:-1]:
        docs = _stored(spark, stage(spark, docs, sf_dir))
    return STAGES[-1][1](spark, docs, sf_dir)


def _stored(spark: SparkSession, df: DataFrame) -> DataFrame:
    path = f"{shared_folder(spark)}/stage-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.parquet(path)
