"""From raw documents to packed batches, in five stages; each stage is written as Parquet and read again.
Tables that a stage staged or read are removed when its own is written.

Language identification keeps documents whose language is decided; near duplicates keep one
document of each class of five-word shingle sets alike by 0.8 or more; secrets are masked in the texts; sources are replicated to their target
weights; the last stage places each document in a token-budget batch.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from loopsql.llm import language, mixing, packing, secret_scan, simhash
from loopsql.llm.common import delete, load, made, new_path, staged

COLUMNS = ("doc_id", "text", "lang", "source", "n_chars")


def keep_known_languages(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    settings = language.Settings()
    model = language.fit(docs, settings)
    found = language.identify(docs, model, F.col("text"), F.col("source"), settings=settings, keep=list(COLUMNS))
    return found.where("accepted").select(*COLUMNS)


def keep_one_of_near_duplicates(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_one_near(docs.select(*COLUMNS)).select(*COLUMNS)


def mask_secrets(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    masked = secret_scan.redact(docs.select(*COLUMNS, F.col("text").alias("__before")))
    same = F.col("text").eqNullSafe(F.col("__before"))
    return masked.withColumn("n_chars", F.when(same, F.col("n_chars")).otherwise(F.length("text").cast("long"))).select(*COLUMNS)


def mix_sources(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return mixing.mix(docs.select(*COLUMNS)).select(*COLUMNS)


def pack_batches(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return packing.pack(docs)


STAGES = [
    ("language", keep_known_languages), ("near_duplicates", keep_one_of_near_duplicates), ("secrets", mask_secrets),
    ("mixing", mix_sources), ("packing", pack_batches),
]

ORACLE_SQL = None  # the text model and the linked fingerprints are beyond SQL; tests hold the stages against brute force


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, before = load(spark, sf_dir, "documents"), None
    for name, stage in STAGES:
        first, path = len(made), new_path(spark, f"pipeline-{name}")
        docs = staged(stage(spark, docs, sf_dir), f"pipeline-{name}", path)
        for old in {*made[first:], before} - {path, None}:  # what the stage staged, and what it read
            delete(spark, old)
        before = path
    return docs
