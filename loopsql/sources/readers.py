"""Tables from files: the named tables of a folder, edge lists, vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def tables(spark: SparkSession, folder: str, *names: str) -> dict[str, DataFrame]:
    return {n: table(spark, folder, n) for n in names or TABLES}


def edge_list(spark: SparkSession, path: str, sep: str = r"\s+", comment: str = "#") -> DataFrame:
    """(src, dest) from text lines of two integers; comment lines and malformed lines are left out."""
    lines = spark.read.text(path).where(~F.col("value").startswith(comment))
    parts = F.split(F.trim("value"), sep)
    edges = lines.select(parts.alias("x"))
    return edges.where(F.size("x") >= 2).select(F.expr("try_cast(x[0] as bigint)").alias("src"), F.expr("try_cast(x[1] as bigint)").alias("dest")).dropna()


def dense_vectors(spark: SparkSession, path: str, sep: str = ",") -> DataFrame:
    """(id, pos) from text lines ``id, x1, x2, ...``."""
    parts = F.split("value", sep)
    rows = spark.read.text(path).select(parts.alias("x"))
    return rows.select(F.trim(F.col("x")[0]).cast("long").alias("id"), F.transform(F.slice("x", F.lit(2), F.size("x") - 1), lambda v: F.trim(v).cast("double")).alias("pos"))


def sparse_vectors(spark: SparkSession, path: str, dim: int) -> DataFrame:
    """(label, pos) from lines ``label index:value ...``, indices from 1."""
    rows = spark.read.text(path).select(F.split(F.trim("value"), r"\s+").alias("x"))
    pairs = F.map_from_entries(
        F.transform(F.slice("x", F.lit(2), F.size("x") - 1), lambda p: F.struct(F.split(p, ":")[0].cast("int"), F.split(p, ":")[1].cast("double")))
    )
    return rows.select(F.col("x")[0].cast("double").alias("label"), pairs.alias("m")).select(
        "label", F.transform(F.sequence(F.lit(1), F.lit(dim)), lambda i: F.coalesce(F.col("m")[i], F.lit(0.0))).alias("pos")
    )
