"""Loop results and views on storage."""

from __future__ import annotations

from pyspark.sql import DataFrame


def bucketed(df: DataFrame, name: str, keys: list[str], buckets: int) -> DataFrame:
    """A catalog table bucketed and sorted by keys, which later joins on them read without a shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)
    return df.sparkSession.table(name)


def save(df: DataFrame, path: str, fmt: str = "parquet", **options: str) -> None:
    df.write.mode("overwrite").options(**options).format(fmt).save(path)
