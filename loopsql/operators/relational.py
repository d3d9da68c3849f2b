"""As-of and range joins, and the first rows of each group, without nested loops."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def as_of_join(left: DataFrame, right: DataFrame, key: str, left_time: str, right_time: str, value: str) -> DataFrame:
    """``left`` with the last ``value`` of ``right`` at or before its time, by key: union, then one window."""
    a = left.select(F.struct(*left.columns).alias("row"), F.col(key).alias("k"), F.col(left_time).alias("t"), F.lit(1).alias("side"), F.lit(None).cast(right.schema[value].dataType).alias("v"))
    b = right.select(F.lit(None).cast(a.schema["row"].dataType).alias("row"), F.col(key).alias("k"), F.col(right_time).alias("t"), F.lit(0).alias("side"), F.col(value).alias("v"))
    w = Window.partitionBy("k").orderBy("t", "side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    seen = a.unionByName(b).withColumn("found", F.last("v", ignorenulls=True).over(w)).where("side = 1")
    return seen.select("row.*", F.col("found").alias(value))


def range_join(points: DataFrame, ranges: DataFrame, at: str, lo: str, hi: str, width: float) -> DataFrame:
    """Points inside half-open ranges: both sides meet in buckets of ``width``, then the range is tested."""
    p = points.withColumn("__b", F.floor(F.col(at) / width))
    r = ranges.withColumn("__b", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return p.join(r, "__b").where((F.col(at) >= F.col(lo)) & (F.col(at) < F.col(hi))).drop("__b")


def top_per_group(df: DataFrame, by: list[str], order: list, k: int) -> DataFrame:
    rank = F.row_number().over(Window.partitionBy(*by).orderBy(*order))
    return df.withColumn("rank", rank).where(F.col("rank") <= k)
