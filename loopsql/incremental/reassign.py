"""Reassignment of one column: tuples whose value differs from the wanted one are set to it.

The change is the same as inserting the changed tuples with their new values and deleting them
with their old ones, so that grouped sums and counts over it follow by the insertion and deletion
laws.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .groupby_rules import Grouping


def reassign(table: DataFrame, column: str, value: Column) -> DataFrame:
    """The table with the column set to ``value``."""
    return table.withColumn(column, value)


def reassign_delta(table: DataFrame, column: str, value: Column) -> DataFrame:
    """Changed tuples, signed: +1 with the new value, -1 with the old one."""
    wanted = table.withColumn("__new", value).where(~F.col("__new").eqNullSafe(F.col(column)))
    sides = F.array(F.struct(F.col("__new").alias("v"), F.lit(1).cast("tinyint").alias("s")), F.struct(F.col(column).alias("v"), F.lit(-1).cast("tinyint").alias("s")))
    signed = wanted.withColumn("__side", F.explode(sides))
    return signed.select(*[F.col("__side.v").alias(c) if c == column else F.col(f"`{c}`") for c in table.columns], F.col("__side.s").alias("_sign"))


def apply_signed(table: DataFrame, signed: DataFrame) -> DataFrame:
    """The table after inserting and deleting the signed tuples."""
    gone = signed.where("_sign < 0").drop("_sign")
    return table.exceptAll(gone.select(*table.columns)).unionByName(signed.where("_sign > 0").drop("_sign"))


def group_after_reassign(state: DataFrame, grouping: Grouping, signed: DataFrame) -> DataFrame:
    """State of a grouping by the reassigned column after the change; sums, counts and averages only."""
    if any(fn in ("min", "max") for _, fn, _ in grouping.aggregates):
        raise ValueError("minimum and maximum need the base table when tuples leave a group")
    parts = grouping.parts()
    sums = [F.sum(F.col("_sign").cast("long") if law in ("rows",) else F.when(F.col(c).isNotNull(), F.col("_sign").cast("long")) if law == "count" else F.col(c) * F.col("_sign")).alias(n) for n, law, c in parts]
    moved = signed.groupBy(*grouping.keys).agg(*sums)
    both = state.select(*grouping.keys, *[n for n, _, _ in parts]).unionByName(moved)
    return both.groupBy(*grouping.keys).agg(*[F.sum(n).alias(n) for n, _, _ in parts]).where("__rows > 0")
