"""Insertion, deletion, update and difference of keyed tables.

Deltas are sparse: a key that a delta does not name keeps its row, so updates are outer joins.
Numeric columns (and arrays of numbers) combine by addition, all others by replacement.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T


def is_numeric(kind: T.DataType) -> bool:
    return isinstance(kind, T.NumericType) or (isinstance(kind, T.ArrayType) and isinstance(kind.elementType, T.NumericType))


def add(kind: T.DataType, a: Column, b: Column) -> Column:
    """The overloaded sum: addition of numbers, replacement of anything else; null adds nothing."""
    if isinstance(kind, T.ArrayType) and is_numeric(kind):
        return F.when(a.isNull(), b).when(b.isNull(), a).otherwise(F.zip_with(a, b, lambda x, y: x + y))
    if is_numeric(kind):
        return F.when(a.isNull(), b).otherwise(a + F.coalesce(b, F.lit(0))).cast(kind)
    return F.coalesce(b, a)


def subtract(kind: T.DataType, a: Column, b: Column) -> Column:
    """The delta that takes b to a."""
    if isinstance(kind, T.ArrayType) and is_numeric(kind):
        return F.when(a.isNull(), F.transform(b, lambda y: -y)).when(b.isNull(), a).otherwise(F.zip_with(a, b, lambda x, y: x - y))
    if is_numeric(kind):
        return (F.coalesce(a, F.lit(0)) - F.coalesce(b, F.lit(0))).cast(kind)
    return a


def _side(df: DataFrame, tag: str, cols: list[str]) -> DataFrame:
    return df.select(*[F.col(f"`{c}`").alias(f"{tag}_{c}") for c in cols])


def _matched(left: DataFrame, right: DataFrame, keys: list[str], cols: list[str], other: list[str], how: str) -> DataFrame:
    a, b = _side(left, "a", [*keys, *cols]), _side(right, "b", [*keys, *other])
    on = [F.col(f"a_{k}").eqNullSafe(F.col(f"b_{k}")) for k in keys]
    return a.join(b.withColumn("__b", F.lit(True)), on, how)


def insert(table: DataFrame, delta: DataFrame) -> DataFrame:
    """Bag union of disjoint tables."""
    return table.unionByName(delta)


def delete(table: DataFrame, delta: DataFrame, keys: list[str] | None = None) -> DataFrame:
    """Without the delta's tuples (each as often as the delta has it), or without its keys."""
    if keys is None:
        return table.exceptAll(delta.select(*table.columns))
    on = [table[k].eqNullSafe(delta[k]) for k in keys]
    return table.join(delta, on, "left_anti")


def apply_update(table: DataFrame, delta: DataFrame, keys: list[str], modified: list[str], grow: bool = False) -> DataFrame:
    """The table with the delta's values added to its modified columns; ``grow`` also takes in new keys."""
    kinds = {f.name: f.dataType for f in table.schema.fields}
    rest = [c for c in table.columns if c not in keys]
    both = _matched(table, delta, keys, rest, [c for c in rest if c in delta.columns], "full" if grow else "left")
    out = []
    for c in table.columns:
        if c in keys:
            out.append((F.coalesce(f"a_{c}", f"b_{c}") if grow else F.col(f"a_{c}")).alias(c))
        elif c in modified:
            out.append(add(kinds[c], F.col(f"a_{c}"), F.col(f"b_{c}")).alias(c))
        else:
            out.append((F.coalesce(f"a_{c}", f"b_{c}") if grow and c in delta.columns else F.col(f"a_{c}")).alias(c))
    return both.select(*out)


def diff(new: DataFrame, old: DataFrame, keys: list[str], modified: list[str]) -> DataFrame:
    """Keys and deltas of the modified columns, for every key of either table; a missing key counts as zero."""
    kinds = {f.name: f.dataType for f in new.schema.fields}
    both = _matched(new, old, keys, modified, modified, "full")
    deltas = [subtract(kinds[c], F.col(f"a_{c}"), F.col(f"b_{c}")).alias(c) for c in modified]
    return both.select(*[F.coalesce(f"a_{k}", f"b_{k}").alias(k) for k in keys], *deltas)


def detect_delta(new: DataFrame, old: DataFrame, keys: list[str], modified: list[str]) -> DataFrame:
    """:func:`diff`, only of the keys whose modified columns differ."""
    both = _matched(new, old, keys, modified, modified, "full")
    kinds = {f.name: f.dataType for f in new.schema.fields}
    changed = F.lit(False)
    for c in modified:
        changed = changed | ~F.col(f"a_{c}").eqNullSafe(F.col(f"b_{c}"))
    deltas = [subtract(kinds[c], F.col(f"a_{c}"), F.col(f"b_{c}")).alias(c) for c in modified]
    return both.where(changed).select(*[F.coalesce(f"a_{k}", f"b_{k}").alias(k) for k in keys], *deltas)
