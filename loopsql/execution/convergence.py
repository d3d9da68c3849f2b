"""The until clause: old and new tuples of a table, joined by key, all have to pass."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algebra.ir import Col, Expr, Program, Until, columns_of
from ..algebra.lower import Lowering
from ..functions.vectors import distances, matrix_of


def compared(new: DataFrame, old: DataFrame, keys: tuple[str, ...], conditions: list[Expr], lower: Lowering) -> DataFrame:
    """One row for each key of either version, with ``__ok0``, ``__ok1``, ... of the conditions; a key of one version only is not converged."""
    columns = [c for e in conditions for c in columns_of(e)]
    need = {t: sorted({c.name for c in columns if c.table == t} - set(keys)) for t in ("new", "old")}
    a = new.select(*[F.col(k).alias(f"new__{k}") for k in keys], *[F.col(c).alias(f"new__{c}") for c in need["new"]], F.lit(True).alias("__n"))
    b = old.select(*[F.col(k).alias(f"old__{k}") for k in keys], *[F.col(c).alias(f"old__{c}") for c in need["old"]], F.lit(True).alias("__o"))
    both = a.join(b, [F.col(f"new__{k}") == F.col(f"old__{k}") for k in keys], "full")
    oks = [lower.column(e, lambda c: F.col(f"{c.table}__{c.name}")) for e in conditions]
    return both.select(*[F.coalesce(F.col("__n") & F.col("__o") & ok, F.lit(False)).alias(f"__ok{i}") for i, ok in enumerate(oks)], "__n")


def unconverged(new: DataFrame, old: DataFrame, keys: tuple[str, ...], conditions: list[Expr], lower: Lowering) -> tuple[list[int], int]:
    """Failing tuples for each condition, and the rows of the new version (at most: a repeated key counts for each match)."""
    failing = [F.count_if(~F.col(f"__ok{i}")).alias(f"failing{i}") for i in range(len(conditions))]
    *counts, rows = compared(new, old, keys, conditions, lower).agg(*failing, F.count("__n").alias("rows")).collect()[0]
    return counts, rows


def failing_here(new: pa.Table | None, old: pa.Table | None, key: tuple[str, ...], untils: list[Until], lower: Lowering) -> list[int] | None:
    """Failing tuples for each condition, of rows that are at hand; None where ``unconverged`` has to count them.

    Conditions are distances of whole vectors below a number, of versions with one key each of no null and no repeat.
    """
    names = [{c.name for c in columns_of(u.condition)} for u in untils]
    if new is None or old is None or len(key) != 1 or "distance" in lower.functions or "<" in lower.functions or any(len(n) != 1 for n in names):
        return None
    ids = [t[key[0]].to_pylist() for t in (new, old)]
    if any(None in i or len(set(i)) < len(i) for i in ids):
        return None
    at = {k: j for j, k in enumerate(ids[1])}
    both = [(i, at[k]) for i, k in enumerate(ids[0]) if k in at]
    out = []
    for u, (column,) in zip(untils, names, strict=True):
        eps = threshold_of(u, column)
        if eps is None or u.condition.args[0].name != "distance" or not all(pa.types.is_list(t.schema.field(column).type) and pa.types.is_float64(t.schema.field(column).type.value_type) for t in (new, old)):
            return None
        (a, good), (b, whole) = (matrix_of(t[column].combine_chunks(), lower.dim or 0) for t in (new, old))
        if not (good.all() and whole.all()):
            return None
        i, j = np.array(both, dtype=np.int64).reshape(-1, 2).T
        near = int((distances(a[i], b[j]) < eps).sum())
        out.append(len(ids[0]) + len(ids[1]) - len(both) - near)
    return out


def count_failing(program: Program, new: dict[str, DataFrame], old: dict[str, DataFrame], lower: Lowering, looser: list[Until] = (), before: dict[str, pa.Table] | None = None) -> list[int]:
    """Failing tuples over all conditions of a program, and then over each of ``looser``; row counts that the test finds serve the next lookups.

    ``before``: rows at hand of the old versions; those of the new ones are in ``lower.local``.
    """
    failing = [0] * (1 + len(looser))
    for u in program.until:
        at = [i for i, x in enumerate(looser, 1) if x.table == u.table]
        untils = [u, *[looser[i - 1] for i in at]]
        counts = failing_here(lower.local.get(u.table), (before or {}).get(u.table), program.keys[u.table], untils, lower)
        if counts is None:
            counts, lower.lookup_rows[u.table] = unconverged(new[u.table], old[u.table], program.keys[u.table], [x.condition for x in untils], lower)
        for i, n in zip([0, *at], counts, strict=True):
            failing[i] += n
    return failing


def threshold_of(until: Until, column: str) -> float | None:
    """The number e of a condition |new.column - old.column| < e or distance(new.column, old.column) < e."""
    c = until.condition
    args = getattr(c, "args", ())
    inner = args[0] if len(args) == 2 and c.name == "<" else None
    if inner is not None and getattr(inner, "name", "") in ("abs", "distance") and columns_of(inner) == {Col("new", column), Col("old", column)}:
        value = getattr(args[1], "value", None)
        return float(value) if isinstance(value, (int, float)) else None
    return None
