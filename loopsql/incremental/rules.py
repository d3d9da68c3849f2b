"""Distribution of relational operators over tuple updates.

A :class:`Updated` is a table with a delta that has not been applied.  Each rule turns an operator
over it into the operator's result for the old table, updated by a delta computed from the delta
alone.  A rule whose side condition fails raises :class:`NotDistributive`, and the caller
computes the operator in full.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..algebra.ir import Expr, columns_of
from ..analysis.linearity import NotLinear, linear_part
from .update_algebra import apply_update


class NotDistributive(ValueError):
    """The operator does not distribute over this update."""


@dataclass(frozen=True)
class Updated:
    table: DataFrame
    delta: DataFrame  # keys, unmodified columns that operators need, deltas of the modified columns
    keys: tuple[str, ...]
    modified: tuple[str, ...]

    def applied(self) -> DataFrame:
        return apply_update(self.table, self.delta, list(self.keys), list(self.modified))


def _apart(used: set[str], modified: tuple[str, ...], what: str) -> None:
    if common := used & set(modified):
        raise NotDistributive(f"{what} uses modified columns {', '.join(sorted(common))}")


def select(u: Updated, predicate: Column, used: set[str]) -> Updated:
    """Selection by unmodified columns filters table and delta alike."""
    _apart(used, u.modified, "the predicate")
    if used - set(u.delta.columns):
        delta = u.delta.join(u.table.select(*u.keys, *sorted(used - set(u.delta.columns))), list(u.keys))
    else:
        delta = u.delta
    return Updated(u.table.where(predicate), delta.where(predicate).select(*u.delta.columns), u.keys, u.modified)


def project(u: Updated, columns: list[str]) -> Updated | DataFrame:
    """Projection: keeps the delta if all modified columns stay, drops it if none does."""
    kept = [m for m in u.modified if m in columns]
    if not kept:
        return u.table.select(*columns)  # nothing modified is left: the result does not change
    if len(kept) < len(u.modified):
        raise NotDistributive("the projection keeps some modified columns and drops others")
    if set(u.keys) - set(columns):
        raise NotDistributive("the projection drops the key, so updates could not find their tuples")
    return Updated(u.table.select(*columns), u.delta.select(*[c for c in columns if c in u.delta.columns]), u.keys, u.modified)


def join(a: Updated, b: Updated | DataFrame, on: list[str]) -> Updated:
    """Equi-join by unmodified columns: delta-a with b, and a with delta-b, each changing its own columns."""
    _apart(set(on), a.modified, "the join")
    if not isinstance(b, Updated):
        keys = tuple(dict.fromkeys([*a.keys, *on, *[c for c in b.columns]]))
        return Updated(a.table.join(b, on), _wide(a, on).join(b, on), tuple(k for k in keys if k not in a.modified), a.modified)
    _apart(set(on), b.modified, "the join")
    if set(a.modified) & set(b.modified):
        raise NotDistributive("both sides modify a column of one name")
    keys = tuple(dict.fromkeys([*a.keys, *on, *b.keys]))
    left = _wide(a, on).join(b.table.select(*dict.fromkeys([*on, *b.keys])), on)
    right = a.table.select(*dict.fromkeys([*on, *a.keys])).join(_wide(b, on), on)
    zero = lambda df, mine, theirs: df.select(*keys, *[F.col(c) if c in mine else F.lit(None).cast(dict(theirs)[c]).alias(c) for c in (*a.modified, *b.modified)])
    kinds = {**dict(a.table.dtypes), **dict(b.table.dtypes)}
    both = zero(left, a.modified, kinds).unionByName(zero(right, b.modified, kinds))
    numeric = {c: kinds[c] not in ("string", "boolean", "date", "timestamp") for c in (*a.modified, *b.modified)}
    merged = both.groupBy(*keys).agg(*[(F.sum(c) if numeric[c] else F.max(c)).alias(c) for c in (*a.modified, *b.modified)])
    return Updated(a.table.join(b.table, on), merged, keys, (*a.modified, *b.modified))


def _wide(u: Updated, on: list[str]) -> DataFrame:
    """The delta with the join columns that it lacks."""
    missing = [c for c in on if c not in u.delta.columns]
    return u.delta.join(u.table.select(*u.keys, *missing), list(u.keys)) if missing else u.delta


def groupby_sum(u: Updated, by: list[str], column: str, name: str, expression: Expr | None = None) -> Updated:
    """Sum by unmodified columns: the groups of the delta are added to the groups of the table.

    ``expression``, if given, is what is summed, and must be linear in the modified columns.
    """
    _apart(set(by), u.modified, "the grouping")
    if expression is not None:
        cols = {c for c in columns_of(expression) if c.name in u.modified}
        try:
            linear_part(expression, cols)
        except NotLinear as e:
            raise NotDistributive(str(e)) from e
    if column not in u.modified:
        return Updated(u.table.groupBy(*by).agg(F.sum(column).alias(name)), u.table.limit(0).groupBy(*by).agg(F.sum(column).alias(name)), tuple(by), (name,))
    delta = _wide(u, by).groupBy(*by).agg(F.sum(column).alias(name))
    return Updated(u.table.groupBy(*by).agg(F.sum(column).alias(name)), delta, tuple(by), (name,))


def groupby_count(u: Updated, by: list[str], name: str) -> DataFrame:
    """Counts do not change when values of tuples do."""
    _apart(set(by), u.modified, "the grouping")
    return u.table.groupBy(*by).agg(F.count("*").alias(name))
