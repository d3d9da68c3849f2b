"""Maintained aggregates under insertion and deletion of tuples.

The state of a grouping holds, for each group, the tuple count and for each aggregate what it
needs (avg keeps its sum and count).  Insertions merge by addition and by least / greatest.
Deletions subtract; a deleted value that equals the group's stored minimum or maximum makes the
group dirty, and dirty groups alone are computed anew from the base table.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Law:
    """How an aggregate follows changes: partial value, merging, taking away (None: only by computing anew)."""

    partial: Callable[[Column], Column]
    merge: Callable[[Column, Column], Column]
    remove: Callable[[Column, Column], Column] | None


def _added(a: Column, b: Column) -> Column:
    return F.when(a.isNull(), b).otherwise(a + F.coalesce(b, F.lit(0)))


LAWS: dict[str, Law] = {
    "sum": Law(F.sum, _added, lambda a, b: a - F.coalesce(b, F.lit(0))),
    "count": Law(F.count, _added, lambda a, b: a - F.coalesce(b, F.lit(0))),
    "min": Law(F.min, lambda a, b: F.least(a, b), None),
    "max": Law(F.max, lambda a, b: F.greatest(a, b), None),
}


def register_aggregate(name: str, partial: Callable[[Column], Column], merge: Callable[[Column, Column], Column], remove: Callable[[Column, Column], Column] | None = None) -> None:
    """Makes an own aggregate maintainable."""
    LAWS[name] = Law(partial, merge, remove)


@dataclass(frozen=True)
class Grouping:
    keys: tuple[str, ...]
    aggregates: tuple[tuple[str, str, str], ...]  # (name, function, column)

    def parts(self) -> list[tuple[str, str, str]]:
        """Stored columns: (name, law, column); avg is stored as sum and count."""
        out = [("__rows", "rows", "")]
        for name, fn, column in self.aggregates:
            out += [(f"__s_{name}", "sum", column), (f"__c_{name}", "count", column)] if fn == "avg" else [(name, fn, column)]
        return out

    def state(self, base: DataFrame) -> DataFrame:
        """The maintained state of a table."""
        aggs = [(F.count("*") if law == "rows" else LAWS[law].partial(F.col(column))).alias(n) for n, law, column in self.parts()]
        return base.groupBy(*self.keys).agg(*aggs)

    def result(self, state: DataFrame) -> DataFrame:
        """The aggregates that a state stands for."""
        return state.select(*self.keys, *[(F.col(f"__s_{n}") / F.col(f"__c_{n}") if fn == "avg" else F.col(n)).alias(n) for n, fn, _ in self.aggregates])

    def _matched(self, state: DataFrame, change: DataFrame, how: str) -> DataFrame:
        other = change.select(*[F.col(k).alias(f"d_{k}") for k in self.keys], *[F.col(n).alias(f"d_{n}") for n, _, _ in self.parts()])
        return state.join(other, [state[k].eqNullSafe(other[f"d_{k}"]) for k in self.keys], how)

    def insert(self, state: DataFrame, delta: DataFrame) -> DataFrame:
        """State after inserting the delta's tuples."""
        both = self._matched(state, self.state(delta), "full")
        keys = [F.coalesce(k, f"d_{k}").alias(k) for k in self.keys]
        merge = lambda law: _added if law == "rows" else LAWS[law].merge
        return both.select(*keys, *[merge(law)(F.col(n), F.col(f"d_{n}")).alias(n) for n, law, _ in self.parts()])

    def delete(self, state: DataFrame, delta: DataFrame, base_after: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(state after deleting the delta's tuples, keys of the groups that were computed anew).

        ``base_after`` is the table without the delta; only its dirty groups are read.
        """
        both = self._matched(state, self.state(delta), "left")
        dirty, out = F.lit(False), []
        for n, law, _ in self.parts():
            a, b = F.col(n), F.col(f"d_{n}")
            if law == "rows":
                out.append(_added(a, -b).alias(n))
            elif LAWS[law].remove is not None:
                out.append(LAWS[law].remove(a, b).alias(n))
            else:
                dirty = dirty | F.coalesce(a == b, F.lit(False))
                out.append(a.alias(n))
        moved = both.select(*self.keys, *out, dirty.alias("__dirty")).where("__rows > 0")  # an empty group goes
        stale = moved.where("__dirty").select(*self.keys)
        on = [base_after[k].eqNullSafe(stale[k]) for k in self.keys]
        anew = self.state(base_after.join(stale, on, "left_semi"))
        return moved.where(~F.col("__dirty")).drop("__dirty").unionByName(anew), stale
