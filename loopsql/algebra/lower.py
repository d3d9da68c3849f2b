"""Step queries as DataFrame plans.

A query becomes one declarative plan; Catalyst picks joins and prunes columns.  A nearest lookup
becomes a map over the outer rows, because Spark accepts no correlated subquery with an order and a
limit: vectors under the plain distance are searched by numpy in Arrow blocks, other lookups read
the table as one broadcast array.  The table's size is checked, and a larger one is looked up in
several arrays of bounded size.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..functions.vectors import GROUPABLE, group_vectors, with_nearest
from .ir import AGGREGATES, Call, Col, Expr, Lit, Nearest, Query, columns_of, equality, expressions, is_aggregate, walk

LOOKUP_BYTES = 32 << 20  # of one broadcast array
UNROLL = 16  # vectors up to this length are compared by one flat expression


@dataclass
class Heavy:
    """The rows of a view that belong to heavy keys, and those keys (``__heavy``), whose number is bounded by their weight."""

    rows: DataFrame
    key: str
    keys: DataFrame
    single: bool  # the joined table has one row for a key at most, so what is broadcast is as few


def l2(a: Column, b: Column) -> Column:
    """Euclidean distance of two arrays, or the absolute difference of two numbers' arrays of one."""
    return F.sqrt(F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))


def l2_unrolled(a: Column, b: Column, dim: int) -> Column:
    """The same for short vectors of known length, without inner array functions."""
    total = F.lit(0.0)
    for i in range(dim):
        d = F.get(a, F.lit(i)) - F.get(b, F.lit(i))
        total = total + d * d
    return F.sqrt(total)


def vector_avg(v: Column, dim: int) -> Column:
    return F.array(*[F.avg(F.get(v, F.lit(i))) for i in range(dim)])


def vector_sum(v: Column, dim: int) -> Column:
    return F.array(*[F.sum(F.get(v, F.lit(i))) for i in range(dim)])


SIGNS: dict[str, Callable[..., Column]] = {
    "+": lambda a, b: a + b, "-": lambda a, b: a - b, "*": lambda a, b: a * b, "/": lambda a, b: a / b, "%": lambda a, b: a % b,
    "=": lambda a, b: a == b, "<>": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b,
    ">=": lambda a, b: a >= b, "<=>": lambda a, b: a.eqNullSafe(b), "and": lambda a, b: a & b, "or": lambda a, b: a | b, "not": lambda a: ~a,
    "distance": l2,
}


def vectors_of(e: Nearest, table: DataFrame, df: DataFrame) -> tuple[str, str, str] | None:
    """(vector column of the looked-up table, vector column of the rows, value column) of a lookup by plain distance."""
    d = e.distance
    if not (isinstance(d, Call) and d.name == "distance" and all(isinstance(a, Col) for a in d.args) and isinstance(e.value, Col)):
        return None
    inner, outer = sorted(d.args, key=lambda c: c.table != e.alias)
    if (inner.table == e.alias) == (outer.table == e.alias):
        return None
    names = (inner.name, f"{outer.table}__{outer.name}")
    for frame, name in zip((table, df), names, strict=True):
        kind = frame.schema[name].dataType
        if not (isinstance(kind, T.ArrayType) and isinstance(kind.elementType, T.DoubleType)):
            return None
    return *names, e.value.name


@dataclass
class Lowering:
    """Tables by name, and what the plans need to know beyond their schemas."""

    tables: dict[str, DataFrame]
    dim: int | None = None  # length of the vector columns
    functions: dict[str, Callable[..., Column]] = field(default_factory=dict)
    lookup_rows: dict[str, int] = field(default_factory=dict)  # known row counts of looked-up tables
    local: dict[str, pa.Table] = field(default_factory=dict)  # rows of tables that are known to be few
    heavy: dict[str, Heavy] = field(default_factory=dict)  # rows of a view whose keys are too many for one task

    def column(self, e: Expr, name: Callable[[Col], Column]) -> Column:
        if isinstance(e, Col):
            return name(e)
        if isinstance(e, Lit):
            return F.lit(e.value)
        if isinstance(e, Nearest):
            raise ValueError("a lookup can only be a whole result column")
        args = [self.column(a, name) for a in e.args]
        if e.name == "distance" and self.dim and self.dim <= UNROLL and e.name not in self.functions:
            return l2_unrolled(*args, self.dim)
        known = self.functions.get(e.name) or SIGNS.get(e.name)
        return known(*args) if known else F.call_function(e.name, *args)

    def aggregate(self, e: Expr, name: Callable[[Col], Column], types: dict[str, T.DataType]) -> Column:
        """An expression over aggregates."""
        if isinstance(e, Call) and e.name in AGGREGATES:
            v = self.column(e.args[0], name)
            if e.name == "min_by":  # ties go to the smaller value
                return F.min_by(v, F.struct(self.column(e.args[1], name).alias("d"), v.alias("v")))
            if e.name in ("avg", "sum") and isinstance(e.args[0], Col) and isinstance(types.get(f"{e.args[0].table}__{e.args[0].name}"), T.ArrayType):
                if self.dim is None:
                    raise ValueError("the length of the vectors is not known")
                return (vector_avg if e.name == "avg" else vector_sum)(v, self.dim)
            return F.call_function(e.name, v)
        if isinstance(e, Call) and is_aggregate(e):
            args = [self.aggregate(a, name, types) for a in e.args]
            known = self.functions.get(e.name) or SIGNS.get(e.name)
            return known(*args) if known else F.call_function(e.name, *args)
        return self.column(e, name)

    def __call__(self, q: Query) -> DataFrame:
        used: dict[str, set[str]] = {s.alias: set() for s in q.sources}
        for e in expressions(q):
            for c in columns_of(e):
                used[c.table].add(c.name)
        frames = {}
        for s in q.sources:
            df = self.tables[s.table] if isinstance(s.table, str) else self(s.table)
            frames[s.alias] = df.select(*[F.col(f"`{c}`").alias(f"{s.alias}__{c}") for c in df.columns if c in used[s.alias]])
        name = lambda c: F.col(f"`{c.table}__{c.name}`")
        df = self.joined(q, frames, name)
        for s in q.sources:
            if isinstance(s.table, str) and (more := self.heavy.get(s.table)):
                df = df.unionByName(self.joined(q, self.heavy_frames(q, frames, s.alias, more, used[s.alias]), name))
        types = {f.name: f.dataType for f in df.schema.fields}
        lookups = {n: e for n, e in q.items if isinstance(e, Nearest)}
        if lookups and q.grouped:
            raise ValueError("a lookup and a grouping need two steps")
        if q.grouped:
            keys = {e: f"__k{i}" for i, e in enumerate(q.group)}
            for e, k in keys.items():
                df = df.withColumn(k, self.column(e, name))
            if long := self.long_vectors(q, keys, df, types):
                out = group_vectors(df, list(keys.values()), long, self.dim)
                return out.select(*[F.col(keys[e]).alias(n) if e in keys else F.col(f"`{n}`") for n, e in q.items])
            aggs = [self.aggregate(e, name, types).alias(n) for n, e in q.items if e not in keys]
            out = df.groupBy(*keys.values()).agg(*aggs) if aggs else df.select(*keys.values()).distinct()
            return out.select(*[F.col(keys[e]).alias(n) if e in keys else F.col(f"`{n}`") for n, e in q.items])
        for n, e in lookups.items():
            df = self.looked_up(df, n, e, name)
        out = df.select(*[F.col(f"`__near_{n}`").alias(n) if n in lookups else self.column(e, name).alias(n) for n, e in q.items])
        return out.distinct() if q.distinct else out

    def long_vectors(self, q: Query, keys: dict[Expr, str], df: DataFrame, types: dict[str, T.DataType]) -> dict[str, tuple[str, str]]:
        """What ``group_vectors`` makes, if a grouping has plain keys and nothing but sums and means of vectors too long to unroll."""
        out = {}
        for n, e in q.items:
            if e in keys:
                continue
            column = f"{e.args[0].table}__{e.args[0].name}" if isinstance(e, Call) and e.name in ("avg", "sum") and isinstance(e.args[0], Col) else None
            kind = types.get(column)
            if not (isinstance(kind, T.ArrayType) and isinstance(kind.elementType, T.DoubleType) and self.dim and self.dim > UNROLL):
                return {}
            out[n] = (e.name, column)
        return out if keys and all(isinstance(df.schema[k].dataType, GROUPABLE) for k in keys.values()) else {}

    def heavy_frames(self, q: Query, frames: dict[str, DataFrame], alias: str, more: Heavy, used: set[str]) -> dict[str, DataFrame]:
        """Sources of the heavy half: its rows stay where they lie, and the few rows that join them are broadcast."""
        out = frames | {alias: more.rows.select(*[F.col(f"`{c}`").alias(f"{alias}__{c}") for c in more.rows.columns if c in used])}
        for e in q.where:
            for a, b in (pair, pair[::-1]) if (pair := equality(e)) else ():
                if a == Col(alias, more.key) and b.table != alias:
                    column = f"`{b.table}__{b.name}`"
                    few = out[b.table].join(F.broadcast(more.keys), F.col(column) == F.col("__heavy"), "left_semi")
                    out[b.table] = F.broadcast(few) if more.single else few
        return out

    def joined(self, q: Query, frames: dict[str, DataFrame], name: Callable[[Col], Column]) -> DataFrame:
        todo, left = list(q.where), [s.alias for s in q.sources]
        have = {left.pop(0)}
        df = frames[next(iter(have))]

        def due() -> list[Expr]:
            now = [e for e in todo if {c.table for c in columns_of(e)} <= have]
            for e in now:
                todo.remove(e)
            return now

        for e in due():
            df = df.where(self.column(e, name))
        while left:
            linked = [a for a in left if any((p := equality(e)) and {p[0].table, p[1].table} & have and a in (p[0].table, p[1].table) for e in todo)]
            nxt = (linked or left)[0]
            left.remove(nxt)
            have.add(nxt)
            on = [self.column(e, name) for e in due()]
            df = df.join(frames[nxt], on=on) if on else df.crossJoin(frames[nxt])
        return df

    def looked_up(self, df: DataFrame, out: str, e: Nearest, name: Callable[[Col], Column]) -> DataFrame:
        table = self.tables[e.table]
        fields = sorted({x.name for x in walk(e) if isinstance(x, Col) and x.table == e.alias})
        if e.table not in self.lookup_rows:
            self.lookup_rows[e.table] = table.count()
        size = self.lookup_rows[e.table] * 8 * ((self.dim or 1) + 1)
        if (pair := vectors_of(e, table, df)) and size <= LOOKUP_BYTES and "distance" not in self.functions:
            inner, outer, value = pair
            if (here := self.local.get(e.table)) is not None and isinstance(table.schema[value].dataType, GROUPABLE):
                rows = [{"v": v, "p": p} for v, p in zip(here[value].to_pylist(), here[inner].to_pylist(), strict=True)]
            else:
                rows = table.select(F.col(value).alias("v"), F.col(inner).alias("p")).collect()  # of checked size
            rows = sorted((r for r in rows if r["p"] is not None), key=lambda r: r["v"])
            centers = np.array([r["p"] for r in rows], dtype=float).reshape(len(rows), -1)
            return with_nearest(df, outer, [r["v"] for r in rows], centers, f"__near_{out}", table.schema[value].dataType)
        blocks = max(1, -(-size // LOOKUP_BYTES))
        entry = F.struct(*fields)
        best = []
        for b in range(blocks):
            part = table if blocks == 1 else table.where(F.pmod(F.xxhash64(*fields), F.lit(blocks)) == b)
            df = df.crossJoin(F.broadcast(part.agg(F.sort_array(F.collect_list(entry)).alias(f"__in{b}"))))  # one row of bounded size

            def far_of(x: Column) -> Column:
                inner = lambda c: x[c.name] if c.table == e.alias else name(c)
                return F.struct(self.column(e.distance, inner).alias("d"), self.column(e.value, inner).alias("v"))

            far = F.transform(f"__in{b}", far_of)
            best.append(F.array_min(far))
        near = best[0] if blocks == 1 else F.least(*best)
        return df.withColumn(f"__near_{out}", near["v"]).drop(*[f"__in{b}" for b in range(blocks)])
