"""Point tables and vector helpers."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window


RANGE_ROWS = 100_000  # rows that one task puts in order
MAX_RANGES = 200_000  # rows of the table of starts, which is broadcast


def embeddings(table: DataFrame) -> DataFrame:
    return table.select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("pos"))


def lineitem4(lineitem: DataFrame) -> DataFrame:
    """Four numeric columns of line items; ids follow the order of the five columns that are unique together.

    The ids are consecutive, which needs one ordered pass: rows are ranked inside ranges of the
    order key, and each range starts at the count of the ranges before it.
    """
    cols = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_extendedprice"]
    rows = lineitem.select(*cols, F.array(F.col("l_quantity"), F.col("l_extendedprice") / 1000, F.col("l_discount") * 100, F.col("l_tax") * 100).alias("pos"))
    seen = rows.agg(F.max("l_orderkey").alias("top"), F.count("*").alias("n")).first()
    ranges = min(MAX_RANGES, max(16, (seen["n"] or 0) // RANGE_ROWS))
    width = max(1, ((seen["top"] or 0) + ranges) // ranges)
    rows = rows.withColumn("__r", F.floor(F.col("l_orderkey") / width))
    starts = rows.groupBy("__r").count().withColumn("__s", F.coalesce(F.sum("count").over(Window.orderBy("__r").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    rank = F.row_number().over(Window.partitionBy("__r").orderBy(*cols))
    return rows.withColumn("__n", rank).join(F.broadcast(starts), "__r").select((F.col("__n") + F.col("__s")).alias("id"), "pos")  # at most MAX_RANGES + 1 rows


def first_k(points: DataFrame, k: int) -> DataFrame:
    """The k points of smallest id, renumbered from 1: a fixed start of a clustering."""
    few = points.orderBy("id").limit(k)
    return few.select(F.row_number().over(Window.orderBy("id")).cast("long").alias("id"), "pos")


def random_k(points: DataFrame, k: int, seed: int = 1) -> DataFrame:
    """k points of smallest seeded hash, renumbered from 1: a repeatable random start."""
    few = points.withColumn("h", F.xxhash64("id", F.lit(seed))).orderBy("h", "id").limit(k)
    return few.select(F.row_number().over(Window.orderBy("h", "id")).cast("long").alias("id"), "pos")


DIRECT = 16  # vectors up to this length are compared component by component, longer ones by matrix products first
PAIRS = 1 << 19  # distances held at once by a task


def distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Euclidean distance of each row of ``a`` from the same row of ``b``, components added in order."""
    total = np.zeros(len(a))
    for j in range(a.shape[1]):
        d = a[:, j] - b[:, j]
        total += d * d
    return np.sqrt(total)


def nearest_rows(pos: np.ndarray, centers: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Index of the nearest center of each row and the distance to it; ties go to the first center.

    Long vectors are first compared by one matrix product; centers within its rounding error of
    the least are then compared component by component, so the result is that of the plain loop.
    """
    n, dim, k = len(pos), pos.shape[1], len(centers)
    near, far = np.zeros(n, dtype=np.int64), np.full(n, np.inf)
    step = max(1, PAIRS // max(1, k))
    norms = (centers**2).sum(axis=1)
    for lo in range(0, n, step):
        part = pos[lo : lo + step]
        rows = np.arange(len(part))
        if dim <= DIRECT:
            total = np.zeros((len(part), k))
            for j in range(dim):
                d = part[:, j, None] - centers[None, :, j]
                d *= d
                total += d
            np.sqrt(total, out=total)
            near[lo : lo + step] = best = total.argmin(axis=1)
            far[lo : lo + step] = total[rows, best]
            continue
        own = (part**2).sum(axis=1)
        total = norms[None, :] - 2 * (part @ centers.T)
        slack = 1e-9 * (own + norms.max()) + 1e-300
        i, j = np.nonzero(total <= (total.min(axis=1) + slack)[:, None])
        exact = distances(part[i], centers[j])
        first = np.searchsorted(i, rows)
        least = np.minimum.reduceat(exact, first)
        hits = np.flatnonzero(exact == least[i])
        hits = hits[np.searchsorted(i[hits], rows)]
        near[lo : lo + step], far[lo : lo + step] = j[hits], exact[hits]
    return near, far


def two_nearest(pos: np.ndarray, centers: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """What ``nearest_rows`` finds, and a distance that all other centers have at least.

    One matrix product gives squared distances up to its rounding error; rows whose two least ones
    lie within that error are left to ``nearest_rows``.
    """
    n, k = len(pos), len(centers)
    near, far, rest = np.zeros(n, dtype=np.int64), np.full(n, np.inf), np.full(n, np.inf)
    step = max(1, PAIRS // max(1, k))
    norms, turned = (centers**2).sum(axis=1), np.ascontiguousarray(-2 * centers.T)
    for lo in range(0, n, step):
        part = pos[lo : lo + step]
        rows = np.arange(len(part))
        own = (part**2).sum(axis=1)
        slack = 1e-9 * (own + norms.max()) + 1e-300
        total = part @ turned
        total += norms
        best = total.argmin(axis=1)
        least = total[rows, best]
        total[rows, best] = np.inf
        second = total.min(axis=1)
        dist = distances(part, centers[best])
        unsure = np.flatnonzero(~(second > least + slack))
        if len(unsure):
            best[unsure], dist[unsure] = nearest_rows(part[unsure], centers)
            second[unsure] = least[unsure]
        near[lo : lo + step], far[lo : lo + step] = best, dist
        rest[lo : lo + step] = np.sqrt(np.maximum(second + own - slack, 0))
    return near, far, rest


def matrix_of(column: pa.Array, dim: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows x dim numbers, which rows are whole vectors of this length) of a list column."""
    lengths = np.asarray(pc.fill_null(pc.list_value_length(column), -1))
    if column.null_count == 0 and (lengths == dim).all():
        flat = column.flatten()
        if flat.null_count == 0:
            return flat.to_numpy(zero_copy_only=False).astype(float).reshape(-1, dim), np.ones(len(column), dtype=bool)
    rows = [np.array(v, dtype=float) if v is not None and len(v) == dim and None not in v else None for v in column.to_pylist()]
    good = np.array([r is not None for r in rows], dtype=bool)
    return np.array([r if r is not None else np.zeros(dim) for r in rows], dtype=float).reshape(-1, dim), good


def with_nearest(df: DataFrame, pos: str, ids: list, centers: np.ndarray, out: str, kind: T.DataType, far: str | None = None) -> DataFrame:
    """``df`` with the id of the nearest center (and the distance to it), searched block by block; null for no vector.

    ``ids`` are in the order in which ties are decided.  The centers travel with the task: the
    caller checks their size.
    """
    dim = centers.shape[1] if len(centers) else 0
    schema = T.StructType([*df.schema.fields, T.StructField(out, kind), *([T.StructField(far, T.DoubleType())] if far else [])])
    at, names = df.columns.index(pos), schema.fieldNames()
    values = pa.array(ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not len(values):
                near, dist = pa.nulls(batch.num_rows, values.type), pa.nulls(batch.num_rows, pa.float64())
            else:
                rows, good = matrix_of(batch.column(at), dim)
                found, d = nearest_rows(rows, centers)
                near, dist = values.take(pa.array(found, mask=~good)), pa.array(d, mask=~good)
            yield pa.RecordBatch.from_arrays([*batch.columns, near, *([dist] if far else [])], names=names)

    return df.mapInArrow(run, schema)


def components_of(column: pa.Array, dim: int) -> tuple[np.ndarray, np.ndarray]:
    """(rows x dim numbers, rows x dim counts of 0 or 1) of a list column: null and absent components are zeros of count 0."""
    rows, good = matrix_of(column, dim)
    there = np.repeat(good[:, None], dim, axis=1).astype(np.int64)
    for i in np.flatnonzero(~good):
        for j, x in enumerate((column[int(i)].as_py() or [])[:dim]):
            if x is not None:
                rows[i, j], there[i, j] = x, 1
    return rows, there


GROUPABLE = (T.ByteType, T.ShortType, T.IntegerType, T.LongType, T.StringType, T.BooleanType, T.DateType)  # keys whose equality in Arrow is that of a grouping


def group_vectors(df: DataFrame, keys: list[str], vectors: dict[str, tuple[str, str]], dim: int) -> DataFrame:
    """Sums or means of long vectors by key; ``vectors``: column made to (``sum`` or ``avg``, vector column).

    An expression for each component makes plans whose making takes longer than the work.  Here numpy
    adds up the rows of each Arrow block, and the blocks' sums come together by key behind one shuffle,
    in the order of the keys, so that a task holds one open group.  Nulls are left out, as ``avg`` does.
    """
    makes = list(vectors.items())
    of_keys = [df.schema[k] for k in keys]
    lists = [T.StructField(f"__{i}{part}", T.ArrayType(kind)) for i in range(len(makes)) for part, kind in (("s", T.DoubleType()), ("n", T.LongType()))]
    inner, outer = T.StructType([*of_keys, *lists]), T.StructType([*of_keys, *[T.StructField(n, T.ArrayType(T.DoubleType())) for n, _ in makes]])
    many = len(keys)

    def packed(rows: np.ndarray, mask: np.ndarray | None = None) -> pa.Array:
        flat = pa.array(rows.ravel(), mask=None if mask is None else mask.ravel())
        return pa.ListArray.from_arrays(pa.array(np.arange(len(rows) + 1) * dim, pa.int32()), flat)

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            code = np.zeros(batch.num_rows, dtype=np.int64)
            for c in batch.columns[:many]:
                own = np.asarray(c.dictionary_encode(null_encoding="encode").indices)
                code = np.unique(code * (int(own.max()) + 1) + own, return_inverse=True)[1]
            order = np.argsort(code, kind="stable")
            at = np.flatnonzero(np.diff(code[order], prepend=-1))
            out = [c.take(pa.array(order[at])) for c in batch.columns[:many]]
            for c in batch.columns[many:]:
                rows, there = components_of(c, dim)
                out += [packed(np.add.reduceat(rows[order], at)), packed(np.add.reduceat(there[order], at))]
            yield pa.RecordBatch.from_arrays(out, names=inner.fieldNames())

    def finished(key: list[pa.Array], sums: list[np.ndarray]) -> pa.RecordBatch:
        out = list(key)
        for i, (_, (how, _)) in enumerate(makes):
            total, n = sums[2 * i], sums[2 * i + 1]
            out.append(packed(total / np.maximum(n, 1) if how == "avg" else total, n == 0))
        return pa.RecordBatch.from_arrays(out, names=outer.fieldNames())

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: tuple[list[pa.Array], list[np.ndarray]] | None = None  # the last group, which the next block may go on with
        for batch in batches:
            if not batch.num_rows:
                continue
            key, sums = batch.columns[:many], [np.asarray(c.flatten()).reshape(-1, dim) for c in batch.columns[many:]]
            if held:
                key, sums = [pa.concat_arrays([a, b]) for a, b in zip(held[0], key, strict=True)], [np.concatenate([a, b]) for a, b in zip(held[1], sums, strict=True)]
            new = np.zeros(len(sums[0]), dtype=bool)
            new[0] = True
            for c in key:
                a, b = c[1:], c[:-1]
                same = pc.or_kleene(pc.equal(a, b), pc.and_(pc.is_null(a), pc.is_null(b)))
                new[1:] |= ~np.asarray(pc.fill_null(same, False)).astype(bool)
            at = np.flatnonzero(new)
            key, sums = [c.take(pa.array(at)) for c in key], [np.add.reduceat(x, at) for x in sums]
            if len(at) > 1:
                yield finished([c[:-1] for c in key], [x[:-1] for x in sums])
            held = [c[len(at) - 1 :] for c in key], [x[-1:] for x in sums]
        if held:
            yield finished(*held)

    parts = df.select(*keys, *[c for _, (_, c) in makes]).mapInArrow(part, inner)
    return parts.repartition(*keys).sortWithinPartitions(*keys).mapInArrow(whole, outer)


def assign_blocks(points: DataFrame, ids: np.ndarray, centers: np.ndarray) -> DataFrame:
    """(id, cid, dist) of points (id, pos); ties to the smaller id."""
    order = np.argsort(ids)
    rows = points.select(F.col("id").cast("long").alias("id"), "pos")
    return with_nearest(rows, "pos", [int(i) for i in ids[order]], centers[order], "cid", T.LongType(), "dist").select("id", "cid", "dist")
