"""Loops of a nearest lookup and a regrouping mean, on deltas: only moved rows are compared again.

Each point keeps the center it found and its distance to it, and each center the sum and count of
its points.  When some centers move, a point whose own center stayed takes the least of its kept
distance and the distances to the moved ones.  If its own center moved but came no farther, the
same holds with the new distance to it.  Otherwise the least may be any center, and this
point alone falls back to all of them.  Points that change center are signed insertions and
deletions for the sums.

Most rows need no comparison: each also keeps a distance that all other centers have at least.  It
shrinks by the longest move of another center, and while the row's own center is nearer than that
the row stays.  The others are compared with all centers, so results are those of the plain loop.
The history counts the comparisons that the rule above asks for, whether a bound decides them or not.

Rows travel as blocks: one record holds the numbers of some thousand points as bytes, so neither the
cache nor the exchange with Python handles single values.  An iteration is one job, which makes
the signed sums; they are added up on the driver while they are few, else behind one shuffle.  In
memory, blocks are written every few rounds only, and the rounds between follow the moves since then;
they are always made from the points, so no version's plan holds another one.
"""

from __future__ import annotations

import time
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..execution.history import Iteration, Meter, storage_bytes
from ..execution.scope import settings
from ..execution.store import Store
from ..functions.vectors import distances, matrix_of, two_nearest

KEEP_EVERY = 4  # rounds after which blocks in memory are written anew; the moves since then are followed again in each round
BLOCK_BYTES = 1 << 18  # of the numbers of a block, which is one record
BLOCKS_A_BATCH = 16
SUMS_BYTES = 16 << 20  # of the signed sums of all blocks, or of all tasks, that the driver adds up
NEW, BAD = -1, -2  # codes of rows that have no center yet, and of those that are no whole vectors
BLOCK = "ids binary, pos binary, code binary, dist binary, low binary"
SUMS = "codes binary, n binary, total binary, tried long, changed long"
CENTER_BYTES = 256 << 20  # of all centers, which travel with the tasks


@dataclass
class Centers:
    """Places, sums and counts of the centers; k rows, whose size is checked, on the driver."""

    place: dict
    sums: dict = field(default_factory=dict)
    counts: dict = field(default_factory=dict)

    def means(self) -> dict:
        return {c: self.sums[c] / n for c, n in self.counts.items() if n > 0}


@dataclass(frozen=True)
class Told:
    """Places of all centers by code, which of them are there, and how far each moved since the rows were last told (None: rows are searched anew)."""

    places: np.ndarray
    there: np.ndarray
    moves: np.ndarray | None


def blocks(points: DataFrame, dim: int) -> DataFrame:
    """Points (id, pos) in blocks that have no centers yet."""
    most = max(1, BLOCK_BYTES // (8 * (dim + 4)))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for lo in range(0, batch.num_rows, most):
                part = batch.slice(lo, most)
                rows, good = matrix_of(part.column(1), dim)
                n, sink = len(good), pa.BufferOutputStream()
                with pa.ipc.new_stream(sink, pa.schema([("id", part.column(0).type)])) as out:
                    out.write_batch(pa.RecordBatch.from_arrays([part.column(0)], names=["id"]))
                values = [sink.getvalue().to_pybytes(), rows, np.where(good, NEW, BAD).astype(np.int32), np.full(n, np.inf), np.zeros(n)]
                yield record([values], BLOCK)

    return points.select("id", "pos").mapInArrow(run, BLOCK)


def record(rows: list[list], schema: str) -> pa.RecordBatch:
    """Records of bytes and counts."""
    columns = []
    for (name, kind), values in zip((x.split() for x in schema.split(", ")), zip(*rows, strict=True), strict=True):
        columns.append((name, pa.array([np.ascontiguousarray(v).tobytes() if isinstance(v, np.ndarray) else v for v in values], pa.binary() if kind == "binary" else pa.int64())))
    return pa.RecordBatch.from_arrays([c for _, c in columns], names=[n for n, _ in columns])


def numbers(value: pa.Scalar, kind: type = float) -> np.ndarray:
    return np.frombuffer(value.as_buffer(), dtype=kind)


def follow(pos: np.ndarray, code: np.ndarray, dist: np.ndarray, low: np.ndarray, told: Told) -> tuple[np.ndarray, np.ndarray, np.ndarray, int]:
    """(code, dist, low) of rows after centers moved, and how many came farther from their own center, or had none."""
    code, good = code.copy(), code != BAD
    if told.moves is None:
        code[good] = NEW
    own = np.flatnonzero(good & (code != NEW))
    own = own[told.there[code[own]]]
    now, bound = np.full(len(code), np.inf), np.full(len(code), -np.inf)
    if len(own):
        at = code[own]
        moved = told.moves[at] > 0
        now[own] = dist[own]
        now[own[moved]] = distances(pos[own[moved]], told.places[at[moved]])
        order = np.argsort(told.moves)
        longest = np.where(at == order[-1], told.moves[order[-2]] if len(order) > 1 else 0.0, told.moves[order[-1]])  # of another center
        bound[own] = low[own] * (1 - 1e-12) - longest * (1 + 1e-12)
    farther = good.copy()
    farther[own] = now[own] > dist[own]
    todo = np.flatnonzero(good & ~(now < bound * (1 - 1e-9)))
    there = np.flatnonzero(told.there)
    near, now[todo], bound[todo] = two_nearest(pos[todo], told.places[there])
    code[todo] = there[near]
    return code, now, bound, int(farther.sum())


def advance(state: DataFrame, steps: list[Told], dim: int, rows: bool = True, sums: bool = True) -> DataFrame:
    """Blocks after some steps, and the signed sums of the last one: codes, counts and totals of the centers that got or lost rows."""
    made_of, summed = "code binary, dist binary, low binary", f", {SUMS}" * sums
    names = [x.split()[0] for x in BLOCK.split(", ")]

    def after(pos, code, dist, low) -> list:
        rows_of = numbers(pos).reshape(-1, dim)
        code, dist, low = numbers(code, np.int32), numbers(dist), numbers(low)
        for told in steps:
            old = code
            code, dist, low, tried = follow(rows_of, code, dist, low, told)
        own = [code.astype(np.int32), dist, low]
        if not sums:
            return own
        changed = np.flatnonzero(code != old)
        a, b = code[changed], old[changed]
        left = np.flatnonzero(b >= 0)
        codes, at = np.unique(np.concatenate([a, b[left]]), return_inverse=True)
        sign, moved = np.concatenate([np.ones(len(a)), -np.ones(len(left))]), np.concatenate([changed, changed[left]])
        total = np.stack([np.bincount(at, sign * rows_of[moved, j], len(codes)) for j in range(dim)], axis=1) if len(codes) else np.zeros((0, dim))
        n = np.bincount(at, sign, len(codes)).astype(np.int64)
        return own * rows + [codes.astype(np.int32), n, total, tried, len(changed)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                pos, *others = batch.columns[rows:]
                made = record([after(*row) for row in zip(pos, *others, strict=True)], (made_of + summed if rows else SUMS))
                yield pa.RecordBatch.from_arrays([*batch.columns[: 2 * rows], *made.columns], names=[*batch.schema.names[: 2 * rows], *made.schema.names])

    return state.select(*names[not rows :]).mapInArrow(run, BLOCK + summed if rows else SUMS)


def added(batches: Iterator[pa.RecordBatch], k: int, dim: int) -> tuple[np.ndarray, np.ndarray, int, int]:
    """(counts, totals, rows that came farther, rows that changed center) of signed sums."""
    counts, totals, tried, changed = np.zeros(k, dtype=np.int64), np.zeros((k, dim)), 0, 0
    for batch in batches:
        for codes, n, total, far, other in zip(*batch.columns, strict=True):
            at = numbers(codes, np.int32)
            counts[at] += numbers(n, np.int64)
            totals[at] += numbers(total).reshape(-1, dim)
            tried, changed = tried + far.as_py(), changed + other.as_py()
    return counts, totals, tried, changed


def signed_sums(new: DataFrame, k: int, dim: int, blocks: int, tasks: int) -> tuple[np.ndarray, np.ndarray, int, int]:
    """Signed sums of all blocks; by task, or by center behind a shuffle, where they are too many for the driver."""
    sums, each = new.select("codes", "n", "total", "tried", "changed"), 8 * k * (dim + 2)
    if blocks * each <= SUMS_BYTES:
        return added(sums.toArrow().to_batches(), k, dim)

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, totals, tried, changed = added(batches, k, dim)
        yield record([[np.arange(k, dtype=np.int32), counts, totals, tried, changed]], SUMS)

    if tasks * each <= SUMS_BYTES:
        return added(sums.mapInArrow(whole, SUMS).toArrow().to_batches(), k, dim)
    parts = min(k, int(new.sparkSession.conf.get("spark.sql.shuffle.partitions")))
    edges = np.linspace(0, k, parts + 1).astype(int)  # of the codes that come together

    def dealt(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts, totals, tried, changed = added(batches, k, dim)
        for p, (lo, hi) in enumerate(zip(edges, edges[1:], strict=False)):
            yield record([[np.arange(lo, hi, dtype=np.int32), counts[lo:hi], totals[lo:hi], tried * (p == 0), changed * (p == 0), p]], f"{SUMS}, part long")

    def together(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list] = {}  # one range of codes, or the few whose hashes meet here
        for batch in batches:
            for row in zip(*batch.columns, strict=True):
                codes, n, total = numbers(row[0], np.int32), numbers(row[1], np.int64), numbers(row[2])
                have = held.setdefault(row[5].as_py(), [codes.copy(), np.zeros(len(codes), dtype=np.int64), np.zeros(len(total)), 0, 0])
                have[1] += n
                have[2] += total
                have[3], have[4] = have[3] + row[3].as_py(), have[4] + row[4].as_py()
        for have in held.values():
            yield record([have], SUMS)

    out = sums.mapInArrow(dealt, f"{SUMS}, part long").repartition(parts, "part").mapInArrow(together, SUMS)
    return added(out.toArrow().to_batches(), k, dim)  # k centers, whose size is checked


def assignments(state: DataFrame, ids: list, key: T.DataType, kind: T.DataType) -> DataFrame:
    """(id, cid, dist) of the rows of blocks; nulls for those that are no whole vectors."""
    schema, values = T.StructType([T.StructField("id", key), T.StructField("cid", kind), T.StructField("dist", T.DoubleType())]), pa.array(ids)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for packed, code, dist in zip(*batch.columns, strict=True):
                own, at, far = pa.ipc.open_stream(packed.as_buffer()).read_all()["id"].combine_chunks(), numbers(code, np.int32), numbers(dist)
                found = values.take(pa.array(np.maximum(at, 0), mask=at < 0))
                yield pa.RecordBatch.from_arrays([own, found, pa.array(far, mask=at < 0)], names=["id", "cid", "dist"])

    return state.select("ids", "code", "dist").mapInArrow(run, schema)


def incremental_nearest(points: DataFrame, start: DataFrame, keeper: Store, eps: float, most: int, fixed: bool, psi_eps: float | None, reference: str) -> tuple[Centers, DataFrame, list[Iteration]]:
    """(centers, assignments (id, cid, dist), history) for points (id, pos) and first centers (id, pos).

    ``psi_eps``: shorter moves are not passed on to the points.  They are measured against the
    place one iteration before (``previous``) or the one last passed on (``propagated``).
    Without it every move is passed on, and the result is that of the plain loop.
    """
    spark = points.sparkSession
    kind = start.schema["id"].dataType
    size = start.agg(F.count("*").alias("k"), F.max(F.size("pos")).alias("dim")).first()
    k, dim = size["k"], size["dim"] or 0
    if k * dim * 8 > CENTER_BYTES:
        raise ValueError(f"{k} centers of {dim} numbers are more than {CENTER_BYTES} bytes")
    if not dim:
        raise ValueError("there is no first center")
    first = {r["id"]: np.array(r["pos"], dtype=float) for r in start.collect()}  # of checked size
    if any(v.shape != (dim,) for v in first.values()):
        raise ValueError("the first centers are not vectors of one length")
    ids, k = sorted(first), len(first)
    code_of = {c: i for i, c in enumerate(ids)}
    centers, told, moved = Centers(dict(first)), dict(first), dict(first)
    cached = {"spark__sql__inMemoryColumnarStorage__batchSize": 1}  # the cache would put blocks together, up to 4 MB and again in one array
    with settings(spark, **cached):
        base = keeper.view("blocks", blocks(points, dim), (), 0)
    many, tasks = base.count(), base.rdd.getNumPartitions()
    state, history, last, steps = base, [], None, []
    meter, n = Meter(spark), None

    def step(now: dict, before: dict | None) -> Told:
        places, there, moves = np.zeros((k, dim)), np.zeros(k, dtype=bool), np.zeros(k)
        for c, v in now.items():
            places[code_of[c]], there[code_of[c]] = v, True
            if before is not None:
                moves[code_of[c]] = np.linalg.norm(v - before[c])
        return Told(places, there, None if before is None else moves)

    with settings(spark, spark__sql__execution__arrow__maxRecordsPerBatch=BLOCKS_A_BATCH, **cached):
        for i in range(1, most + 1):
            t, row = time.time(), Iteration(i)
            steps.append(step(told, last))
            if keeper.kind != "memory":
                state = keeper.put("assignments", advance(state, steps, dim))
                sums, steps = state, []
            else:
                if i % KEEP_EVERY == 2 % KEEP_EVERY and last is not None:
                    state = keeper.put("assignments", advance(base, [step(last, None)], dim, sums=False), keep=1, cut=False, lazy=True)
                    steps = steps[-1:]
                sums = advance(state, steps, dim, rows=False)
            counts, totals, tried, changed = signed_sums(sums, k, dim, many, tasks)
            for c, j in code_of.items():
                centers.sums[c] = centers.sums.get(c, np.zeros(dim)) + totals[j]
                centers.counts[c] = centers.counts.get(c, 0) + int(counts[j])
            n = tried if n is None else n  # the first round tries all
            before, now = centers.place, centers.means()
            apart = {c: float(np.linalg.norm(now[c] - before[c])) for c in now if c in before}
            row.unconverged = sum(d >= eps for d in apart.values()) + len(set(now) ^ set(before))
            row.delta_rows, row.fallback_keys = changed, tried if i > 1 else 0
            row.distance_evals = (n - tried) * len(moved) + tried * len(told)
            centers.place = now
            gone = set(told) - set(now)
            passed = told if reference == "propagated" else before
            far = lambda c, v: c not in passed or round(float(np.linalg.norm(v - passed[c])) / psi_eps, 9) >= 1  # noqa: E731, B023
            moved = {c: v for c, v in now.items() if (far(c, v) if psi_eps else not np.array_equal(v, told.get(c)))}
            last, told = told, {c: v for c, v in told.items() if c not in gone} | moved
            meter.take(row)
            row.seconds, row.storage_bytes = time.time() - t, storage_bytes(spark)
            history.append(row)
            if not fixed and (row.unconverged == 0 or not (moved or gone)):
                break
        state = advance(state, steps, dim, sums=False) if steps else state
        return centers, assignments(state, ids, points.schema["id"].dataType, kind).checkpoint(eager=True), history
