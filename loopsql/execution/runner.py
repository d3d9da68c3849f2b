"""The loop driver.

``default`` and ``view`` programs run statement by statement; each iteration ends with the
convergence test, and with the ``memory`` store that test is the one job of the iteration, which
also makes its tables.  An incremental program runs on deltas: its full query once, then the linear
part over the last delta only.  Deltas are kept in a list and summed into the table at the end
(or every few rounds), so the table itself is not rewritten in each iteration.  A loop of a nearest
lookup and a mean runs on moved centers and reassigned rows (``nearest_delta``).
"""

from __future__ import annotations

import time
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..algebra.ir import Nearest, Program, Until, equality, tables_read
from ..algebra.lower import LOOKUP_BYTES, Lowering
from ..incremental.derive import DeltaLoop, NearestLoop, derive_incremental
from ..incremental.filters import Filter, NoFilter, reaches
from ..incremental.rules import NotDistributive
from ..incremental.update_algebra import diff
from ..lang.parser import parse_program
from ..lang.validate import validate
from ..rewrite.pipeline import Rewritten, optimize
from ..rewrite.simplify import Copy
from .convergence import count_failing, threshold_of
from .history import Iteration, Meter, as_frame, storage_bytes
from .scope import loop_settings
from .store import Store

BROADCAST_ROWS = 100_000  # of a delta of two numbers: about 2 MB
COMPACT_EVERY = 12
HUB_ROWS = 200_000  # rows of one key that one task takes without a thought


@dataclass
class Passed:
    """The result of a loop at the first round in which a looser condition held."""

    df: DataFrame
    iterations: int
    seconds: float  # since the loop began


@dataclass
class LoopResult:
    df: DataFrame
    history: list[Iteration]
    rewritten: Rewritten
    mode: str  # how it ran: default, view, view+inc, or view+inc (fallback)
    seconds: float = 0.0
    notes: list[str] = field(default_factory=list)
    converged: bool = True  # False: ended by the greatest number of iterations
    tables: dict[str, DataFrame] = field(default_factory=dict)  # further tables that the loop leaves
    passed: list[Passed | None] = field(default_factory=list)  # for each looser condition; None: it did not hold

    @property
    def iterations(self) -> int:
        return len(self.history)

    def history_frame(self) -> DataFrame:
        return as_frame(self.df.sparkSession, self.history)


def keys_agree(program: Program, copy: Copy, lower: Lowering) -> bool:
    """Whether a copied table has the keys of its origin at the start and after one step.

    Both come from the constant tables, so equality after one step holds for all later ones.
    """
    env = Lowering(dict(lower.tables), lower.dim, lower.functions)
    for name, q in program.inits:
        env.tables[name] = env(q)
    step = next(s for s in program.steps if s.table == copy.origin)
    mine, theirs = env.tables[copy.table].select(*program.keys[copy.table]).distinct(), env(step.query).select(*program.keys[copy.origin])
    a, b = mine.toDF("k"), theirs.toDF("k")
    apart = a.withColumn("x", F.lit(1)).join(b.withColumn("y", F.lit(1)), "k", "full").where("x is null or y is null")
    return apart.limit(1).count() == 0


def vector_length(tables: dict[str, DataFrame]) -> int | None:
    for df in tables.values():
        for f in df.schema.fields:
            if f.dataType.typeName() == "array" and f.dataType.elementType.typeName() in ("double", "float"):
                if row := df.where(F.col(f.name).isNotNull()).select(F.size(f.name)).first():
                    return row[0]
    return None


def run_sql_loop(spark: SparkSession, text: str, tables: dict[str, DataFrame], keys: dict[str, tuple[str, ...]] | None = None, **options) -> LoopResult:
    """Runs a program given as text over base tables."""
    return run_loop(spark, parse_program(text, {n: tuple(df.columns) for n, df in tables.items()}, keys), tables, **options)


def run_loop(
    spark: SparkSession, program: Program, tables: dict[str, DataFrame], level: str = "view", store: str = "memory", filter: Filter | None = None,
    stop_on: str = "pending", disable: set[str] = frozenset(), assume_keys: bool = False, partitions: int | None = None, functions: dict | None = None,
    iterations: int | None = None, rows: dict[str, int] | None = None, result_rows: dict[str, int] | None = None, hub_rows: int = HUB_ROWS,
    looser: list[Until] = (),
) -> LoopResult:
    """Runs a program to convergence, or for a fixed number of ``iterations``.

    ``looser``: conditions on tables that the program's own ones watch.  The loop that would end
    with such a condition has the same rounds up to there, so its result is taken on the way.

    ``stop_on``: an incremental loop ends when the delta not yet applied passes the condition
    (``pending``) or one round later, when the applied one did (``applied``).  Keys of more than
    ``hub_rows`` rows in a view, and of more than two fair shares, are dealt out over all tasks.
    """
    if faults := validate(program, set(tables)):
        raise ValueError("; ".join(faults))
    if looser and level == "view+inc":
        raise ValueError("looser conditions are for loops that run on whole tables")
    if not {u.table for u in looser} <= {u.table for u in program.until}:
        raise ValueError("a looser condition is on a table that the program watches")
    began = time.time()
    lower = Lowering(dict(tables), vector_length(tables), dict(functions or {}))
    rewritten = optimize(
        program, "view" if level == "view+inc" else level, disable, keys_equal=True if assume_keys else (lambda p, c: keys_agree(p, c, lower)), rows=rows, result_rows=result_rows
    )
    mode, loop, notes = level, None, list(rewritten.notes)
    if level == "view+inc":
        try:
            loop = derive_incremental(rewritten.program)
        except NotDistributive as e:
            notes.append(f"not incremental: {e}")
            mode = "view+inc (fallback)"
    keeper = Store(spark, store)
    with loop_settings(spark, partitions, adaptive=bool(looked_up(rewritten.program))):  # rows that look up lose their layout anyway
        count = int(spark.conf.get("spark.sql.shuffle.partitions"))
        p = rewritten.program
        changing = set(p.update_tables)
        for name, q in p.inits:
            df = lower(q)
            if name in changing:
                key = p.keys.get(name, ())
                lower.tables[name] = keeper.put(name, df.repartition(count, *key) if key else df)
            elif mode == "default":
                lower.tables[name] = keeper.put(name, df)  # materialised as the program says, but laid out for no join
            else:
                last = name in p.views or any(name in tables_read(s.query) for s in p.steps)
                keys = p.views.get(name, ())
                if last and len(keys) == 1:
                    lower.tables[name], heavy = keeper.split_view(name, df, keys[0], count, hub_rows)
                    if heavy is not None:
                        heavy.single = joins_single_rows(p, name, keys[0])
                        lower.heavy[name] = heavy
                else:
                    lower.tables[name] = keeper.view(name, df, keys, count) if last else df
        done: tuple[dict[str, DataFrame], list[Iteration]] | None = None
        extra: dict[str, DataFrame] = {}
        if isinstance(loop, NearestLoop):
            done, extra = _run_nearest(p, loop, lower, keeper, filter or NoFilter(), iterations)
        elif loop:
            done = _run_delta(p, loop, lower, keeper, filter or NoFilter(), stop_on, iterations)
            if done is None:
                notes.append(f"not incremental: a step changes the keys of {loop.table}")
                mode = "view+inc (fallback)"
        passed: list[Passed | None] = [None] * len(looser)
        out, history = done or _run_full(p, lower, keeper, iterations, read_once(p) if mode != "default" and store == "memory" else set(), list(looser), passed, began)
        # the result outlives the loop: cut from the loop's tables, which are freed
        result = lower_result(p, lower, out).checkpoint(eager=True)
        keeper.release()
    ended = not history or history[-1].unconverged == 0 or (bool(loop) and history[-1].delta_rows == 0)
    return LoopResult(result, history, rewritten, mode, time.time() - began, notes, ended, extra, passed)


def looked_up(p: Program) -> set[str]:
    """Tables that steps look up by nearest row."""
    return {e.table for s in p.steps for _, e in s.query.items if isinstance(e, Nearest)}


def read_once(p: Program) -> set[str]:
    """Set tables that one later step of the same round reads, once, and nothing else: they need not be kept."""
    reads = lambda q: [t for s in q.sources for t in ([s.table] if isinstance(s.table, str) else reads(s.table))]
    kept = {u.table for u in p.until} | looked_up(p) | set(tables_read(p.result))
    out = set()
    for i, s in enumerate(p.steps):
        times = [j for j, other in enumerate(p.steps) for t in reads(other.query) if t == s.table]
        if s.kind == "set" and s.table not in kept and len(times) == 1 and times[0] > i:
            out.add(s.table)
    return out


def joins_single_rows(p: Program, view: str, key: str) -> bool:
    """Whether each step joins the view's key with the whole key of a table, so with one row of it."""
    for s in p.steps:
        table_of = {x.alias: x.table for x in s.query.sources}
        for e in s.query.where:
            for a, b in (pair, pair[::-1]) if (pair := equality(e)) else ():
                if table_of.get(a.table) == view and a.name == key and p.keys.get(table_of.get(b.table), ()) != (b.name,):
                    return False
    return True


def lower_result(p: Program, lower: Lowering, tables: dict[str, DataFrame]) -> DataFrame:
    lower.tables.update(tables)
    return lower(p.result)


def _run_full(
    p: Program, lower: Lowering, keeper: Store, fixed: int | None, passing: set[str], looser: list[Until], passed: list[Passed | None], began: float
) -> tuple[dict[str, DataFrame], list[Iteration]]:
    """``passing``: set tables that are not kept, as one step reads them once; ``passed`` gets the results of looser conditions."""
    spark, history, meter = keeper.spark, [], Meter(keeper.spark)
    watched, few = {u.table for u in p.until}, looked_up(p)
    for i in range(1, (fixed or p.max_iter) + 1):
        t, row = time.time(), Iteration(i)
        old = {n: lower.tables[n] for n in watched if n in lower.tables}
        before = dict(lower.local)
        tested = all(n in old for n in watched)
        for s in p.steps:
            lower.lookup_rows.pop(s.table, None)
            lower.local.pop(s.table, None)
            df = lower(s.query)
            if s.table in few and s.kind == "set":
                df, rows = keeper.few(s.table, df, LOOKUP_BYTES // (8 * ((lower.dim or 1) + 1)), keep=3, lazy=tested)
                if rows is not None:
                    lower.local[s.table], lower.lookup_rows[s.table] = rows, rows.num_rows
            elif s.kind == "set" and s.table not in passing:
                if keeper.kind != "dfs" and s.table in watched:
                    df = df.sortWithinPartitions(*p.keys[s.table])  # once for the test, twice, and the next join
                df = keeper.put(s.table, df, keep=3, lazy=tested)
            lower.tables[s.table] = df
        row.unconverged, *far = count_failing(p, lower.tables, old, lower, looser, before) if tested else [-1] * (1 + len(looser))
        for j, n in enumerate(far):
            if n == 0 and passed[j] is None:
                seconds = time.time() - began
                passed[j] = Passed(lower(p.result).checkpoint(eager=True), i, seconds)
        meter.take(row)
        row.seconds, row.storage_bytes = time.time() - t, storage_bytes(spark)
        history.append(row)
        if fixed is None and row.unconverged == 0:
            break
    return {}, history


def _run_nearest(p: Program, loop: NearestLoop, lower: Lowering, keeper: Store, psi: Filter, fixed: int | None):
    from ..incremental.nearest_delta import incremental_nearest

    eps = threshold_of(p.until[0], loop.place)
    if eps is None or p.until[0].table != loop.table or len(p.until) != 1:
        raise ValueError("an incremental loop needs a condition distance(new, old) < number on the places of its centers")
    if not isinstance(psi, NoFilter) and not hasattr(psi, "eps"):
        raise ValueError("moves of centers are filtered by one threshold")
    points = lower.tables[loop.rows].select(F.col(loop.key).alias("id"), F.col(loop.vector).alias("pos"))
    if loop.value != loop.vector:
        raise ValueError("the mean has to be of the vector that is looked up by")
    start = lower.tables[loop.table].select(F.col(loop.id).alias("id"), F.col(loop.place).alias("pos"))
    centers, found, history = incremental_nearest(
        points, start, keeper, eps, fixed or p.max_iter, fixed is not None, None if isinstance(psi, NoFilter) else psi.eps, getattr(psi, "reference", "previous")
    )
    schema = start.toDF(loop.id, loop.place).schema
    rows = [(c, [float(x) for x in v]) for c, v in sorted(centers.place.items())]  # k rows, of checked size
    out = keeper.spark.createDataFrame(rows, schema)
    return ({loop.table: out}, history), {loop.found: found}


def _run_delta(p: Program, loop: DeltaLoop, lower: Lowering, keeper: Store, psi: Filter, stop_on: str, fixed: int | None) -> tuple[dict[str, DataFrame], list[Iteration]] | None:
    """None: the step changes the keys of its table, so that its deltas are not all."""
    keys, c, history = list(loop.keys), loop.column, []
    eps = threshold_of(p.until[0], c)
    if eps is None:
        raise ValueError("an incremental loop needs a condition |new - old| < number on its changing column")
    start = lower.tables[loop.table]
    meter = Meter(keeper.spark)
    fresh = keeper.put("q", lower(loop.full), keep=1)
    # as both have the same keys after one step, they have them after all
    a, b = fresh.select(*[F.col(k).alias(f"a{j}") for j, k in enumerate(keys)], F.lit(1).alias("x")), start.select(*[F.col(k).alias(f"b{j}") for j, k in enumerate(keys)], F.lit(1).alias("y"))
    apart = a.join(b, [F.col(f"a{j}").eqNullSafe(F.col(f"b{j}")) for j in range(len(keys))], "full").where("x is null or y is null")
    if not apart.isEmpty():
        return None
    delta, carried, parts, base, frozen = diff(fresh, start, keys, [c]), None, [], start, None
    done_before = False
    for i in range(1, (fixed or p.max_iter) + 1):
        t, row = time.time(), Iteration(i)
        if carried is not None:
            delta = delta.unionByName(carried).groupBy(*keys).agg(F.sum(c).alias(c))
        keep = psi.keeps(F.col(c), i)
        if psi.freezes and frozen is not None and not psi.checks(i):
            delta = delta.join(frozen, keys, "left")
            keep = keep & F.col("__frozen").isNull()
        marked = keeper.put("delta", delta.select(*keys, c, keep.alias("__keep")), keep=COMPACT_EVERY + 2, lazy=True)
        kept = F.col("__keep")
        size = F.abs(c)
        seen = marked.agg(
            F.count_if(reaches(size, eps)).alias("far"), F.count_if(kept & (size > 0)).alias("rows"), F.sum(F.when(kept, size)).alias("l1"), F.sum(F.when(~kept, size)).alias("lost"),
        ).first()
        row.unconverged, row.delta_rows, row.l1_delta, row.dropped_mass = seen["far"], seen["rows"], seen["l1"] or 0.0, seen["lost"] or 0.0
        kept_rows = marked.where(kept & (size > 0)).drop("__keep")
        carried = marked.where(~kept & (size > 0)).drop("__keep") if psi.carries else None
        frozen = carried.select(*keys, F.lit(True).alias("__frozen")) if psi.freezes else None
        # what the filter drops is dropped for good, unless it is carried on
        parts.append(kept_rows)
        meter.take(row)
        row.seconds, row.storage_bytes = time.time() - t, storage_bytes(keeper.spark)
        history.append(row)
        ended = row.unconverged == 0 or (row.delta_rows == 0 and not psi.freezes)
        if (ended and (stop_on == "pending" or done_before) and fixed is None) or (row.delta_rows == 0 and carried is None):
            break
        done_before = ended
        lower.tables[loop.delta_table] = F.broadcast(kept_rows) if seen["rows"] <= BROADCAST_ROWS else kept_rows
        delta = lower(loop.delta)
        if len(parts) >= COMPACT_EVERY:  # the summed table is cut from its deltas
            base, parts = keeper.put(loop.table, _summed(base, parts, keys, c), cut=True), []
    out = keeper.put(loop.table, _summed(base, parts, keys, c), keep=1)
    return {loop.table: out}, history


def _summed(base: DataFrame, parts: list[DataFrame], keys: list[str], c: str) -> DataFrame:
    """The table with all pending deltas added."""
    rows = base.select(*keys, c)
    for d in parts:
        rows = rows.unionByName(d.select(*keys, c))
    return rows.groupBy(*keys).agg(F.sum(c).alias(c))
