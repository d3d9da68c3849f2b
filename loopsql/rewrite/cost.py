"""Rows that an iteration reads and writes, and the choice of a level by them."""

from __future__ import annotations

from dataclasses import dataclass

from ..algebra.ir import Program, Query, walk, Nearest, expressions


@dataclass(frozen=True)
class IOCost:
    """Cells (rows times columns) read and written by one iteration."""

    read: int
    write: int

    @property
    def total(self) -> int:
        return self.read + self.write


def rows_of(q: Query, rows: dict[str, int]) -> int:
    """Rough size of a result: a join on keys is as long as its longest source, a grouping as its key's table."""
    each = [rows.get(s.table, 0) if isinstance(s.table, str) else rows_of(s.table, rows) for s in q.sources]
    return max(each, default=0)


def estimate_io(program: Program, rows: dict[str, int], result_rows: dict[str, int] | None = None) -> IOCost:
    """Cost of one iteration from the row counts of the base tables.

    ``result_rows`` gives the sizes of grouped tables, which counts alone do not tell.
    """
    rows = dict(rows)
    for n, q in program.inits:
        rows[n] = (result_rows or {}).get(n, rows_of(q, rows))
    read = write = 0
    for s in program.steps:
        rows[s.table] = (result_rows or {}).get(s.table, rows_of(s.query, rows))
        for x in s.query.sources:
            width = len({c for e in expressions(s.query) for c in walk(e) if getattr(c, "table", None) == x.alias and not isinstance(c, Nearest)})
            read += rows.get(x.table, 0) * max(1, width) if isinstance(x.table, str) else 0
        if s.kind == "set":
            write += rows[s.table] * len(program.schemas[s.table])
    return IOCost(read, write)
