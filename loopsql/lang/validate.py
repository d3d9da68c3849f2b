"""What must hold before a program may run."""

from __future__ import annotations

from ..algebra.ir import Program, tables_read


def validate(program: Program, base: set[str] = frozenset()) -> list[str]:
    """Faults of a program, as sentences; none if it can run.  ``base`` names the given tables."""
    faults = []
    known = set(base) or {t for t in program.schemas if t not in {n for n, _ in program.inits} | set(program.update_tables)}
    for name, q in program.inits:
        faults += [f"{name} is initialised from {t}, which has no value yet" for t in tables_read(q) - known]
        known.add(name)
    for step in program.steps:
        faults += [f"{step.table} is computed from {t}, which has no value yet" for t in tables_read(step.query) - known]
        known.add(step.table)
        if set(step.query.columns) != set(program.schemas[step.table]):
            faults.append(f"{step.table} changes its columns")
    for u in program.until:
        if u.table not in program.update_tables:
            faults.append(f"the convergence condition is on {u.table}, which no step sets")
        elif not program.keys.get(u.table):
            faults.append(f"{u.table} has no key that links its old and new tuples")
    if not program.until:
        faults.append("there is no convergence condition")
    faults += [f"the result reads {t}, which has no value" for t in tables_read(program.result) - known]
    return faults
