"""User extensions: distances, aggregates with their laws, scalar functions."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

from ..algebra.lower import SIGNS
from ..incremental.groupby_rules import register_aggregate

DISTANCES: dict[str, Callable[[Column, Column], Column]] = {
    "l2": SIGNS["distance"],
    "l1": lambda a, b: F.aggregate(F.zip_with(a, b, lambda x, y: F.abs(x - y)), F.lit(0.0), lambda s, x: s + x),
    "linf": lambda a, b: F.array_max(F.zip_with(a, b, lambda x, y: F.abs(x - y))),
}


def register_distance(name: str, make: Callable[[Column, Column], Column]) -> None:
    DISTANCES[name] = make


def functions(distance: str = "l2", **more: Callable[..., Column]) -> dict[str, Callable[..., Column]]:
    """Functions that a loop text may call, for the ``functions`` option of a run."""
    return ({} if distance == "l2" else {"distance": DISTANCES[distance]}) | more


__all__ = ["DISTANCES", "functions", "register_aggregate", "register_distance"]
