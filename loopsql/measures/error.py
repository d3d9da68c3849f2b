"""Differences between a result and a reference."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..execution.history import Iteration


def avg_error(x: DataFrame, ref: DataFrame, mode: str = "relative", key: str = "id", value: str = "score") -> float:
    """Mean error over all keys of the reference: of the reference's own value (``relative``), or of 1/N (``initial``)."""
    both = ref.select(key, F.col(value).alias("r")).join(x.select(key, F.col(value).alias("x")), key, "left").fillna(0.0, ["x"])
    if mode == "relative":
        e = F.avg(F.when(F.col("r") != 0, F.abs(F.col("x") - F.col("r")) / F.abs("r")))
    elif mode == "initial":
        e = F.avg(F.abs(F.col("x") - F.col("r"))) * F.count("*")
    else:
        raise ValueError("mode is relative or initial")
    return both.agg(e.alias("e")).first()["e"] or 0.0


def avg_errors(x: DataFrame, ref: DataFrame, key: str = "id", value: str = "score") -> tuple[float, float]:
    """``avg_error`` of both modes, ``relative`` and ``initial``, in one pass."""
    both = ref.select(key, F.col(value).alias("r")).join(x.select(key, F.col(value).alias("x")), key, "left").fillna(0.0, ["x"])
    far = F.abs(F.col("x") - F.col("r"))
    row = both.agg(F.avg(F.when(F.col("r") != 0, far / F.abs("r"))).alias("rel"), (F.avg(far) * F.count("*")).alias("init")).first()
    return row["rel"] or 0.0, row["init"] or 0.0


def l1_error(x: DataFrame, ref: DataFrame, key: str = "id", value: str = "score") -> float:
    both = ref.select(key, F.col(value).alias("r")).join(x.select(key, F.col(value).alias("x")), key, "full").fillna(0.0)
    return both.agg(F.sum(F.abs(F.col("x") - F.col("r"))).alias("e")).first()["e"] or 0.0


def drop_bound(history: list[Iteration], damping: float) -> float:
    """Bound of the summed error that filtered deltas cause: each dropped amount would have gone on with factor d."""
    return sum(r.dropped_mass for r in history) / (1 - damping)


def spearman_topk(x: DataFrame, ref: DataFrame, k: int = 1000, key: str = "id", value: str = "score", tie: str | None = None) -> float:
    """Rank correlation of the reference's first k keys, ranks taken inside that set; ties by key, or by the reference's column ``tie``."""
    top = ref.select(key, F.col(value).alias("r"), F.col(tie or key).alias("__tie")).orderBy(F.desc("r"), "__tie").limit(k)  # k rows from here on
    both = top.join(x.select(key, F.col(value).alias("x")), key, "left").fillna(0.0, ["x"])
    rows = both.collect()
    if len(rows) < 2:
        return 1.0
    place = lambda col: {r[key]: n for n, r in enumerate(sorted(rows, key=lambda r: (-r[col], str(r["__tie"]))))}
    a, b, n = place("r"), place("x"), len(rows)
    return 1 - 6 * sum((a[i] - b[i]) ** 2 for i in a) / (n * (n * n - 1))


def nines(rho: float) -> float:
    """How many nines a correlation begins with."""
    return math.inf if rho >= 1 else -math.log10(1 - rho)
