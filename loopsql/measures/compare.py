"""Runs side by side: levels, stores, thresholds."""

from __future__ import annotations

from collections.abc import Callable, Iterable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..apps import graphs
from ..apps.pagerank import pagerank
from ..incremental.filters import NoFilter, ThresholdFilter
from .error import avg_errors, spearman_topk


def compare_levels(spark: SparkSession, run: Callable[..., object], levels: Iterable[str] = ("default", "view", "view+inc"), stores: Iterable[str] = ("memory", "dfs")) -> DataFrame:
    """Seconds, iterations, and speed-up over the first level of each store; ``run(level=, store=)`` is a loop."""
    rows = []
    for store in stores:
        base = None
        for level in levels:
            out = run(level=level, store=store)
            base = base or out.seconds
            rows.append((level, store, float(out.seconds), out.iterations, base / out.seconds, 100 * (1 - out.seconds / base)))
    return spark.createDataFrame(rows, "level string, store string, seconds double, iterations long, speedup double, less_percent double")


def hashed(edges: DataFrame, names: DataFrame) -> DataFrame:
    """Edges between numbers, made from ``names`` (id, name)."""
    if dict(names.dtypes)["name"] == dict(names.dtypes)["id"]:
        return edges
    return edges.select(F.xxhash64("src").alias("src"), F.xxhash64("dest").alias("dest"))


def numbered(edges: DataFrame) -> DataFrame:
    """(id, name) of all nodes: a hash of the name where no two nodes share one (this is counted), else the name itself."""
    names = graphs.nodes(edges).select(F.xxhash64("id").alias("id"), F.col("id").alias("name")).persist()
    if dict(names.dtypes)["name"] != "bigint":
        seen = names.agg(F.count("*").alias("rows"), F.countDistinct("id").alias("ids")).first()
        if seen["rows"] == seen["ids"]:
            return names
    names.unpersist()
    return graphs.nodes(edges).select("id", F.col("id").alias("name")).persist()


def eps_sweep(edges: DataFrame, fractions: Iterable[float] = (0.01, 0.001), reference: float = 0.0001, k: int = 1000, damping: float = 0.85) -> DataFrame:
    """Time and accuracy of the default and the filtered incremental loop, for several thresholds.

    The plain loops differ only in when they end, so the reference run gives all of those that
    end before it: their rounds, seconds and scores are taken at the round that passes.  Long names are
    replaced by their hashes.
    """
    fractions = list(fractions)
    names = numbered(edges)
    arcs = hashed(edges, names).persist()
    earlier = [f for f in fractions if f >= reference]
    whole = pagerank(arcs, eps_frac=reference, damping=damping, looser=earlier)
    plain = {f: out for f, out in zip(earlier, whole.passed, strict=True) if out}
    ref = whole.df.join(names, "id").persist()
    n = ref.count()
    rows = []
    for frac in fractions:
        for level, psi in (("view", NoFilter()), ("view+inc", ThresholdFilter(frac / n))):
            out = plain.get(frac) if level == "view" else None
            out = out or pagerank(arcs, eps_frac=frac, level=level, filter=psi, damping=damping)
            rows.append((frac, level, out.iterations, float(out.seconds), *avg_errors(out.df, ref), spearman_topk(out.df, ref, k, tie="name")))
    for df in (ref, arcs, names):
        df.unpersist()
    return edges.sparkSession.createDataFrame(rows, "eps double, level string, iterations long, seconds double, avg_error_rel double, avg_error_init double, spearman double")
