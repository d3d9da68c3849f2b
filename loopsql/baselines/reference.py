"""Results taken as right: the plain loop at a much smaller threshold."""

from __future__ import annotations

from pyspark.sql import DataFrame

from ..apps.pagerank import pagerank


def pagerank_reference(edges: DataFrame, eps_frac: float = 0.01, finer: float = 100.0, **options) -> DataFrame:
    return pagerank(edges, eps_frac=eps_frac / finer, level="view", **options).df
