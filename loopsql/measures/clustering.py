"""Errors of centers beside the size of their space."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..algebra.lower import l2
from ..apps.kmeans import assign_nearest
from ..execution.runner import vector_length


def centroid_error(centers: DataFrame, ref: DataFrame) -> float:
    """Mean distance of centers to those of the same id."""
    both = centers.select("id", F.col("pos").alias("a")).join(ref.select("id", F.col("pos").alias("b")), "id")
    return both.agg(F.avg(l2(F.col("a"), F.col("b"))).alias("e")).first()["e"] or 0.0


def diameter(points: DataFrame) -> float:
    """Diagonal of the bounding box."""
    dim = vector_length({"p": points}) or 0
    each = [F.max(F.get("pos", F.lit(i))) - F.min(F.get("pos", F.lit(i))) for i in range(dim)]
    row = points.agg(*[e.alias(f"d{i}") for i, e in enumerate(each)]).first() if each else ()
    return sum((x or 0.0) ** 2 for x in row) ** 0.5


def inertia(points: DataFrame, centers: DataFrame) -> float:
    """Sum of squared distances to the nearest center."""
    return assign_nearest(points, centers).agg(F.sum(F.col("dist") ** 2).alias("s")).first()["s"] or 0.0
