"""Least values along edges: components and breadth-first levels, by insertions into a minimum.

Each round only the nodes whose value fell send it on; the new values are inserted into the
minimum of their targets, and those that fall are the next round's delta.
"""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..execution.history import Iteration
from ..execution.scope import loop_settings
from ..execution.store import Store


def spread_least(edges: DataFrame, start: DataFrame, step: Column, max_iter: int = 1_000_000, store: str = "memory") -> tuple[DataFrame, list[Iteration]]:
    """(id, value): least value of ``start`` (id, value) along edges, ``step`` being the value that an edge passes on."""
    spark, history = edges.sparkSession, []
    keeper = Store(spark, store)
    with loop_settings(spark, None):
        count = int(spark.conf.get("spark.sql.shuffle.partitions"))
        links = keeper.view("edges", edges.select("src", "dest"), ("src",), count)
        best = keeper.put("best", start.groupBy("id").agg(F.min("value").alias("value")))
        delta = best
        for i in range(1, max_iter + 1):
            t, row = time.time(), Iteration(i)
            sent = links.join(delta.withColumnRenamed("id", "src"), "src").select(F.col("dest").alias("id"), step.alias("value"))
            heard = sent.groupBy("id").agg(F.min("value").alias("heard"))
            both = best.join(heard, "id", "full")
            new = both.select("id", F.least("value", "heard").alias("value"), (F.col("value").isNull() | (F.col("heard") < F.col("value"))).alias("__fell"))
            new = keeper.put("best", new.withColumn("__fell", F.coalesce("__fell", F.lit(False))), keep=3)
            best, delta = new.select("id", "value"), new.where("__fell").select("id", "value")
            row.delta_rows = row.unconverged = delta.count()
            row.seconds = time.time() - t
            history.append(row)
            if not row.delta_rows:
                break
        else:
            raise ValueError(f"values still fall after {max_iter} rounds; max_iter has to be greater")
        out = best.checkpoint(eager=True)
        keeper.release()
    return out, history


def components(edges: DataFrame) -> DataFrame:
    """(id, component): least id reachable over edges in either direction."""
    both = edges.select("src", "dest").unionByName(edges.select(F.col("dest").alias("src"), F.col("src").alias("dest"))).distinct()
    start = both.select(F.col("src").alias("id"), F.col("src").alias("value")).distinct()
    return spread_least(both, start, F.col("value"))[0].withColumnRenamed("value", "component")


def bfs_levels(edges: DataFrame, source: object, max_iter: int = 1_000_000) -> DataFrame:
    """(id, level): fewest edges from the source."""
    start = edges.sparkSession.range(1).select(F.lit(source).cast(edges.schema["src"].dataType).alias("id"), F.lit(0).alias("value"))
    return spread_least(edges, start, F.col("value") + 1, max_iter)[0].withColumnRenamed("value", "level")


def label_propagation(edges: DataFrame, iterations: int = 5) -> DataFrame:
    """(id, label) after rounds in which each node takes the most frequent label of its neighbours, ties to the least.

    The label is an enumeration: a change replaces it, and only changed labels are deltas, but a
    most frequent value is no distributive aggregate, so each round counts all neighbours.
    """
    keeper = Store(edges.sparkSession, "memory")
    both = edges.select("src", "dest").unionByName(edges.select(F.col("dest").alias("src"), F.col("src").alias("dest"))).distinct()
    with loop_settings(edges.sparkSession, None):
        links = keeper.view("edges", both, ("src",), int(edges.sparkSession.conf.get("spark.sql.shuffle.partitions")))
        labels = links.select(F.col("src").alias("id"), F.col("src").alias("label")).distinct()
        for _ in range(iterations):
            votes = links.join(labels.withColumnRenamed("id", "src"), "src").groupBy(F.col("dest").alias("id"), "label").count()
            labels = keeper.put("labels", votes.groupBy("id").agg(F.min_by("label", F.struct((-F.col("count")).alias("n"), "label")).alias("label")))
        out = labels.checkpoint(eager=True)
        keeper.release()
    return out
