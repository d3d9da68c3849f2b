"""Ranking steps that send the graph along with the scores.

Each node is a row with its score and its list of neighbours.  A step sends every neighbour its
share, and the row's own list to itself, through one shuffle; the counters show how many of the
shuffled rows only carry structure.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..apps import graphs


def start(edges: DataFrame) -> DataFrame:
    """(id, rank, neighbours) with equal ranks."""
    lists = edges.groupBy(F.col("src").alias("id")).agg(F.sort_array(F.collect_list("dest")).alias("neighbours"))
    ids = graphs.nodes(edges)
    n = ids.count()
    empty = F.array().cast(lists.schema["neighbours"].dataType)
    return ids.join(lists, "id", "left").select("id", F.lit(1.0 / n if n else 0.0).alias("rank"), F.coalesce("neighbours", empty).alias("neighbours"))


def messages(nodes: DataFrame) -> DataFrame:
    """What one step shuffles: (to, share, structure)."""
    kind = nodes.schema["neighbours"].dataType
    share = F.col("rank") / F.size("neighbours")
    to_others = F.transform("neighbours", lambda d: F.struct(d.alias("to"), share.alias("share"), F.lit(None).cast(kind).alias("structure")))
    to_self = F.array(F.struct(F.col("id").alias("to"), F.lit(None).cast("double").alias("share"), F.col("neighbours").alias("structure")))
    return nodes.select(F.explode(F.concat(to_self, to_others)).alias("m")).select("m.*")


def pagerank_step(nodes: DataFrame) -> DataFrame:
    """One step of the simple walk, structure and scores in one shuffle; a node without incoming links gets 0."""
    got = messages(nodes).groupBy(F.col("to").alias("id")).agg(F.coalesce(F.sum("share"), F.lit(0.0)).alias("rank"), F.first("structure", ignorenulls=True).alias("neighbours"))
    return got.select("id", "rank", "neighbours")


def shuffled_rows(nodes: DataFrame) -> tuple[int, int]:
    """(rows that carry shares, rows that carry structure) of one step."""
    row = messages(nodes).agg(F.count("share").alias("shares"), F.count("structure").alias("structure")).first()
    return row["shares"], row["structure"]
