"""Connected components over an edge table: the graph is contracted round by round.

Each round every node of the edges that are left goes to the neighbour that comes first in an order by hash (or stays, if it
comes first itself), the edges are carried over to where their ends went, and loops and repeated edges fall away.  About half of
the nodes are left, whatever the shape of the graph, so the rows joined in all rounds are a small multiple of the edges given.
What fits ``ALONE`` edges is finished in one task.  Only counts reach the driver.  The rounds write files and read them again: a
checkpoint keeps the estimated size of its plan, and each join multiplies two of them, so after nine rounds the driver
spent minutes on those numbers alone.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, delete, new_path, staged

ALONE = 1 << 17  # edges that one task takes at once, 2 MiB


class Forest:
    """Classes of the nodes 0 to n - 1 under links that come in arrays."""

    def __init__(self, n: int):
        self.root = np.arange(n)

    def add(self, i: np.ndarray, j: np.ndarray) -> np.ndarray:
        """Joins the classes of each i and j; the places of those links that were needed for it, fewer than n in all."""
        used, left = [np.zeros(0, dtype=np.int64)], np.arange(len(i))
        while True:
            a, b = self.root[i[left]], self.root[j[left]]
            left, a, b = (x[a != b] for x in (left, a, b))
            if not len(left):
                return np.concatenate(used)
            high, first = np.unique(np.maximum(a, b), return_index=True)  # each root is hung below a smaller one once, so there is no circle
            used.append(left[first])
            self.root[high] = np.minimum(a, b)[first]
            while len(np.flatnonzero((up := self.root[self.root]) != self.root)):
                self.root = up


def numbered(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The different values of both, and the places of a and of b among them."""
    nodes, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    return nodes, ends[: len(a)], ends[len(a) :]


def thinned(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A spanning forest of the links a - b."""
    nodes, i, j = numbered(a, b)
    used = Forest(len(nodes)).add(i, j)
    return a[used], b[used]


def finished(edges: DataFrame) -> DataFrame:
    """edges(a, b), few -> (node, to): one node for each class, found in one task."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        parts = [(x.column(0).to_numpy(), x.column(1).to_numpy()) for x in batches]
        if parts:
            nodes, i, j = numbered(*map(np.concatenate, zip(*parts, strict=True)))
            forest = Forest(len(nodes))
            forest.add(i, j)
            yield pa.RecordBatch.from_arrays([pa.array(nodes), pa.array(nodes[forest.root])], names=["node", "to"])

    return edges.coalesce(1).mapInArrow(run, "node long, to long")


def components(edges: DataFrame, ranks: DataFrame, alone: int = ALONE) -> DataFrame:
    """edges(a, b), ranks(node, rank) -> (node, root_rank, root) for every node that has an edge.

    ``rank`` orders the nodes: root_rank is the least rank reachable and root the node that has it (the least
    of several), so it names the component.  Self loops, repeated and
    reversed edges make no difference; an empty edge table gives an empty result.  A null rank
    counts as the largest and comes back as null.
    """
    top = F.lit((1 << 63) - 1)

    def plain(a: str, b: str) -> list:
        return [F.least(a, b).alias("a"), F.greatest(a, b).alias("b")]

    spark, paths = edges.sparkSession, []

    def kept(df: DataFrame) -> DataFrame:
        paths.append(new_path(spark, "components"))
        return staged(df, "components", paths[-1])

    left = cut(edges.where("a <> b").select(*plain("a", "b")).distinct())
    both = left.select(F.col("a").alias("node")).unionByName(left.select(F.col("b").alias("node"))).distinct()
    start = both.join(ranks, "node", "left").select("node", F.coalesce(F.col("rank"), top).alias("rank"), F.col("node").alias("at"))
    moves = []
    while (n := left.count()) > alone:
        a, b = (F.struct(F.xxhash64(c, F.lit(len(moves))).alias("h"), F.col(c).alias("to")) for c in ("a", "b"))
        heard = left.select("a", "b", F.least(a, b).alias("first"))
        heard = heard.select(F.col("a").alias("node"), "first").unionByName(heard.select(F.col("b").alias("node"), "first"))
        moves.append(kept(heard.groupBy("node").agg(F.min("first").alias("first")).select("node", "first.to")))
        gone = left.join(moves[-1].withColumnRenamed("node", "a").withColumnRenamed("to", "x"), "a")
        gone = gone.join(moves[-1].withColumnRenamed("node", "b").withColumnRenamed("to", "y"), "b")
        left = kept(gone.where("x <> y").select(*plain("x", "y")).distinct())
    if n:
        moves.append(finished(left))
    for move in moves:  # nodes whose edges are used up are not moved any more
        start = start.join(move.withColumnRenamed("node", "at"), "at", "left").select("node", "rank", F.coalesce("to", "at").alias("at"))
    labels = cut(start)
    for path in paths:
        delete(spark, path)
    least = labels.groupBy("at").agg(F.min(F.struct("rank", "node")).alias("label"))
    rank = F.col("label.rank")
    return labels.select("node", "at").join(least, "at").select("node", F.when(rank < top, rank).alias("root_rank"), F.col("label.node").alias("root"))
