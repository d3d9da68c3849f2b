"""Exact top-k inner products by the threshold algorithm over sorted per-dimension lists.

Queries and candidates are dealt into blocks of bounded size; each pair of a query block and a
candidate block is one group.  In a candidate block every dimension has its list sorted by value,
which a query with a positive weight reads from the top and one with a negative weight from the
bottom.  All lists of a query are read in step, in strides that grow; candidates that a stride
shows first are scored from their whole vectors; when the sum of weight times the lists' next
values falls below the kth score, nothing unseen can enter and reading stops.  A sum equal to the
kth score goes on, as ties go to the smaller id.  A block whose greatest possible score is below the kth
one is not read at all.

The search runs twice: one block of candidates first, whose kth score is then every other
block's first bound, so those stop sooner and return only candidates that may be among the best.

Components are floor(scale * x), so scores are whole numbers and exact: they are multiplied as
floats only where no sum can leave the floats' whole numbers.  Defined results: vectors
that are null or hold a null or non-finite component take no part; only vectors of equal
dimension are compared; fewer than k candidates give all; a query id that repeats is asked once,
with its smallest vector; candidates that repeat are ranked as often as they come; candidates
with the query's own id are left out; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut

QUERY_BLOCK = 4096
CANDIDATE_BLOCK = 16384
STRIDE = 8  # depth to which lists are read first; each further stride goes four times as deep
NO_FLOOR = -(1 << 62)


def number_kind(vectors: np.ndarray, queries: np.ndarray) -> type:
    """A type in which every score, and every bound, is an exact whole number."""
    most = float(np.abs(vectors).max(initial=0)) * float(np.abs(queries).max(initial=0)) * vectors.shape[1]
    return np.float32 if most < 1 << 24 else np.float64 if most < 1 << 53 else np.int64 if most < 1 << 62 else object


class Lists:
    """The sorted lists of a block: after each stride, who has been shown by which list, and the lists' next values."""

    def __init__(self, vectors: np.ndarray):
        self.n, self.dims = vectors.shape
        self.order = np.argsort(-vectors, axis=0, kind="stable")
        self.values = np.take_along_axis(vectors, self.order, axis=0)
        self.shown: dict[int, np.ndarray] = {}

    def seen(self, depth: int) -> np.ndarray:
        """Bits of the candidates that each list shows down to a depth: from the top, then from the bottom."""
        if depth not in self.shown:
            marks = np.zeros((2 * self.dims, self.n), dtype=bool)
            marks[np.arange(self.dims)[:, None], self.order[:depth].T] = True
            marks[self.dims + np.arange(self.dims)[:, None], self.order[self.n - depth :].T] = True
            self.shown[depth] = np.packbits(marks, axis=1)
        return self.shown[depth]

    def bounds(self, depth: int, up: np.ndarray, down: np.ndarray) -> np.ndarray:
        """For each query, the greatest score of a candidate that no list shows above a depth."""
        return up @ self.values[depth] + down @ self.values[self.n - 1 - depth]


def search_block(query_ids: np.ndarray, queries: np.ndarray, floors: np.ndarray, ids: np.ndarray, vectors: np.ndarray, k: int) -> list[tuple[int, int, int]]:
    """(query, candidate, score) of the best k of one block for each query, left out where they are below the query's floor."""
    kind = number_kind(vectors, queries)
    vectors, queries = vectors.astype(kind), queries.astype(kind)
    lists = Lists(vectors)
    up, down = np.maximum(queries, 0), np.minimum(queries, 0)
    depths = [0]
    while depths[-1] < lists.n:
        depths.append(min(lists.n, 4 * depths[-1] or STRIDE))
    best: list[list[tuple[int, int]]] = [[] for _ in query_ids]
    kth = [int(f) for f in floors]
    rows_of = np.where(queries != 0, np.where(queries > 0, 0, lists.dims) + np.arange(lists.dims), -1)  # a list of weight zero adds nothing
    done: dict[int, np.ndarray] = {}
    active = list(range(len(query_ids)))
    for before, depth in zip(depths[:-1], depths[1:], strict=True):
        bounds = lists.bounds(before, up, down)
        active = [q for q in active if bounds[q] >= kth[q]]
        if not active:
            break
        seen = lists.seen(depth)
        for q in active:
            own = rows_of[q]
            used = own[own >= 0]
            shown = np.bitwise_or.reduce(seen[used], axis=0) if len(used) and depth < lists.n else np.full(seen.shape[1], 255, dtype=np.uint8)
            some = np.flatnonzero(np.unpackbits(shown & ~done[q] if q in done else shown, count=lists.n))
            done[q] = shown
            scores = vectors[some] @ queries[q] if 2 * len(some) < lists.n else (vectors @ queries[q])[some]
            high = scores >= kth[q]
            fresh = top_of(scores[high], ids[some[high]], int(query_ids[q]), k)
            best[q] = sorted(best[q] + fresh, key=lambda x: (-x[0], x[1]))[:k]
            if len(best[q]) == k:
                kth[q] = max(kth[q], best[q][-1][0])
    return [(int(query_ids[q]), i, s) for q, found in enumerate(best) for s, i in found]


def top_of(scores: np.ndarray, ids: np.ndarray, own: int, k: int) -> list[tuple[int, int]]:
    keep = ids != own
    scores, ids = scores[keep], ids[keep]
    order = np.lexsort((ids, -scores))[:k]
    return [(int(s), int(i)) for s, i in zip(scores[order], ids[order], strict=True)]


def whole_components(vector: Column, scale: int) -> Column:
    return F.transform(vector, lambda x: F.floor(F.lit(float(scale)) * x.cast("double")).cast("long"))


def usable(vector: Column) -> Column:
    bad = F.exists(vector, lambda x: x.isNull() | F.isnan(x.cast("double")) | (F.abs(x.cast("double")) == F.lit(float("inf"))))
    return vector.isNotNull() & (F.size(vector) > 0) & ~bad


def top_k(vectors: DataFrame, is_query: Column, id_col: str = "vec_id", vector_col: str = "embedding", k: int = 5, scale: int = 256) -> DataFrame:
    """(query_id, rank, vec_id, score): the k best candidates of each row where ``is_query`` holds."""
    vector = F.col(vector_col)
    rows = vectors.withColumn("__query", F.coalesce(is_query, F.lit(False))).where(F.col(id_col).isNotNull() & F.coalesce(usable(vector), F.lit(False)))
    rows = rows.select(F.col(id_col).cast("long").alias("id"), whole_components(vector, scale).alias("v"), F.size(vector).alias("dim"), "__query")
    asked = rows.where("__query").groupBy("id", "dim").agg(F.min("v").alias("v"))
    counted = rows.agg(F.count("*").alias("n"), F.count_if("__query").alias("q")).first()
    deal = lambda n, size: max(1, -(-n // size))
    n_blocks, q_blocks = deal(counted["n"], CANDIDATE_BLOCK), deal(counted["q"], QUERY_BLOCK)
    block = lambda n, salt: F.pmod(F.xxhash64("id", F.lit(salt)), F.lit(n)).cast("int")
    spread = F.pmod(F.xxhash64("id", F.monotonically_increasing_id()), F.lit(n_blocks)).cast("int")  # rows of one id may be many
    dealt = cut(rows.select("dim", spread.alias("cb"), "id", "v"))
    asked = cut(asked.withColumn("qb", block(q_blocks, 1)))
    several = lambda n, first: F.explode(F.sequence(F.lit(first), F.lit(n - 1)))

    def run(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
        if a.empty or b.empty:
            return pd.DataFrame({"query_id": [], "dim": [], "vec_id": [], "score": []}, dtype=np.int64)
        found = search_block(a["id"].to_numpy(), np.stack(a["v"].to_numpy()), a["floor"].to_numpy(), b["id"].to_numpy(), np.stack(b["v"].to_numpy()), k)
        out = pd.DataFrame(found, columns=["query_id", "vec_id", "score"], dtype=np.int64)
        out.insert(1, "dim", np.int64(a["dim"].iloc[0]))
        return out

    def search(queries: DataFrame, candidates: DataFrame, first: int, blocks: int) -> DataFrame:
        own = [F.col(c).alias(c) for c in ("dim", "qb", "id", "v", "floor")]  # names of their own, as both sides come from one table
        left = queries.select(*own, several(blocks, first).alias("cb"))
        right = candidates.select("dim", several(q_blocks, 0).alias("qb"), "cb", "id", "v")
        keys = ("dim", "qb", "cb")
        return left.groupBy(*keys).cogroup(right.groupBy(*keys)).applyInPandas(run, "query_id long, dim long, vec_id long, score long")

    place = Window.partitionBy("query_id", "dim").orderBy(F.desc("score"), "vec_id")
    found = search(asked.withColumn("floor", F.lit(NO_FLOOR)), dealt.where("cb = 0"), 0, 1)
    if n_blocks > 1:
        found = cut(found)
        kth = found.withColumn("r", F.row_number().over(place)).where(F.col("r") == k).select(F.col("query_id").alias("id"), "dim", F.col("score").alias("floor"))
        told = asked.join(kth, ["id", "dim"], "left").withColumn("floor", F.coalesce("floor", F.lit(NO_FLOOR)))
        found = found.unionByName(search(told, dealt.where("cb > 0"), 1, n_blocks))
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def brute_force(ids: np.ndarray, vectors: np.ndarray, queries: np.ndarray, k: int) -> Iterator[tuple[int, int, int, int]]:
    """(query, rank, candidate, score) from all pairs, for tests."""
    for q in queries:
        scores = vectors @ vectors[ids == q][0]
        for rank, (s, i) in enumerate(top_of(scores, ids, int(q), k), 1):
            yield int(q), rank, i, s
