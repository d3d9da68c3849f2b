"""Non-negative matrix factorisation by multiplicative updates.

The matrix is sparse cells (i, j, v); the factors have one row for each i or j, with an array of
``rank`` numbers.  At level ``view`` the matrix, which never changes, is kept in two layouts, by
row and by column, so that neither product shuffles it again.  The updates multiply two changing
factors and do not distribute over deltas; level ``view+inc`` therefore falls back to skipping
rows whose elements have all converged, which are left out of the products until the end.
"""

from __future__ import annotations

import time
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..algebra.lower import vector_sum
from ..execution.history import Iteration, as_frame
from ..execution.scope import loop_settings
from ..execution.store import Store

TINY = 1e-12


@dataclass
class Factors:
    w: DataFrame  # (i, w)
    h: DataFrame  # (j, h)
    history: list[Iteration]
    mode: str

    @property
    def iterations(self) -> int:
        return len(self.history)

    def history_frame(self) -> DataFrame:
        return as_frame(self.w.sparkSession, self.history)


def start_value(key: Column, f: int, salt: str) -> Column:
    """A repeatable number in (0.1, 1.1) for a row and a factor, equal in other SQL engines."""
    digest = F.md5(F.concat_ws("|", F.lit(salt), key.cast("string"), F.lit(str(f))))
    return F.conv(F.substring(digest, 1, 6), 16, 10).cast("double") / F.lit(float(1 << 24)) + F.lit(0.1)


def gram(factor: DataFrame, column: str, rank: int) -> DataFrame:
    """One row with the rank x rank products of a factor with itself."""
    v = F.col(column)
    return factor.agg(*[F.sum(F.get(v, F.lit(f)) * F.get(v, F.lit(g))).alias(f"g{f}_{g}") for f in range(rank) for g in range(f, rank)])


def updated(cells: DataFrame, fixed: DataFrame, moving: DataFrame, by: str, other: str, fixed_col: str, col: str, rank: int) -> DataFrame:
    """One multiplicative update of the factor keyed ``by``."""
    scaled = cells.join(fixed, other).select(by, F.transform(fixed_col, lambda x: x * F.col("v")).alias("p"))
    top = scaled.groupBy(by).agg(vector_sum(F.col("p"), rank).alias("top"))
    rows = moving.join(top, by, "left").crossJoin(F.broadcast(gram(fixed, fixed_col, rank)))  # one row
    parts = []
    for f in range(rank):
        below = F.lit(0.0)
        for g in range(rank):
            below = below + F.col(f"g{min(f, g)}_{max(f, g)}") * F.get(col, F.lit(g))
        parts.append(F.get(col, F.lit(f)) * F.coalesce(F.get("top", F.lit(f)), F.lit(0.0)) / (below + F.lit(TINY)))
    return rows.select(by, F.array(*parts).alias(col))


def nmf(matrix: DataFrame, rank: int = 4, iterations: int = 5, eps: float | None = None, level: str = "view", store: str = "checkpoint") -> Factors:
    """Factors after ``iterations`` updates, or when no element moves by ``eps`` of itself."""
    spark = matrix.sparkSession
    keeper, history = Store(spark, store), []
    cells = matrix.select("i", "j", "v").where("v > 0")
    with loop_settings(spark, None):
        count = int(spark.conf.get("spark.sql.shuffle.partitions"))
        if level == "default":
            by_i = by_j = keeper.put("cells", cells)
        else:
            by_i, by_j = keeper.view("cells_i", cells, ("i",), count), keeper.view("cells_j", cells, ("j",), count)
        w = cells.select("i").distinct().select("i", F.array(*[start_value(F.col("i"), f, "w") for f in range(rank)]).alias("w"))
        h = cells.select("j").distinct().select("j", F.array(*[start_value(F.col("j"), f, "h") for f in range(rank)]).alias("h"))
        w, h = keeper.put("w", w.repartition(count, "i")), keeper.put("h", h.repartition(count, "j"))
        frozen = {"w": None, "h": None}
        for n in range(1, iterations + 1):
            t, row = time.time(), Iteration(n)
            moved = 0
            for name, by, other, col, fixed, layout in (("h", "j", "i", "h", lambda: w, by_i), ("w", "i", "j", "w", lambda: h, by_j)):
                old = h if name == "h" else w
                active, still = old, None
                if level == "view+inc" and eps is not None and frozen[name] is not None:
                    still = old.join(frozen[name], by, "left_semi")
                    active = old.join(frozen[name], by, "left_anti")
                    layout = layout.join(active.select(by), by, "left_semi")
                new = updated(layout, fixed(), active, by, other, "w" if name == "h" else "h", col, rank)
                new = keeper.put(name, new.unionByName(still) if still is not None else new, keep=2)
                if eps is not None:
                    pair = new.withColumnRenamed(col, "n").join(old.withColumnRenamed(col, "o"), by)
                    far = F.exists(F.zip_with("n", "o", lambda a, b: F.abs(a - b) > F.lit(eps) * F.greatest(b, F.lit(TINY))), lambda x: x)
                    moved += pair.where(far).count()
                    if level == "view+inc":
                        quiet = pair.where(~far).select(by)
                        frozen[name] = keeper.put(f"frozen_{name}", quiet if frozen[name] is None else quiet.unionByName(frozen[name]).distinct(), keep=2)
                if name == "h":
                    h = new
                else:
                    w = new
            row.unconverged, row.seconds = moved if eps is not None else -1, time.time() - t
            history.append(row)
            if eps is not None and moved == 0:
                break
        w, h = w.checkpoint(eager=True), h.checkpoint(eager=True)
        keeper.release()
    return Factors(w, h, history, level if level != "view+inc" else "view+inc (fallback: rows skipped)")


def objective(matrix: DataFrame, f: Factors, rank: int) -> float:
    """Squared error over all cells: of the stored cells, plus the squares of the products elsewhere."""
    both = matrix.join(f.w, "i").join(f.h, "j")
    product = F.aggregate(F.zip_with("w", "h", lambda a, b: a * b), F.lit(0.0), lambda s, x: s + x)
    at = both.select("v", product.alias("p")).agg(F.sum((F.col("v") - F.col("p")) ** 2).alias("e"), F.sum(F.col("p") ** 2).alias("q")).first()
    a, b = gram(f.w, "w", rank).first(), gram(f.h, "h", rank).first()
    whole = sum((1 if x == y else 2) * a[f"g{x}_{y}"] * b[f"g{x}_{y}"] for x in range(rank) for y in range(x, rank))
    return (at["e"] or 0.0) + whole - (at["q"] or 0.0)


def nation_brand(customer: DataFrame, orders: DataFrame, lineitem: DataFrame, part: DataFrame) -> DataFrame:
    """Quantity by nation of the customer and brand of the part."""
    lines = lineitem.join(orders, lineitem["l_orderkey"] == orders["o_orderkey"]).join(customer, F.col("o_custkey") == customer["c_custkey"])
    lines = lines.join(part, lineitem["l_partkey"] == part["p_partkey"])
    return lines.groupBy(F.col("c_nationkey").alias("i"), F.col("p_brand").alias("j")).agg(F.sum("l_quantity").alias("v"))


def doc_word(documents: DataFrame) -> DataFrame:
    """Counts of words by document."""
    words = documents.select(F.col("doc_id").alias("i"), F.explode(F.regexp_extract_all("text", F.lit("[a-z]+"), F.lit(0))).alias("j"))
    return words.groupBy("i", "j").agg(F.count("*").cast("double").alias("v"))
