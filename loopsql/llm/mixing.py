"""Mixing sources to target weights by Poisson replication.

A source of n rows with target weight w gets the mean repetition rate w * N / n, N being the rows
wanted in all.  Each row's count inverts the Poisson distribution of that mean at a uniform
number hashed from its id and a seed, so the same row gets the same count in every run and on
every machine.  Rows are exploded by their counts and ordered by a hash of id, copy and seed:
a global shuffle.

Rates above 32 are drawn as sums of independent Poisson numbers of smaller means, which keeps the
inversion in the range of double precision.

Defined results: a null source is a source of its own; a source without target weight has rate 0;
repeated rows get equal counts; equal shuffle keys are ordered by id and copy; an empty table
gives an empty result; extra columns pass through and clashing names are replaced.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import cut, fresh, hex_uniform, join_counted

PART = 32.0  # greatest mean of one drawn Poisson number
TERMS = 120  # a Poisson number of mean 32 exceeds this with probability below 1e-30
SMALL_SOURCES = 10_000  # rows of the rate table that may be broadcast


def poisson_inverse(u: Column, mean: Column) -> Column:
    """Least k with u <= P(X <= k), X being Poisson of this mean (at most 32)."""
    first = F.exp(-mean)
    start = F.struct(F.lit(0).alias("k"), first.alias("p"), first.alias("total"))

    def step(a: Column, i: Column) -> Column:
        more = u > a["total"]
        p = F.when(more, a["p"] * mean / i.cast("double")).otherwise(a["p"])
        return F.struct((a["k"] + more.cast("int")).alias("k"), p.alias("p"), F.when(more, a["total"] + p).otherwise(a["total"]).alias("total"))

    # as long as needed: the tail beyond mean + 12 sqrt(mean) + 20 is below double precision
    last = F.least(F.ceil(mean + 12 * F.sqrt(mean) + 20).cast("int"), F.lit(TERMS))
    return F.aggregate(F.sequence(F.lit(1), last), start, step)["k"]


def repetitions(rate: Column, *key: Column) -> Column:
    """Poisson count of mean ``rate``, seeded by the key."""
    parts = F.greatest(F.ceil(rate / PART).cast("int"), F.lit(1))
    one = lambda i: poisson_inverse(hex_uniform(*key, i.cast("string")), rate / parts)
    return F.when(rate > 0, F.aggregate(F.transform(F.sequence(F.lit(1), parts), one), F.lit(0), lambda a, x: a + x)).otherwise(0)


def rates(docs: DataFrame, source_col: str = "source", weights: dict[str | None, float] | None = None, temperature: float = 0.7, total: int | None = None) -> DataFrame:
    """(source, n, rate).  Without weights a source weighs n ** temperature."""
    counts = cut(docs.groupBy(F.col(source_col).alias("source")).agg(F.count("*").alias("n")))
    if weights is None:
        weighed = counts.withColumn("weight", F.pow(F.col("n").cast("double"), F.lit(temperature)))
    else:
        if any(w < 0 or not math.isfinite(w) for w in weights.values()):
            raise ValueError("target weights are finite and not negative")
        table = docs.sparkSession.createDataFrame([(k, float(w)) for k, w in weights.items()], "s string, weight double")
        weighed = counts.join(table, counts["source"].cast("string").eqNullSafe(table["s"]), "left").drop("s").fillna(0.0, ["weight"])
    whole = weighed.agg(F.sum("weight").alias("w"), F.sum("n").alias("n")).first()
    wanted = float(total if total is not None else whole["n"] or 0)
    scale = wanted / whole["w"] if whole["w"] else 0.0
    return weighed.select("source", "n", (F.col("weight") * F.lit(scale) / F.col("n")).alias("rate"))


def mix(docs: DataFrame, id_col: str = "doc_id", source_col: str = "source", seed: int = 17, shuffle: bool = True, **targets) -> DataFrame:
    """``docs`` with rate, copies, copy and shuffle_key added: each row as often as its count says."""
    keep = [c for c in docs.columns if c not in ("rate", "copies", "copy", "shuffle_key")]
    own, many = fresh([*docs.columns, "rate", "copies", "copy", "shuffle_key"], "__source", "__rows")
    table = rates(docs, source_col, **targets).select(F.struct("source").alias(own), "rate", F.col("n").alias(many))  # a struct: null is a value
    rows = docs.select(*[F.col(f"`{c}`") for c in keep]).withColumn(own, F.struct(F.col(f"`{source_col}`").alias("source")))
    rows = join_counted(rows, table, own, many, SMALL_SOURCES).drop(own, many)
    key = F.coalesce(F.col(id_col).cast("string"), F.lit(""))
    rows = rows.withColumn("copies", repetitions(F.col("rate"), F.lit(str(seed)), key))
    rows = rows.where("copies > 0").withColumn("copy", F.explode(F.sequence(F.lit(1), F.col("copies"))))
    rows = rows.withColumn("shuffle_key", F.md5(F.concat_ws("|", F.lit(f"order-{seed}"), key, F.col("copy").cast("string"))))
    if not shuffle:
        return rows
    # the keys are uniform, so their first digits name the part of the order; no sample of them is needed
    parts = int(docs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    part = F.floor(F.conv(F.substring("shuffle_key", 1, 8), 16, 10).cast("double") * F.lit(parts / float(1 << 32))).cast("int")
    return rows.repartitionById(parts, part).sortWithinPartitions("shuffle_key", id_col, "copy")
