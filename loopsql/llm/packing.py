"""Length buckets of least padding, and token-budget batches inside each bucket.

The global histogram of lengths (one grouped aggregation; no more entries than the token budget,
as longer documents stand alone) goes to the driver, where dynamic programming over it chooses
the bucket boundaries that minimise padding.  The last step of the recurrence is a minimum over
lines whose slopes fall, so a boundary layer costs one pass.

The length of a document is its number of token ids with the end id (or any given column).

A bucket's documents get consecutive places by prefix counts: rows are ranked inside parts of
bounded size, and the parts' counts are summed up, so no bucket has to meet in one task and only
the last batch of a bucket is not full.  Parts are hashes of the id; a part that repeated or null ids
make too large is dealt out again by row.

Defined results: a null or empty text has length 1 (its end id); ties in length share a bucket;
repeated rows are packed as often as they come; a document longer than the budget is a batch of
its own, whole; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut
from .token_store import token_lengths

PART_ROWS = 20_000


def best_boundaries(histogram: dict[int, int], buckets: int) -> tuple[list[int], int]:
    """Upper ends of at most ``buckets`` buckets, and the padding they leave."""
    lengths = sorted(histogram)
    if not lengths:
        return [], 0
    count, total = [0], [0]
    for x in lengths:
        count.append(count[-1] + histogram[x])
        total.append(total[-1] + histogram[x] * x)
    n = len(lengths)
    # cost[j]: cells used by the j shortest lengths; a bucket from i to j costs lengths[j - 1] cells a document
    cost = [0] + [lengths[j] * count[j + 1] for j in range(n)]
    steps = [[0] * (n + 1)]
    for _ in range(1, min(buckets, n)):
        hull: list[int] = []  # candidate cuts i, by falling slope -count[i]
        new, step, at = [0] * (n + 1), [0] * (n + 1), 0
        for j in range(1, n + 1):
            i = j - 1
            while len(hull) - at >= 2 or len(hull) >= 2:
                a, b = hull[-2], hull[-1]
                if (cost[i] - cost[a]) * (count[b] - count[a]) <= (cost[b] - cost[a]) * (count[i] - count[a]):
                    hull.pop()
                else:
                    break
            hull.append(i)
            at = min(at, len(hull) - 1)
            x = lengths[j - 1]
            while at + 1 < len(hull) and cost[hull[at + 1]] - x * count[hull[at + 1]] <= cost[hull[at]] - x * count[hull[at]]:
                at += 1
            step[j] = hull[at]
            new[j] = cost[hull[at]] + x * (count[j] - count[hull[at]])
        steps.append(step)
        cost = new
    ends, j = [], n
    for step in reversed(steps):
        if j == 0:
            break
        ends.append(lengths[j - 1])
        j = step[j]
    return sorted(ends), cost[n] - total[n]


def pack(
    docs: DataFrame, id_col: str = "doc_id", length: Column | None = None, buckets: int = 16, budget: int = 65_536, text_col: str = "text", tokenizer: str = "word_bpe_49k.json"
) -> DataFrame:
    """(doc_id, length, bucket_length, batch_id, place) of every row.

    ``bucket_length`` is the length that the document is padded to, ``batch_id`` a batch of one
    bucket with at most ``budget`` cells, ``place`` the row of the document in its batch.
    """
    if length is None:
        rows = cut(token_lengths(docs, id_col, text_col, tokenizer))
    else:
        rows = cut(docs.select(F.col(id_col).cast("long").alias("doc_id"), F.greatest(F.coalesce(length.cast("long"), F.lit(1)), F.lit(1)).alias("length")))
    histogram = {r["length"]: r["count"] for r in rows.where(F.col("length") <= budget).groupBy("length").count().collect()}
    ends, _ = best_boundaries(histogram, buckets)
    bounds = F.array(*[F.lit(e).cast("long") for e in ends]) if ends else F.expr("cast(array() as array<long>)")
    fit = F.array_min(F.filter(bounds, lambda e: e >= F.col("length")))
    rows = rows.withColumn("bucket_length", F.coalesce(fit, "length"))  # beyond the budget: as long as itself
    parts = max(1, -(-rows.count() // PART_ROWS))
    rows = rows.withColumn("mix", F.xxhash64("doc_id", F.lit(7))).withColumn("part", F.pmod("mix", F.lit(parts)).cast("int"))
    full = rows.groupBy("part").agg(F.count("*").alias("rows")).where(F.col("rows") > 4 * PART_ROWS)  # fewer than a quarter of the parts
    row = F.pmod(F.monotonically_increasing_id(), F.ceil(F.col("rows") / PART_ROWS))  # places in the files of the cut table
    rows = rows.join(F.broadcast(full), "part", "left").withColumn("again", F.coalesce(row, F.lit(0)).cast("int")).drop("rows")
    rows = cut(rows) if not full.isEmpty() else rows
    keys = ("bucket_length", "part", "again")
    inside = Window.partitionBy(*keys).orderBy("mix", "doc_id", "length")
    before = Window.partitionBy("bucket_length").orderBy("part", "again").rowsBetween(Window.unboundedPreceding, -1)
    counts = rows.groupBy(*keys).agg(F.count("*").alias("n"))
    bases = cut(counts.withColumn("base", F.coalesce(F.sum("n").over(before), F.lit(0))).drop("n"))
    ranked = cut(rows.withColumn("rank", F.row_number().over(inside) - 1))
    placed = ranked.join(bases, list(keys)).withColumn("spot", F.col("rank") + F.col("base"))
    room = F.greatest(F.floor(F.lit(budget) / F.col("bucket_length")), F.lit(1))
    batch = F.concat_ws("-", F.col("bucket_length").cast("string"), F.floor(F.col("spot") / room).cast("string"))
    return placed.select("doc_id", "length", "bucket_length", batch.alias("batch_id"), (F.col("spot") % room).cast("int").alias("place"))
