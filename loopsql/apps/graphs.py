"""Edge tables from the given tables, without self loops or repeated edges."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def clean(edges: DataFrame) -> DataFrame:
    return edges.where("src <> dest").distinct()


def part_seq(lineitem: DataFrame) -> DataFrame:
    """Part to part: the next line of the same order."""
    a = lineitem.select("l_orderkey", F.col("l_linenumber").alias("n"), F.col("l_partkey").alias("src"))
    b = lineitem.select("l_orderkey", (F.col("l_linenumber") - 1).alias("n"), F.col("l_partkey").alias("dest"))
    return clean(a.join(b, ["l_orderkey", "n"]).select("src", "dest"))


def word_succ(documents: DataFrame, with_ids: bool = False) -> DataFrame:
    """Word to the word after it, over all texts; ``with_ids`` numbers words by hash."""
    words = F.regexp_extract_all("text", F.lit("[a-z]+"), F.lit(0))
    words = documents.select((F.transform(words, lambda w: F.xxhash64(w)) if with_ids else words).alias("w"))
    shifted = F.arrays_zip(F.col("w").alias("src"), F.slice(F.col("w"), F.lit(2), F.greatest(F.size("w") - 1, F.lit(0))).alias("dest"))
    pairs = words.where(F.size("w") > 1).select(F.explode(shifted).alias("p")).select("p.src", "p.dest")
    return clean(pairs.where("dest is not null"))


def user_seq(events: DataFrame, bucket: str = "hour") -> DataFrame:
    """User to the user of the next event in time.

    Events are ordered inside time buckets, each a window partition of its own; the last event
    of a bucket is followed by the first one of the next bucket that has any.
    """
    rows = events.select("ts", "event_id", "user_id", F.date_trunc(bucket, "ts").alias("b"))
    from pyspark.sql.window import Window

    inside = Window.partitionBy("b").orderBy("ts", "event_id")
    within = rows.withColumn("dest", F.lead("user_id").over(inside)).where("dest is not null").select(F.col("user_id").alias("src"), "dest")
    first = F.min_by("user_id", F.struct("ts", "event_id")).alias("first")
    last = F.max_by("user_id", F.struct("ts", "event_id")).alias("last")
    ends = rows.groupBy("b").agg(first, last)  # one row for each bucket: small enough for one ordered pass
    across = ends.withColumn("dest", F.lead("first").over(Window.orderBy("b"))).where("dest is not null").select(F.col("last").alias("src"), "dest")
    return clean(within.unionByName(across))


def trade(orders: DataFrame, lineitem: DataFrame) -> DataFrame:
    """Customers and suppliers of orders, both ways; even ids are customers, odd ones suppliers."""
    both = orders.join(lineitem, orders["o_orderkey"] == lineitem["l_orderkey"])
    pair = both.select((F.col("o_custkey") * 2).alias("c"), (F.col("l_suppkey") * 2 + 1).alias("s")).distinct()
    ways = F.array(F.struct(F.col("c").alias("src"), F.col("s").alias("dest")), F.struct(F.col("s").alias("src"), F.col("c").alias("dest")))
    return pair.select(F.explode(ways).alias("e")).select("e.src", "e.dest")


def page_links(pages: DataFrame) -> DataFrame:
    """Host of a page to the targets of its links."""
    host = F.regexp_extract("url", "://([^/?#]*)", 1)
    links = F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1)))
    return clean(pages.select(host.alias("src"), links.alias("dest")))


def nodes(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dest")).alias("id")).distinct()


def out_degree(edges: DataFrame) -> DataFrame:
    return edges.groupBy("src").agg(F.count("dest").alias("count"))
