"""Shared folder, staging and small column helpers of the corpus operators.

Intermediate tables go to the folder named by ``spark.checkpoint.dir`` (all executors see it);
only where that setting is absent and Spark runs locally, as in tests, a private temporary folder is used.
"""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


made: list[str] = []  # paths of all staged tables of this driver, in order


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The cluster's checkpoint folder; makes sure the context uses it."""
    sc = spark.sparkContext
    wanted = sc.getConf().get("spark.checkpoint.dir")
    now = sc.getCheckpointDir()
    if now is None:
        if not wanted and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that all nodes share")
        sc.setCheckpointDir(wanted or f"file://{tempfile.mkdtemp(prefix='llm-checkpoint-')}")
        now = sc.getCheckpointDir()
    return wanted or now


def cut(df: DataFrame) -> DataFrame:
    """Reliable checkpoint: lineage ends in files that survive the loss of an executor."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/staged/{name}-{uuid.uuid4().hex}"


def staged(df: DataFrame, name: str, path: str | None = None) -> DataFrame:
    """Write ``df`` as zstd Parquet in the shared folder and read it back."""
    spark = df.sparkSession
    path = path or new_path(spark, name)
    made.append(path)
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def delete(spark: SparkSession, path: str) -> None:
    """Remove a staged folder through the Hadoop file system that holds it."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def given(value: Column, use: Callable[[Column], Column]) -> Column:
    """``use(value)`` with the value computed once, also where a lambda reads it many times."""
    return F.element_at(F.transform(F.array(value), use), 1)


def ascii_lower(col: Column) -> Column:
    """A-Z only, unlike lower()."""
    return F.translate(col, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def hex_uniform(*parts: Column) -> Column:
    """A uniform number in (0, 1) from the md5 of the parts: 52 bits, equal in every SQL engine."""
    digest = F.md5(F.concat_ws("|", *parts))
    return (F.conv(F.substring(digest, 1, 13), 16, 10).cast("double") + F.lit(0.5)) / F.lit(float(1 << 52))


def fresh(columns: list[str], *names: str) -> list[str]:
    """The names, each with as many underscores as keep it apart from the columns of a caller's table."""
    taken, out = {c.lower() for c in columns}, []
    for n in names:
        while n.lower() in taken:
            n += "_"
        taken.add(n.lower())
        out.append(n)
    return out


def join_counted(rows: DataFrame, table: DataFrame, key: str, many: str, small: int) -> DataFrame:
    """Left join with a table of one row for each key, ``many`` being the key's number of rows.

    Up to ``small`` rows are broadcast.  Of a larger table the hot keys are, those of more rows than
    fit ``small`` times into all (so there are fewer than ``small``); only the other keys move.
    """
    if table.limit(small + 1).count() <= small:
        return rows.join(F.broadcast(table), key, "left")
    bar = max(HOT_ROWS, int(table.agg(F.sum(many).alias("n")).first()["n"]) // small)
    hot = F.broadcast(table.where(F.col(many) > bar))
    warm = rows.join(hot, key)
    rest = rows.join(F.broadcast(table.where(F.col(many) > bar).select(key)), key, "left_anti").join(table.where(F.col(many) <= bar), key, "left")
    return warm.unionByName(rest)


HOT_ROWS = 100_000  # rows of one key that one task takes without a thought


def low_hashes(rows: DataFrame, by: str, counts: dict, most: int) -> DataFrame:
    """Rows whose hash ``h`` is so low that about 2 * ``most`` of each value of ``by`` stay (all, if there are fewer).

    Thins out a sample of the lowest hashes where it is read, before the exact cut meets in one task.
    """
    keep = F.lit(False)
    for value, n in counts.items():
        share = min(1.0, 2.0 * most / max(1, n) + 20.0 / max(1, n))
        top = (1 << 63) - 1 if share == 1.0 else int(-(1 << 63) + share * (1 << 64))
        keep = keep | ((F.col(by) == F.lit(value)) & (F.col("h") <= F.lit(top)))
    return rows.where(keep)
