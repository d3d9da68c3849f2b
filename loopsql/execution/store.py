"""Where versions of loop tables live.

``memory``: cached blocks that spill to executor disks; every few versions a reliable checkpoint
cuts the lineage.  ``checkpoint``: a reliable checkpoint for each version.  ``dfs``: a Parquet
table for each version, old ones removed.  All three survive the loss of an executor.
"""

from __future__ import annotations

import tempfile
import uuid

import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..algebra.lower import Heavy

KINDS = ("memory", "checkpoint", "dfs")
CUT_EVERY = 3  # a version that is read twice doubles the next one's logical plan


def ensure_checkpoint_dir(spark: SparkSession) -> str:
    """The shared folder of the cluster; a private one only where none is configured and Spark is local."""
    sc = spark.sparkContext
    wanted = sc.getConf().get("spark.checkpoint.dir")
    if sc.getCheckpointDir() is None:
        if not wanted and not sc.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir has to name a folder that all nodes share")
        sc.setCheckpointDir(wanted or f"file://{tempfile.mkdtemp(prefix='loop-checkpoint-')}")
    return wanted or sc.getCheckpointDir()


class Store:
    def __init__(self, spark: SparkSession, kind: str = "memory"):
        if kind not in KINDS:
            raise ValueError(f"store is one of {', '.join(KINDS)}")
        self.spark, self.kind = spark, kind
        self.root = ensure_checkpoint_dir(spark)
        self.versions: dict[str, int] = {}
        self.held: dict[str, list[tuple[DataFrame | None, str | None]]] = {}

    def put(self, name: str, df: DataFrame, keep: int = 2, cut: bool | None = None, lazy: bool = False) -> DataFrame:
        """Materialises a new version; versions older than the last ``keep`` are freed.

        ``lazy``: a version kept in memory is only marked, and made by the first job that reads it.
        """
        n = self.versions[name] = self.versions.get(name, -1) + 1
        cached = path = None
        if self.kind == "dfs":
            path = f"{self.root.rstrip('/')}/loops/{name}-{uuid.uuid4().hex}"
            df.write.parquet(path)
            out = self.spark.read.schema(df.schema).parquet(path)
        elif self.kind == "checkpoint" or cut or (cut is None and n % CUT_EVERY == CUT_EVERY - 1):
            out = df.checkpoint(eager=True)
        else:
            out = cached = df.persist(StorageLevel.MEMORY_AND_DISK)
            if not lazy:
                out.count()
        held = self.held.setdefault(name, [])
        held.append((cached, path))
        while len(held) > keep:
            self._free(*held.pop(0))
        return out

    def few(self, name: str, df: DataFrame, most: int, **options) -> tuple[DataFrame, pa.Table | None]:
        """A new version of a table that may be small, and its rows if there are at most ``most``.

        In memory, few rows are the version: a local table, made by one job and without lineage.  A
        store of files keeps each version, and its rows are read once.
        """
        out = df if self.kind == "memory" else self.put(name, df, **options)
        rows = out.limit(most + 1).toArrow()  # of checked size; the limit holds in each task, too
        if rows.num_rows > most:
            return (self.put(name, df, **options) if self.kind == "memory" else out), None
        return (self.spark.createDataFrame(rows, df.schema) if self.kind == "memory" else out), rows

    def _free(self, cached: DataFrame | None, path: str | None) -> None:
        if cached is not None:
            cached.unpersist()
        if path is not None:
            where = self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)

    def view(self, name: str, df: DataFrame, keys: tuple[str, ...], partitions: int) -> DataFrame:
        """A constant table, made once; partitioned and sorted by the loop's join key, so that the join neither shuffles nor sorts it."""
        return self._view(name, df.repartition(partitions, *keys).sortWithinPartitions(*keys) if keys else df)

    def _view(self, name: str, df: DataFrame) -> DataFrame:
        out = df.persist(StorageLevel.MEMORY_AND_DISK)
        out.count()
        self.held.setdefault(f"view:{name}", []).append((out, None))
        return out

    def split_view(self, name: str, df: DataFrame, key: str, partitions: int, hub_rows: int) -> tuple[DataFrame, Heavy | None]:
        """A view by ``key``, apart from the rows of hubs: keys of more than ``hub_rows`` rows and of more than twice a fair share.

        Hubs' rows would all lie in one task.  They are dealt out evenly instead, and as each weighs
        over two shares there are fewer than half as many hubs as partitions.
        """
        view = self.view(name, df, (key,), partitions)
        counts = view.groupBy(F.col(key).alias("__heavy")).agg(F.count("*").alias("n"))  # lies by key already
        seen = counts.agg(F.max("n").alias("most"), F.sum("n").alias("rows")).first()
        share = max(hub_rows, 2 * (seen["rows"] or 0) // partitions)
        if (seen["most"] or 0) <= share:
            return view, None
        hubs = self._view(name, counts.where(F.col("n") > share).select("__heavy"))
        on = F.col(key) == F.col("__heavy")
        light = self._view(name, view.join(F.broadcast(hubs), on, "left_anti"))
        rows = self._view(name, view.join(F.broadcast(hubs), on, "left_semi").repartition(partitions))
        self._free(*self.held[f"view:{name}"].pop(0))
        return light, Heavy(rows, key, hubs, True)

    def release(self, *but: str) -> None:
        """Frees everything except the newest versions of the named tables."""
        for name, held in self.held.items():
            last = held[-1:] if name in but else []
            for item in held[: len(held) - len(last)]:
                self._free(*item)
            self.held[name] = last
