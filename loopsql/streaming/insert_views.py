"""A grouped aggregate kept up to date by micro-batches, each one an insertion.

The state is versioned: a batch writes the next version and then moves the pointer, and a batch
that is delivered again finds its number in the state and changes nothing.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..incremental.groupby_rules import Grouping


class MaintainedView:
    def __init__(self, spark: SparkSession, folder: str, grouping: Grouping):
        self.spark, self.folder, self.grouping = spark, folder.rstrip("/"), grouping

    def _done(self) -> int:
        """Number of the last version that was written whole; -1 without one."""
        jvm = self.spark.sparkContext._jvm
        where = jvm.org.apache.hadoop.fs.Path(self.folder)
        fs = where.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration())
        if not fs.exists(where):
            return -1
        names = [s.getPath().getName() for s in fs.listStatus(where)]
        return max((int(n[1:]) for n in names if n.startswith("v") and fs.exists(jvm.org.apache.hadoop.fs.Path(f"{self.folder}/{n}/_SUCCESS"))), default=-1)

    def state(self) -> DataFrame | None:
        n = self._done()
        return self.spark.read.parquet(f"{self.folder}/v{n}") if n >= 0 else None

    def insert(self, batch: DataFrame, number: int) -> None:
        if number <= self._done():
            return
        old = self.state()
        new = self.grouping.state(batch) if old is None else self.grouping.insert(old, batch)
        new.write.mode("overwrite").parquet(f"{self.folder}/v{number}")

    def result(self) -> DataFrame | None:
        state = self.state()
        return None if state is None else self.grouping.result(state)

    def follow(self, stream: DataFrame, checkpoint: str) -> StreamingQuery:
        """Starts to maintain the view over a stream; rows beyond a watermark are dropped before they get here."""
        return stream.writeStream.foreachBatch(self.insert).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_counts(stream: DataFrame, time_col: str, window: str, late: str, *keys: str) -> DataFrame:
    """Counts by time window and keys; rows later than ``late`` behind the newest are dropped."""
    stream = stream.withColumn(time_col, F.col(time_col).cast("timestamp"))  # watermarks take no zoneless times
    return stream.withWatermark(time_col, late).groupBy(F.window(time_col, window).alias("w"), *keys).agg(F.count("*").alias("n"))
