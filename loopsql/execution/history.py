"""What each iteration did."""

from __future__ import annotations

from dataclasses import asdict, dataclass, fields

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession


@dataclass
class Iteration:
    iteration: int
    seconds: float = 0.0
    unconverged: int = 0
    delta_rows: int = 0
    l1_delta: float = 0.0
    dropped_mass: float = 0.0
    rows_read: int = 0  # from files and cached blocks
    rows_shuffled: int = 0
    rows_written: int = 0  # to files
    bytes_read: int = 0
    bytes_shuffled: int = 0
    bytes_written: int = 0
    fallback_keys: int = 0
    distance_evals: int = 0
    storage_bytes: int = 0


class Meter:
    """What the tasks of a span of time read, shuffled and wrote, from the counters that Spark keeps of its stages."""

    def __init__(self, spark: SparkSession):
        self.sc = spark.sparkContext._jsc.sc()
        self.seen = self._last()

    def _last(self) -> int:
        return int(self.sc.dagScheduler().nextStageId())

    def take(self, row: Iteration) -> None:
        """Adds the counters of the stages since the last call to an iteration."""
        self.sc.listenerBus().waitUntilEmpty()
        first, self.seen = self.seen, self._last()
        store = self.sc.statusStore()
        for stage in range(first, self.seen):
            if (found := _attempt(store, stage)) is not None:
                row.rows_read += found.inputRecords()
                row.rows_shuffled += found.shuffleWriteRecords()
                row.rows_written += found.outputRecords()
                row.bytes_read += found.inputBytes()
                row.bytes_shuffled += found.shuffleWriteBytes()
                row.bytes_written += found.outputBytes()


def _attempt(store, stage: int):
    try:
        return store.lastStageAttempt(stage)
    except Py4JJavaError:  # a stage that was planned but never ran
        return None


def as_frame(spark: SparkSession, rows: list[Iteration]) -> DataFrame:
    kinds = {"int": "long", "float": "double"}
    schema = ", ".join(f"{f.name} {kinds[str(f.type)]}" for f in fields(Iteration))
    return spark.createDataFrame([tuple(asdict(r).values()) for r in rows], schema)


def storage_bytes(spark: SparkSession) -> int:
    """Bytes of cached blocks, in memory and on disk."""
    return sum(i.memSize() + i.diskSize() for i in spark.sparkContext._jsc.sc().getRDDStorageInfo())
