"""Session settings of a loop, restored afterwards."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import SparkSession


@contextmanager
def settings(spark: SparkSession, **values: str) -> Iterator[None]:
    """Runtime settings (dots written as two underscores) for the time of a block."""
    names = {k.replace("__", "."): str(v) for k, v in values.items()}
    before = {k: spark.conf.get(k, None) for k in names}
    for k, v in names.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            if v is None:
                spark.conf.unset(k)
            else:
                spark.conf.set(k, v)


@contextmanager
def loop_settings(spark: SparkSession, partitions: int | None, adaptive: bool = False) -> Iterator[None]:
    """Tables of a loop are made with fixed partitioning: adaptive coalescing would make the next join shuffle them again.

    ``adaptive``: no table keeps a layout from round to round, so partitions may be coalesced by size.
    """
    count = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    with settings(spark, spark__sql__adaptive__enabled=str(adaptive).lower(), spark__sql__shuffle__partitions=str(count)):
        yield
