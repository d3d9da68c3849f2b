"""What a physical plan does: exchanges, broadcasts, joins, Python."""

from __future__ import annotations

import re

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def exchanges(df: DataFrame) -> int:
    """Shuffles of a plan (broadcasts do not count); those inside cached tables are done already."""
    lines, inside = [], None
    for line in physical(df).splitlines():
        depth = len(line) - len(line.lstrip(" :+-*"))
        if inside is not None and depth > inside:
            continue
        inside = depth if "InMemoryRelation" in line else None
        lines.append(line)
    text = "\n".join(lines)
    return len(re.findall(r"(?<!Broadcast)(?<!Reused)Exchange \w+partitioning|Exchange SinglePartition", text))


def broadcasts(df: DataFrame) -> int:
    return len(re.findall(r"BroadcastExchange", physical(df)))


def uses_python(df: DataFrame) -> bool:
    return bool(re.search("Python|Pandas|Arrow", physical(df)))
