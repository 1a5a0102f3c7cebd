"""Settings that hold while a loop runs, and are put back after it."""

from __future__ import annotations

from collections.abc import Iterator
from contextlib import contextmanager

from pyspark.sql import SparkSession

#: Edges of one partition.
EDGES_EACH = 2_000_000


@contextmanager
def loop_settings(spark: SparkSession, parts: int) -> Iterator[None]:
    """In a loop every step must be planned alike and keep the partitioning of the one before:
    adaptive execution forgets it, and a join on (pid, id) is served by a partitioning on pid."""
    held = {
        "spark.sql.adaptive.enabled": "false",
        "spark.sql.requireAllClusterKeysForCoPartition": "false",
        "spark.sql.autoBroadcastJoinThreshold": "-1",
        "spark.sql.shuffle.partitions": str(parts),
    }
    before = {k: spark.conf.get(k, None) for k in held}
    try:
        for k, v in held.items():
            spark.conf.set(k, v)
        yield
    finally:
        for k, v in before.items():
            spark.conf.set(k, v) if v is not None else spark.conf.unset(k)


def parts_for(spark: SparkSession, edges: int) -> int:
    return max(spark.sparkContext.defaultParallelism, -(-edges // EDGES_EACH))
