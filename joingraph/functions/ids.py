"""Vertex ids: disjoint ranges for each kind of entity, the placement hash, ids for other keys."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

SPAN = 1 << 40
# The kinds of vertices and the number of each
KINDS = {"region": 1, "nation": 2, "customer": 3, "supplier": 4, "part": 5, "order": 6, "event": 7, "page": 8, "path": 9, "document": 10, "line": 11, "conversation": 12}
#: Ids of hashed strings start here, above all kinds.
HASHED = 1 << 60


def vid(kind: str, key: Column | str) -> Column:
    """Id of the entity of `kind` with this integer key."""
    key = F.col(key) if isinstance(key, str) else key
    return key.cast("long") + F.lit(KINDS[kind] * SPAN)


def hashed_id(key: Column | str) -> Column:
    """Id of a string key: 56 bits of its MD5, which every SQL engine has."""
    return F.conv(F.substring(F.md5(key), 1, 14), 16, 10).cast("long") + F.lit(HASHED)


def mix(x: Column | str) -> Column:
    """Multiplicative scramble that is exact in 64 bits on any engine; low bits are dropped, since
    they repeat the input's."""
    x = F.col(x) if isinstance(x, str) else x
    prime = F.lit(2147483647)
    return F.floor(F.pmod(F.pmod(x, prime) * F.lit(48271), prime) / F.lit(4096)).cast("long")


def vid_sql(kind: str, key: str) -> str:
    return f"(CAST({key} AS BIGINT) + {KINDS[kind] * SPAN})"


def hashed_id_sql(key: str) -> str:
    return f"(CAST('0x' || substr(md5({key}), 1, 14) AS BIGINT) + {HASHED})"


def mix_sql(x: str) -> str:
    return f"(((({x}) % 2147483647) * 48271 % 2147483647) // 4096)"


def assign_ids(table: DataFrame, key: str, mode: str = "hash", kind: str = "document", into: str = "id") -> tuple[DataFrame, int]:
    """`table` with an id for each value of `key`, and the number of values that collide.

    hash: 64-bit hash of the key; collisions are counted.  tagged: the kind's range plus an integer
    key.  dense: 0, 1, ... in key order, by ranks within range partitions and the counts before them.
    """
    if mode == "tagged":
        return table.withColumn(into, vid(kind, key)), 0
    if mode == "hash":
        out = table.withColumn(into, F.xxhash64(key))
        facts = out.agg(F.count_distinct(key).alias("k"), F.count_distinct(into).alias("i")).first()
        return out, facts.k - facts.i
    if mode != "dense":
        raise ValueError(f"unknown mode {mode!r}")
    values = table.select(key).where(F.col(key).isNotNull()).distinct().repartitionByRange(key).sortWithinPartitions(key)
    placed = values.withColumns({"part_": F.spark_partition_id(), "row_": F.monotonically_increasing_id() % F.lit(1 << 33)})
    counts = placed.groupBy("part_").agg(F.count(F.lit(1)).alias("n"))  # a row for each partition
    before = counts.select("part_", F.coalesce(F.sum("n").over(Window.orderBy("part_").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    ids = placed.join(F.broadcast(before), "part_").select(key, (F.col("before") + F.col("row_")).alias(into))
    return table.join(ids, key), 0


def register(spark: SparkSession) -> None:
    """SQL functions of this module for SQL users."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION placement_mix(x BIGINT) RETURNS BIGINT RETURN CAST(floor(pmod(pmod(x, 2147483647) * 48271, 2147483647) / 4096) AS BIGINT)")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION vertex_id(kind INT, k BIGINT) RETURNS BIGINT RETURN kind * {SPAN} + k")
