"""Edge placement: the partition of each edge as a column expression."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from joingraph.functions.ids import mix

PAIR = 1000003


@dataclass(frozen=True)
class Placement:
    """A named rule (src, dst, parts) -> partition id.  `portable` rules use the hash that the SQL
    oracles can compute; production rules use Spark's."""

    name: str
    rule: Callable[[Column, Column, int], Column] | None

    def pid(self, parts: int, src: str = "src", dst: str = "dst") -> Column:
        return F.spark_partition_id() if self.rule is None else self.rule(F.col(src), F.col(dst), parts).cast("int")


def grid_shape(parts: int) -> tuple[int, int]:
    """Rows and columns whose product is exactly `parts`, as near to square as can be, rows <= columns."""
    rows = next(r for r in range(int(parts**0.5), 0, -1) if parts % r == 0)
    return rows, parts // rows


def _hash(portable: bool) -> Callable[[Column], Column]:
    return mix if portable else lambda c: F.xxhash64(c)


def rules(portable: bool = False) -> dict[str, Placement]:
    h = _hash(portable)
    pair = (lambda a, b: mix(mix(a) * F.lit(PAIR) + mix(b))) if portable else (lambda a, b: F.xxhash64(a, b))

    def grid(s: Column, t: Column, parts: int) -> Column:
        rows, cols = grid_shape(parts)
        return F.pmod(h(s), F.lit(rows)) * cols + F.pmod(h(t), F.lit(cols))

    return {
        "input": Placement("input", None),
        "random": Placement("random", lambda s, t, p: F.pmod(pair(s, t), F.lit(p))),
        "undirected": Placement("undirected", lambda s, t, p: F.pmod(pair(F.least(s, t), F.greatest(s, t)), F.lit(p))),
        "source": Placement("source", lambda s, t, p: F.pmod(h(s), F.lit(p))),
        "target": Placement("target", lambda s, t, p: F.pmod(h(t), F.lit(p))),
        "grid": Placement("grid", grid),
    }


def by_expression(name: str, rule: Callable[[Column, Column, int], Column]) -> Placement:
    """A placement of the user's own, such as one by domain."""
    return Placement(name, rule)


INPUT, RANDOM, RANDOM_UNDIRECTED, BY_SOURCE, BY_TARGET, GRID = rules().values()


def routing(placed: DataFrame) -> DataFrame:
    """(id, pid, as_src, as_dst): the partitions that hold edges of each vertex."""
    ends = placed.select(F.explode(F.array(F.struct(F.col("src").alias("id"), "pid", F.lit(True).alias("s"), F.lit(False).alias("t")), F.struct(F.col("dst").alias("id"), "pid", F.lit(False).alias("s"), F.lit(True).alias("t")))).alias("x")).select("x.*")
    return ends.groupBy("id", "pid").agg(F.bool_or("s").alias("as_src"), F.bool_or("t").alias("as_dst"))


def input_blocks(edges: DataFrame, parts: int) -> DataFrame:
    """`edges` with pid by position: the order of (src, dst) cut into `parts` equal blocks.  Ranks come
    from range partitions and the counts of those before, not from one sorted task."""
    from pyspark.sql import Window

    ordered = edges.repartitionByRange("src", "dst").sortWithinPartitions("src", "dst").withColumns({"part_": F.spark_partition_id(), "row_": F.monotonically_increasing_id() % F.lit(1 << 33)})
    counts = ordered.groupBy("part_").agg(F.count(F.lit(1)).alias("n"))
    before = counts.select("part_", F.coalesce(F.sum("n").over(Window.orderBy("part_").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"), F.sum("n").over(Window.partitionBy()).alias("total"))
    return ordered.join(F.broadcast(before), "part_").withColumn("pid", F.floor((F.col("before") + F.col("row_")) * parts / F.col("total")).cast("int")).drop("part_", "row_", "before", "total")


def placement_stats(placed: DataFrame) -> DataFrame:
    """One row: vertices, edges, replicas, source and target mirrors, replication factor, balance."""
    r = routing(placed)
    mirrors = r.agg(F.count(F.lit(1)).alias("replicas"), F.count_if("as_src").alias("src_mirrors"), F.count_if("as_dst").alias("dst_mirrors"))
    ids = r.select("id").distinct().agg(F.count(F.lit(1)).alias("vertices"))
    load = placed.groupBy("pid").agg(F.count(F.lit(1)).alias("n")).agg(F.sum("n").alias("edges"), F.max("n").alias("largest"))
    return mirrors.crossJoin(ids).crossJoin(load).select("vertices", "edges", "replicas", "src_mirrors", "dst_mirrors", F.round(F.col("replicas") / F.col("vertices"), 6).alias("replication"), "largest")
