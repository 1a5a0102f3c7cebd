"""Connected components in few rounds, for long chains and large clusters.

Every round first hangs each vertex's larger neighbours below its least one, then folds each
vertex's smaller neighbours onto the least.  The number of edges never grows and the rounds grow
with the logarithm of the diameter.  Minima are combined on the map side, so a hub sends one row
from each task; the joins back are plain equi-joins whose hot keys Spark may split.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joingraph.recovery import cut, release


def star_components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 60) -> DataFrame:
    """(id, label) for each vertex that is not the least of its component; label is the least id.

    Loops and parallel edges do not matter; rows with a null end are no edges.
    """
    e = cut(edges.select(F.greatest(src, dst).alias("a"), F.least(src, dst).alias("b")).where(F.col(src).isNotNull() & F.col(dst).isNotNull() & (F.col(src) != F.col(dst))).distinct())
    mark = _mark(e)
    if not mark[0]:
        return e.select(F.col("a").alias("id"), F.col("b").alias("label"))
    for _ in range(max_rounds):
        both = e.select(F.col("a").alias("u"), F.col("b").alias("v")).unionByName(e.select(F.col("b").alias("u"), F.col("a").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("w")).select("u", F.least("u", "w").alias("m"))
        hung = both.where("v > u").join(least, "u").select(F.col("v").alias("a"), F.col("m").alias("b")).distinct()
        lowest = hung.groupBy("a").agg(F.min("b").alias("m"))
        folded = hung.join(lowest, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
        e = cut(lowest.select("a", F.col("m").alias("b")).unionByName(folded).distinct())
        now = _mark(e)
        if now == mark:
            release(e.sparkSession)
            return e.select(F.col("a").alias("id"), F.col("b").alias("label"))
        mark = now
    raise RuntimeError(f"components did not settle in {max_rounds} rounds")


def _mark(e: DataFrame) -> tuple:
    return tuple(e.agg(F.count(F.lit(1)), F.bit_xor(F.xxhash64("a", "b"))).first())
