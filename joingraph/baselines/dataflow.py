"""Baselines on the plain dataflow engine: naive, with edges partitioned beforehand, and a
vertex-message system over edge-cut adjacency lists."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joingraph.operators.superstep import StepLog
from joingraph.plans.session import parts_for
from joingraph.recovery import cut


def _weights(edges: DataFrame) -> DataFrame:
    out = edges.groupBy("src").agg(F.count(F.lit(1)).cast("double").alias("d"))
    return edges.select("src", "dst").join(out, "src").select("src", "dst", (F.lit(1.0) / F.col("d")).alias("w"))


def _rank_loop(vertices: DataFrame, edges: DataFrame, steps: int, damping: float, three_way: bool) -> tuple[DataFrame, list[StepLog]]:
    ids = vertices.select("id")
    ranks, logs = ids.withColumn("rank", F.lit(1.0)), []
    for k in range(steps):
        began = time.perf_counter()
        view = edges.join(ranks.select(F.col("id").alias("src"), F.col("rank").alias("src_rank")), "src")
        if three_way:  # the view holds both ends, whatever the message reads
            view = view.join(ranks.select(F.col("id").alias("dst"), F.col("rank").alias("dst_rank")), "dst").where("dst_rank IS NOT NULL")
        got = view.groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("src_rank") * F.col("w")).alias("s"))
        ranks = cut(ids.join(got, "id", "left").select("id", (F.lit(1 - damping) + damping * F.coalesce("s", F.lit(0.0))).alias("rank")))
        logs.append(StepLog(k + 1, seconds=time.perf_counter() - began))
    return ranks, logs


def _label_loop(vertices: DataFrame, edges: DataFrame, max_steps: int) -> tuple[DataFrame, list[StepLog]]:
    labels, logs = cut(vertices.select("id", F.col("id").alias("label"))), []
    for k in range(max_steps):
        began = time.perf_counter()
        view = edges.join(labels.select(F.col("id").alias("src"), F.col("label").alias("ls")), "src").join(labels.select(F.col("id").alias("dst"), F.col("label").alias("ld")), "dst")
        sent = view.select(F.explode(F.array(F.struct(F.col("dst").alias("id"), F.col("ls").alias("m")), F.struct(F.col("src").alias("id"), F.col("ld").alias("m")))).alias("x")).select("x.*")
        got = sent.groupBy("id").agg(F.min("m").alias("m"))
        new = cut(labels.join(got, "id", "left").select("id", F.least("label", "m").alias("label"), F.coalesce(F.col("m") < F.col("label"), F.lit(False)).alias("moved")))
        moved = new.where("moved").count()
        labels = new.select("id", "label")
        logs.append(StepLog(k + 1, changed=moved, seconds=time.perf_counter() - began))
        if not moved:
            break
    return labels, logs


def naive_pagerank(vertices: DataFrame, edges: DataFrame, steps: int = 20, damping: float = 0.85) -> tuple[DataFrame, list[StepLog]]:
    """Unpartitioned edges, the three-way join each step."""
    return _rank_loop(vertices, _weights(edges), steps, damping, True)


def naive_components(vertices: DataFrame, edges: DataFrame, max_steps: int = 1000) -> tuple[DataFrame, list[StepLog]]:
    return _label_loop(vertices, edges, max_steps)


def _prepared(edges: DataFrame) -> DataFrame:
    parts = parts_for(edges.sparkSession, edges.count())
    return cut(edges.repartition(parts, "src").sortWithinPartitions("src"))


def prepartitioned_pagerank(vertices: DataFrame, edges: DataFrame, steps: int = 20, damping: float = 0.85) -> tuple[DataFrame, list[StepLog]]:
    """Edges placed and written once; everything else as in the naive form."""
    return _rank_loop(vertices, _prepared(_weights(edges)), steps, damping, False)


def prepartitioned_components(vertices: DataFrame, edges: DataFrame, max_steps: int = 1000) -> tuple[DataFrame, list[StepLog]]:
    return _label_loop(vertices, _prepared(edges.select("src", "dst")), max_steps)


def _adjacency(edges: DataFrame, weight: str | None = None) -> DataFrame:
    entry = F.struct("dst", F.col(weight).alias("w")) if weight else F.struct("dst")
    return cut(edges.groupBy("src").agg(F.collect_list(entry).alias("nbrs")))


def _combined(sent: DataFrame, how, combine: bool) -> DataFrame:
    """Reduced messages; without a combiner every message is sorted to its target before any is merged."""
    if combine:
        return sent.groupBy("id").agg(how(F.col("m")).alias("m"))
    return sent.repartition("id").groupBy("id").agg(how(F.col("m")).alias("m"))


def edge_cut_pagerank(vertices: DataFrame, edges: DataFrame, steps: int = 20, damping: float = 0.85, combine: bool = True) -> tuple[DataFrame, list[StepLog]]:
    """Vertices hold their out-edges as a list and push a message along each."""
    adjacency, ids, logs = _adjacency(_weights(edges), "w"), vertices.select("id"), []
    ranks = ids.withColumn("rank", F.lit(1.0))
    for k in range(steps):
        began = time.perf_counter()
        sent = adjacency.join(ranks.withColumnRenamed("id", "src"), "src").select("rank", F.inline("nbrs")).select(F.col("dst").alias("id"), (F.col("rank") * F.col("w")).alias("m"))
        got = _combined(sent, F.sum, combine)
        ranks = cut(ids.join(got, "id", "left").select("id", (F.lit(1 - damping) + damping * F.coalesce("m", F.lit(0.0))).alias("rank")))
        logs.append(StepLog(k + 1, seconds=time.perf_counter() - began))
    return ranks, logs


def edge_cut_components(vertices: DataFrame, edges: DataFrame, combine: bool = True, max_steps: int = 1000) -> tuple[DataFrame, list[StepLog]]:
    """As above with both directions of every edge stored; only vertices whose label moved send."""
    both = edges.select("src", "dst").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst")))
    adjacency, logs = _adjacency(both), []
    state = cut(vertices.select("id", F.col("id").alias("label"), F.lit(True).alias("moved")))
    for k in range(max_steps):
        began = time.perf_counter()
        sent = adjacency.join(state.where("moved").select(F.col("id").alias("src"), "label"), "src").select(F.col("label").alias("m"), F.inline("nbrs")).select(F.col("dst").alias("id"), "m")
        got = _combined(sent, F.min, combine)
        state = cut(state.join(got, "id", "left").select("id", F.least("label", "m").alias("label"), F.coalesce(F.col("m") < F.col("label"), F.lit(False)).alias("moved")))
        changed = state.where("moved").count()
        logs.append(StepLog(k + 1, changed=changed, seconds=time.perf_counter() - began))
        if not changed:
            break
    return state.select("id", "label"), logs
