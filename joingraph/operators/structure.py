"""Coarsening, label propagation, triangles and cores, composed from graph operators."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from joingraph.graph import PropertyGraph
from joingraph.operators.components import connected_components
from joingraph.operators.star_components import star_components
from joingraph.plans.refs import Expression, trace
from joingraph.recovery import cut


def coarsen(g: PropertyGraph, contract: Expression, vertex_agg: dict[str, Column], loops: str = "keep", merge_edges: dict[str, Column] | None = None, algorithm: str = "star") -> PropertyGraph:
    """One vertex for each component of the edges that fulfil `contract`.

    vertex_agg: aggregates over the merged vertices' columns.  Other edges are linked anew; those
    inside one component are loops, kept unless loops="drop"; merge_edges (aggregates over edge
    columns) makes one edge of parallel ones.
    """
    t, (test,) = trace(contract)
    view = g.triplets(sorted(t.used["src"] - {"id"}), sorted(t.used["dst"] - {"id"}), None)
    view = view.withColumn("joins_", F.coalesce(test, F.lit(False)))
    inner = view.where("joins_").select(F.col("src_id").alias("src"), F.col("dst_id").alias("dst"))
    if algorithm == "star":
        found = star_components(inner)
        labels = cut(g.vertices.select("id").join(found, "id", "left").select("id", F.coalesce("label", "id").alias("label")))
    else:
        labels = cut(connected_components(PropertyGraph(g.vertices.select("id"), inner))[0])
    vertices = g.vertices.join(labels, "id").groupBy("label").agg(*[a.alias(k) for k, a in vertex_agg.items()]).withColumnRenamed("label", "id")
    to = lambda side: labels.select(F.col("id").alias(f"{side}_id"), F.col("label").alias(side))
    rest = view.where("NOT joins_").join(to("src"), "src_id").join(to("dst"), "dst_id")
    if loops == "drop":
        rest = rest.where("src <> dst")
    edges = rest.select("src", "dst", *[F.col(f"edge_{c}").alias(c) for c in g.edge_columns])
    if merge_edges is not None:
        edges = edges.groupBy("src", "dst").agg(*[a.alias(k) for k, a in merge_edges.items()])
    return PropertyGraph(vertices, edges)


def label_propagation(g: PropertyGraph, steps: int = 5) -> DataFrame:
    """(id, label): in each step a vertex takes the label most frequent over its neighbours, counted
    by edges, the least of equals; vertices without edges keep their own."""
    ends = cut(g.edges.where("src <> dst").select(F.explode(F.array(F.struct(F.col("src").alias("id"), F.col("dst").alias("n")), F.struct(F.col("dst").alias("id"), F.col("src").alias("n")))).alias("x")).select("x.*"))
    labels = g.vertices.select("id", F.col("id").alias("label"))
    for _ in range(steps):
        votes = ends.join(labels.withColumnRenamed("id", "n"), "n").groupBy("id", "label").agg(F.count(F.lit(1)).alias("c"))
        best = votes.groupBy("id").agg(F.max_by("label", F.struct("c", -F.col("label"))).alias("best"))
        labels = cut(labels.join(best, "id", "left").select("id", F.coalesce("best", "label").alias("label")))
    return labels


def triangle_count(g: PropertyGraph) -> DataFrame:
    """(id, triangles) over the simple undirected graph.  Edges point from the end of lower degree to
    the higher, so no vertex pairs up more than about sqrt(2 |E|) neighbours."""
    pairs = g.edges.where("src <> dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct()
    degree = pairs.select(F.explode(F.array("a", "b")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("d"))
    ranked = pairs.join(degree.withColumnsRenamed({"id": "a", "d": "da"}), "a").join(degree.withColumnsRenamed({"id": "b", "d": "db"}), "b")
    up = F.struct("da", "a") < F.struct("db", "b")
    e = cut(ranked.select(F.when(up, F.col("a")).otherwise(F.col("b")).alias("u"), F.when(up, F.col("b")).otherwise(F.col("a")).alias("v"), F.when(up, F.col("db")).otherwise(F.col("da")).alias("dv")))
    wedge = e.alias("x").join(e.alias("y"), "u").where(F.struct("x.dv", "x.v") < F.struct("y.dv", "y.v")).select("u", F.col("x.v").alias("v"), F.col("y.v").alias("w"))
    closed = wedge.join(e.select(F.col("u").alias("v"), F.col("v").alias("w")), ["v", "w"])
    counts = closed.select(F.explode(F.array("u", "v", "w")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("t"))
    return g.vertices.select("id").join(counts, "id", "left").select("id", F.coalesce("t", F.lit(0)).alias("triangles"))


def k_core(g: PropertyGraph, k: int, max_rounds: int = 1000) -> PropertyGraph:
    """The largest subgraph in which each vertex has k edge ends or more."""
    edges, n = cut(g.edges.select("src", "dst", *g.edge_columns)), -1
    for _ in range(max_rounds):
        ends = edges.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("d")).where(F.col("d") >= k).select("id")
        edges = cut(edges.join(ends.withColumnRenamed("id", "src"), "src", "left_semi").join(ends.withColumnRenamed("id", "dst"), "dst", "left_semi"))
        now = edges.count()
        if now == n:
            break
        n = now
    ids = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    vertices = g.vertices if k <= 0 else g.vertices.join(ids, "id", "left_semi")
    return PropertyGraph(vertices, edges)


def count_where(g: PropertyGraph, test: Expression, fill: int | None = None) -> DataFrame:
    """(id, n): in-edges whose triplet fulfils `test`; vertices without such edges are absent, or `fill`."""
    counts = g.aggregate_messages(to_dst=lambda t: F.when(test(t), F.lit(1)), agg={"n": F.count})
    if fill is None:
        return counts
    return g.vertices.select("id").join(counts, "id", "left").select("id", F.coalesce("n", F.lit(fill).cast("long")).alias("n"))


Reducer = Callable[[object, object], object]


def fold_messages(messages: DataFrame, merge: Reducer, kind: str) -> DataFrame:
    """(id, m) by a commutative, associative Python function over messages (id, m): first within
    partitions, then once for each id, so a hub receives one row from each task."""
    import pandas as pd

    def fold(values) -> object:
        it = iter(values)
        out = next(it)
        for v in it:
            out = merge(out, v)
        return out

    def local(batches):
        held: dict = {}
        for pdf in batches:
            for i, m in zip(pdf["id"].tolist(), pdf["m"].tolist(), strict=True):
                held[i] = merge(held[i], m) if i in held else m
            if len(held) > 1_000_000:
                yield pd.DataFrame({"id": list(held), "m": list(held.values())})
                held = {}
        yield pd.DataFrame({"id": list(held), "m": list(held.values())})

    schema = f"id long, m {kind}"
    part = messages.where("m IS NOT NULL").select("id", "m").mapInPandas(local, schema)
    return part.groupBy("id").applyInPandas(lambda pdf: pd.DataFrame({"id": pdf["id"].iloc[:1], "m": [fold(pdf["m"].tolist())]}), schema)
