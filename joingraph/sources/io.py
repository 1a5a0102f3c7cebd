"""Graphs from files and back: tables in any format, edge lists, bucketed graphs, step snapshots."""

from __future__ import annotations

import json

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.graph import PropertyGraph


def read_graph(spark: SparkSession, vertices: str, edges: str, fmt: str = "parquet", vertex_schema: str | None = None, edge_schema: str | None = None, integrity: str = "strict", **options: str) -> PropertyGraph:
    """A graph of two tables with the columns id and src, dst; give schemas for text formats, since
    inferring them reads the data twice."""

    def load(path: str, schema: str | None) -> DataFrame:
        reader = spark.read.format(fmt).options(**options)
        return (reader.schema(schema) if schema else reader).load(path)

    return PropertyGraph.of(load(vertices, vertex_schema), load(edges, edge_schema), integrity)


def read_edge_list(spark: SparkSession, path: str, bad_lines: str | None = None) -> tuple[PropertyGraph, int]:
    """A graph of lines "src dst [weight]"; # starts a comment.  Lines that are none of these are
    counted, and written to `bad_lines` if given."""
    rows = spark.read.text(path).select(F.trim("value").alias("line")).where("line <> '' AND NOT startswith(line, '#')")
    part = F.split("line", r"[\s,]+")
    parsed = rows.select("line", F.get(part, 0).try_cast("long").alias("src"), F.get(part, 1).try_cast("long").alias("dst"), F.get(part, 2).try_cast("double").alias("weight"), F.size(part).alias("n"))
    bad = (F.col("src").isNull() | F.col("dst").isNull() | (F.col("n") > 3) | ((F.col("n") == 3) & F.col("weight").isNull()))
    lost = parsed.where(bad).select("line")
    if bad_lines:
        lost.write.mode("overwrite").text(bad_lines)
    return PropertyGraph.from_edges(parsed.where(~bad).select("src", "dst", "weight")), lost.count()


def write_graph(g: PropertyGraph, path: str, mode: str = "overwrite") -> dict:
    """Vertices, edges (by partition id, sorted by source) and routing as Parquet, and a manifest."""
    placed = g.placed()
    g.vertices.write.mode(mode).parquet(f"{path}/vertices")
    placed.sortWithinPartitions("pid", "src").write.mode(mode).partitionBy("pid").parquet(f"{path}/edges")
    g.routed().write.mode(mode).parquet(f"{path}/routing")
    facts = {"parts": g.layout.parts, "placement": g.layout.placement.name, "edges": placed.count(), "vertices": g.vertices.count()}
    g.spark.createDataFrame([(json.dumps(facts),)], "value string").coalesce(1).write.mode(mode).text(f"{path}/manifest")
    return facts


def load_graph(spark: SparkSession, path: str) -> PropertyGraph:
    """A written graph; its placement is read, not computed again, and its counts are held against
    the manifest."""
    facts = json.loads(spark.read.text(f"{path}/manifest").first().value)
    v, e = spark.read.parquet(f"{path}/vertices"), spark.read.parquet(f"{path}/edges")
    if (v.count(), e.count()) != (facts["vertices"], facts["edges"]):
        raise ValueError(f"{path} does not hold what its manifest says")
    g = PropertyGraph.of(v, e.drop("pid"), integrity="trust", parts=facts["parts"])
    g.layout.placed = e.select("src", "dst", *[c for c in e.columns if c not in ("src", "dst", "pid")], F.col("pid").cast("int").alias("pid")).repartitionById(facts["parts"], F.col("pid").cast("int")).sortWithinPartitions("pid", "src")
    g.layout.routing = spark.read.parquet(f"{path}/routing").repartition(facts["parts"], "id")
    return g


def write_bucketed(g: PropertyGraph, name: str, buckets: int) -> None:
    """Vertices bucketed by id and edges by src, as catalog tables that join without an exchange."""
    g.vertices.write.mode("overwrite").bucketBy(buckets, "id").sortBy("id").saveAsTable(f"{name}_vertices")
    g.edges.write.mode("overwrite").bucketBy(buckets, "src").sortBy("src").saveAsTable(f"{name}_edges")


def save_step(state: DataFrame, path: str, step: int) -> None:
    state.write.mode("overwrite").parquet(f"{path}/step={step}")


def load_step(spark: SparkSession, path: str) -> tuple[DataFrame, int] | None:
    """The last complete step under `path`, or None."""
    try:  # a step's files show only once its write has been committed
        last = spark.read.parquet(path).agg(F.max("step")).first()[0]
    except AnalysisException as e:
        if e.getCondition() in ("PATH_NOT_FOUND", "UNABLE_TO_INFER_SCHEMA"):  # nothing is there yet
            return None
        raise
    if last is None:
        return None
    return spark.read.parquet(f"{path}/step={last}"), last
