"""Streams of events as growing graphs: windows of degrees, sessions, duplicates, click-to-purchase
edges, running degrees, and components kept up to date batch by batch."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from joingraph.operators.star_components import star_components

SCHEMA = "event_id LONG, ts TIMESTAMP_NTZ, user_id LONG, event_type STRING, value DOUBLE, props STRING"


def read_events(spark: SparkSession, path: str, files_per_trigger: int = 1, late: str = "1 hour") -> DataFrame:
    """The event files under `path` as a stream with a watermark."""
    stream = spark.readStream.schema(SCHEMA).option("maxFilesPerTrigger", files_per_trigger).parquet(path)
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", late)


def distinct_events(events: DataFrame) -> DataFrame:
    return events.dropDuplicatesWithinWatermark(["event_id"])


def degrees_by_window(events: DataFrame, width: str = "1 hour", slide: str | None = None) -> DataFrame:
    """(start, user_id, degree): events of each user in tumbling or sliding windows."""
    w = F.window("ts", width, slide) if slide else F.window("ts", width)
    return events.groupBy(w.alias("w"), "user_id").agg(F.count(F.lit(1)).alias("degree")).select(F.col("w.start").alias("start"), "user_id", "degree")


def sessions(events: DataFrame, gap: str = "6 hours") -> DataFrame:
    """(user_id, start, end, events): components of each user's gap chain, as session windows."""
    return events.groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("events")).select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "events")


def click_purchase_edges(events: DataFrame, within: str = "1 hour") -> DataFrame:
    """(src, dst): a click and the same user's purchases that follow it in time: a join of two streams
    whose state the watermarks bound."""
    click = events.where("event_type = 'click'").select(F.col("event_id").alias("src"), F.col("user_id").alias("u1"), F.col("ts").alias("t1"))
    bought = events.where("event_type = 'purchase'").select(F.col("event_id").alias("dst"), F.col("user_id").alias("u2"), F.col("ts").alias("t2"))
    return click.join(bought, F.expr(f"u1 = u2 AND t2 > t1 AND t2 <= t1 + INTERVAL {within}")).select("src", "dst")


def with_ranks(events: DataFrame, ranks: DataFrame) -> DataFrame:
    """Events with their user's rank from a static table (id, rank)."""
    return events.join(ranks.withColumnRenamed("id", "user_id"), "user_id", "left")


def running_degrees(events: DataFrame) -> DataFrame:
    """(user_id, degree, last_event): updated with every batch that has events of the user."""

    def update(key: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        degree, last = state.get if state.exists else (0, -1)
        for f in frames:
            degree, last = degree + len(f), max(last, int(f["event_id"].max()))
        state.update((degree, last))
        yield pd.DataFrame({"user_id": [key[0]], "degree": [degree], "last_event": [last]})

    return events.groupBy("user_id").applyInPandasWithState(update, "user_id long, degree long, last_event long", "degree long, last_event long", "update", GroupStateTimeout.NoTimeout)


def merge_components(labels: DataFrame, new_edges: DataFrame) -> DataFrame:
    """(id, label) after new edges: only the components that they touch are contracted again, over
    one vertex for each old component."""
    at = lambda side: labels.select(F.col("id").alias(side), F.col("label").alias(f"l_{side}"))
    e = new_edges.select("src", "dst").join(at("src"), "src", "left").join(at("dst"), "dst", "left")
    e = e.select(F.coalesce("l_src", "src").alias("src"), F.coalesce("l_dst", "dst").alias("dst"))
    moved = star_components(e).withColumnsRenamed({"id": "old", "label": "new"})
    ids = labels.unionByName(new_edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct().join(labels.select("id"), "id", "left_anti").select("id", F.col("id").alias("label")))
    return ids.join(moved, ids.label == moved.old, "left").select("id", F.coalesce("new", "label").alias("label"))


def keep_components(edges: DataFrame, path: str, checkpoint: str):
    """A streaming query that keeps the components of all edges so far under `path`/v=<batch>."""

    def batch(df: DataFrame, n: int) -> None:
        spark = df.sparkSession
        old = spark.read.parquet(f"{path}/v={n - 1}") if n else spark.createDataFrame([], "id long, label long")
        merge_components(old, df).write.mode("overwrite").parquet(f"{path}/v={n}")  # a repeated batch writes the same

    return edges.writeStream.foreachBatch(batch).option("checkpointLocation", checkpoint)
