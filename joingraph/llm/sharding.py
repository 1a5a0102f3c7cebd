"""Sharding by a k-d tree over metadata, with DataFrame functions alone.

Rows of equal text form one atomic group.  A node that is to hold m shards is cut at the weighted
quantile m1 / m (m1 = m // 2) along the dimension whose values, scaled to the whole table's range,
spread widest in it; equal values are told apart by the group's hash, so a cut can fall inside the
rows of one source.  A cut takes two counting passes over the groups (16 bits of the value, then 16
bits of the hash).  Each group carries its node; one row for each node comes to the driver, and goes
back as a broadcast table of cuts, so plans do not grow with the leaves.  A group heavier than a
shard's share gets a shard of its own, and the tree shares out the rest.

Defined results: a null text has no bytes and groups with the empty text; null metadata counts as
the least value; repeated rows get slots of their own; an empty table gives no rows.
"""

from __future__ import annotations

import json

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from joingraph.llm.common import cut, table

BINS = 1 << 16
ROWS_PER_SLOT_RUN = 50_000


#: Levels between two cuts of the groups' lineage.
LEVELS_TO_A_CUT = 6


def _rows(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """`rows` as a frame, one for each node or shard at most, for a broadcast.  They come as one JSON
    literal, so a plan does not grow with their number."""
    names = [x.split()[0] for x in schema.split(", ")]
    literal = F.lit(json.dumps([dict(zip(names, r, strict=True)) for r in rows]))
    kind = ", ".join(":".join(x.split()) for x in schema.split(", "))
    return F.broadcast(spark.range(1).select(F.inline(F.from_json(literal, f"array<struct<{kind}>>"))))


def text_dims(lang: str = "lang", source: str = "source", n_chars: str = "n_chars") -> dict[str, Column]:
    """The metadata of `documents` as numbers: names by their first seven bytes, lengths by logarithm."""
    ordinal = lambda c: F.coalesce(F.conv(F.rpad(F.hex(F.encode(F.substring(F.col(c), 1, 7), "UTF-8")), 14, "0"), 16, 10).cast("double"), F.lit(0.0))
    return {"lang": ordinal(lang), "source": ordinal(source), "n_chars": F.coalesce(F.log1p(F.col(n_chars).cast("double")), F.lit(0.0))}


def _pick(binned: DataFrame) -> dict[int, tuple[int, float, float]]:
    """For each node the first bin at which its running weight reaches the goal: (bin, weight before
    it, weight with it).  `binned`: node, bin, weight, before (running weight at the start), goal."""
    sums = binned.groupBy("node", "bin", "before", "goal").agg(F.sum("weight").alias("w"))
    run = F.sum("w").over(Window.partitionBy("node").orderBy("bin").rowsBetween(Window.unboundedPreceding, 0))
    hit = sums.withColumn("upto", run + F.col("before")).where(F.col("upto") >= F.col("goal"))
    rows = hit.groupBy("node").agg(F.min_by(F.struct("bin", "w", "upto"), F.col("bin")).alias("b")).collect()
    return {r.node: (r.b.bin, r.b.upto - r.b.w, r.b.upto) for r in rows}


def _split(groups: DataFrame, wide: dict[int, int], dims: list[str]) -> tuple[DataFrame, dict[int, int]]:
    """`groups` with the nodes of `wide` (number of shards by first shard) cut in two, and the nodes
    that are still to be cut.  A node is named by its first shard."""
    spark = groups.sparkSession
    spans = groups.groupBy("node").agg(F.sum("weight").alias("w"), *[f(d).alias(f"{f.__name__}_{d}") for d in dims for f in (F.min, F.max)]).collect()
    of = {r.node: r for r in spans if r.node in wide}
    axis = {i: max(range(len(dims)), key=lambda k, r=r: (r[f"max_{dims[k]}"] - r[f"min_{dims[k]}"], -k)) for i, r in of.items()}
    goal = {i: float(r.w) * (wide[i] // 2) / wide[i] for i, r in of.items()}
    value = F.get(F.array(*dims), F.col("axis"))
    tail = F.shiftrightunsigned(F.col("h"), 48).cast("int")
    start = _rows(spark, [(i, axis[i], 0.0, goal[i]) for i in of], "node int, axis int, before double, goal double")
    first = _pick(groups.join(start, "node").withColumn("bin", value))
    inner = _rows(spark, [(i, axis[i], first[i][0], first[i][1], goal[i]) for i in of], "node int, axis int, edge int, before double, goal double")
    second = _pick(groups.join(inner, "node").where(value == F.col("edge")).withColumn("bin", tail))
    cuts, left = [], {}
    for i, (at, low, high) in second.items():
        right = i + wide[i] // 2
        nearer = at + (high - goal[i] <= goal[i] - low)  # the nearer side of the last bin
        cuts.append((i, axis[i], first[i][0], int(nearer), right))
        left |= {i: wide[i] // 2, right: wide[i] - wide[i] // 2}
    sides = _rows(spark, cuts, "node int, axis int, edge int, nearer int, right int")
    stays = (value < F.col("edge")) | ((value == F.col("edge")) & (tail < F.col("nearer")))
    node = F.when(F.col("right").isNull() | stays, F.col("node")).otherwise(F.col("right"))
    out = groups.join(sides, "node", "left").select(*[node.alias(c) if c == "node" else c for c in groups.columns])
    return out, {i: m for i, m in left.items() if m > 1}


def kd_shards(docs: DataFrame, dims: dict[str, Column], shards: int | None = None, target_bytes: int | None = None, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row for each document: doc_id, size, text_crc32, shard, slot (gapless in its shard).

    Give the number of leaves, or the bytes that a leaf should reach.
    """
    text = F.coalesce(F.col(text_col).cast("string"), F.lit(""))
    size = F.octet_length(text).cast("long") + 1
    named = {f"dim_{i}": c for i, c in enumerate(dims.values())}
    rows = cut(docs.select(F.col(id_col).cast("long").alias("doc_id"), size.alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), F.xxhash64(text).alias("h"), *[c.alias(k) for k, c in named.items()]))
    bounds = rows.agg(F.sum("size").alias("bytes"), F.count(F.lit(1)).alias("n"), *[f(k).alias(f"{f.__name__}_{k}") for k in named for f in (F.min, F.max)]).first()
    total = int(bounds.bytes or 0)
    shards = shards or max(1, -(-total // int(target_bytes)))
    scaled = {k: (F.floor((F.min(k) - F.lit(bounds[f"min_{k}"])) / F.lit((bounds[f"max_{k}"] - bounds[f"min_{k}"]) or 1.0) * (BINS - 1)).cast("int") if total else F.lit(0)).alias(k) for k in named}
    groups = cut(rows.groupBy("h", "text_crc32", "size").agg(F.sum("size").cast("double").alias("weight"), *scaled.values()))

    alone, left, share = [], float(total), shards
    for r in groups.orderBy(F.desc("weight"), "h").limit(shards).collect():
        if share > 1 and r.weight * share > left:
            alone.append(r)
            left, share = left - r.weight, share - 1
    key = ["h", "text_crc32", "size"]
    own = _rows(docs.sparkSession, [(r.h, r.text_crc32, r["size"], i) for i, r in enumerate(alone)], "h long, text_crc32 long, size long, own int")
    mine = groups.join(own, key, "left")
    given = mine.where("own IS NOT NULL").select(*key, F.col("own").alias("shard"))
    tree = mine.where("own IS NULL").drop("own").withColumn("node", F.lit(len(alone)))
    wide, level = ({len(alone): share} if share > 1 else {}), 0
    while wide:
        tree, wide = _split(tree, wide, list(named))
        level += 1
        tree = cut(tree) if wide and level % LEVELS_TO_A_CUT == 0 else tree
    placed = rows.join(given.unionAll(tree.select(*key, F.col("node").alias("shard"))), key)

    # slots: rows are numbered in runs of bounded length, and runs start where the ones before end
    runs = max(64, -(-int(bounds.n) // ROWS_PER_SLOT_RUN))
    placed = placed.withColumn("run", F.pmod(F.xxhash64("doc_id"), F.lit(runs)))
    counts = placed.groupBy("shard", "run").agg(F.count(F.lit(1)).alias("n"))
    ahead = F.sum("n").over(Window.partitionBy("shard").orderBy("run").rowsBetween(Window.unboundedPreceding, -1))
    starts = counts.select("shard", "run", F.coalesce(ahead, F.lit(0)).alias("start"))
    within = F.row_number().over(Window.partitionBy("shard", "run").orderBy("doc_id", "h")) - 1
    return placed.join(starts, ["shard", "run"]).select("doc_id", "size", "text_crc32", "shard", (F.col("start") + within).cast("long").alias("slot"))


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All documents in shards 0 to 15 of nearly equal bytes."""
    out = kd_shards(table(spark, sf_dir, "documents"), text_dims(), shards=16)
    return out.withColumns({"law": F.lit("bytes"), "grown_shard": F.lit(None).cast("int")})
