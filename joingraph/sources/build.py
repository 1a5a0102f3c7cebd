"""The graphs that the workloads run on, built from the given tables.

Each builder takes (spark, dir) and returns a PropertyGraph whose promises hold by construction.
Numbering and successor edges use range partitions and the counts before them, never one sorted task.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from joingraph.functions.ids import hashed_id, vid
from joingraph.graph import PropertyGraph
from joingraph.recovery import cut

GAP_SECONDS = 6 * 3600
LINE_CHARS = 40


def _t(spark: SparkSession, where: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{where}/{name}.parquet")


def micros(ts: str | Column) -> Column:
    """Microseconds since 1970 of a timestamp with or without zone; the session's zone is UTC."""
    return F.unix_micros((F.col(ts) if isinstance(ts, str) else ts).cast("timestamp"))


def _graph(v: DataFrame, e: DataFrame) -> PropertyGraph:
    return PropertyGraph.of(v, e, integrity="trust")


def trade(spark: SparkSession, where: str) -> PropertyGraph:
    """Customers buy from suppliers."""
    c = _t(spark, where, "customer").select(vid("customer", "c_custkey").alias("id"), F.lit("customer").alias("kind"), F.col("c_acctbal").alias("acctbal"))
    s = _t(spark, where, "supplier").select(vid("supplier", "s_suppkey").alias("id"), F.lit("supplier").alias("kind"), F.col("s_acctbal").alias("acctbal"))
    lines = _t(spark, where, "lineitem").select("l_orderkey", "l_suppkey", "l_extendedprice", "l_discount")
    orders = _t(spark, where, "orders").select("o_orderkey", "o_custkey")
    sold = lines.join(orders, lines.l_orderkey == orders.o_orderkey).groupBy("o_custkey", "l_suppkey")
    e = sold.agg(F.count(F.lit(1)).alias("n_lines"), F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("revenue"))
    return _graph(c.unionByName(s), e.select(vid("customer", "o_custkey").alias("src"), vid("supplier", "l_suppkey").alias("dst"), "n_lines", "revenue"))


def basket(spark: SparkSession, where: str, least_quantity: float | None = None) -> PropertyGraph:
    """Orders hold parts; with a least quantity only those lines count, and only their ends are vertices."""
    lines = _t(spark, where, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    if least_quantity is not None:
        lines = lines.where(F.col("l_quantity") >= least_quantity)
    e = lines.groupBy("l_orderkey", "l_partkey").agg(F.sum("l_quantity").alias("qty"))
    e = e.select(vid("order", "l_orderkey").alias("src"), vid("part", "l_partkey").alias("dst"), "qty")
    if least_quantity is not None:
        return PropertyGraph.from_edges(e)
    o = _t(spark, where, "orders").select(vid("order", "o_orderkey").alias("id"), F.lit("order").alias("kind"), F.col("o_totalprice").alias("price"))
    p = _t(spark, where, "part").select(vid("part", "p_partkey").alias("id"), F.lit("part").alias("kind"), F.col("p_retailprice").alias("price"))
    return _graph(o.unionByName(p), e)


def follow(spark: SparkSession, where: str) -> PropertyGraph:
    """A skewed social graph: customers follow the customer that the cube of a bought part's key points to."""
    c = _t(spark, where, "customer")
    v = c.select(vid("customer", "c_custkey").alias("id"), F.col("c_acctbal").alias("acctbal"), F.col("c_nationkey").alias("nation"), F.col("c_mktsegment").alias("segment"))
    n = c.agg(F.max("c_custkey") + 1).first()[0]
    p = _t(spark, where, "part").agg(F.max("p_partkey") + 1).first()[0]
    lines, orders = _t(spark, where, "lineitem").select("l_orderkey", "l_partkey"), _t(spark, where, "orders").select("o_orderkey", "o_custkey")
    k = F.col("l_partkey")
    to = F.expr(f"CAST(CAST(l_partkey AS BIGINT) * l_partkey * l_partkey * {n} div {p**3} AS BIGINT)") if n and p**3 * n < 2**63 else F.floor(F.pow(k / F.lit(float(p)), 3) * F.lit(float(n))).cast("long")
    pairs = lines.join(orders, lines.l_orderkey == orders.o_orderkey).select(F.col("o_custkey").alias("a"), to.alias("b")).where("a <> b").distinct()
    return _graph(v, pairs.select(vid("customer", "a").alias("src"), vid("customer", "b").alias("dst")))


def links(spark: SparkSession, where: str) -> DataFrame:
    """(page_id, url, href): one row for each link of each page."""
    hrefs = F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))
    return _t(spark, where, "pages").select("page_id", "url", F.explode(hrefs).alias("href"))


HOST = r"^[a-z]+://([^/?#]+)"
DOMAIN = r"([^.]+\.[^.]+)$"


def web(spark: SparkSession, where: str) -> PropertyGraph:
    """Pages link to site-relative paths; path ids are hashes of the string."""
    pages = _t(spark, where, "pages").select("page_id", "url", F.regexp_extract("url", HOST, 1).alias("host"))
    v = pages.select(vid("page", "page_id").alias("id"), "url", "host", F.regexp_extract("host", DOMAIN, 1).alias("domain"))
    e = links(spark, where).groupBy("page_id", "href").agg(F.count(F.lit(1)).alias("n"))
    paths = e.select(hashed_id("href").alias("id"), F.col("href").alias("url")).distinct().select("id", "url", F.lit(None).cast("string").alias("host"), F.lit(None).cast("string").alias("domain"))
    return _graph(v.unionByName(paths), e.select(vid("page", "page_id").alias("src"), hashed_id("href").alias("dst"), "n"))


def geo(spark: SparkSession, where: str) -> PropertyGraph:
    """Customers and suppliers belong to nations, nations to regions."""
    kinds = [("customer", "c_custkey", "c_name"), ("supplier", "s_suppkey", "s_name"), ("nation", "n_nationkey", "n_name"), ("region", "r_regionkey", "r_name")]
    v = None
    for kind, key, name in kinds:
        part = _t(spark, where, kind).select(vid(kind, key).alias("id"), F.lit(kind).alias("kind"), F.col(name).alias("name"))
        v = part if v is None else v.unionByName(part)
    e = None
    for kind, key, up, ref in (("customer", "c_custkey", "nation", "c_nationkey"), ("supplier", "s_suppkey", "nation", "s_nationkey"), ("nation", "n_nationkey", "region", "n_regionkey")):
        part = _t(spark, where, kind).select(vid(kind, key).alias("src"), vid(up, ref).alias("dst"), F.lit(f"{kind}_{up}").alias("edge_type"))
        e = part if e is None else e.unionByName(part)
    return _graph(v, e)


def session(spark: SparkSession, where: str) -> PropertyGraph:
    """An event points to the same user's next one if that comes within six hours."""
    ev = _t(spark, where, "events")
    v = ev.select(vid("event", "event_id").alias("id"), "user_id", "ts", "event_type")
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    nxt = ev.select("event_id", F.lead("event_id").over(w).alias("next_id"), (micros(F.lead("ts").over(w)) - micros("ts")).alias("gap"))
    e = nxt.where(F.col("gap") <= GAP_SECONDS * 1_000_000)
    return _graph(v, e.select(vid("event", "event_id").alias("src"), vid("event", "next_id").alias("dst"), "gap"))


def numbered(df: DataFrame, *order: str) -> DataFrame:
    """`df` with row_no 0, 1, ... in this order, from range partitions and the counts before each."""
    placed = cut(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumns({"part_": F.spark_partition_id(), "row_": F.monotonically_increasing_id() % F.lit(1 << 33)}))
    counts = placed.groupBy("part_").agg(F.count(F.lit(1)).alias("n"))
    before = counts.select("part_", F.coalesce(F.sum("n").over(Window.orderBy("part_").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("before"))
    return placed.join(F.broadcast(before), "part_").withColumn("row_no", F.col("before") + F.col("row_")).drop("part_", "row_", "before")


def transition(spark: SparkSession, where: str) -> PropertyGraph:
    """The user of an event points to the user of the next event over all; a multigraph with loops."""
    ev = numbered(_t(spark, where, "events").select("ts", "event_id", "user_id"), "ts", "event_id")
    nxt = ev.select((F.col("row_no") - 1).alias("row_no"), F.col("user_id").alias("next_user"))
    e = ev.join(nxt, "row_no").select(vid("customer", "user_id").alias("src"), vid("customer", "next_user").alias("dst"), "ts")
    v = ev.select(vid("customer", "user_id").alias("id")).distinct()
    return _graph(v, e)


def dialog(spark: SparkSession, where: str) -> PropertyGraph:
    """A turn points to the next turn of its conversation."""
    c = _t(spark, where, "conversations").select(vid("conversation", F.col("conv_id") * 1000 + F.col("turn")).alias("id"), "conv_id", "turn", "role", F.length("text").cast("long").alias("n_chars"))
    e = c.select(F.col("id").alias("src"), (F.col("id") + 1).alias("dst")).join(c.select(F.col("id").alias("dst")), "dst", "left_semi")
    return _graph(c, e.select("src", "dst"))


def copies(spark: SparkSession, where: str) -> PropertyGraph:
    """The first document that holds a line points to the others: a star for each shared line."""
    docs = _t(spark, where, "documents")
    lines = docs.select("doc_id", F.explode(F.array_distinct(F.split("text", "\n"))).alias("line")).where(F.length("line") >= LINE_CHARS)
    lines = lines.select("doc_id", F.conv(F.substring(F.md5("line"), 1, 14), 16, 10).cast("long").alias("line"))
    first = lines.groupBy("line").agg(F.min("doc_id").alias("first_id"), F.max("doc_id").alias("last_id")).where("first_id < last_id")
    e = lines.join(first, "line").where("doc_id > first_id").select(vid("document", "first_id").alias("src"), vid("document", "doc_id").alias("dst"), "line")
    ids = e.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    marks = _t(spark, where, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
    v = docs.select(vid("document", "doc_id").alias("id"), "doc_id", "lang", "source").join(ids, "id", "left_semi").join(marks, "doc_id", "left")
    return _graph(v.select("id", "lang", "source", "quality", "toxic"), e)


def knn(spark: SparkSession, where: str, k: int = 5, block: int = 4096) -> PropertyGraph:
    """Each vector points to its k nearest by cosine, ties by id.  Blocks of vectors meet block by
    block, so a task holds two blocks; each side sends its k best of a block, and those are merged."""
    import numpy as np
    import pandas as pd

    vecs = _t(spark, where, "embeddings").select("vec_id", "embedding", "label")
    blocks = max(1, -(-vecs.count() // block))
    b = vecs.select("vec_id", "embedding", F.pmod(F.xxhash64("vec_id"), F.lit(blocks)).cast("int").alias("b"))
    left = b.withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).select(F.col("b").alias("i"), F.col("o").alias("j"), "vec_id", "embedding")
    right = b.withColumn("o", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))).select(F.col("o").alias("i"), F.col("b").alias("j"), "vec_id", "embedding")

    def best(a: pd.DataFrame, c: pd.DataFrame) -> pd.DataFrame:
        if not len(a) or not len(c):
            return pd.DataFrame({"src": [], "dst": [], "cosine": []}).astype({"src": "int64", "dst": "int64", "cosine": "float64"})
        x, y = (np.array(t["embedding"].tolist(), np.float64) for t in (a, c))
        x, y = (m / np.maximum(np.linalg.norm(m, axis=1, keepdims=True), 1e-300) for m in (x, y))
        s = np.round(x @ y.T, 9)
        src, dst = a["vec_id"].to_numpy(), c["vec_id"].to_numpy()
        s[src[:, None] == dst[None, :]] = -np.inf
        order = np.lexsort((np.broadcast_to(dst, s.shape), -s), axis=1)[:, :k]
        keep = np.take_along_axis(s, order, 1)
        out = pd.DataFrame({"src": np.repeat(src, order.shape[1]), "dst": dst[order].ravel(), "cosine": keep.ravel()})
        return out[np.isfinite(out["cosine"])]

    pairs = left.groupBy("i", "j").cogroup(right.groupBy("i", "j")).applyInPandas(best, "src long, dst long, cosine double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("cosine"), "dst"))
    e = pairs.withColumn("r", rank).where(F.col("r") <= k).select("src", "dst", "cosine")
    return _graph(vecs.select(F.col("vec_id").alias("id"), "label"), e)


def from_query(spark: SparkSession, vertices_sql: str, edges_sql: str, integrity: str = "strict") -> PropertyGraph:
    """A graph of two SQL queries: (id, ...) and (src, dst, ...)."""
    return PropertyGraph.of(spark.sql(vertices_sql), spark.sql(edges_sql), integrity)


GRAPHS: dict[str, Callable[[SparkSession, str], PropertyGraph]] = {
    "trade": trade,
    "basket": basket,
    "basket47": lambda s, d: basket(s, d, 47),
    "basket45": lambda s, d: basket(s, d, 45),
    "follow": follow,
    "web": web,
    "geo": geo,
    "session": session,
    "transition": transition,
    "dialog": dialog,
    "copies": copies,
    "knn": knn,
}
