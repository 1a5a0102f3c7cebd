"""A property graph: a vertex table keyed by id, an edge table keyed by (src, dst), both immutable.

Operators return new graphs and leave their input alone.  Graphs that share an edge table share its
layout: placement, routing and adjacency are built once, when first needed.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from joingraph.plans.placement import GRID, Placement, placement_stats, routing
from joingraph.plans.refs import Expression, trace
from joingraph.plans.session import loop_settings, parts_for
from joingraph.recovery import cut, shared_folder


class GraphError(ValueError):
    """A vertex or edge table breaks a promise; the message holds counts and samples."""


@dataclass(frozen=True)
class Slices:
    """Adjacency rows as files, one folder for each range of ids; `bounds` has (slice, low, high)."""

    path: str
    bounds: DataFrame


@dataclass
class Layout:
    """How one edge table lies: shared by every graph that uses it."""

    placement: Placement = GRID
    parts: int | None = None
    placed: DataFrame | None = None
    routing: DataFrame | None = None
    adjacency: dict[str, DataFrame] = field(default_factory=dict)
    slices: dict[str, Slices] = field(default_factory=dict)
    builds: dict[str, int] = field(default_factory=dict)
    #: A masked graph's layout: the graph that it restricts, and what marks that graph's placed edges.
    base: PropertyGraph | None = None
    mark: Callable[[DataFrame, DataFrame], DataFrame] | None = None

    def _built(self, what: str) -> None:
        self.builds[what] = self.builds.get(what, 0) + 1


@dataclass(frozen=True)
class PropertyGraph:
    vertices_all: DataFrame
    edges_all: DataFrame
    layout: Layout = field(default_factory=Layout)

    # -- construction ---------------------------------------------------------------------------

    @staticmethod
    def of(vertices: DataFrame, edges: DataFrame, integrity: str = "strict", placement: Placement = GRID, parts: int | None = None, order_by: list[str] | None = None, **defaults: object) -> PropertyGraph:
        """A graph of checked tables.

        strict raises on null or repeated ids and on edges without their ends; drop removes such
        edges and keeps one row of each id (the first by `order_by`, else by all columns); fill adds
        missing vertices with `defaults`; trust checks nothing.
        """
        vertices = vertices.select(F.col("id").cast("long").alias("id"), *[c for c in vertices.columns if c != "id"])
        edges = edges.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"), *[c for c in edges.columns if c not in ("src", "dst")])
        layout = Layout(placement, parts)
        if integrity == "trust":
            return PropertyGraph(vertices, edges, layout)
        if integrity == "strict":
            report = integrity_report(vertices, edges).first()
            if any(report[c] for c in ("null_ids", "repeated_ids", "null_ends", "dangling")):
                lost = dangling(vertices, edges).limit(20).collect()
                raise GraphError(f"{report.asDict()}; edges without ends: {[(r.src, r.dst) for r in lost]}")
            return PropertyGraph(vertices, edges, layout)
        rest = [c for c in vertices.columns if c != "id"]
        first = F.min_by(F.struct(*rest), F.struct(*(order_by or rest))) if rest else F.lit(None)
        one = vertices.where("id IS NOT NULL").groupBy("id").agg(first.alias("v"))
        one = one.select("id", *[F.col(f"v.{c}").alias(c) for c in rest])
        ended = edges.where("src IS NOT NULL AND dst IS NOT NULL")
        if integrity == "drop":
            ids = one.select("id")
            return PropertyGraph(one, ended.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi").select(*edges.columns), layout)
        if integrity == "fill":
            types = dict(vertices.dtypes)
            new = _ends(ended).join(one.select("id"), "id", "left_anti").select("id", *[F.lit(defaults.get(c)).cast(types[c]).alias(c) for c in rest])
            return PropertyGraph(one.unionByName(new), ended, layout)
        raise ValueError(f"unknown integrity {integrity!r}")

    @staticmethod
    def from_edges(edges: DataFrame, **defaults: object) -> PropertyGraph:
        """A graph over all ends of the edges, every vertex with the same attributes."""
        ids = _ends(edges.where("src IS NOT NULL AND dst IS NOT NULL"))
        return PropertyGraph.of(ids.select("id", *[F.lit(v).alias(k) for k, v in defaults.items()]), edges, integrity="trust")

    @property
    def spark(self) -> SparkSession:
        return self.vertices_all.sparkSession

    # -- views ----------------------------------------------------------------------------------

    @property
    def vertices(self) -> DataFrame:
        return _visible(self.vertices_all)

    @property
    def edges(self) -> DataFrame:
        return _visible(self.edges_all).drop("pid")

    @property
    def vertex_columns(self) -> list[str]:
        return [c for c in self.vertices_all.columns if c not in ("id", "visible")]

    @property
    def edge_columns(self) -> list[str]:
        return [c for c in self.edges_all.columns if c not in ("src", "dst", "pid", "visible")]

    def triplets(self, src: list[str] | None = None, dst: list[str] | None = None, edge: list[str] | None = None) -> DataFrame:
        """One row for each edge: src_id, dst_id, edge_*, and src_* and dst_* columns; a side of
        which nothing is asked ([]) is not joined.  None asks for all columns."""
        src, dst = (self.vertex_columns if x is None else [c for c in x if c != "id"] for x in (src, dst))
        edge = self.edge_columns if edge is None else edge
        out = self.edges.select(F.col("src").alias("src_id"), F.col("dst").alias("dst_id"), *[F.col(c).alias(f"edge_{c}") for c in edge])
        for side, columns in (("src", src), ("dst", dst)):
            if columns:
                out = out.join(self.vertices.select(F.col("id").alias(f"{side}_id"), *[F.col(c).alias(f"{side}_{c}") for c in columns]), f"{side}_id")
        return out.select("src_id", "dst_id", *[c for c in out.columns if c not in ("src_id", "dst_id")])

    def triplets_for(self, *expressions: Expression | None, eliminate: bool = True) -> tuple[DataFrame, list[Column | None]]:
        """The narrowest triplet view that the expressions can be evaluated on."""
        t, columns = trace(*expressions)
        pick = lambda side: sorted(t.used[side] - {"id", "src", "dst"}) if eliminate else None
        return self.triplets(pick("src"), pick("dst"), pick("edge")), columns

    # -- neighbourhood --------------------------------------------------------------------------

    def aggregate_messages(self, to_dst: Expression | None = None, to_src: Expression | None = None, agg: dict[str, Callable[[Column], Column]] | None = None, send_if: Expression | None = None, eliminate: bool = True) -> DataFrame:
        """(id, aggregates): messages over each triplet, reduced at their target.

        A null message is no message; vertices without messages are absent.  `agg` maps names to
        aggregates of the message column, sum by default.
        """
        agg = agg or {"m": F.sum}
        view, (down, up, guard) = self.triplets_for(to_dst, to_src, send_if, eliminate=eliminate)
        if guard is not None:
            view = view.where(guard)
        if down is not None and up is not None:
            both = F.array(F.struct(F.col("dst_id").alias("id"), down.alias("m")), F.struct(F.col("src_id").alias("id"), up.alias("m")))
            sent = view.select(F.explode(both).alias("x")).select("x.id", "x.m")
        else:
            sent = view.select(F.col("dst_id" if up is None else "src_id").alias("id"), (down if up is None else up).alias("m"))
        return sent.where("m IS NOT NULL").groupBy("id").agg(*[f(F.col("m")).alias(k) for k, f in agg.items()])

    def degrees(self, direction: str = "in") -> DataFrame:
        """(id, degree) of vertices with such edges; no vertex is joined."""
        if direction == "both":
            return self.edges.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("degree"))
        return self.edges.groupBy(F.col("dst" if direction == "in" else "src").alias("id")).agg(F.count(F.lit(1)).alias("degree"))

    def neighbors(self, direction: str = "out", cap: int | None = None) -> DataFrame:
        """(id, neighbors): sorted neighbour ids, one entry for each edge; with `cap` only the least so many."""
        pairs = {"out": self.edges.select(F.col("src").alias("id"), F.col("dst").alias("n")), "in": self.edges.select(F.col("dst").alias("id"), F.col("src").alias("n"))}
        rows = pairs["out"].unionByName(pairs["in"]) if direction == "both" else pairs[direction]
        if cap:  # the least so many are kept on the map side, before a hub's rows meet
            place = F.row_number().over(Window.partitionBy("id").orderBy("n"))
            rows = rows.withColumn("place_", place).where(F.col("place_") <= cap).drop("place_")
        return rows.groupBy("id").agg(F.array_sort(F.collect_list("n")).alias("neighbors"))

    # -- structure ------------------------------------------------------------------------------

    def map_vertices(self, replace_all: bool = False, **exprs: Column) -> PropertyGraph:
        v = self.vertices_all
        if replace_all:
            return replace(self, vertices_all=v.select("id", *[e.alias(k) for k, e in exprs.items()], *[c for c in ("visible",) if c in v.columns]))
        return replace(self, vertices_all=v.withColumns(exprs))

    def map_edges(self, **exprs: Column) -> PropertyGraph:
        return replace(self, edges_all=self.edges_all.withColumns(exprs), layout=Layout(self.layout.placement, self.layout.parts))

    def map_triplets(self, **exprs: Expression) -> PropertyGraph:
        """New edge attributes from expressions over the triplet; only sides that they read are joined."""
        t, columns = trace(*exprs.values())
        view = self.triplets(sorted(t.used["src"] - {"id"}), sorted(t.used["dst"] - {"id"}), None)
        kept = [F.col(f"edge_{c}").alias(c) for c in self.edge_columns if c not in exprs]
        edges = view.select(F.col("src_id").alias("src"), F.col("dst_id").alias("dst"), *kept, *[c.alias(k) for k, c in zip(exprs, columns, strict=True)])
        return replace(self, edges_all=edges, layout=Layout(self.layout.placement, self.layout.parts))

    def join_vertices(self, table: DataFrame, how: str = "left", **exprs: Column) -> PropertyGraph:
        """Attributes from `table` (id, ...): expressions over both tables' columns, null where a
        vertex has no row.  how="inner" keeps only vertices with a row, and edges between them."""
        out = self.vertices.join(table, "id", how)
        kept = [c for c in self.vertex_columns if c not in exprs]
        if not exprs:
            exprs = {c: F.col(c) for c in table.columns if c != "id"}
            kept = [c for c in self.vertex_columns if c not in exprs]
        g = replace(self, vertices_all=out.select("id", *kept, *[e.alias(k) for k, e in exprs.items()]))
        return g if how == "left" else g.without_dangling()

    def join_edges(self, table: DataFrame, **exprs: Column) -> PropertyGraph:
        """Attributes from `table` (src, dst, ...), null where an edge has no row."""
        out = self.edges.join(table, ["src", "dst"], "left")
        exprs = exprs or {c: F.col(c) for c in table.columns if c not in ("src", "dst")}
        kept = [c for c in self.edge_columns if c not in exprs]
        return replace(self, edges_all=out.select("src", "dst", *kept, *[e.alias(k) for k, e in exprs.items()]), layout=Layout(self.layout.placement, self.layout.parts))

    def without_dangling(self) -> PropertyGraph:
        ids = self.vertices.select("id")
        e = self.edges.join(ids.withColumnRenamed("id", "src"), "src", "left_semi").join(ids.withColumnRenamed("id", "dst"), "dst", "left_semi")
        return replace(self, edges_all=e.select("src", "dst", *self.edge_columns), layout=Layout(self.layout.placement, self.layout.parts))

    def subgraph(self, vertices: Column | None = None, edges: Expression | None = None, restrict: str = "rebuild") -> PropertyGraph:
        """Vertices that fulfil a predicate, and edges between them that fulfil a triplet predicate.

        mask keeps both tables and marks what is visible; its layout is the graph's own, whose placed
        edges are marked where they lie and whose routing serves both.  rebuild writes plans of the
        smaller tables.
        """
        keep = F.lit(True) if vertices is None else F.coalesce(vertices, F.lit(False))
        if restrict == "rebuild":
            g = replace(self, vertices_all=self.vertices.where(keep)) if vertices is not None else self
            if vertices is not None:
                g = g.without_dangling()
            if edges is None:
                return g
            t, (test,) = trace(edges)
            view = g.triplets(sorted(t.used["src"] - {"id"}), sorted(t.used["dst"] - {"id"}), None).where(test)
            return replace(g, edges_all=view.select(F.col("src_id").alias("src"), F.col("dst_id").alias("dst"), *[F.col(f"edge_{c}").alias(c) for c in g.edge_columns]), layout=Layout(self.layout.placement, self.layout.parts))
        seen = F.col("visible") if "visible" in self.vertices_all.columns else F.lit(True)
        marked = self.vertices_all.withColumn("visible", seen & keep)
        t, (test,) = trace(edges)
        need = {side: sorted(t.used[side] - {"id"}) for side in ("src", "dst")}
        table = marked.select("id", "visible", *sorted(set(need["src"]) | set(need["dst"])))

        def seen_edges(e: DataFrame, ends: DataFrame, at: list[str]) -> DataFrame:
            """`e` with its column visible; `ends` holds the vertices, by id or by (pid, id)."""
            e = e if "visible" in e.columns else e.withColumn("visible", F.lit(True))
            own = [F.col(c) for c in e.columns if c != "visible"]
            for side in ("src", "dst"):
                named = [F.col("visible").alias(f"{side}_visible_"), *[F.col(c).alias(f"{side}_{c}") for c in need[side]]]
                other = ends.select(*at, F.col("id").alias(side), *named)
                e = e.join(other.hint("shuffle_hash") if at else other, [*at, side])
            e = e.withColumns({f"edge_{c}": F.col(c) for c in t.used["edge"]} | {"src_id": F.col("src"), "dst_id": F.col("dst")})
            ok = F.col("visible") & F.col("src_visible_") & F.col("dst_visible_") & (F.lit(True) if test is None else F.coalesce(test, F.lit(False)))
            return e.select(*own, ok.alias("visible"))

        def placed_edges(placed: DataFrame, routed: DataFrame) -> DataFrame:
            mirrors = table.join(routed, "id").repartitionById(self.layout.parts or 1, F.col("pid"))
            return seen_edges(placed, mirrors, ["pid"]).where("visible").drop("visible")

        layout = Layout(self.layout.placement, self.layout.parts, base=self, mark=placed_edges)
        return replace(self, vertices_all=marked, edges_all=seen_edges(self.edges_all, table, []), layout=layout)

    def reindex(self, threshold: float = 0.5) -> PropertyGraph:
        """The graph without its invisible rows, if the visible share of edges is below `threshold`."""
        if "visible" not in self.edges_all.columns and "visible" not in self.vertices_all.columns:
            return self
        seen = F.count_if("visible") if "visible" in self.edges_all.columns else F.count(F.lit(1))
        n = self.edges_all.agg(F.count(F.lit(1)).alias("all"), seen.alias("seen")).first()
        if n["all"] and n["seen"] / n["all"] >= threshold:
            return self
        return PropertyGraph(self.vertices, self.edges, Layout(self.layout.placement, self.layout.parts))

    def reverse(self) -> PropertyGraph:
        def swap(df: DataFrame | None, a: str, b: str) -> DataFrame | None:
            turn = {a: b, b: a}
            return None if df is None else df.select(*[F.col(turn.get(c, c)).alias(c) for c in df.columns])

        lay = self.layout
        turned = Layout(lay.placement, lay.parts, swap(lay.placed, "src", "dst"), swap(lay.routing, "as_src", "as_dst"))
        if lay.base is not None:  # a masked graph's layout is marked anew from its edges
            turned = Layout(lay.placement, lay.parts)
        return PropertyGraph(self.vertices_all, swap(self.edges_all, "src", "dst"), turned)

    def with_vertices(self, vertices: DataFrame) -> PropertyGraph:
        """Other vertex attributes on the same edges; the layout is shared, nothing moves."""
        return replace(self, vertices_all=vertices)

    def compare(self, other: PropertyGraph, columns: list[str]) -> DataFrame:
        """Both graphs' attributes side by side; null where a graph lacks the vertex."""
        name = lambda g, s: g.vertices.select("id", *[F.col(c).alias(f"{c}_{s}") for c in columns])
        return name(self, "left").join(name(other, "right"), "id", "full")

    # -- layout ---------------------------------------------------------------------------------

    def place(self, placement: Placement | None = None, parts: int | None = None) -> PropertyGraph:
        """The graph with another placement; edges move when they are next needed."""
        return replace(self, layout=Layout(placement or self.layout.placement, parts or self.layout.parts))

    def placed(self) -> DataFrame:
        """Edges with pid, partitioned by it and sorted by source; written once for each layout."""
        lay = self.layout
        if lay.placed is None and lay.base is not None and lay.mark is not None:
            placed, routed = lay.base.placed(), lay.base.routed()
            lay.parts = lay.base.layout.parts
            with loop_settings(self.spark, lay.parts or 1):
                lay.placed = cut(lay.mark(placed, routed))
            lay._built("marked")
        elif lay.placed is None:
            edges = cut(self.edges)  # counted and placed from one copy
            lay.parts = lay.parts or parts_for(self.spark, edges.count())
            with_pid = edges.withColumn("pid", F.pmod(lay.placement.pid(lay.parts), F.lit(lay.parts)).cast("int"))
            with loop_settings(self.spark, lay.parts):  # adaptive plans do not tell how their rows are dealt
                lay.placed = cut(with_pid.repartitionById(lay.parts, F.col("pid")).sortWithinPartitions("pid", "src"))
            lay._built("placed")
        return lay.placed

    def routed(self) -> DataFrame:
        lay = self.layout
        if lay.base is not None:
            return lay.base.routed()
        if lay.routing is None:
            placed = self.placed()
            with loop_settings(self.spark, lay.parts or 1):
                lay.routing = cut(routing(placed).repartition(lay.parts, "id").sortWithinPartitions("id"))
            lay._built("routing")
        return lay.routing

    def adjacent(self, side: str = "src", chunk: int = 1 << 16) -> DataFrame:
        """(pid, side, nbrs): a row for each id of that side in each partition, where the edges lie;
        lists of more than about `chunk` edges are dealt over several rows."""
        lay = self.layout
        if side not in lay.adjacency:
            placed = self.placed()
            rest = [c for c in placed.columns if c not in ("pid", side)]
            n = F.count(F.lit(1)).over(Window.partitionBy("pid", side))
            part = F.pmod(F.xxhash64("src" if side == "dst" else "dst", F.lit(11)), F.ceil(n / F.lit(chunk)))
            grouped = placed.withColumn("part_", part).groupBy("pid", side, "part_").agg(F.collect_list(F.struct(*rest)).alias("nbrs")).drop("part_")
            with loop_settings(self.spark, lay.parts or 1):  # grouped where the edges lie
                lay.adjacency[side] = cut(grouped.sortWithinPartitions("pid", side))
            lay._built("adjacency")
        return lay.adjacency[side]

    def sliced(self, side: str = "src", slices: int = 64) -> Slices:
        """The rows of adjacent() in files by range of their ids, so that a scan opens only the ranges
        that hold an active vertex."""
        lay = self.layout
        if side not in lay.slices:
            rows = self.adjacent(side).select(side, "nbrs")
            dealt = rows.repartitionByRange(slices, side).withColumn("slice", F.spark_partition_id())
            path = shared_folder(self.spark, "slices")
            dealt.sortWithinPartitions(side).write.partitionBy("slice").parquet(path)
            found = self.spark.read.schema(f"{side} long, nbrs {rows.schema['nbrs'].dataType.simpleString()}, slice int").parquet(path)
            bounds = cut(found.groupBy("slice").agg(F.min(side).alias("low"), F.max(side).alias("high")))
            lay.slices[side] = Slices(path, bounds)
            lay._built("slices")
        return lay.slices[side]

    def stats(self) -> DataFrame:
        return placement_stats(self.placed())

    def create_views(self, name: str) -> None:
        """SQL views <name>_vertices, <name>_edges, <name>_triplets."""
        self.vertices.createOrReplaceTempView(f"{name}_vertices")
        self.edges.createOrReplaceTempView(f"{name}_edges")
        self.triplets().createOrReplaceTempView(f"{name}_triplets")


def _visible(df: DataFrame) -> DataFrame:
    return df.where("visible").drop("visible") if "visible" in df.columns else df


def _ends(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def dangling(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """Edges of which an end is null or no vertex."""
    ids = vertices.select("id").where("id IS NOT NULL").distinct().withColumn("found", F.lit(True))
    e = edges.join(ids.withColumnsRenamed({"id": "src", "found": "found_src"}), "src", "left").join(ids.withColumnsRenamed({"id": "dst", "found": "found_dst"}), "dst", "left")
    return e.where("found_src IS NULL OR found_dst IS NULL").select("src", "dst")


def integrity_report(vertices: DataFrame, edges: DataFrame) -> DataFrame:
    """One row: null_ids, repeated_ids (ids with two rows or more), null_ends, dangling."""
    ids = vertices.groupBy("id").agg(F.count(F.lit(1)).alias("n")).agg(F.coalesce(F.sum(F.when(F.col("id").isNull(), F.col("n"))), F.lit(0)).alias("null_ids"), F.count_if(F.col("id").isNotNull() & (F.col("n") > 1)).alias("repeated_ids"))
    nulls = edges.agg(F.count_if(F.col("src").isNull() | F.col("dst").isNull()).alias("null_ends"))
    lost = dangling(vertices, edges).agg(F.count_if(F.col("src").isNotNull() & F.col("dst").isNotNull()).alias("dangling"))
    return reduce(lambda a, b: a.crossJoin(b), (ids, nulls, lost))
