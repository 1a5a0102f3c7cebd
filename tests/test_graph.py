"""Worked examples, variants against each other, invariants and plans of the graph engine."""

import numpy as np
import pytest
from joingraph.baselines import dataflow, local
from joingraph.functions import codec
from joingraph.functions.ids import assign_ids, mix
from joingraph.graph import GraphError, PropertyGraph, integrity_report
from joingraph.operators.components import connected_components, hop_distance
from joingraph.operators import superstep
from joingraph.operators.pagerank import pagerank, weighted
from joingraph.operators.structure import coarsen, count_where, fold_messages, k_core, label_propagation, triangle_count
from joingraph.operators.superstep import Plan, Program
from joingraph.plans.placement import grid_shape, input_blocks, placement_stats, routing, rules
from joingraph.plans.session import loop_settings
from joingraph.recovery import Recovery, cut
from pyspark.sql import functions as F


def graph(spark, ids, edges, vertex="id long", edge="src long, dst long", **kw):
    rows = [(i,) if not isinstance(i, tuple) else i for i in ids]
    return PropertyGraph.of(spark.createDataFrame(rows, vertex), spark.createDataFrame(edges, edge), **kw)


def pairs(df, *columns):
    return sorted(tuple(r[c] for c in columns) for r in df.collect())


@pytest.fixture(scope="module")
def random_graph(spark):
    rng = np.random.default_rng(7)
    e = [(int(a), int(b)) for a, b in zip(rng.integers(0, 60, 150), (rng.random(150) ** 2 * 60).astype(int))]
    return graph(spark, list(range(60)), e, parts=4).place(rules()["grid"], 4)


def test_path_labels(spark):
    g = graph(spark, [1, 2, 3, 4, 5], [(1, 2), (2, 3), (3, 4)])
    labels, logs = connected_components(g, plan=Plan(maintain="delta"))
    assert pairs(labels, "id", "label") == [(1, 1), (2, 1), (3, 1), (4, 1), (5, 5)]
    assert [x.active for x in logs] == [5, 3, 2, 1]
    star, _ = connected_components(g, algorithm="star")
    assert pairs(star, "id", "label") == pairs(labels, "id", "label")


def test_ranks_after_one_step(spark):
    g = graph(spark, [1, 2, 3], [(1, 2), (1, 3), (2, 3), (3, 1)])
    ranks = {r.id: r["rank"] for r in pagerank(g, 1)[0].collect()}
    assert ranks == pytest.approx({1: 1.0, 2: 0.575, 3: 1.425})
    scaled = pagerank(g, 3, scale="probability")[0].agg(F.sum("rank")).first()[0]
    assert scaled == pytest.approx(1.0)


def test_leaves(spark):
    g = graph(spark, [1, 2, 3, 4], [(2, 1), (3, 1), (4, 1)])
    assert {r.id: round(r["rank"], 6) for r in pagerank(g, 2)[0].collect()}[2] == 0.15
    assert pairs(pagerank(g, 1, keep_all=False)[0], "id") == [(1,)]


def test_loops_and_parallel_edges(spark):
    g = graph(spark, [1, 2], [(1, 1), (1, 2), (1, 2)])
    assert pairs(g.degrees("out"), "id", "degree") == [(1, 3)]
    assert pairs(g.degrees("in"), "id", "degree") == [(1, 1), (2, 2)]
    assert pairs(g.degrees("both"), "id", "degree") == [(1, 4), (2, 2)]
    assert pairs(g.neighbors("both", cap=2), "id", "neighbors") == [(1, [1, 1]), (2, [1, 1])]


def test_integrity(spark):
    v = spark.createDataFrame([(1, "a"), (1, "b"), (2, "c"), (None, "d")], "id long, name string")
    e = spark.createDataFrame([(1, 9), (2, 1)], "src long, dst long")
    assert integrity_report(v, e).first().asDict() == {"null_ids": 1, "repeated_ids": 1, "null_ends": 0, "dangling": 1}
    with pytest.raises(GraphError):
        PropertyGraph.of(v, e)
    drop = PropertyGraph.of(v, e, integrity="drop")
    assert pairs(drop.edges, "src", "dst") == [(2, 1)] and pairs(drop.vertices, "id", "name") == [(1, "a"), (2, "c")]
    fill = PropertyGraph.of(v, e, integrity="fill", name="?")
    assert pairs(fill.vertices, "id", "name") == [(1, "a"), (2, "c"), (9, "?")]
    assert pairs(PropertyGraph.from_edges(e, n=0).vertices, "id", "n") == [(1, 0), (2, 0), (9, 0)]


def test_older_followers(spark):
    g = graph(spark, [(1, 10), (2, 20), (3, 30), (4, 40), (5, 20)], [(2, 1), (3, 1), (4, 3), (5, 2), (1, 4)], "id long, age int")
    assert pairs(count_where(g, lambda t: t.src.age > t.dst.age), "id", "n") == [(1, 2), (3, 1)]
    assert pairs(count_where(g, lambda t: t.src.age > t.dst.age, fill=0), "id", "n") == [(1, 2), (2, 0), (3, 1), (4, 0), (5, 0)]


def test_two_triangles(spark):
    e = [(1, 2, 0), (2, 3, 0), (3, 1, 0), (4, 5, 0), (5, 6, 0), (6, 4, 0), (3, 4, 1)]
    g = graph(spark, [(i, i * 10) for i in range(1, 7)], e, "id long, v long", "src long, dst long, bridge int")
    for algorithm in ("star", "labels"):
        c = coarsen(g, lambda t: t.edge.bridge == 0, {"v": F.sum("v")}, algorithm=algorithm)
        assert pairs(c.vertices, "id", "v") == [(1, 60), (4, 150)] and pairs(c.edges, "src", "dst", "bridge") == [(1, 4, 1)]
    assert pairs(triangle_count(g), "id", "triangles") == [(i, 1) for i in range(1, 7)]
    assert pairs(k_core(g, 2).vertices, "id") == [(i,) for i in range(1, 7)]
    assert pairs(k_core(g, 3).vertices, "id") == []
    assert len({r.label for r in label_propagation(g, 4).collect()}) <= 3


def test_structure(spark):
    g = graph(spark, [(i, i % 3) for i in range(8)], [(i, (i * 3) % 8, i) for i in range(8)], "id long, k int", "src long, dst long, w long")
    for restrict in ("rebuild", "mask"):
        s = g.subgraph(F.col("k") > 0, lambda t: (t.src.k < t.dst.k) | (t.edge.w > 6), restrict=restrict)
        s = s.reindex(1.1)
        want = [(i, (i * 3) % 8) for i in range(8) if i % 3 and (i * 3) % 8 % 3 and (i % 3 < (i * 3) % 8 % 3 or i > 6)]
        assert pairs(s.edges, "src", "dst") == sorted(want)
        assert pairs(s.vertices, "id") == [(i,) for i in range(8) if i % 3]
    assert pairs(g.reverse().reverse().edges, "src", "dst") == pairs(g.edges, "src", "dst")
    t = spark.createDataFrame([(1, 5), (2, 6)], "id long, x int")
    assert pairs(g.join_vertices(t, y=F.coalesce("x", F.lit(0))).vertices, "id", "y")[:3] == [(0, 0), (1, 5), (2, 6)]
    assert pairs(g.join_vertices(t, how="inner").edges, "src", "dst") == []
    g.map_vertices(z=F.col("k") + 1).create_views("g")
    assert spark.sql("SELECT sum(src_z * edge_w) AS s FROM g_triplets").first().s == sum((i % 3 + 1) * i for i in range(8))
    assert pairs(g.map_triplets(s=lambda t: t.src.k + t.dst.k).edges, "src", "s")[1] == (1, 1)


def test_elimination_is_seen_in_plans(spark, random_graph):
    plan = lambda df: df._jdf.queryExecution().executedPlan().toString()
    assert "Join" not in plan(random_graph.degrees("in"))
    g = random_graph.map_vertices(a=F.col("id") * 2)
    joins = lambda f: sum(line.count("Join") for line in plan(g.aggregate_messages(to_dst=f)).split("\n") if "Join " in line and "== " not in line)
    assert joins(lambda t: F.lit(1)) == 0
    assert joins(lambda t: t.src.a) == 1 and joins(lambda t: t.src.a + t.dst.a) == 2


PLANS = [dict(), dict(eliminate=False), dict(maintain="delta"), dict(scan="index"), dict(scan="auto"), dict(scan="index", maintain="delta"), dict(ship="broadcast"), dict(ship="shuffle"), dict(cut_every=3, counts=False)]


@pytest.mark.parametrize("plan", PLANS)
def test_plans_agree(random_graph, plan):
    g = random_graph
    want = local.union_find(g.vertices, g.edges)
    assert {r.id: r.label for r in connected_components(g, plan=Plan(**plan))[0].collect()} == want
    ranks = local.pagerank(g.vertices, g.edges, 4)
    got = {r.id: r["rank"] for r in pagerank(g, 4, plan=Plan(**plan))[0].collect()}
    assert got == pytest.approx(ranks, abs=1e-9)


def test_forward_labels_and_hops(random_graph):
    g, best = random_graph, {}
    e = pairs(g.edges, "src", "dst")
    label = {i: i for i in range(60)}
    for _ in range(60):
        for a, b in e:
            label[b] = min(label[b], label[a])
    for plan in ({}, {"scan": "index"}, {"maintain": "delta", "scan": "auto"}):
        assert {r.id: r.label for r in connected_components(g, "forward", plan=Plan(**plan))[0].collect()} == label
    best, level = {0: 0}, 0
    while any(v == level for v in best.values()):
        for a, b in e:
            if best.get(a) == level:
                best.setdefault(b, level + 1)
        level += 1
    hops, logs = hop_distance(g, g.vertices.where("id = 0"), plan=Plan(scan="index"))
    assert {r.id: r.hops for r in hops.collect()} == {i: best.get(i) for i in range(60)}
    assert sum(x.edges_scanned for x in logs) == sum(1 for a, _ in e if a in best)


def test_baselines_agree(random_graph):
    g = random_graph
    want, labels = local.pagerank(g.vertices, g.edges, 3), local.union_find(g.vertices, g.edges)
    for f in (dataflow.naive_pagerank, dataflow.prepartitioned_pagerank, dataflow.edge_cut_pagerank):
        assert {r.id: r["rank"] for r in f(g.vertices, g.edges, 3)[0].collect()} == pytest.approx(want, abs=1e-9)
    for f in (dataflow.naive_components, dataflow.prepartitioned_components, dataflow.edge_cut_components):
        assert {r.id: r.label for r in f(g.vertices, g.edges)[0].collect()} == labels


def test_delta_ranks_stay_in_their_bound(random_graph):
    g, tol = random_graph, 1e-2
    exact = local.pagerank(g.vertices, g.edges, 60)
    got, logs = pagerank(g, 60, tol=tol, mode="delta", plan=Plan())
    error = sum(abs(r["rank"] - exact[r.id]) for r in got.collect())
    assert error <= 60 * tol * 0.85 / 0.15 and logs[-1].active < logs[0].active


@pytest.mark.parametrize("mode", ["checkpoint", "lineage", "replicated"])
def test_recovery(random_graph, mode):
    g = random_graph
    want = local.pagerank(g.vertices, g.edges, 7)
    got = pagerank(g, 7, plan=Plan(recovery=Recovery(mode, every=3, fail_at=4)))[0]
    assert {r.id: r["rank"] for r in got.collect()} == pytest.approx(want, abs=1e-12)


def bits(df):
    return int(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()).bit_length()


def test_planner_numbers_stay_short_in_loops(spark):
    """Sixty joins of a state with itself: the size the planner assumes does not grow with the steps."""
    state = cut(spark.range(61).select("id", F.lit(1).alias("x")))
    seen = []
    for _ in range(60):
        state = cut(state.join(state.withColumnRenamed("x", "y"), "id").select("id", (F.col("x") + 0 * F.col("y")).alias("x")))
        seen.append(bits(state))
    assert set(seen) == {seen[0]} and seen[0] < 20 and state.count() == 61


def test_rare_cuts_keep_plans_short(random_graph):
    """Twelve steps with one cut end, with the ranks of twelve cuts, and leave no blocks behind."""
    blocks = lambda: set(random_graph.spark.sparkContext._jsc.getPersistentRDDs().keySet())
    random_graph.placed()
    before = blocks()
    often, seldom = (dict(pagerank(random_graph, 12, plan=Plan(counts=False, cut_every=k))[0].select("id", "rank").collect()) for k in (1, 12))
    assert often.keys() == seldom.keys()
    assert all(abs(often[i] - seldom[i]) < 1e-9 for i in often)
    assert blocks() <= before


def test_a_cut_keeps_partitioning(spark):
    with loop_settings(spark, 3):
        state = cut(spark.range(100).repartition(3, "id").sortWithinPartitions("id"))
        plan = state.groupBy("id").count()._jdf.queryExecution().executedPlan().toString()
    assert "Exchange" not in plan and "Sort " not in plan


def test_a_step_moves_mirrors_and_messages_only(spark, random_graph):
    """Two exchanges in a PageRank step, and edges in neither; none where no attribute is read but messages."""
    w = weighted(random_graph)
    program = Program(init={"rank": F.lit(1.0)}, to_dst=lambda t: t.src.rank * t.edge.w, agg={"s": F.sum}, receive={"rank": 0.15 + 0.85 * F.coalesce("msg_s", F.lit(0.0))}, idle="run", all_send=True)
    loop = superstep._Loop(w, program, Plan(counts=False))
    with loop_settings(spark, loop.parts):
        state = cut(w.vertices.select("id", F.lit(1.0).alias("rank"), F.lit(True).alias("active"), F.lit(True).alias("changed")).repartition(loop.parts, "id").sortWithinPartitions("id"))
        new = loop._receive(state, loop._messages(loop._views(state, loop._ship(state, None, None), "seq", [])))
        plan = new._jdf.queryExecution().executedPlan().toString()
    assert sum("Exchange" in line and "ReusedExchange" not in line for line in plan.split("\n")) == 2, plan


@pytest.mark.parametrize("first", ["graph", "mask"])
def test_mask_and_graph_share_a_layout(spark, first):
    g = graph(spark, [0, 1, 2, 3], [(0, 1, 1), (1, 2, 0), (2, 3, 1)], edge="src long, dst long, keep int", parts=2)
    mask = g.subgraph(edges=lambda t: t.edge.keep == 1, restrict="mask")
    (g if first == "graph" else mask).placed()
    for plan in (Plan(counts=False), Plan(scan="index", counts=False), Plan(scan="auto", sparse=1.0, counts=False)):
        assert pairs(connected_components(mask, plan=plan)[0], "id", "label") == [(0, 0), (1, 0), (2, 2), (3, 2)]
        assert pairs(connected_components(g, plan=plan)[0], "id", "label") == [(0, 0), (1, 0), (2, 0), (3, 0)]
    hops = lambda x: pairs(hop_distance(x, x.vertices.where("id = 0"))[0], "id", "hops")
    assert hops(mask) == [(0, 0), (1, 1), (2, None), (3, None)] and hops(g) == [(k, k) for k in range(4)]
    deeper = mask.subgraph(F.col("id") != 0, restrict="mask")
    assert pairs(connected_components(deeper)[0], "id", "label") == [(1, 1), (2, 2), (3, 2)]
    assert g.layout.builds["placed"] == 1 and "placed" not in mask.layout.builds and mask.layout.builds["marked"] == 1


def test_sparse_steps_open_few_files(spark):
    n = 400
    g = graph(spark, list(range(n)), [(k, k + 1) for k in range(n - 1)], parts=2)
    hops, logs = hop_distance(g, g.vertices.where("id = 0"), max_steps=4, plan=Plan(scan="auto"))
    assert [x.scan for x in logs] == ["index"] * 4 and all(x.rows_read < n / 8 and x.edges_scanned == 1 for x in logs)
    assert hops.where("hops = 4").first().id == 4


def test_lzf():
    rng = np.random.default_rng(2)
    for data in (b"", b"a", b"abc" * 400, bytes(rng.integers(0, 3, 5000, dtype=np.uint8)), bytes(rng.integers(0, 256, 3000, dtype=np.uint8)), bytes(20000)):
        assert codec.unlzf(codec.lzf(data)) == data
    assert len(codec.lzf(bytes(20000))) < 400


def test_placement(spark, random_graph):
    assert [grid_shape(p) for p in (4, 8, 32, 7)] == [(2, 2), (2, 4), (4, 8), (1, 7)]
    for name, rule in rules(portable=True).items():
        placed = input_blocks(random_graph.edges, 8) if name == "input" else random_graph.edges.withColumn("pid", rule.pid(8))
        stats, r = placement_stats(placed).first(), routing(placed)
        assert stats.edges == 150 and r.groupBy("id", "pid").count().where("count > 1").count() == 0
        if name == "grid":
            assert r.groupBy("id").count().agg(F.max("count")).first()[0] <= 2 + 4 - 1
    g = random_graph.place(rules()["grid"], 4)
    g.placed(), g.placed(), g.with_vertices(g.vertices).routed(), g.routed()
    assert g.layout.builds == {"placed": 1, "routing": 1}


def test_codec(spark):
    values = [0] + [v for k in range(1, 9) for v in ((1 << 7 * k) - 1, 1 << 7 * k)] + [2**63 - 1]
    sizes = [1] + [s for k in range(1, 9) for s in (k, k + 1)] + [9]
    df = spark.createDataFrame([(v,) for v in values], "x long")
    rows = df.select("x", codec.varint_size("x").alias("n"), codec.varint_encode("x").alias("b")).withColumn("y", codec.varint_decode("b")).collect()
    assert [r.n for r in rows] == sizes and all(len(r.b) == r.n and r.y == r.x for r in rows)
    assert codec.decode(codec.encode(np.array(values))).tolist() == values
    blocks = codec.block_sizes(spark.range(4000).select((F.col("id") % 4).alias("pid"), "id", (F.col("id") * 0 + 1.0).alias("rank")), "pid", ["id", "rank"])
    assert all(r.column_bytes < r.row_bytes < r.raw for r in blocks.collect())


def test_ids(spark):
    t = spark.createDataFrame([("b",), ("a",), ("c",), ("a",)], "k string")
    dense, _ = assign_ids(t, "k", "dense")
    assert pairs(dense, "k", "id") == [("a", 0), ("a", 0), ("b", 1), ("c", 2)]
    hashed, collisions = assign_ids(t, "k", "hash")
    assert collisions == 0 and hashed.select("id").distinct().count() == 3
    x = 7 * (1 << 40) + 12345
    assert spark.range(1).select(mix(F.lit(x))).first()[0] == ((x % 2147483647) * 48271 % 2147483647) // 4096


def test_python_reducer(spark, random_graph):
    m = random_graph.edges.select(F.col("dst").alias("id"), F.col("src").alias("m"))
    want = pairs(m.groupBy("id").agg(F.max("m").alias("m")), "id", "m")
    assert pairs(fold_messages(m, max, "long"), "id", "m") == want


def test_empty(spark):
    g = graph(spark, [], [])
    assert pagerank(g, 3)[0].count() == 0 and connected_components(g)[0].count() == 0
    assert connected_components(g, algorithm="star")[0].count() == 0 and g.degrees().count() == 0
    assert triangle_count(g).count() == 0 and coarsen(g, lambda t: F.lit(True), {"n": F.count(F.lit(1))}).vertices.count() == 0
