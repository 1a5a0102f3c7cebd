"""Named queries: one for each method, variant, baseline, measure and workload, with its SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.baselines import dataflow
from joingraph.functions.codec import varint_size, varint_size_sql
from joingraph.functions.ids import SPAN, vid
from joingraph.graph import PropertyGraph, integrity_report
from joingraph.operators.components import connected_components, hop_distance
from joingraph.operators.pagerank import pagerank, weighted
from joingraph.operators.structure import coarsen, count_where, k_core, label_propagation, triangle_count
from joingraph.operators.superstep import Plan, Program, StepLog, run_gas, run_supersteps
from joingraph.plans.placement import by_expression, grid_shape, input_blocks, placement_stats, routing, rules
from joingraph.sources.build import GRAPHS, micros
from joingraph.workloads.graph_sql import components_ctes, graph_ctes, pagerank_sql, pid_sql

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None) -> Callable[[Query], Query]:
    def keep(f: Query) -> Query:
        QUERIES[name] = f
        if sql is not None:
            ORACLES[name] = sql
        return f

    return keep


def _table(spark: SparkSession, where: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{where}/{name}.parquet")


def _rank(df: DataFrame) -> DataFrame:
    return df.select("id", F.round("rank", 6).alias("rank"))


# -- graph views --------------------------------------------------------------------------------


def _stats(g: PropertyGraph) -> DataFrame:
    out, into = g.degrees("out"), g.degrees("in")
    one = g.edges.agg(F.count(F.lit(1)).alias("edges"), F.count_if(F.col("src") == F.col("dst")).alias("loops"))
    pairs = g.edges.select("src", "dst").distinct().agg(F.count(F.lit(1)).alias("distinct_edges"))
    v = g.vertices.select("id").agg(F.count(F.lit(1)).alias("vertices"))
    top = lambda d, n: d.agg(F.coalesce(F.max("degree"), F.lit(0)).alias(f"max_{n}"), F.count(F.lit(1)).alias(f"with_{n}"))
    return v.crossJoin(one).crossJoin(pairs).crossJoin(top(out, "out")).crossJoin(top(into, "in"))


for _name in ("trade", "basket", "follow", "web", "geo", "session", "transition", "dialog", "copies"):
    query(
        f"graph_stats_{_name}",
        f"WITH {graph_ctes(_name)}, o AS (SELECT count(*) AS n FROM {_name}_e GROUP BY src), i AS (SELECT count(*) AS n FROM {_name}_e GROUP BY dst) "
        f"SELECT (SELECT count(*) FROM {_name}_v) AS vertices, (SELECT count(*) FROM {_name}_e) AS edges, (SELECT count(*) FROM {_name}_e WHERE src = dst) AS loops, "
        f"(SELECT count(*) FROM (SELECT DISTINCT src, dst FROM {_name}_e)) AS distinct_edges, (SELECT max(n) FROM o) AS max_out, (SELECT count(*) FROM o) AS with_out, (SELECT max(n) FROM i) AS max_in, (SELECT count(*) FROM i) AS with_in",
    )(lambda s, d, n=_name: _stats(GRAPHS[n](s, d)))


@query("triplets_trade", f"WITH {graph_ctes('trade')} SELECT e.src AS src_id, e.dst AS dst_id, a.acctbal AS src_acctbal, b.acctbal AS dst_acctbal, n_lines AS edge_n_lines FROM trade_e e JOIN trade_v a ON a.id = e.src JOIN trade_v b ON b.id = e.dst")
def _triplets_trade(s, d):
    return GRAPHS["trade"](s, d).triplets(["acctbal"], ["acctbal"], ["n_lines"])


@query("from_edges_fill", f"WITH {graph_ctes('geo')} SELECT id, CASE WHEN kind = 'nation' THEN name ELSE 'unknown' END AS name FROM geo_v WHERE id IN (SELECT src FROM geo_e UNION SELECT dst FROM geo_e) OR kind = 'nation'")
def _fill(s, d):
    g = GRAPHS["geo"](s, d)
    return PropertyGraph.of(g.vertices.where("kind = 'nation'").select("id", "name"), g.edges, integrity="fill", name="unknown").vertices


@query("integrity_report", f"WITH {graph_ctes('geo')} SELECT CAST(0 AS BIGINT) AS null_ids, (SELECT count(*) FROM geo_v WHERE kind = 'nation') AS repeated_ids, CAST(0 AS BIGINT) AS null_ends, (SELECT count(*) FROM geo_e WHERE edge_type = 'nation_region') AS dangling")
def _integrity(s, d):
    g = GRAPHS["geo"](s, d)
    v = g.vertices.where("kind <> 'region'")
    return integrity_report(v.unionByName(v.where("kind = 'nation'")), g.edges)


@query("reverse_degrees", f"WITH {graph_ctes('trade')} SELECT src AS id, count(*) AS degree FROM trade_e GROUP BY src")
def _reverse(s, d):
    return GRAPHS["trade"](s, d).reverse().degrees("in")


# -- neighbour aggregates -----------------------------------------------------------------------

for _dir, _sql in (("in", "SELECT dst AS id FROM follow_e"), ("out", "SELECT src AS id FROM follow_e"), ("both", "SELECT src AS id FROM follow_e UNION ALL SELECT dst FROM follow_e")):
    query(f"degrees_{_dir}", f"WITH {graph_ctes('follow')} SELECT id, count(*) AS degree FROM ({_sql}) GROUP BY id")(lambda s, d, k=_dir: GRAPHS["follow"](s, d).degrees(k))

_FOLLOW_TRIPLETS = "follow_e e JOIN follow_v a ON a.id = e.src JOIN follow_v b ON b.id = e.dst"


@query("older_followers", f"WITH {graph_ctes('follow')} SELECT v.id, coalesce(n, 0) AS n FROM follow_v v LEFT JOIN (SELECT e.dst, count(*) AS n FROM {_FOLLOW_TRIPLETS} WHERE a.acctbal > b.acctbal GROUP BY e.dst) x ON x.dst = v.id")
def _older(s, d):
    return count_where(GRAPHS["follow"](s, d), lambda t: t.src.acctbal > t.dst.acctbal, fill=0)


@query("no_message_absent", f"WITH {graph_ctes('follow')} SELECT e.dst AS id, count(*) AS n FROM {_FOLLOW_TRIPLETS} WHERE a.acctbal > 9000 GROUP BY e.dst")
def _absent(s, d):
    return count_where(GRAPHS["follow"](s, d), lambda t: t.src.acctbal > 9000)


@query("max_neighbour_balance", f"WITH {graph_ctes('trade')} SELECT e.src AS id, max(v.acctbal) AS top FROM trade_e e JOIN trade_v v ON v.id = e.dst GROUP BY e.src")
def _max_balance(s, d):
    return GRAPHS["trade"](s, d).aggregate_messages(to_src=lambda t: t.dst.acctbal, agg={"top": F.max})


@query("revenue_by_supplier", f"WITH {graph_ctes('trade')} SELECT dst AS id, round(sum(revenue), 4) AS revenue, count(*) AS customers FROM trade_e GROUP BY dst")
def _revenue(s, d):
    out = GRAPHS["trade"](s, d).aggregate_messages(to_dst=lambda t: t.edge.revenue, agg={"revenue": F.sum, "customers": F.count})
    return out.withColumn("revenue", F.round("revenue", 4))


@query("messages_both_sides", f"WITH {graph_ctes('basket')} SELECT id, sum(qty) AS total, count(*) AS n FROM (SELECT src AS id, qty FROM basket_e UNION ALL SELECT dst, qty FROM basket_e) GROUP BY id")
def _both(s, d):
    return GRAPHS["basket"](s, d).aggregate_messages(to_dst=lambda t: t.edge.qty, to_src=lambda t: t.edge.qty, agg={"total": F.sum, "n": F.count})


@query("neighbour_argmax", f"WITH {graph_ctes('follow')} SELECT id, best FROM (SELECT e.dst AS id, e.src AS best, row_number() OVER (PARTITION BY e.dst ORDER BY a.acctbal DESC, e.src) AS r FROM {_FOLLOW_TRIPLETS}) WHERE r = 1")
def _argmax(s, d):
    out = GRAPHS["follow"](s, d).aggregate_messages(to_dst=lambda t: F.struct(t.src.acctbal.alias("a"), (-t.src.id).alias("k")), agg={"m": F.max})
    return out.select("id", (-F.col("m.k")).alias("best"))


@query("neighbour_list", f"WITH {graph_ctes('geo')} SELECT dst AS id, string_agg(CAST(src AS VARCHAR), ',' ORDER BY src) AS neighbors FROM geo_e GROUP BY dst")
def _list(s, d):
    return GRAPHS["geo"](s, d).neighbors("in").select("id", F.array_join(F.col("neighbors").cast("array<string>"), ",").alias("neighbors"))


# -- structure ----------------------------------------------------------------------------------


@query("subgraph_vertices", f"WITH {graph_ctes('follow')} SELECT e.src, e.dst FROM {_FOLLOW_TRIPLETS} WHERE a.nation < 10 AND b.nation < 10")
def _sub_v(s, d):
    return GRAPHS["follow"](s, d).subgraph(F.col("nation") < 10).edges


@query("subgraph_triplet", f"WITH {graph_ctes('trade')} SELECT e.src, e.dst, n_lines FROM trade_e e JOIN trade_v a ON a.id = e.src JOIN trade_v b ON b.id = e.dst WHERE a.acctbal > 0 AND b.acctbal > 0 AND a.acctbal > b.acctbal AND n_lines > 1")
def _sub_t(s, d):
    return GRAPHS["trade"](s, d).subgraph(F.col("acctbal") > 0, lambda t: (t.src.acctbal > t.dst.acctbal) & (t.edge.n_lines > 1)).edges.select("src", "dst", "n_lines")


@query("mask_then_reindex", ORACLES["subgraph_triplet"])
def _mask(s, d):
    g = GRAPHS["trade"](s, d).subgraph(F.col("acctbal") > 0, lambda t: (t.src.acctbal > t.dst.acctbal) & (t.edge.n_lines > 1), restrict="mask")
    return g.reindex(0.9).edges.select("src", "dst", "n_lines")


_SPENT = "SELECT o_custkey + 3298534883328 AS id, max(o_totalprice) AS spent FROM orders WHERE o_orderpriority = '1-URGENT' GROUP BY o_custkey"


def _spent(s, d):
    return _table(s, d, "orders").where("o_orderpriority = '1-URGENT'").groupBy(vid("customer", "o_custkey").alias("id")).agg(F.max("o_totalprice").alias("spent"))


@query("join_vertices_left", f"WITH {graph_ctes('follow')} SELECT v.id, acctbal, coalesce(spent, 0) + acctbal AS worth FROM follow_v v LEFT JOIN ({_SPENT}) x ON x.id = v.id")
def _join_left(s, d):
    return GRAPHS["follow"](s, d).join_vertices(_spent(s, d), worth=F.coalesce("spent", F.lit(0)) + F.col("acctbal")).vertices.select("id", "acctbal", "worth")


@query("join_vertices_inner", f"WITH {graph_ctes('follow')}, x AS ({_SPENT}) SELECT src, dst FROM follow_e WHERE src IN (SELECT id FROM x JOIN follow_v USING (id)) AND dst IN (SELECT id FROM x JOIN follow_v USING (id))")
def _join_inner(s, d):
    return GRAPHS["follow"](s, d).join_vertices(_spent(s, d), how="inner").edges


@query("join_edges_left", f"WITH {graph_ctes('trade')} SELECT e.src, e.dst, n_lines, coalesce(back, 0) AS back FROM trade_e e LEFT JOIN (SELECT o_custkey + {3 * SPAN} AS src, l_suppkey + {4 * SPAN} AS dst, count(*) AS back FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' GROUP BY 1, 2) r ON r.src = e.src AND r.dst = e.dst")
def _join_edges(s, d):
    lines, orders = _table(s, d, "lineitem").where("l_returnflag = 'R'"), _table(s, d, "orders")
    back = lines.join(orders, lines.l_orderkey == orders.o_orderkey).groupBy(vid("customer", "o_custkey").alias("src"), vid("supplier", "l_suppkey").alias("dst")).agg(F.count(F.lit(1)).alias("back"))
    return GRAPHS["trade"](s, d).join_edges(back, back=F.coalesce("back", F.lit(0))).edges.select("src", "dst", "n_lines", "back")


@query("map_triplets_weight", f"WITH {graph_ctes('follow')}, g AS (SELECT src, count(*) AS n FROM follow_e GROUP BY src) SELECT e.src, e.dst, round(1.0 / g.n, 9) AS w FROM follow_e e JOIN g ON g.src = e.src")
def _weight(s, d):
    g = GRAPHS["follow"](s, d)
    return g.join_vertices(g.degrees("out")).map_triplets(w=lambda t: F.round(F.lit(1.0) / t.src.degree, 9)).edges


@query("compare_graphs", f"WITH {graph_ctes('trade', 'follow')} SELECT coalesce(t.id, f.id) AS id, t.acctbal AS acctbal_left, f.acctbal AS acctbal_right FROM (SELECT * FROM trade_v WHERE acctbal > 0) t FULL JOIN (SELECT * FROM follow_v WHERE nation < 12) f ON t.id = f.id")
def _compare(s, d):
    return GRAPHS["trade"](s, d).subgraph(F.col("acctbal") > 0).compare(GRAPHS["follow"](s, d).subgraph(F.col("nation") < 12), ["acctbal"])


# -- loops: PageRank ----------------------------------------------------------------------------


@query("pagerank_follow_20", pagerank_sql("follow", 20))
def _pr_follow(s, d):
    return _rank(pagerank(GRAPHS["follow"](s, d), 20)[0])


def _bare_sql(name: str, steps: int) -> str:
    ctes = [graph_ctes(name), f"w AS MATERIALIZED (SELECT src, dst, 1.0 / count(*) OVER (PARTITION BY src) AS w FROM {name}_e)", f"r0 AS (SELECT id, CAST(1.0 AS DOUBLE) AS rank FROM {name}_v)"]
    ctes += [f"r{k + 1} AS MATERIALIZED (SELECT dst AS id, 0.15 + 0.85 * sum(rank * w) AS rank FROM w JOIN r{k} ON r{k}.id = w.src GROUP BY dst)" for k in range(steps)]
    return f"WITH {', '.join(ctes)} SELECT id, round(rank, 6) AS rank FROM r{steps}"


@query("pagerank_follow_groupby_form", _bare_sql("follow", 5))
def _pr_bare(s, d):
    return _rank(pagerank(GRAPHS["follow"](s, d), 5, keep_all=False)[0])


@query("pagerank_trade_sinks", pagerank_sql("trade", 5))
def _pr_sinks(s, d):
    return _rank(pagerank(GRAPHS["trade"](s, d), 5)[0])


@query("pagerank_web_20", pagerank_sql("web", 20))
def _pr_web(s, d):
    return _rank(pagerank(GRAPHS["web"](s, d), 20)[0])


def _tol_sql(name: str, tol: float, most: int) -> str:
    base = pagerank_sql(name, most).rsplit("SELECT id", 1)[0]
    union = " UNION ALL ".join(f"SELECT {k} AS k, a.id, a.rank, abs(a.rank - b.rank) AS moved FROM r{k} a JOIN r{k - 1} b USING (id)" for k in range(1, most + 1))
    return f"{base.rstrip()}, every AS MATERIALIZED ({union}), stop AS (SELECT min(k) AS k FROM (SELECT k FROM every GROUP BY k HAVING max(moved) <= {tol})) SELECT id, round(rank, 6) AS rank FROM every WHERE k = (SELECT coalesce(k, {most}) FROM stop)"


@query("pagerank_tol", _tol_sql("follow", 0.001, 12))
def _pr_tol(s, d):
    return _rank(pagerank(GRAPHS["follow"](s, d), 12, tol=0.001)[0])


@query("pagerank_delta", pagerank_sql("follow", 10))
def _pr_delta(s, d):
    return _rank(pagerank(GRAPHS["follow"](s, d), 10, tol=0.0, mode="delta")[0])


@query("pagerank_weighted", pagerank_sql("trade", 5, weight="n_lines / CAST(sum(n_lines) OVER (PARTITION BY src) AS DOUBLE)"))
def _pr_weighted(s, d):
    return _rank(pagerank(GRAPHS["trade"](s, d), 5, weights="n_lines")[0])


@query("pagerank_personalised", pagerank_sql("follow", 10, reset="CASE WHEN nation = 0 THEN 0.15 * (SELECT count(*) FROM follow_v) / (SELECT count(*) FROM follow_v WHERE nation = 0) ELSE 0 END"))
def _pr_personal(s, d):
    g = GRAPHS["follow"](s, d)
    return _rank(pagerank(g, 10, seeds=g.vertices.where("nation = 0").select("id"))[0])


def _spread_sql(steps: int) -> str:
    ctes = [graph_ctes("trade"), "w AS MATERIALIZED (SELECT src, dst, 1.0 / count(*) OVER (PARTITION BY src) AS w FROM trade_e)", "sink AS MATERIALIZED (SELECT id FROM trade_v WHERE id NOT IN (SELECT src FROM trade_e))", "r0 AS (SELECT id, CAST(1.0 AS DOUBLE) AS rank FROM trade_v)"]
    for k in range(steps):
        ctes.append(f"r{k + 1} AS MATERIALIZED (SELECT v.id, 0.15 + 0.85 * (coalesce(s, 0) + (SELECT sum(rank) FROM r{k} JOIN sink USING (id)) / (SELECT count(*) FROM trade_v)) AS rank FROM trade_v v LEFT JOIN (SELECT dst, sum(rank * w) AS s FROM w JOIN r{k} ON r{k}.id = w.src GROUP BY dst) m ON m.dst = v.id)")
    return f"WITH {', '.join(ctes)} SELECT id, round(rank, 6) AS rank FROM r{steps}"


@query("pagerank_dangling_spread", _spread_sql(5))
def _pr_spread(s, d):
    return _rank(pagerank(GRAPHS["trade"](s, d), 5, dangling="spread")[0])


@query("pagerank_gather_apply", pagerank_sql("follow", 5))
def _pr_gas(s, d):
    g = weighted(GRAPHS["follow"](s, d))
    out, _ = run_gas(g, lambda t: t.src.rank * t.edge.w, F.sum, {"rank": 0.15 + 0.85 * F.coalesce("msg_sum", F.lit(0.0))}, {"rank": F.lit(1.0)}, 5, Plan(counts=False), idle="run", all_send=True)
    return _rank(out)


for _rule in ("input", "random", "grid", "source", "target"):
    query(f"pagerank_placement_{_rule}", pagerank_sql("web", 10))(lambda s, d, r=_rule: _rank(pagerank(GRAPHS["web"](s, d).place(rules()[r]), 10)[0]))

for _mode, _plan in (("broadcast", {"ship": "broadcast"}), ("shuffle", {"ship": "shuffle"}), ("both_sides", {"eliminate": False}), ("full_views", {"maintain": "full"}), ("kept_views", {"maintain": "delta"})):
    query(f"pagerank_ship_{_mode}", pagerank_sql("follow", 5))(lambda s, d, p=_plan: _rank(pagerank(GRAPHS["follow"](s, d), 5, plan=Plan(counts=False, **p))[0]))


# -- loops: components, hops, labels ------------------------------------------------------------


def _labels_sql(name: str, forward: bool = False) -> str:
    return f"WITH RECURSIVE {graph_ctes(name)}, {components_ctes(name, forward=forward)} SELECT id, label FROM lab_{name}"


for _g in ("basket47", "basket", "copies", "web", "dialog"):
    query(f"cc_{_g}", _labels_sql(_g))(lambda s, d, g=_g: connected_components(GRAPHS[g](s, d))[0])
for _g in ("basket47", "copies", "basket45"):
    query(f"cc_star_{_g}", _labels_sql(_g))(lambda s, d, g=_g: connected_components(GRAPHS[g](s, d), algorithm="star")[0])
query("cc_forward_geo", _labels_sql("geo", True))(lambda s, d: connected_components(GRAPHS["geo"](s, d), "forward")[0])

# sessions are components of the gap chain: no recursion, windows alone
_SESSION = f"SELECT event_id + {7 * SPAN} AS id, min(event_id) OVER (PARTITION BY user_id, grp) + {7 * SPAN} AS label FROM (SELECT *, sum(brk) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS grp FROM (SELECT *, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER w) <= 21600000000 THEN 0 ELSE 1 END AS brk FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)))"
query("cc_session", _SESSION)(lambda s, d: connected_components(GRAPHS["session"](s, d))[0])
query("cc_star_session", _SESSION)(lambda s, d: connected_components(GRAPHS["session"](s, d), algorithm="star")[0])


@query("hops_geo", f"WITH {graph_ctes('geo')} SELECT id, CASE WHEN kind = 'supplier' THEN 0 WHEN kind = 'nation' AND id IN (SELECT dst FROM geo_e WHERE edge_type = 'supplier_nation') THEN 1 WHEN kind = 'region' AND id IN (SELECT dst FROM geo_e WHERE edge_type = 'nation_region' AND src IN (SELECT dst FROM geo_e WHERE edge_type = 'supplier_nation')) THEN 2 ELSE -1 END AS hops FROM geo_v")
def _hops(s, d):
    g = GRAPHS["geo"](s, d)
    return hop_distance(g, g.vertices.where("kind = 'supplier'"))[0].select("id", F.coalesce("hops", F.lit(-1)).cast("int").alias("hops"))


def _lp_sql(steps: int) -> str:
    ctes = [graph_ctes("transition"), "ends AS MATERIALIZED (SELECT src AS id, dst AS n FROM transition_e WHERE src <> dst UNION ALL SELECT dst, src FROM transition_e WHERE src <> dst)", "l0 AS (SELECT id, id AS label FROM transition_v)"]
    for k in range(steps):
        ctes.append(f"l{k + 1} AS MATERIALIZED (SELECT l.id, coalesce(b.label, l.label) AS label FROM l{k} l LEFT JOIN (SELECT id, label FROM (SELECT e.id, l.label, row_number() OVER (PARTITION BY e.id ORDER BY count(*) DESC, l.label) AS r FROM ends e JOIN l{k} l ON l.id = e.n GROUP BY e.id, l.label) WHERE r = 1) b ON b.id = l.id)")
    return f"WITH {', '.join(ctes)} SELECT id, label FROM l{steps}"


query("labelprop_transition", _lp_sql(3))(lambda s, d: label_propagation(GRAPHS["transition"](s, d), 3))
query("triangles_transition", f"WITH {graph_ctes('transition')}, p AS MATERIALIZED (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM transition_e WHERE src <> dst), t AS MATERIALIZED (SELECT x.a, x.b, y.b AS c FROM p x JOIN p y ON x.b = y.a JOIN p z ON z.a = x.a AND z.b = y.b) SELECT id, coalesce(n, 0) AS triangles FROM transition_v LEFT JOIN (SELECT id, count(*) AS n FROM (SELECT a AS id FROM t UNION ALL SELECT b FROM t UNION ALL SELECT c FROM t) GROUP BY id) USING (id)")(lambda s, d: triangle_count(GRAPHS["transition"](s, d)))


def _core_sql(name: str, k: int, rounds: int) -> str:
    ctes = [graph_ctes(name), f"e0 AS MATERIALIZED (SELECT src, dst FROM {name}_e)"]
    for r in range(rounds):
        ctes += [f"d{r} AS MATERIALIZED (SELECT id FROM (SELECT src AS id FROM e{r} UNION ALL SELECT dst FROM e{r}) GROUP BY id HAVING count(*) >= {k})", f"e{r + 1} AS MATERIALIZED (SELECT src, dst FROM e{r} WHERE src IN (SELECT id FROM d{r}) AND dst IN (SELECT id FROM d{r}))"]
    return f"WITH {', '.join(ctes)} SELECT src, dst FROM e{rounds}"


query("kcore_basket", _core_sql("basket", 4, 12))(lambda s, d: k_core(GRAPHS["basket"](s, d), 4).edges.select("src", "dst"))


# -- coarsening ---------------------------------------------------------------------------------


def _coarse_ctes(name: str, test: str) -> str:
    joined = f"SELECT e.*, coalesce({test}, false) AS joins FROM {name}_e e JOIN {name}_v a ON a.id = e.src JOIN {name}_v b ON b.id = e.dst"
    return f"WITH RECURSIVE {graph_ctes(name)}, j_{name} AS MATERIALIZED ({joined}), c_{name} AS (SELECT src, dst FROM j_{name} WHERE joins), {components_ctes(name, f'c_{name}')}"


query("coarsen_geo", f"{_coarse_ctes('geo', chr(39).join(['e.edge_type = ', 'nation_region', '']))} SELECT label AS id, count(*) AS n, max(kind) AS top FROM geo_v JOIN lab_geo USING (id) GROUP BY label")(
    lambda s, d: coarsen(GRAPHS["geo"](s, d), lambda t: t.edge.edge_type == "nation_region", {"n": F.count(F.lit(1)), "top": F.max("kind")}).vertices
)
query("coarsen_web_domain", f"{_coarse_ctes('web', chr(39).join(['a.domain = ', 'example.com', '']))} SELECT label AS id, count(*) AS n, count(domain) AS pages FROM web_v JOIN lab_web USING (id) GROUP BY label")(
    lambda s, d: coarsen(GRAPHS["web"](s, d), lambda t: t.src.domain == "example.com", {"n": F.count(F.lit(1)), "pages": F.count("domain")}).vertices
)
_B47 = _coarse_ctes("basket47", "e.qty >= 49")
query("coarsen_basket47", f"{_B47} SELECT label AS id, count(*) AS n FROM lab_basket47 GROUP BY label")(lambda s, d: coarsen(GRAPHS["basket47"](s, d), lambda t: t.edge.qty >= 49, {"n": F.count(F.lit(1))}, algorithm="labels").vertices)
_RELINK = f"{_B47}, r AS (SELECT x.label AS src, y.label AS dst, qty FROM j_basket47 j JOIN lab_basket47 x ON x.id = j.src JOIN lab_basket47 y ON y.id = j.dst WHERE NOT joins)"
query("coarsen_keep_loops", f"{_RELINK} SELECT src, dst, qty FROM r")(lambda s, d: coarsen(GRAPHS["basket47"](s, d), lambda t: t.edge.qty >= 49, {"n": F.count(F.lit(1))}).edges)
query("coarsen_merge_edges", f"{_RELINK} SELECT src, dst, sum(qty) AS qty, count(*) AS n FROM r WHERE src <> dst GROUP BY src, dst")(
    lambda s, d: coarsen(GRAPHS["basket47"](s, d), lambda t: t.edge.qty >= 49, {"n": F.count(F.lit(1))}, loops="drop", merge_edges={"qty": F.sum("qty"), "n": F.count(F.lit(1))}).edges
)


# -- placement and cost counts ------------------------------------------------------------------


def _stats_sql(name: str, pid: str, frm: str | None = None) -> str:
    return (
        f"WITH {graph_ctes(name)}, p AS MATERIALIZED (SELECT src, dst, {pid} AS pid FROM {frm or f'{name}_e'}), r AS MATERIALIZED (SELECT id, pid, max(s) AS s, max(t) AS t FROM (SELECT src AS id, pid, 1 AS s, 0 AS t FROM p UNION ALL SELECT dst, pid, 0, 1 FROM p) GROUP BY id, pid) "
        "SELECT (SELECT count(DISTINCT id) FROM r) AS vertices, (SELECT count(*) FROM p) AS edges, (SELECT count(*) FROM r) AS replicas, (SELECT CAST(sum(s) AS BIGINT) FROM r) AS src_mirrors, (SELECT CAST(sum(t) AS BIGINT) FROM r) AS dst_mirrors, round((SELECT count(*) FROM r) / CAST((SELECT count(DISTINCT id) FROM r) AS DOUBLE), 6) AS replication, (SELECT max(n) FROM (SELECT count(*) AS n FROM p GROUP BY pid)) AS largest"
    )


def _placed(g: PropertyGraph, rule: str, parts: int) -> DataFrame:
    if rule == "input":
        return input_blocks(g.edges.select("src", "dst"), parts)
    return g.edges.select("src", "dst", rules(portable=True)[rule].pid(parts).alias("pid"))


for _parts in (16, 64):
    for _rule in ("random", "undirected", "source", "target", "grid"):
        query(f"placement_{_rule}_{_parts}", _stats_sql("follow", pid_sql(_rule, _parts, grid_shape(_parts))))(lambda s, d, r=_rule, p=_parts: placement_stats(_placed(GRAPHS["follow"](s, d), r, p)))
    query(f"placement_input_{_parts}", _stats_sql("follow", f"((row_number() OVER (ORDER BY src, dst) - 1) * {_parts}) // (SELECT count(*) FROM follow_e)"))(lambda s, d, p=_parts: placement_stats(_placed(GRAPHS["follow"](s, d), "input", p)))


@query("routing_fanout", f"WITH {graph_ctes('follow')}, p AS (SELECT src, dst, {pid_sql('grid', 16, (4, 4))} AS pid FROM follow_e), r AS (SELECT id, count(DISTINCT pid) AS sites FROM (SELECT src AS id, pid FROM p UNION ALL SELECT dst, pid FROM p) GROUP BY id) SELECT sites, count(*) AS vertices FROM r GROUP BY sites")
def _fanout(s, d):
    return routing(_placed(GRAPHS["follow"](s, d), "grid", 16)).groupBy("id").agg(F.count(F.lit(1)).alias("sites")).groupBy("sites").agg(F.count(F.lit(1)).alias("vertices"))


@query("placement_domain", _stats_sql("geo", "pid", f"(SELECT src, dst, CASE WHEN edge_type = 'nation_region' THEN (src - {2 * SPAN}) ELSE (dst - {2 * SPAN}) END AS pid FROM geo_e)"))
def _domain(s, d):
    g = GRAPHS["geo"](s, d)
    nation = by_expression("nation", lambda a, b, p: F.when(F.floor(b / F.lit(SPAN)) == 2, b - F.lit(2 * SPAN)).otherwise(a - F.lit(2 * SPAN)))
    return placement_stats(g.edges.select("src", "dst", nation.pid(25).alias("pid")))


def _logs(s: SparkSession, logs: list[StepLog], *fields: str) -> DataFrame:
    return s.createDataFrame([(log.step, *[getattr(log, f) for f in fields]) for log in logs], "step int, " + ", ".join(f"{f} {'string' if f == 'scan' else 'long'}" for f in fields))


def _components_plan(s, d, graph="basket47", direction="both", **plan):
    g = GRAPHS[graph](s, d).place(rules(portable=True)["grid"], 8)
    return connected_components(g, direction, plan=Plan(**plan))[1]


_HIST = f"WITH RECURSIVE {graph_ctes('basket47')}, {components_ctes('basket47')}, moved AS MATERIALIZED (SELECT a.step, a.id FROM hist_basket47 a LEFT JOIN hist_basket47 b ON b.id = a.id AND b.step = a.step - 1 WHERE a.step = 0 OR a.label < b.label)"
_ROUTED = f"p AS (SELECT src, dst, {pid_sql('grid', 8, (2, 4))} AS pid FROM basket47_e), r AS MATERIALIZED (SELECT src AS id, pid FROM p UNION SELECT dst, pid FROM p)"

query("active_per_step_cc", f"{_HIST} SELECT CAST(step + 1 AS INTEGER) AS step, count(*) AS active FROM moved GROUP BY step")(lambda s, d: _logs(s, _components_plan(s, d, maintain="delta"), "active"))
query("shipped_rows_cc_delta", f"{_HIST}, {_ROUTED} SELECT CAST(step + 1 AS INTEGER) AS step, count(*) AS mirrors_shipped FROM moved JOIN r USING (id) GROUP BY step")(lambda s, d: _logs(s, _components_plan(s, d, maintain="delta"), "mirrors_shipped"))
query("shipped_rows_cc_full", f"{_HIST}, {_ROUTED} SELECT DISTINCT CAST(step + 1 AS INTEGER) AS step, (SELECT count(*) FROM r) AS mirrors_shipped FROM moved")(lambda s, d: _logs(s, _components_plan(s, d, maintain="full"), "mirrors_shipped"))

_FHIST = f"WITH RECURSIVE {graph_ctes('session')}, {components_ctes('session', forward=True)}, moved AS MATERIALIZED (SELECT a.step, a.id FROM hist_session a LEFT JOIN hist_session b ON b.id = a.id AND b.step = a.step - 1 WHERE a.step = 0 OR a.label < b.label)"
query("edges_scanned_cc_index", f"{_FHIST} SELECT CAST(m.step + 1 AS INTEGER) AS step, count(e.src) AS edges_scanned FROM moved m LEFT JOIN session_e e ON e.src = m.id GROUP BY m.step")(
    lambda s, d: _logs(s, _components_plan(s, d, "session", "forward", scan="index"), "edges_scanned")
)
query("edges_scanned_cc_seq", f"{_FHIST} SELECT DISTINCT CAST(step + 1 AS INTEGER) AS step, (SELECT count(*) FROM session_e) AS edges_scanned FROM moved")(
    lambda s, d: _logs(s, _components_plan(s, d, "session", "forward", scan="seq"), "edges_scanned")
)
query("scan_choice_cc_auto", f"{_FHIST} SELECT CAST(step + 1 AS INTEGER) AS step, CASE WHEN count(*) < 0.8 * (SELECT count(*) FROM session_v) THEN 'index' ELSE 'seq' END AS scan FROM moved GROUP BY step")(
    lambda s, d: _logs(s, _components_plan(s, d, "session", "forward", scan="auto"), "scan")
)


@query("eliminated_sides", f"WITH {graph_ctes('follow')}, p AS (SELECT src, dst, {pid_sql('grid', 8, (2, 4))} AS pid FROM follow_e) SELECT 'sources' AS sides, (SELECT count(*) FROM (SELECT DISTINCT src, pid FROM p)) AS mirrors_shipped UNION ALL SELECT 'both', (SELECT count(*) FROM (SELECT src, pid FROM p UNION SELECT dst, pid FROM p))")
def _eliminated(s, d):
    g = GRAPHS["follow"](s, d).place(rules(portable=True)["grid"], 8)
    rows = [(name, pagerank(g, 1, plan=Plan(eliminate=e))[1][0].mirrors_shipped) for name, e in (("sources", True), ("both", False))]
    return s.createDataFrame(rows, "sides string, mirrors_shipped long")


@query("varint_bytes", f"WITH {graph_ctes('follow')}, r AS (SELECT DISTINCT src AS id, {pid_sql('grid', 16, (4, 4))} AS pid FROM follow_e) SELECT count(*) * 8 AS plain, CAST(sum({varint_size_sql('(id - ' + str(3 * SPAN) + ')')}) AS BIGINT) AS dense, CAST(sum({varint_size_sql('id')}) AS BIGINT) AS tagged FROM r")
def _varint(s, d):
    r = routing(_placed(GRAPHS["follow"](s, d), "grid", 16)).where("as_src")
    return r.agg((F.count(F.lit(1)) * 8).alias("plain"), F.sum(varint_size(F.col("id") - F.lit(3 * SPAN)).cast("long")).alias("dense"), F.sum(varint_size("id").cast("long")).alias("tagged"))


# -- baselines ----------------------------------------------------------------------------------


def _ve(s, d, name):
    g = GRAPHS[name](s, d)
    return g.vertices, g.edges


query("naive_pagerank", pagerank_sql("follow", 5))(lambda s, d: _rank(dataflow.naive_pagerank(*_ve(s, d, "follow"), 5)[0]))
query("prepartitioned_pagerank", pagerank_sql("follow", 5))(lambda s, d: _rank(dataflow.prepartitioned_pagerank(*_ve(s, d, "follow"), 5)[0]))
query("edge_cut_pagerank", pagerank_sql("follow", 5))(lambda s, d: _rank(dataflow.edge_cut_pagerank(*_ve(s, d, "follow"), 5)[0]))
query("naive_cc", _labels_sql("copies"))(lambda s, d: dataflow.naive_components(*_ve(s, d, "copies"))[0])
query("prepartitioned_cc", _labels_sql("copies"))(lambda s, d: dataflow.prepartitioned_components(*_ve(s, d, "copies"))[0])
query("edge_cut_cc", _labels_sql("copies"))(lambda s, d: dataflow.edge_cut_components(*_ve(s, d, "copies"))[0])
query("edge_cut_cc_uncombined", _labels_sql("copies"))(lambda s, d: dataflow.edge_cut_components(*_ve(s, d, "copies"), combine=False)[0])


# -- pipelines ----------------------------------------------------------------------------------


@query(
    "pages_report",
    f"WITH RECURSIVE {pagerank_sql('web', 10).removeprefix('WITH ').rsplit(' SELECT id', 1)[0]}, {components_ctes('web')} SELECT url, domain, round(rank, 6) AS rank, label AS component FROM web_v v JOIN r10 USING (id) JOIN lab_web USING (id) ORDER BY rank DESC, url LIMIT 20",
)
def _pages_report(s, d):
    g = GRAPHS["web"](s, d)
    ranks, parts = pagerank(g, 10)[0], connected_components(g, algorithm="star")[0]
    out = g.vertices.join(ranks, "id").join(parts, "id").select("url", "domain", F.round("rank", 6).alias("rank"), F.col("label").alias("component"))
    return out.orderBy(F.desc("rank"), "url").limit(20)


@query("copies_quality", f"WITH RECURSIVE {graph_ctes('copies')}, {components_ctes('copies')} SELECT label, count(*) AS documents, count(quality) AS labelled, CAST(coalesce(sum(quality), 0) AS BIGINT) AS good, CAST(coalesce(sum(toxic), 0) AS BIGINT) AS toxic FROM copies_v JOIN lab_copies USING (id) GROUP BY label")
def _copies_quality(s, d):
    g = GRAPHS["copies"](s, d)
    both = g.vertices.join(connected_components(g, algorithm="star")[0], "id")
    zero = lambda c: F.coalesce(F.sum(c), F.lit(0)).cast("long").alias(c if c == "toxic" else "good")
    return both.groupBy("label").agg(F.count(F.lit(1)).alias("documents"), F.count("quality").alias("labelled"), zero("quality"), zero("toxic"))


@query(
    "rank_rollup_nation",
    f"{pagerank_sql('transition', 5).rsplit(' SELECT id', 1)[0]} SELECT r_name, n_name, count(*) AS users, round(sum(rank), 5) AS total FROM r5 JOIN customer ON c_custkey + {3 * SPAN} = id JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP (r_name, n_name)",
)
def _rollup(s, d):
    ranks = pagerank(GRAPHS["transition"](s, d), 5)[0]
    c = _table(s, d, "customer").select(vid("customer", "c_custkey").alias("id"), "c_nationkey")
    n, r = _table(s, d, "nation"), _table(s, d, "region")
    joined = ranks.join(c, "id").join(F.broadcast(n), F.col("c_nationkey") == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey)
    return joined.rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("users"), F.round(F.sum("rank"), 5).alias("total"))


@query(
    "two_properties_one_edgeset",
    f"WITH RECURSIVE {pagerank_sql('basket47', 5).removeprefix('WITH ').rsplit(' SELECT id', 1)[0]}, {components_ctes('basket47')} SELECT label, count(*) AS n, round(max(rank), 6) AS top FROM r5 JOIN lab_basket47 USING (id) GROUP BY label",
)
def _two(s, d):
    g = GRAPHS["basket47"](s, d)
    g.placed()
    ranks, labels = pagerank(g, 5)[0], connected_components(g)[0]
    pair = g.with_vertices(ranks).compare(g.with_vertices(labels.withColumnRenamed("label", "rank")), ["rank"])
    return pair.groupBy(F.col("rank_right").alias("label")).agg(F.count(F.lit(1)).alias("n"), F.round(F.max("rank_left"), 6).alias("top"))


# -- relational operators around the methods ----------------------------------------------------


@query("events_pivot", "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'view') AS view FROM events GROUP BY user_id")
def _pivot(s, d):
    return _table(s, d, "events").groupBy("user_id").pivot("event_type", ["click", "view"]).count().na.fill(0)


@query("close_events", "SELECT a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")
def _close(s, d):
    """A range join: each event meets its own and the next ten-minute cell of the user's events."""
    e = _table(s, d, "events").select("event_id", "user_id", micros("ts").alias("t"))
    cell = 600_000_000
    a = e.select(F.col("event_id").alias("first_id"), "user_id", F.col("t").alias("ta"), F.explode(F.array(F.floor(F.col("t") / cell), F.floor(F.col("t") / cell) + 1)).alias("cell"))
    b = e.select(F.col("event_id").alias("second_id"), "user_id", F.col("t").alias("tb"), F.floor(F.col("t") / cell).alias("cell"))
    return a.join(b, ["user_id", "cell"]).where((F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + cell)).select("first_id", "second_id")


@query("latest_click_before", "SELECT p.event_id, coalesce(c.event_id, -1) AS click_id FROM (SELECT * FROM events WHERE event_type = 'purchase') p ASOF LEFT JOIN (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY user_id, ts ORDER BY event_id DESC) AS r FROM events WHERE event_type = 'click') WHERE r = 1) c ON p.user_id = c.user_id AND c.ts < p.ts")
def _asof(s, d):
    """An as-of join: one sort of both sides by user and time, the last click carried forward."""
    from pyspark.sql import Window

    e = _table(s, d, "events").where("event_type IN ('click', 'purchase')")
    w = Window.partitionBy("user_id").orderBy(micros("ts")).rangeBetween(Window.unboundedPreceding, -1)
    last = F.max(F.when(F.col("event_type") == "click", F.struct("ts", "event_id"))).over(w)
    return e.withColumn("c", last).where("event_type = 'purchase'").select("event_id", F.coalesce("c.event_id", F.lit(-1)).alias("click_id"))


@query("shared_edge_sets", f"WITH {graph_ctes('trade', 'follow')} SELECT (SELECT count(*) FROM (SELECT src FROM trade_e INTERSECT SELECT src FROM follow_e)) AS both, (SELECT count(*) FROM (SELECT src FROM trade_e EXCEPT SELECT dst FROM follow_e)) AS unfollowed")
def _sets(s, d):
    t, f = GRAPHS["trade"](s, d).edges, GRAPHS["follow"](s, d).edges
    both = t.select("src").intersect(f.select("src")).agg(F.count(F.lit(1)).alias("both"))
    return both.crossJoin(t.select("src").subtract(f.select(F.col("dst").alias("src"))).agg(F.count(F.lit(1)).alias("unfollowed")))


@query("top_ranked_by_nation", f"{pagerank_sql('follow', 5).rsplit(' SELECT id', 1)[0]} SELECT nation, id, round(rank, 6) AS rank, place FROM (SELECT nation, id, rank, row_number() OVER (PARTITION BY nation ORDER BY round(rank, 6) DESC, id) AS place FROM r5 JOIN follow_v USING (id)) WHERE place <= 3")
def _top(s, d):
    from pyspark.sql import Window

    g = GRAPHS["follow"](s, d)
    both = g.vertices.select("id", "nation").join(_rank(pagerank(g, 5)[0]), "id")
    place = F.row_number().over(Window.partitionBy("nation").orderBy(F.desc("rank"), "id")).cast("long")
    return both.withColumn("place", place).where("place <= 3").select("nation", "id", "rank", "place")


@query("event_keys_json", "SELECT event_type, CAST(sum(CAST(json_extract(props, '$.k') AS BIGINT)) AS BIGINT) AS total, count(DISTINCT user_id) AS users FROM events GROUP BY event_type")
def _json(s, d):
    k = F.from_json("props", "k INT").getField("k")
    return _table(s, d, "events").groupBy("event_type").agg(F.sum(k).cast("long").alias("total"), F.count_distinct("user_id").alias("users"))


query("knn_embeddings", "SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 9) DESC, b.vec_id) AS r FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r <= 5")(lambda s, d: GRAPHS["knn"](s, d).edges.select("src", "dst"))


def flagship(s: SparkSession, d: str) -> DataFrame:
    """Ranks of the social graph, joined back to the customers: the ten best known."""
    g = GRAPHS["follow"](s, d)
    ranks, _ = pagerank(g, 20)
    c = _table(s, d, "customer").select(vid("customer", "c_custkey").alias("id"), "c_name", "c_mktsegment")
    return ranks.join(c, "id").select("id", "c_name", "c_mktsegment", F.round("rank", 6).alias("rank")).orderBy(F.desc("rank"), "id").limit(10)


__all__ = ["ORACLES", "QUERIES", "Program", "flagship", "run_supersteps"]
