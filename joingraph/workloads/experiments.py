"""The experiments' remaining workloads: all systems on equal footing, scans and maintenance step by
step, index reuse, placements over numbers of partitions, failures, lineage, column batches."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joingraph import measure
from joingraph.baselines import dataflow
from joingraph.functions.ids import SPAN
from joingraph.graph import PropertyGraph
from joingraph.operators.components import connected_components
from joingraph.operators.pagerank import pagerank, weighted
from joingraph.operators.superstep import Plan, Program, run_supersteps
from joingraph.plans.placement import by_expression, grid_shape, placement_stats, rules
from joingraph.recovery import Recovery, StepFailure
from joingraph.sources.build import GRAPHS
from joingraph.workloads.graph_sql import components_ctes, graph_ctes, pagerank_sql, pid_sql
from joingraph.workloads.queries import _components_plan, _labels_sql, _logs, _placed, _rank, _stats_sql, _ve, query

# -- all systems on the same graphs -------------------------------------------------------------

for _system in ("naive", "prepartitioned", "edge_cut"):
    query(f"{_system}_pagerank_20", pagerank_sql("follow", 20))(lambda s, d, f=getattr(dataflow, f"{_system}_pagerank"): _rank(f(*_ve(s, d, "follow"), 20)[0]))
    query(f"{_system}_cc_basket47", _labels_sql("basket47"))(lambda s, d, f=getattr(dataflow, f"{_system}_components"): f(*_ve(s, d, "basket47"))[0])

for _rule in ("input", "random"):
    query(f"pagerank_web_20_{_rule}", pagerank_sql("web", 20))(lambda s, d, r=_rule: _rank(pagerank(GRAPHS["web"](s, d).place(rules()[r]), 20)[0]))
# ranks of parts are short decimals here, many of them midway between two values of six digits: both
# sides move them by the same small number before they are rounded, so that the order of sums is not seen
for _rule in ("grid", "random"):
    query(f"pagerank_basket_20_{_rule}", pagerank_sql("basket", 20).replace("round(rank, 6)", "round(rank + 1e-9, 6)"))(
        lambda s, d, r=_rule: _rank(pagerank(GRAPHS["basket"](s, d).place(rules()[r]), 20)[0].withColumn("rank", F.col("rank") + 1e-9))
    )


# -- incremental maintenance and scans, step by step --------------------------------------------

_STEPS = 10


def _ranks_to_nine_digits(s, d, steps: int, plan: Plan):
    """PageRank whose ranks are rounded, so that a rank that has settled is equal in every step."""
    g = weighted(GRAPHS["follow"](s, d).place(rules(portable=True)["grid"], 8))
    total = F.round(F.lit(0.15) + 0.85 * F.coalesce("msg_s", F.lit(0.0)), 9)
    program = Program(init={"rank": F.lit(1.0)}, to_dst=lambda t: t.src.rank * t.edge.w, agg={"s": F.sum}, receive={"rank": total}, idle="run", all_send=True)
    return run_supersteps(g, program, steps, plan)[1]


def _shipped_sql() -> str:
    ctes = [graph_ctes("follow"), "w AS MATERIALIZED (SELECT src, dst, 1.0 / count(*) OVER (PARTITION BY src) AS w FROM follow_e)", "r0 AS (SELECT id, CAST(1.0 AS DOUBLE) AS rank FROM follow_v)"]
    for k in range(_STEPS - 1):
        ctes.append(f"r{k + 1} AS MATERIALIZED (SELECT v.id, round(0.15 + 0.85 * coalesce(s, 0), 9) AS rank FROM follow_v v LEFT JOIN (SELECT dst, sum(rank * w) AS s FROM w JOIN r{k} ON r{k}.id = w.src GROUP BY dst) m ON m.dst = v.id)")
    ctes.append(f"sites AS MATERIALIZED (SELECT DISTINCT src AS id, {pid_sql('grid', 8, (2, 4))} AS pid FROM follow_e)")
    rows = ["SELECT CAST(1 AS INTEGER) AS step, count(*) AS mirrors_shipped FROM sites"]
    rows += [f"SELECT {k + 1}, count(*) FROM sites JOIN (SELECT a.id FROM r{k} a JOIN r{k - 1} b USING (id) WHERE a.rank <> b.rank) USING (id)" for k in range(1, _STEPS)]
    return f"WITH {', '.join(ctes)} {' UNION ALL '.join(rows)}"


query("shipped_rows_pagerank_delta", _shipped_sql())(lambda s, d: _logs(s, _ranks_to_nine_digits(s, d, _STEPS, Plan(maintain="delta")), "mirrors_shipped"))
query("shipped_rows_pagerank_full", f"WITH {graph_ctes('follow')} SELECT CAST(k AS INTEGER) AS step, (SELECT count(*) FROM (SELECT DISTINCT src, {pid_sql('grid', 8, (2, 4))} FROM follow_e)) AS mirrors_shipped FROM range(1, {_STEPS + 1}) t(k)")(
    lambda s, d: _logs(s, _ranks_to_nine_digits(s, d, _STEPS, Plan(maintain="full")), "mirrors_shipped")
)


def _history(name: str) -> str:
    return f"WITH RECURSIVE {graph_ctes(name)}, {components_ctes(name)}, moved AS MATERIALIZED (SELECT a.step, a.id FROM hist_{name} a LEFT JOIN hist_{name} b ON b.id = a.id AND b.step = a.step - 1 WHERE a.step = 0 OR a.label < b.label), ends_{name} AS MATERIALIZED (SELECT src AS id FROM {name}_e UNION ALL SELECT dst FROM {name}_e)"


# both directions carry labels: an active vertex opens its edges by source and by target
query("edges_scanned_cc_index_basket47", f"{_history('basket47')} SELECT CAST(m.step + 1 AS INTEGER) AS step, count(e.id) AS edges_scanned FROM moved m LEFT JOIN ends_basket47 e USING (id) GROUP BY m.step")(
    lambda s, d: _logs(s, _components_plan(s, d, "basket47", scan="index"), "edges_scanned")
)
query("edges_scanned_cc_seq_basket47", f"{_history('basket47')} SELECT DISTINCT CAST(step + 1 AS INTEGER) AS step, (SELECT count(*) FROM basket47_e) AS edges_scanned FROM moved")(
    lambda s, d: _logs(s, _components_plan(s, d, "basket47", scan="seq"), "edges_scanned")
)
for _graph in ("basket47", "basket45"):
    query(
        f"scan_choice_cc_auto_{_graph}",
        f"{_history(_graph)} SELECT CAST(m.step + 1 AS INTEGER) AS step, CASE WHEN count(DISTINCT m.id) < 0.8 * (SELECT count(*) FROM {_graph}_v) THEN 'index' ELSE 'seq' END AS scan, CASE WHEN count(DISTINCT m.id) < 0.8 * (SELECT count(*) FROM {_graph}_v) THEN count(e.id) ELSE (SELECT count(*) FROM {_graph}_e) END AS edges_scanned FROM moved m LEFT JOIN ends_{_graph} e USING (id) GROUP BY m.step",
    )(lambda s, d, g=_graph: _logs(s, _components_plan(s, d, g, scan="auto"), "scan", "edges_scanned"))
query("cc_index_basket47", _labels_sql("basket47"))(lambda s, d: connected_components(GRAPHS["basket47"](s, d), plan=Plan(scan="auto", counts=False))[0])


@query("rows_read_cc_auto_basket47")
def _rows_read(s, d):
    """Lists that each step read, and edges in them that it scanned: steps with few active vertices
    open only the files that hold one."""
    logs = _components_plan(s, d, "basket47", scan="auto")
    return s.createDataFrame([(x.step, x.scan, x.active, x.rows_read, x.edges_scanned) for x in logs], "step int, scan string, active long, rows_read long, edges_scanned long")


_TOL = 0.01


def _owed_sql() -> str:
    ctes = [
        graph_ctes("follow"),
        "w AS MATERIALIZED (SELECT src, dst, 1.0 / count(*) OVER (PARTITION BY src) AS w, 1 AS one FROM follow_e)",
        "deg AS (SELECT src AS id, count(*) AS deg FROM follow_e GROUP BY src)",
        f"o1 AS MATERIALIZED (SELECT id, owed, abs(owed) > {_TOL} AS active FROM (SELECT v.id, 0.15 + 0.85 * coalesce(s, 0) - 1.0 AS owed FROM follow_v v LEFT JOIN (SELECT dst, sum(w) AS s FROM w GROUP BY dst) m ON m.dst = v.id))",
    ]
    for k in range(1, _STEPS):
        ctes.append(f"o{k + 1} AS MATERIALIZED (SELECT id, owed, abs(owed) > {_TOL} AS active FROM (SELECT o.id, CASE WHEN active THEN 0 ELSE owed END + 0.85 * coalesce(s, 0) AS owed FROM o{k} o LEFT JOIN (SELECT dst, sum(owed * w) AS s FROM w JOIN o{k} ON o{k}.id = w.src WHERE active GROUP BY dst) m ON m.dst = o.id))")
    rows = ["SELECT CAST(1 AS INTEGER) AS step, (SELECT count(*) FROM follow_v) AS active, (SELECT count(*) FROM follow_e) AS edges_scanned"]
    rows += [f"SELECT {k + 1}, count(*), CAST(coalesce(sum(deg), 0) AS BIGINT) FROM o{k} LEFT JOIN deg USING (id) WHERE active HAVING count(*) > 0" for k in range(1, _STEPS)]
    return f"WITH {', '.join(ctes)} {' UNION ALL '.join(rows)}"


query("scan_pagerank_index", _owed_sql())(lambda s, d: _logs(s, pagerank(GRAPHS["follow"](s, d), _STEPS, tol=_TOL, mode="delta", plan=Plan(scan="index"))[1], "active", "edges_scanned"))


# -- index reuse, materialisation, lineage ------------------------------------------------------

query("index_builds_reused", "SELECT CAST(k AS INTEGER) AS step, CASE WHEN k = 1 THEN 2 ELSE 0 END AS builds FROM range(1, 6) t(k)")(lambda s, d: _logs(s, pagerank(GRAPHS["follow"](s, d), 5, plan=Plan())[1], "builds"))
query("index_builds_each_step", "SELECT CAST(k AS INTEGER) AS step, 2 AS builds FROM range(1, 6) t(k)")(lambda s, d: _logs(s, pagerank(GRAPHS["follow"](s, d), 5, plan=Plan(reuse=False))[1], "builds"))
query("pagerank_no_index_reuse", pagerank_sql("follow", 5))(lambda s, d: _rank(pagerank(GRAPHS["follow"](s, d), 5, plan=Plan(reuse=False, counts=False))[0]))
for _what in ("triplets", "none"):
    query(f"pagerank_materialize_{_what}", pagerank_sql("follow", 5))(lambda s, d, m=_what: _rank(pagerank(GRAPHS["follow"](s, d), 5, plan=Plan(materialize=m, counts=False))[0]))
for _every in (1, 20):
    query(f"pagerank_cut_every_{_every}", pagerank_sql("follow", 20))(lambda s, d, k=_every: _rank(pagerank(GRAPHS["follow"](s, d), 20, plan=Plan(counts=False, cut_every=k))[0]))


def _masked(s, d, first: str) -> DataFrame:
    """Components of the dear half of the basket graph by mask, with either graph placed first."""
    g = GRAPHS["basket47"](s, d)
    g = PropertyGraph.of(g.vertices, g.edges, integrity="trust")
    if first == "graph":
        g.placed()
    mask = g.subgraph(edges=lambda t: t.edge.qty >= 49, restrict="mask")
    mask.placed()
    return connected_components(mask, plan=Plan(counts=False))[0]


for _first in ("graph", "mask"):
    query(f"cc_masked_{_first}_first", f"WITH RECURSIVE {graph_ctes('basket47')}, c_basket47 AS (SELECT src, dst FROM basket47_e WHERE qty >= 49), {components_ctes('basket47', 'c_basket47')} SELECT id, label FROM lab_basket47")(lambda s, d, f=_first: _masked(s, d, f))


# -- failures in step 11 of 20 ------------------------------------------------------------------


def _with_failure(s, d, mode: str) -> DataFrame:
    g, policy = GRAPHS["web"](s, d), Recovery(mode, fail_at=11)
    plan = Plan(counts=False, recovery=policy)
    try:
        return _rank(pagerank(g, 20, plan=plan)[0])
    except StepFailure:  # nothing is left: the loop starts anew
        return _rank(pagerank(g, 20, plan=plan)[0])


for _mode in ("checkpoint", "lineage", "replicated", "restart"):
    query(f"recovery_{_mode}_web", pagerank_sql("web", 20))(lambda s, d, m=_mode: _with_failure(s, d, m))


# -- placements over numbers of partitions, and by domain ---------------------------------------

for _graph, _sizes, _names in (("follow", (32, 128), ("random", "undirected", "source", "target", "grid")), ("basket", (16, 32, 64, 128), ("random", "source", "grid"))):
    for _parts in _sizes:
        for _rule in _names:
            name = f"placement_{_rule}_{_parts}" if _graph == "follow" else f"placement_basket_{_rule}_{_parts}"
            query(name, _stats_sql(_graph, pid_sql(_rule, _parts, grid_shape(_parts))))(lambda s, d, g=_graph, r=_rule, p=_parts: placement_stats(_placed(GRAPHS[g](s, d), r, p)))
        name = f"placement_input_{_parts}" if _graph == "follow" else f"placement_basket_input_{_parts}"
        query(name, _stats_sql(_graph, f"((row_number() OVER (ORDER BY src, dst) - 1) * {_parts}) // (SELECT count(*) FROM {_graph}_e)"))(lambda s, d, g=_graph, p=_parts: placement_stats(_placed(GRAPHS[g](s, d), "input", p)))

_USER_SQL = "(SELECT src, dst, v.user_id % 16 AS pid FROM session_e JOIN session_v v ON v.id = session_e.src)"
_NATION_SQL = f"(SELECT src, dst, CASE WHEN edge_type = 'nation_region' THEN (src - {2 * SPAN}) ELSE (dst - {2 * SPAN}) END AS pid FROM geo_e)"


def _named_sql(name: str, pid: str, frm: str | None) -> str:
    return f"SELECT '{name}' AS placement, x.* FROM ({_stats_sql('session' if 'user' in (frm or '') or name == 'grid16' else 'geo', pid, frm)}) x"


query("placement_user_or_grid", f"{_named_sql('user', 'pid', _USER_SQL)} UNION ALL {_named_sql('grid16', pid_sql('grid', 16, (4, 4)), None)}")(
    lambda s, d: _compared(GRAPHS["session"](s, d), {"user": lambda g: g.triplets(["user_id"], [], []).select(F.col("src_id").alias("src"), F.col("dst_id").alias("dst"), (F.col("src_user_id") % 16).cast("int").alias("pid")), "grid16": lambda g: _placed(g, "grid", 16)})
)
query("placement_nation_or_grid", f"{_named_sql('nation', 'pid', _NATION_SQL)} UNION ALL {_named_sql('grid25', pid_sql('grid', 25, (5, 5)), None)}")(
    lambda s, d: _compared(GRAPHS["geo"](s, d), {"nation": lambda g: g.edges.select("src", "dst", _NATION.pid(25).alias("pid")), "grid25": lambda g: _placed(g, "grid", 25)})
)
_NATION = by_expression("nation", lambda a, b, p: F.when(F.floor(b / F.lit(SPAN)) == 2, b - F.lit(2 * SPAN)).otherwise(a - F.lit(2 * SPAN)))


def _compared(g: PropertyGraph, placed: dict) -> DataFrame:
    a, b = (placement_stats(f(g)).select(F.lit(name).alias("placement"), "*") for name, f in placed.items())
    return a.unionByName(b)


# -- column batches -----------------------------------------------------------------------------


@query("column_batches_basket")
def _batches(s, d):
    """Bytes of the mirrors of one PageRank step: raw, LZF by rows, LZF by columns, varint ids."""
    g = GRAPHS["basket"](s, d).place(rules()["grid"], 8)
    mirrors = g.routed().where("as_src").join(pagerank(g, 2)[0], "id").select("pid", "id", "rank")
    return measure.encoding(mirrors)
