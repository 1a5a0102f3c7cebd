"""PageRank: fixed steps, to a tolerance, with shrinking delta messages, the bare group-by form,
weighted and personalised.

Only sources are read, so one side is shipped: rank times the edge's weight, 1 / out-degree unless a
column is named.  Ranks start at 1; with scale="probability" they are divided by the number of
vertices at the end.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joingraph.graph import PropertyGraph
from joingraph.operators.superstep import Plan, Program, StepLog, run_supersteps
from joingraph.recovery import cut


def weighted(g: PropertyGraph, weights: str = "outdeg") -> PropertyGraph:
    """`g` with the edge column w: 1 / out-degree (parallel edges and loops count), or the named
    column over its sum at the source."""
    raw = cut(g.edges)  # read for the sums and for the edges
    out = raw.groupBy("src").agg((F.count(F.lit(1)) if weights == "outdeg" else F.sum(weights)).cast("double").alias("t_"))
    part = F.lit(1.0) if weights == "outdeg" else F.col(weights)
    edges = raw.join(out, "src").select("src", "dst", *[c for c in g.edge_columns if c != "w"], (part / F.col("t_")).alias("w"))
    lay = type(g.layout)(g.layout.placement, g.layout.parts)
    return PropertyGraph(g.vertices, edges, lay)


def pagerank(g: PropertyGraph, steps: int = 20, damping: float = 0.85, weights: str = "outdeg", tol: float | None = None, mode: str = "full", keep_all: bool = True, scale: str = "count", seeds: DataFrame | None = None, dangling: str = "drop", plan: Plan | None = None) -> tuple[DataFrame, list[StepLog]]:
    """(id, rank) and the step logs.

    tol stops the loop when no rank moves by more; mode="delta" sends only residuals above tol, so
    the active set shrinks.  keep_all=False drops vertices without in-edges each step, as a group-by
    alone does.  seeds (id) make the reset personal.  dangling="spread" hands the rank of vertices
    without out-edges to all vertices alike.
    """
    plan = plan or Plan(counts=False, cut_every=5)
    w = weighted(g, weights)
    reset = 1.0 - damping
    if seeds is not None:
        n, k = g.vertices.count(), seeds.select("id").distinct().count()
        mark = seeds.select("id").distinct().withColumn("reset", F.lit(reset * n / k))
        base = w.vertices.select("id").join(mark, "id", "left").select("id", F.coalesce("reset", F.lit(0.0)).alias("reset"))
    else:
        base = w.vertices.select("id", F.lit(reset).alias("reset"))
    w = w.with_vertices(base)
    if not keep_all:
        return _bare(w, steps, damping), []
    if dangling == "spread":
        return _spread(w, steps, damping), []
    if mode == "delta":
        return _delta(w, steps, damping, tol or 0.0, plan)
    total = F.col("reset") + damping * F.coalesce("msg_s", F.lit(0.0))
    program = Program(
        init={"rank": F.lit(1.0)},
        keep=["reset"],
        to_dst=lambda t: t.src.rank * t.edge.w,
        agg={"s": F.sum},
        receive={"rank": total},
        idle="run",
        all_send=True,
        delta=F.abs(F.col("new_rank") - F.col("rank")),
        until=None if tol is None else lambda log: log.max_delta is not None and log.max_delta <= tol,
    )
    ranks, logs = run_supersteps(w, program, steps, plan)
    return _scaled(ranks.select("id", "rank"), scale), logs


def _scaled(ranks: DataFrame, scale: str) -> DataFrame:
    if scale == "count":
        return ranks
    return ranks.select("id", (F.col("rank") / F.lit(float(max(ranks.count(), 1)))).alias("rank"))


def _bare(w: PropertyGraph, steps: int, damping: float) -> DataFrame:
    """One join and one group-by a step; vertices without in-edges leave."""
    edges, ranks = w.edges, w.vertices.select("id", F.lit(1.0).alias("rank"))
    for k in range(steps):
        ranks = edges.join(ranks, edges.src == ranks.id).groupBy(F.col("dst").alias("id")).agg((F.lit(1 - damping) + damping * F.sum(F.col("rank") * F.col("w"))).alias("rank"))
        if k % 5 == 4:
            ranks = cut(ranks)
    return ranks


def _spread(w: PropertyGraph, steps: int, damping: float) -> DataFrame:
    """Each step also shares out what vertices without out-edges hold; one driver row a step."""
    sinks = w.vertices.select("id").join(w.edges.select(F.col("src").alias("id")).distinct(), "id", "left_anti").withColumn("sink", F.lit(True))
    state = cut(w.vertices.join(sinks, "id", "left").select("id", "reset", F.coalesce("sink", F.lit(False)).alias("sink"), F.lit(1.0).alias("rank")))
    n, edges = state.count(), cut(w.edges)
    for _ in range(steps):
        lost = state.where("sink").agg(F.coalesce(F.sum("rank"), F.lit(0.0))).first()[0]
        got = edges.join(state.select(F.col("id").alias("src"), "rank"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("rank") * F.col("w")).alias("s"))
        state = cut(state.join(got, "id", "left").select("id", "reset", "sink", (F.col("reset") + damping * (F.coalesce("s", F.lit(0.0)) + F.lit(lost / max(n, 1)))).alias("rank")))
    return state.select("id", "rank")


def _delta(w: PropertyGraph, steps: int, damping: float, tol: float, plan: Plan) -> tuple[DataFrame, list[StepLog]]:
    """The first step in full; later ones send what a rank has moved since it was last sent.

    A receiver adds the damped sum to its rank and to what it owes; it sends once that exceeds tol.
    """
    # step one from rank 1: the change of each rank is what it owes
    first, logs = run_supersteps(w, Program(init={"rank": F.lit(1.0)}, keep=["reset"], to_dst=lambda t: t.src.rank * t.edge.w, agg={"s": F.sum}, receive={"rank": F.col("reset") + damping * F.coalesce("msg_s", F.lit(0.0))}, idle="run", all_send=True), 1, plan)
    start = first.select("id", F.col("rank").alias("rank0"), (F.col("rank") - 1.0).alias("owed0"))
    gain = damping * F.coalesce("msg_s", F.lit(0.0))
    # an active vertex has just sent all it owes, so only what came in is owed next
    owed = F.when(F.col("active"), F.lit(0.0)).otherwise(F.col("owed")) + gain
    program = Program(
        init={"rank": F.col("rank0"), "owed": F.col("owed0")},
        to_dst=lambda t: t.src.owed * t.edge.w,
        agg={"s": F.sum},
        receive={"rank": F.col("rank") + gain, "owed": owed},
        idle="run",
        halt=F.abs(F.col("new_owed")) <= F.lit(tol),
        start_active=F.abs(F.col("owed0")) > F.lit(tol),
    )
    later, more = run_supersteps(w.with_vertices(start), program, steps - 1, plan)
    for log in more:
        log.step += 1
    return later.select("id", "rank"), logs + more
