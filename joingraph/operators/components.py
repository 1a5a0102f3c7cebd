"""Connected components by least labels: vertex programs, or star contraction for long chains."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from joingraph.graph import PropertyGraph
from joingraph.operators.star_components import star_components
from joingraph.operators.superstep import INLINE_MIRRORS, Plan, Program, StepLog, run_supersteps


def connected_components(g: PropertyGraph, direction: str = "both", algorithm: str = "labels", max_steps: int = 1000, plan: Plan | None = None) -> tuple[DataFrame, list[StepLog]]:
    """(id, label) and the step logs; label is the least id of the weak component (both), or the
    least id among a vertex and its ancestors (forward)."""
    if algorithm == "star":
        found = star_components(g.edges)
        return g.vertices.select("id").join(found, "id", "left").select("id", F.coalesce("label", "id").alias("label")), []
    program = Program(
        init={"label": F.col("id")},
        to_dst=lambda t: F.when(t.src.label < t.dst.label, t.src.label),
        to_src=(lambda t: F.when(t.dst.label < t.src.label, t.dst.label)) if direction == "both" else None,
        agg={"m": F.min},
        receive={"label": F.least("label", "msg_m")},
        halt=F.col("new_label") == F.col("label"),
    )
    if plan is None:  # kept views pay once shipping costs more than writing them
        plan = Plan(maintain="delta" if g.vertices.count() > INLINE_MIRRORS else "full", counts=False)
    state, logs = run_supersteps(g, program, max_steps, plan)
    return state.select("id", "label"), logs


def hop_distance(g: PropertyGraph, sources: DataFrame, max_steps: int = 1000, plan: Plan | None = None) -> tuple[DataFrame, list[StepLog]]:
    """(id, hops) along edges from the nearest of `sources` (id); null where none reaches."""
    marked = g.vertices.select("id").join(sources.select("id").distinct().withColumn("at", F.lit(0).cast("long")), "id", "left")
    program = Program(
        init={"hops": F.col("at")},
        to_dst=lambda t: t.src.hops + 1,
        agg={"m": F.min},
        receive={"hops": F.least("hops", "msg_m")},
        halt=F.col("new_hops").eqNullSafe(F.col("hops")),
        start_active=F.col("at").isNotNull(),
    )
    state, logs = run_supersteps(g.with_vertices(marked), program, max_steps, plan or Plan(scan="auto", counts=False))
    return state.select("id", "hops"), logs
