"""The vertex-program loop: ship, map, reduce, receive, until all have halted.

One step moves two things: vertex attributes to the edge partitions that hold the vertex (mirrors,
by the routing table), and partly reduced messages back.  Edges never move.  Switches choose the
physical form of a step without changing its result: `eliminate` (join only the sides that the
message reads), `maintain` (ship all attributes, or only changed ones into kept mirrors), `scan`
(all edges, or the lists of active vertices: by source for messages down, by target for messages
up), `ship` (multicast, broadcast or plain join), `materialize` (mirrors, whole triplets or
nothing is written before the scan), `reuse` (the edge layout is built once, or in each step).

An index scan has two forms.  Where the edges lie, lists of inactive vertices are passed over.  Once
few vertices are active, lists are read from files by range of ids, and ranges without an active
vertex are not opened; then edges of active vertices do move.
"""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

from pyspark.sql import Column, DataFrame, Observation
from pyspark.sql import functions as F

from joingraph.graph import PropertyGraph
from joingraph.plans.refs import Expression, trace
from joingraph.plans.session import loop_settings
from joingraph.recovery import Recovery, cut, held

#: A vertex table up to this many rows may be broadcast to every task.
BROADCAST_ROWS = 2_000_000
#: Up to so many vertices, mirrors that both sides read stay in the step's one job and both joins
#: reuse its exchange; beyond, they are written first, so that the exchange is planned once for sure.
INLINE_MIRRORS = 1_000_000
#: A step names its state twice, so plans double with each; after so many without a cut it is held in blocks.
OPEN_STEPS = 4
#: An index scan goes by files once the active share of the vertices is below this.
SPARSE = 0.05


@dataclass
class StepLog:
    step: int
    active: int = 0
    changed: int = 0
    vertices: int = 0
    scan: str = "seq"
    mirrors_shipped: int = 0
    messages: int = 0
    edges_scanned: int = 0
    rows_read: int = 0
    builds: int = 0
    max_delta: float | None = None
    seconds: float = 0.0

    @property
    def selectivity(self) -> float:
        return self.active / self.vertices if self.vertices else 0.0


@dataclass
class Plan:
    """Physical choices of a loop."""

    eliminate: bool = True
    maintain: str = "full"
    scan: str = "seq"
    threshold: float = 0.8
    ship: str = "multicast"
    materialize: str = "mirrors"
    reuse: bool = True
    sparse: float = SPARSE
    cut_every: int = 1
    counts: bool = True
    recovery: Recovery | None = None


@dataclass
class Program:
    """What a loop computes.

    init: state columns over vertex columns.  to_dst, to_src: message to either end (null: none), over
    the triplet with the state as vertex columns.  agg: names of aggregates, which receive() sees as
    msg_<name>.  receive: new state over state and message columns.  halt: over new (`new_<name>`) and
    old columns, whether the vertex halts though it received; idle "run" calls receive with null
    messages where none came.  delta: a number whose greatest value over all vertices is logged.
    """

    init: dict[str, Column]
    agg: dict[str, Callable[[Column], Column]]
    receive: dict[str, Column]
    to_dst: Expression | None = None
    to_src: Expression | None = None
    send_if: Expression | None = None
    halt: Column | None = None
    idle: str = "halt"
    all_send: bool = False
    delta: Column | None = None
    start_active: Column | None = None
    until: Callable[[StepLog], bool] | None = None
    keep: list[str] = field(default_factory=list)


def run_supersteps(g: PropertyGraph, program: Program, max_steps: int = 100, plan: Plan | None = None) -> tuple[DataFrame, list[StepLog]]:
    """(id, state columns) after the last step, and the log of each step."""
    plan = plan or Plan()
    loop = _Loop(g, program, plan)
    with loop_settings(g.spark, loop.parts):
        return loop.run(max_steps)


class _Loop:
    def __init__(self, g: PropertyGraph, program: Program, plan: Plan):
        self.g, self.p, self.plan = g, program, plan
        self.edges = g.placed()
        self.parts = g.layout.parts or 1
        t, (self.down, self.up, self.guard) = trace(program.to_dst, program.to_src, program.send_if)
        self.need = {side: sorted(t.used[side] - {"id"}) for side in ("src", "dst")}
        if not plan.eliminate:
            self.need = {side: sorted(program.init) for side in ("src", "dst")}
        self.edge_columns = sorted(t.used["edge"])
        # activity travels with the mirrors unless every vertex always sends
        self.active_sides = [] if program.all_send else [s for s, e in (("src", self.down), ("dst", self.up)) if e is not None]
        self.sides = [s for s in ("src", "dst") if self.need[s] or s in self.active_sides]
        self.columns = sorted(set(self.need["src"]) | set(self.need["dst"]))
        self.mirrors: DataFrame | None = None
        self.index_sides = [s for s, e in (("src", self.down), ("dst", self.up)) if e is not None]
        if plan.ship == "broadcast" and g.vertices.count() > BROADCAST_ROWS:
            raise ValueError(f"more than {BROADCAST_ROWS} vertices are not broadcast")
        self._lay_out()

    def _lay_out(self) -> None:
        with loop_settings(self.g.spark, self.parts):
            self.edges = self.g.placed()
            self.routing = self.g.routed() if self.sides and self.plan.ship == "multicast" else None
            if self.plan.scan != "seq" and self.plan.ship == "multicast" and not self.p.all_send:
                for side in self.index_sides:
                    self.g.adjacent(side)

    # -- one step -------------------------------------------------------------------------------

    def _ship(self, state: DataFrame, only: Column | None, counted: Observation | None) -> DataFrame:
        """Mirrors (pid, id, as_src, as_dst, columns, active) of the vertices that fulfil `only`."""
        rows = state if only is None else state.where(only)
        wanted = F.lit(False)
        for side in self.sides:
            wanted = wanted | F.col(f"as_{side}")
        sent = rows.select("id", *self.columns, "active").join(self.routing.where(wanted), "id")
        if counted is not None:
            sent = sent.observe(counted, F.count(F.lit(1)).alias("n"))
        return sent.repartitionById(self.parts, F.col("pid"))

    def _named(self, side: str) -> list[Column]:
        return [F.col(c).alias(f"{side}_{c}") for c in self.need[side]] + [F.col("active").alias(f"{side}_active_")]

    def _views(self, state: DataFrame, mirrors: DataFrame | None, scan: str, reads: list[Observation]) -> list[tuple[DataFrame, str]]:
        """Triplets of the edges to scan, with src_*, dst_* and edge_* columns, and which messages each
        of the frames makes."""
        if scan == "seq":
            parts = [(self._joined(self.edges, state, mirrors, self.sides), "both")]
        else:
            counted = dict(zip(self.index_sides, reads or [None] * len(self.index_sides), strict=True))
            parts = [(self._listed(state, mirrors, side, scan, counted[side]), "down" if side == "src" else "up") for side in self.index_sides]
        named = {f"edge_{c}": F.col(c) for c in self.edge_columns} | {"src_id": F.col("src"), "dst_id": F.col("dst")}
        return [(view.withColumns(named), kind) for view, kind in parts]

    def _joined(self, out: DataFrame, state: DataFrame, mirrors: DataFrame | None, sides: list[str]) -> DataFrame:
        for side in sides:
            if self.plan.ship == "multicast" and mirrors is not None:
                # no filter on as_src or as_dst: it would make two exchanges of one
                out = out.join(mirrors.select("pid", F.col("id").alias(side), *self._named(side)).hint("shuffle_hash"), ["pid", side])
            else:
                table = state.select(F.col("id").alias(side), *self._named(side))
                out = out.join(F.broadcast(table) if self.plan.ship == "broadcast" else table, side)
        return out

    def _listed(self, state: DataFrame, mirrors: DataFrame | None, side: str, scan: str, read: Observation | None) -> DataFrame:
        """Edges of the active vertices of one side, by their lists."""
        keys = ["pid", side] if scan == "index" else [side]
        if scan == "index":
            lists, live = self.g.adjacent(side), mirrors.where(F.col(f"as_{side}") & F.col("active"))
            live = live.select("pid", F.col("id").alias(side), *self._named(side)).hint("shuffle_hash")
        else:
            files = self.g.sliced(side)
            awake = state.where("active")
            wanted = awake.join(F.broadcast(files.bounds), F.col("id").between(F.col("low"), F.col("high"))).select("slice").distinct().collect()
            lists = self.g.spark.read.parquet(files.path).where(F.col("slice").isin([r.slice for r in wanted])).drop("slice")
            live = F.broadcast(awake.select(F.col("id").alias(side), *self._named(side)))
        if read is not None:
            lists = lists.observe(read, F.count(F.lit(1)).alias("n"))
        out = lists.join(live, keys).select(*keys, *[c for c in live.columns if c not in keys], F.inline("nbrs"))
        return self._joined(out, state, mirrors if scan == "index" else None, [s for s in self.sides if s != side])

    def _messages(self, views: list[tuple[DataFrame, str]]) -> DataFrame:
        awake = lambda side: F.col(f"{side}_active_") if side in self.active_sides else F.lit(True)
        sent = []
        for view, kind in views:
            if self.guard is not None:
                view = view.where(self.guard)
            parts = []
            if self.down is not None and kind != "up":
                parts.append(F.struct(F.col("dst").alias("id"), F.when(awake("src"), self.down).alias("m")))
            if self.up is not None and kind != "down":
                parts.append(F.struct(F.col("src").alias("id"), F.when(awake("dst"), self.up).alias("m")))
            sent.append(view.select(F.explode(F.array(*parts)).alias("x")).select("x.*") if len(parts) == 2 else view.select(parts[0].alias("x")).select("x.*"))
        one = reduce(DataFrame.unionAll, sent)
        return one.where("m IS NOT NULL").groupBy("id").agg(*[f(F.col("m")).alias(f"msg_{k}") for k, f in self.p.agg.items()], F.lit(True).alias("got_"))

    def _receive(self, state: DataFrame, messages: DataFrame) -> DataFrame:
        p = self.p
        both = state.join(messages, "id", "left")
        runs = F.lit(True) if p.idle == "run" else F.coalesce(F.col("got_"), F.lit(False))
        both = both.withColumn("runs_", runs)
        both = both.select("*", *[F.when(F.col("runs_"), e).otherwise(F.col(k)).alias(f"new_{k}") for k, e in p.receive.items()])
        changed = F.lit(False)
        for k in p.receive:
            changed = changed | ~F.col(f"new_{k}").eqNullSafe(F.col(k))
        halts = F.lit(False) if p.halt is None else p.halt
        delta = F.lit(None).cast("double") if p.delta is None else p.delta
        kept = [c for c in state.columns if c not in p.receive and c not in ("id", "active", "changed")]
        return both.select("id", *kept, *[F.col(f"new_{k}").alias(k) for k in p.receive], (F.col("runs_") & ~halts).alias("active"), changed.alias("changed"), delta.alias("delta_"))

    # -- the loop -------------------------------------------------------------------------------

    def run(self, max_steps: int) -> tuple[DataFrame, list[StepLog]]:
        p, plan = self.p, self.plan
        start = self.g.vertices.select("id", *p.keep, *[e.alias(k) for k, e in p.init.items()], (F.lit(True) if p.start_active is None else p.start_active).alias("active"), F.lit(True).alias("changed"))
        state = cut(start.repartition(self.parts, "id").sortWithinPartitions("id"))
        total, active = state.agg(F.count(F.lit(1)), F.count_if("active")).first()
        logs: list[StepLog] = []
        step, resume, blocks = 0, plan.recovery or Recovery(), []
        while step < max_steps and active:
            began = time.perf_counter()
            log = StepLog(step + 1, active=active, vertices=total)
            shipped, sent, ended = (Observation() for _ in range(3))
            if not plan.reuse and step:
                self.g, self.mirrors = self.g.place(), None
                self._lay_out()
            log.builds = sum(self.g.layout.builds.values()) if not plan.reuse or not step else 0
            scan = self._scan(active, total)
            log.scan = "seq" if scan == "seq" else "index"
            mirrors = None
            if scan == "sparse":
                self.mirrors, log.mirrors_shipped = None, active  # the next full scan ships all anew
            elif self.sides and plan.ship == "multicast":
                if plan.maintain == "delta" and self.mirrors is not None:
                    mirrors = self._merge(state, shipped if plan.counts else None)
                else:
                    # without kept mirrors an index scan needs the active ones only
                    only = F.col("active") if scan == "index" and self.sides == ["src"] and plan.maintain != "delta" else None
                    mirrors = self._ship(state, only, shipped if plan.counts else None)
                    if len(self.sides) > 1 and total > INLINE_MIRRORS and plan.materialize == "mirrors" or plan.maintain == "delta":
                        mirrors = cut(mirrors)
                self.mirrors = mirrors if plan.maintain == "delta" else None
            reads = [Observation() for _ in self.index_sides] if scan != "seq" and plan.counts else []
            scans = [Observation() for _ in (reads or [0])]
            views = self._views(state, mirrors, scan, reads)
            if plan.materialize == "triplets":
                views = [(cut(view), kind) for view, kind in views]
            if plan.counts:
                views = [(view.observe(o, F.count(F.lit(1)).alias("n")), kind) for (view, kind), o in zip(views, scans, strict=True)]
            messages = self._messages(views)
            if plan.counts:
                messages = messages.observe(sent, F.count(F.lit(1)).alias("n"))
            new = self._receive(state, messages)
            last = step + 1 == max_steps
            step += 1
            if plan.counts or p.until is not None or plan.cut_every == 1 or not p.all_send:
                new = new.observe(ended, F.count_if("active").alias("active"), F.count_if("changed").alias("changed"), F.max("delta_").alias("delta"))
                state = resume.hold(new.drop("delta_"), step, self.parts)
                seen = ended.get
                active, log.changed, log.max_delta = seen["active"], seen["changed"], seen["delta"]
                if plan.counts:
                    log.mirrors_shipped = shipped.get["n"] if mirrors is not None else log.mirrors_shipped
                    log.edges_scanned, log.messages = sum(o.get["n"] for o in scans), sent.get["n"]
                    log.rows_read = sum(o.get["n"] for o in reads) if reads else log.edges_scanned
            else:
                state = new.drop("delta_")
                if step % plan.cut_every == 0 or last:
                    state = resume.hold(state, step, self.parts)
                    while blocks:
                        blocks.pop().unpersist()
                elif step % OPEN_STEPS == 0:
                    state, kept = held(state)
                    blocks.append(kept)
            log.seconds = time.perf_counter() - began
            logs.append(log)
            if p.until is not None and p.until(log):
                break
        return state.drop("active", "changed"), logs

    def _scan(self, active: int, total: int) -> str:
        """seq, index (lists where the edges lie) or sparse (lists by files) for this step."""
        plan = self.plan
        if plan.scan == "seq" or plan.ship != "multicast" or self.p.all_send or not set(self.index_sides) <= set(self.sides):
            return "seq"
        if plan.scan == "auto" and active >= plan.threshold * total:
            return "seq"
        return "sparse" if active < plan.sparse * total and active <= BROADCAST_ROWS else "index"

    def _merge(self, state: DataFrame, counted: Observation | None) -> DataFrame:
        """Kept mirrors with the changed vertices' attributes in place of the old ones.  Activity is an
        attribute too: a vertex that went to sleep or woke up is shipped like a changed one."""
        moved = F.col("changed") if self.p.all_send else F.col("changed") | F.col("active")
        delta = self._ship(state, moved, counted).select("pid", "id", *[F.col(c).alias(f"n_{c}") for c in self.columns], F.col("active").alias("n_active"), F.lit(True).alias("new_"))
        both = self.mirrors.join(delta.hint("shuffle_hash"), ["pid", "id"], "left")
        take = [F.when(F.col("new_"), F.col(f"n_{c}")).otherwise(F.col(c)).alias(c) for c in self.columns]
        return cut(both.select("pid", "id", *take, F.coalesce("n_active", F.lit(False)).alias("active"), "as_src", "as_dst"))


def run_gas(g: PropertyGraph, gather: Expression, combine: Callable[[Column], Column], apply: dict[str, Column], init: dict[str, Column], max_steps: int, plan: Plan | None = None, **more: object) -> tuple[DataFrame, list[StepLog]]:
    """The gather-apply-scatter form: values gathered over in-edges, combined as msg_sum, applied."""
    return run_supersteps(g, Program(init=init, to_dst=gather, agg={"sum": combine}, receive=apply, **more), max_steps, plan)  # type: ignore[arg-type]
