"""Measures of the experiments: run time over trials, cost of steps, scaling, recovery, encodings."""

from __future__ import annotations

import statistics
import subprocess
import sys
import time
from collections.abc import Callable
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from joingraph.functions.codec import block_sizes, varint_size
from joingraph.graph import PropertyGraph
from joingraph.operators.pagerank import pagerank
from joingraph.operators.superstep import Plan, StepLog
from joingraph.plans.placement import placement_stats, rules
from joingraph.recovery import Recovery, StepFailure


def runtime(run: Callable[[], object], trials: int = 3) -> dict[str, float]:
    """Mean, standard deviation and least of the seconds of some runs."""
    seconds = []
    for _ in range(trials):
        began = time.perf_counter()
        out = run()
        if isinstance(out, DataFrame):
            out.write.format("noop").mode("overwrite").save()
        seconds.append(time.perf_counter() - began)
    return {"mean": statistics.mean(seconds), "stddev": statistics.stdev(seconds) if trials > 1 else 0.0, "least": min(seconds)}


def step_table(spark: SparkSession, logs: list[StepLog]) -> DataFrame:
    """One row for each step: what was active, changed, shipped, sent, scanned, and the seconds."""
    rows = [(x.step, x.active, x.changed, x.selectivity, x.scan, x.mirrors_shipped, x.messages, x.edges_scanned, x.max_delta, x.seconds) for x in logs]
    return spark.createDataFrame(rows, "step int, active long, changed long, selectivity double, scan string, mirrors_shipped long, messages long, edges_scanned long, max_delta double, seconds double")


def model_bytes(logs: list[StepLog], id_bytes: float = 6.0, payload: int = 8) -> list[float]:
    """Bytes that each step moves: mirrors out and messages back; `id_bytes` as measured by id_bytes()."""
    return [(x.mirrors_shipped + x.messages) * (id_bytes + payload) for x in logs]


def bytes_moved(g: PropertyGraph, logs: list[StepLog], payload: int = 8) -> list[float]:
    """model_bytes() with the variable-length size of the ids that the graph's routing ships."""
    return model_bytes(logs, id_bytes(g.routed()), payload)


def layout_bytes(g: PropertyGraph) -> dict[str, int]:
    """Bytes of each table of the graph's layout, as written, and how often each was built; tables that
    graphs share count once for all of them."""
    lay = g.layout
    held = {"placed": lay.placed, "routing": lay.routing} | {f"adjacency_{k}": v for k, v in lay.adjacency.items()}
    out = {k: int(v._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()) for k, v in held.items() if v is not None}
    return out | {f"{k}_builds": n for k, n in lay.builds.items()}


def scaling(query: str, where: str, cores: tuple[int, ...] = (1, 2, 4)) -> dict[int, float]:
    """Seconds of a named query on local sessions of so many cores, each in a process of its own, the
    first run of which warms up."""
    root, out = Path(__file__).resolve().parents[1], {}
    code = (
        "import sys, time; from pyspark.sql import SparkSession; import __spark_entry__ as e; n, q, d = sys.argv[1:];"
        "s = SparkSession.builder.master(f'local[{n}]').config('spark.sql.shuffle.partitions', n).config('spark.ui.enabled', 'false').getOrCreate();"
        "run = lambda: e.queries()[q](s, d).write.format('noop').mode('overwrite').save(); run(); t = time.perf_counter(); run(); print('seconds', time.perf_counter() - t)"
    )
    for n in cores:
        done = subprocess.run([sys.executable, "-c", code, str(n), query, where], cwd=root, capture_output=True, text=True, check=True)
        out[n] = float(done.stdout.split("seconds")[-1])
    return out


def communication(g: PropertyGraph, parts: list[int], placements: list[str]) -> DataFrame:
    """Mirrors and balance of each placement at each number of partitions."""
    out = None
    for name in placements:
        for p in parts:
            placed = g.edges.select("src", "dst", rules()[name].pid(p).alias("pid"))
            one = placement_stats(placed).select(F.lit(name).alias("placement"), F.lit(p).alias("parts"), "*")
            out = one if out is None else out.unionByName(one)
    return out


def recovery(g: PropertyGraph, mode: str, steps: int = 20, fail_at: int = 11) -> dict[str, float]:
    """Seconds of a run that loses its state in one step, and of one that does not."""
    out = {}
    for name, at in (("whole", None), ("failed", fail_at)):
        began = time.perf_counter()
        policy = Recovery(mode, fail_at=at)
        try:
            pagerank(g, steps, plan=Plan(counts=False, recovery=policy))
        except StepFailure:
            pagerank(g, steps, plan=Plan(counts=False, recovery=policy))
        out[name] = time.perf_counter() - began
    return out


def encoding(mirrors: DataFrame) -> DataFrame:
    """Raw, row-wise and column-wise compressed bytes of mirrors (pid, id, rank), and varint ids."""
    sizes = block_sizes(mirrors, "pid", ["id", "rank"])
    return sizes.agg(*[F.sum(c).alias(c) for c in ("n", "raw", "row_bytes", "column_bytes", "varint_bytes")], (1 - F.sum("column_bytes") / F.sum("row_bytes")).alias("column_gain"))


def id_bytes(ids: DataFrame) -> float:
    return float(ids.agg(F.avg(varint_size("id"))).first()[0] or 0)
