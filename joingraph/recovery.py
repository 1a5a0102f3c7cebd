"""Cutting lineage where a lost executor cannot lose it, and ways to survive failures in a loop.

Everything durable is written to the folder that the cluster shares.
"""

from __future__ import annotations

import gc
import tempfile
import uuid
from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def cut(df: DataFrame, eager: bool = True) -> DataFrame:
    """`df`, written once to `spark.checkpoint.dir` and read from there, partitioned and sorted as it was.

    Only a local session may leave the folder unset (tests); it then gets a temporary one.
    """
    _folder(df.sparkSession)
    return _measured(df.checkpoint(True), df) if eager else df.checkpoint(False)


def _folder(spark: SparkSession) -> str:
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        shared = sc.getConf().get("spark.checkpoint.dir")
        if shared is None and not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that driver and executors share")
        sc.setCheckpointDir(shared or tempfile.mkdtemp(prefix="checkpoint-"))
    return str(sc.getCheckpointDir())


def shared_folder(spark: SparkSession, name: str) -> str:
    """A path of its own in the checkpoint folder, for files that the session writes."""
    return f"{_folder(spark)}/{name}-{uuid.uuid4().hex}"


def _measured(held: DataFrame, source: DataFrame) -> DataFrame:
    """`held`, the checkpoint of `source`, with the size of its files as its size.

    A checkpoint keeps the planner's estimate of the plan that it replaces, and a join's estimate is
    the product of its sides: in a loop the number's length would double each step.  Its columns are
    those of the plan that ran, since the partitioning is told in them: where the optimizer has taken
    a needless alias away, the columns as first named would not be found in it.
    """
    jvm = held.sparkSession._jvm
    plan = held._jdf.queryExecution().logical()
    folder = jvm.org.apache.hadoop.fs.Path(plan.rdd().getCheckpointFile().get())
    size = folder.getFileSystem(held.sparkSession.sparkContext._jsc.hadoopConfiguration()).getContentSummary(folder).getLength()
    # the statistics of a range of as many bytes: the planner's numbers cannot be made from here
    stats = held.sparkSession.range(max(1, size // 8))._jdf.queryExecution().optimizedPlan().stats()
    ran = source._jdf.queryExecution().executedPlan()
    output = ran.output() if list(ran.schema().fieldNames()) == held.columns else plan.output()
    return _leaf(held.sparkSession, output, plan.rdd(), plan.outputPartitioning(), plan.outputOrdering(), stats)


def _leaf(session: SparkSession, output: object, rdd: object, partitioning: object, ordering: object, stats: object) -> DataFrame:
    """A frame whose plan is one node over the rows of `rdd`."""
    jvm = session._jvm
    none = jvm.scala.Option.empty()
    spark = session._jsparkSession
    same = jvm.org.apache.spark.sql.execution.LogicalRDD(output, rdd, partitioning, ordering, False, none, spark, jvm.scala.Option.apply(stats), none)
    return DataFrame(jvm.org.apache.spark.sql.classic.Dataset.ofRows(spark, same), session)


def held(df: DataFrame, level: StorageLevel = StorageLevel.MEMORY_AND_DISK) -> tuple[DataFrame, DataFrame]:
    """`df` in the executors' blocks, filled now, and the frame to unpersist when they may go.

    The plan of the first is one node, as a loop's plans would else double each step; its rows keep
    their lineage and are computed again where blocks are lost.
    """
    kept = df.persist(level)
    kept.agg(F.count(F.lit(1))).collect()
    run = df.select("*")._jdf.queryExecution()
    ran = run.executedPlan()
    return _leaf(df.sparkSession, ran.output(), run.toRdd(), ran.outputPartitioning(), ran.outputOrdering(), run.optimizedPlan().stats()), kept


def release(spark: SparkSession) -> None:
    """Lets go of what a finished phase left behind: plans that Python still names, and with the
    driver's garbage the shuffles, broadcasts and checkpoints that only it refers to."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


class StepFailure(RuntimeError):
    """Raised by a failure that a test injects into a step."""


@dataclass
class Recovery:
    """How a loop holds its state.

    checkpoint: written to the shared folder each step.  lineage: kept in memory and recomputed from
    its plan when lost, written every `every` steps so that plans stay short.  replicated: two copies
    in memory.  restart: nothing is kept beyond lineage, a failed loop starts anew.  `fail_at` loses
    the held state of that step once, as a killed worker would.
    """

    mode: str = "checkpoint"
    every: int = 5
    fail_at: int | None = None

    def hold(self, state: DataFrame, step: int, parts: int) -> DataFrame:
        if self.mode == "checkpoint":
            out = cut(state)
        elif step % self.every == 0:
            out = cut(state)
        else:
            out, kept = held(state, StorageLevel.MEMORY_AND_DISK_2 if self.mode == "replicated" else StorageLevel.MEMORY_AND_DISK)
        if self.fail_at == step:
            self.fail_at = None
            if self.mode == "restart":
                raise StepFailure(f"lost in step {step}")
            if self.mode in ("lineage", "replicated") and step % self.every:
                kept.unpersist(blocking=True)  # the blocks are gone; the plan is not
        return out
