"""Task placement: which stage varies, which tasks are to blame, and what they have in common.

Tables have ``stage``, ``task``, ``executor``, ``launch_ms``, ``run_ms`` and, where known, ``gc_ms``.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from flowdiag import schema


def of_tasks(tasks: DataFrame) -> DataFrame:
    schema.require(tasks, "run_id", "stage_id", "task_id", "executor_id", "failed", "launch_ms", "run_ms", "gc_ms")
    stage = F.concat_ws("/", "run_id", F.col("stage_id").cast("string"))
    return tasks.where("not failed").select(stage.alias("stage"), F.col("task_id").alias("task"), F.col("executor_id").alias("executor"), "launch_ms", "run_ms", "gc_ms")


def blame_stage(best: DataFrame, worst: DataFrame) -> DataFrame:
    """(stage, best_ms, worst_ms, delta_ms, blamed) from (stage, ms) of two runs of one job."""
    both = best.select("stage", F.col("ms").alias("best_ms")).join(worst.select("stage", F.col("ms").alias("worst_ms")), "stage", "full")
    delta = F.coalesce("worst_ms", F.lit(0)) - F.coalesce("best_ms", F.lit(0))
    order = Window.partitionBy(F.lit(0)).orderBy(F.desc("delta_ms"), "stage")  # a row a stage
    return both.withColumn("delta_ms", delta).withColumn("blamed", F.row_number().over(order) == 1)


def timeline(tasks: DataFrame) -> DataFrame:
    """Tasks of a stage in order of launch."""
    order = Window.partitionBy("stage").orderBy("launch_ms", "task")
    first = F.min("launch_ms").over(Window.partitionBy("stage"))
    return tasks.select("stage", "task", "executor", F.row_number().over(order).alias("position"), (F.col("launch_ms") - first).alias("since_ms"), "run_ms")


def stragglers(tasks: DataFrame, factor: float = 3.0) -> DataFrame:
    """Tasks above ``factor`` times their stage's median run time."""
    typical = tasks.groupBy("stage").agg(F.percentile("run_ms", 0.5).alias("typical_ms"))
    return tasks.join(typical, "stage").where(F.col("run_ms") > factor * F.col("typical_ms")).withColumn("slowdown", F.try_divide("run_ms", "typical_ms"))


def zoom(tasks: DataFrame, share: float = 0.5) -> DataFrame:
    """The slowest tasks that together make up ``share`` of the stage's run time, with running share."""
    order = Window.partitionBy("stage").orderBy(F.desc("run_ms"), "task").rowsBetween(Window.unboundedPreceding, 0)
    total = F.sum("run_ms").over(Window.partitionBy("stage"))
    marked = tasks.withColumn("_before", (F.sum("run_ms").over(order) - F.col("run_ms")) / total).withColumn("running_share", F.sum("run_ms").over(order) / total)
    return marked.where(F.col("_before") < share).drop("_before")


def outlier_gap(best: DataFrame, worst: DataFrame, factor: float = 3.0) -> DataFrame:
    """Whether the best run's slowest task comes near the level of the worst run's stragglers."""
    top = best.groupBy("stage").agg(F.max("run_ms").alias("best_max_ms"))
    level = stragglers(worst, factor).groupBy("stage").agg(F.min("run_ms").alias("plateau_ms"), F.count(F.lit(1)).alias("stragglers"))
    return top.join(level, "stage").withColumn("reaches", F.col("best_max_ms") >= F.col("plateau_ms")).withColumn("ratio", F.try_divide("best_max_ms", "plateau_ms"))


GROUPS = "stage string, executor string, launch_ms long, size long, span_ms long, excess_ms double"


def co_launched(late: DataFrame, gap_ms: int = 30) -> DataFrame:
    """Groups of at least two stragglers of one executor launched within ``gap_ms`` of the group's first.

    The span rule is sequential, so it runs on the few stragglers only.
    """

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        rows, out, start = rows.sort_values(["launch_ms", "task"]), [], 0
        at = rows["launch_ms"].to_list()
        for i in range(1, len(at) + 1):
            if i == len(at) or at[i] - at[start] > gap_ms:
                if i - start > 1:
                    part = rows.iloc[start:i]
                    out.append((part["stage"].iloc[0], part["executor"].iloc[0], at[start], i - start, at[i - 1] - at[start], float((part["run_ms"] - part["typical_ms"]).sum())))
                start = i
        return pd.DataFrame(out, columns=["stage", "executor", "launch_ms", "size", "span_ms", "excess_ms"])

    cols = late.select(F.col("stage").cast("string"), F.col("executor").cast("string"), "task", F.col("launch_ms").cast("long"), F.col("run_ms").cast("double"), F.col("typical_ms").cast("double"))
    return cols.groupBy("stage", "executor").applyInPandas(run, GROUPS)


def co_launched_chain(late: DataFrame, gap_ms: int = 30) -> DataFrame:
    """The same by the chain rule: a new group starts where the previous launch is over ``gap_ms`` ago."""
    order = Window.partitionBy("stage", "executor").orderBy("launch_ms", "task")
    new = (F.col("launch_ms") - F.lag("launch_ms").over(order) > gap_ms).cast("int")
    marked = late.withColumn("_g", F.sum(F.coalesce(new, F.lit(0))).over(order))
    groups = marked.groupBy("stage", "executor", "_g").agg(F.min("launch_ms").alias("launch_ms"), F.count(F.lit(1)).alias("size"), (F.max("launch_ms") - F.min("launch_ms")).alias("span_ms"))
    return groups.where("size > 1").drop("_g")


def gc_pressure(tasks: DataFrame, high: float = 0.1) -> DataFrame:
    """Share of run time in garbage collection by executor, ranked; an executor with a high share is slow."""
    by = tasks.groupBy("executor").agg(F.count(F.lit(1)).alias("n"), F.sum("gc_ms").alias("gc_ms"), F.sum("run_ms").alias("run_ms"))
    share = F.coalesce(F.try_divide("gc_ms", "run_ms"), F.lit(0.0))
    order = Window.partitionBy(F.lit(0)).orderBy(F.desc("gc_share"), "executor")  # a row an executor
    return by.withColumn("gc_share", share).withColumn("place", F.rank().over(order)).withColumn("slow", F.col("gc_share") >= high)


def advise(tasks: DataFrame, high: float = 0.1) -> DataFrame:
    """Executors in the order in which heavy tasks should prefer them, with an action."""
    g = gc_pressure(tasks, high)
    action = F.when(F.col("gc_share") >= 3 * high, "exclude from heavy stages").when(F.col("slow"), "fewer task slots, off-heap memory, speculation").otherwise("none")
    return g.select("executor", "gc_share", F.rank().over(Window.partitionBy(F.lit(0)).orderBy("gc_share", "executor")).alias("preference"), action.alias("action"))


def heavy_on_slow(tasks: DataFrame, high: float = 0.1, factor: float = 3.0) -> DataFrame:
    """Heavy tasks (over ``factor`` times their stage's median) on executors that garbage collection slows, with
    their own share and their executor's."""
    slow = gc_pressure(tasks, high).where("slow").select("executor", F.col("gc_share").alias("executor_share"))  # a row an executor
    heavy = stragglers(tasks, factor).join(F.broadcast(slow), "executor")
    return heavy.select("stage", "task", "executor", "run_ms", F.try_divide("gc_ms", "run_ms").alias("task_share"), "executor_share")


def advise_stages(tasks: DataFrame, high: float = 0.1, factor: float = 3.0) -> DataFrame:
    """(stage, heavy, heavy_ms, advice) for the stages whose heavy tasks met slow executors."""
    heavy = heavy_on_slow(tasks, high, factor)
    at = heavy.groupBy("stage", "executor").agg(F.count(F.lit(1)).alias("n"), F.sum("run_ms").alias("ms"))
    each = at.groupBy("stage").agg(F.sum("n").alias("heavy"), F.sum("ms").alias("heavy_ms"), F.array_sort(F.collect_list("executor")).alias("executors"))
    names = F.array_join(F.transform("executors", lambda x: x.cast("string")), ", ")
    return each.select("stage", "heavy", "heavy_ms", F.concat(F.lit("keep its heavy tasks from "), names).alias("advice"))


def occupancy(tasks: DataFrame) -> DataFrame:
    """Per stage and executor: busy time, most tasks at once, and time from its last task to the barrier."""
    ends = tasks.select("stage", "executor", "task", F.explode(F.array(F.struct(F.col("launch_ms").alias("at"), F.lit(1).alias("d")), F.struct((F.col("launch_ms") + F.col("run_ms")).alias("at"), F.lit(-1).alias("d")))).alias("e"))
    # At the same moment ends come before starts.
    order = Window.partitionBy("stage", "executor").orderBy("e.at", "e.d", "task").rowsBetween(Window.unboundedPreceding, 0)
    most = ends.withColumn("open", F.sum("e.d").over(order)).groupBy("stage", "executor").agg(F.max("open").alias("slots"), F.max("e.at").alias("last_ms"))
    busy = tasks.groupBy("stage", "executor").agg(F.sum("run_ms").alias("busy_ms"))
    barrier = tasks.groupBy("stage").agg(F.max(F.col("launch_ms") + F.col("run_ms")).alias("barrier_ms"))
    return busy.join(most, ["stage", "executor"]).join(barrier, "stage").select("stage", "executor", "busy_ms", "slots", (F.col("barrier_ms") - F.col("last_ms")).alias("idle_ms"))
