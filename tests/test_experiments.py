"""Runs measured from the live status store, and the experiments' reading of them."""

from pyspark.sql import functions as F

from flowdiag import experiments, schema
from flowdiag.experiments import Log
from flowdiag.operators import stages
from flowdiag.plans import sweep


def slow_sum(spark, n):
    return lambda k: spark.range(0, 2000, 1, n).withColumn("k", F.col("id") % 7).repartition(k, "k").groupBy("k").count()


def test_a_run_leaves_tasks_and_stages(spark):
    log = Log(spark)
    assert log.run("sum", "static", 5, 0, slow_sum(spark, 3)) == 7
    tasks, table = log.frames()
    assert tasks.columns == schema.names(schema.TASK) and table.columns == schema.names(schema.STAGE)
    assert sorted(r["n_tasks"] for r in table.collect())[-2:] == [3, 5] or {3, 5} <= {r["n_tasks"] for r in table.collect()}
    assert tasks.where("shuffle_read_records > 0").count() >= 5 and tasks.where("launch_ms is null or run_ms is null").count() == 0
    assert log.runs[0][5] == sum(r["n_tasks"] for r in table.collect())


def test_outcome_of_a_sweep(spark):
    log = Log(spark).sweep("sum", {"static": slow_sum(spark, 2), "adaptive": lambda n: slow_sum(spark, 2)(2)}, (4, 16), 2)
    rows = {(r["mode"], r["n_partitions"]): r for r in experiments.outcome(log.table()).collect()}
    assert len(rows) == 4 and all(r["runs"] == 2 for r in rows.values())
    assert sum(r["best"] for r in rows.values()) == 2
    assert rows["static", 16]["tasks"] - rows["adaptive", 16]["tasks"] == 14 and rows["static", 16]["saved"] > 0
    assert sweep.sweet_spot(log.table()).count() == 2


def test_isolation_and_balance(spark):
    log = Log(spark)
    for r in range(2):
        log.run("sum", "static", 4, r, slow_sum(spark, 3))
    found = experiments.isolate(log)
    assert found["blame"].where("blamed").count() == 1
    assert found["best_timeline"].count() == found["worst_timeline"].count() > 0
    assert found["stragglers"].count() >= 0 and found["gc"].count() == 1
    assert experiments.stage_loads(log).groupBy("stage").count().count() >= 2


def test_re_executed_stages_share_a_signature(spark):
    log = Log(spark)
    log.run("sum", "static", 4, 0, lambda k: [slow_sum(spark, 3)(k).collect() for _ in range(3)] and spark.range(1))
    _, table = log.frames()
    got = stages.classify(table).where("executions = 3").collect()
    assert len(got) >= 2 and all(r["class"] in ("equal", "similar") for r in got)
