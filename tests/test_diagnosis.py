"""Planted truths for the detectors, and metrics read from this session's own event log."""

import random

import pytest
from pyspark.sql import functions as F

from flowdiag.operators import balance, placement, report, stages
from flowdiag.plans import sweep
from flowdiag.sources import eventlog

TASK = "stage string, task long, executor string, launch_ms long, run_ms double, gc_ms double"
LOAD = "stage string, task long, rt double, sr double, nr double"


def planted(gap):
    """257 tasks of 10 to 30 s, eight of which are some 200 s, on one executor within ``gap`` ms."""
    r = random.Random(1)
    rows = [("5", i, str(i % 9), 40 * i, r.uniform(10_000, 30_000), 100.0) for i in range(249)]
    return rows + [("5", 249 + i, "6", 5_000 + (gap if i == 7 else 4 * i), 200_000.0 - i, 90_000.0) for i in range(8)]


def test_stragglers_are_found_and_grouped(spark):
    late = placement.stragglers(spark.createDataFrame(planted(30), TASK))
    assert late.count() == 8
    groups = placement.co_launched(late).collect()
    assert [(g["executor"], g["size"], g["span_ms"]) for g in groups] == [("6", 8, 30)]
    assert groups[0]["excess_ms"] > 8 * 150_000
    assert placement.co_launched_chain(late).first()["size"] == 8


def test_a_wider_gap_splits(spark):
    late = placement.stragglers(spark.createDataFrame(planted(31), TASK))
    assert [g["size"] for g in placement.co_launched(late).collect()] == [7]


def test_best_run_stays_below_the_plateau(spark):
    best, worst = spark.createDataFrame(planted(30)[:249], TASK), spark.createDataFrame(planted(30), TASK)
    row = placement.outlier_gap(best, worst).first()
    assert not row["reaches"] and row["stragglers"] == 8 and row["ratio"] < 0.2
    assert placement.zoom(worst, 0.25).count() < 20


def test_gc_points_at_the_executor(spark):
    tasks = spark.createDataFrame(planted(30), TASK)
    first = placement.gc_pressure(tasks).orderBy("place").first()
    assert first["executor"] == "6" and first["slow"]
    advice = {r["executor"]: r for r in placement.advise(tasks).collect()}
    assert advice["6"]["action"] != "none" and advice["6"]["preference"] == 9 and advice["0"]["action"] == "none"


def test_occupancy(spark):
    rows = [("s", 1, "a", 0, 10.0, 0.0), ("s", 2, "a", 5, 10.0, 0.0), ("s", 3, "a", 15, 5.0, 0.0), ("s", 4, "b", 0, 50.0, 0.0)]
    got = {r["executor"]: (r["busy_ms"], r["slots"], r["idle_ms"]) for r in placement.occupancy(spark.createDataFrame(rows, TASK)).collect()}
    assert got == {"a": (25.0, 2, 30.0), "b": (50.0, 1, 0.0)}


def loads():
    r, rows = random.Random(2), []
    for i in range(60):
        cost = 1.0 + 40 * (i % 20 == 0)
        rows += [("naive", i, cost * 10, cost * 5 + r.random(), 100.0), ("inherent", i, 100.0 + 4000 * (i % 30 == 0), 50 + r.uniform(-1, 1), 10.0), ("balanced", i, 100 + r.uniform(-1, 1), 50 + r.uniform(-1, 1), 10 + r.uniform(-1, 1))]
        heavy = 1.0 + 30 * (i % 20 == 0)
        rows.append(("records", i, heavy * 3, heavy * 7, heavy * 9))
    return [*rows, ("single", 1, 5.0, 5.0, 5.0), *[("flat", i, 1.0, 1.0, 1.0) for i in range(5)]]


def test_verdicts(spark):
    got = {r["stage"]: r for r in balance.classify(spark.createDataFrame(loads(), LOAD)).collect()}
    assert {s: r["verdict"] for s, r in got.items()} == {"naive": "naive_partitioning", "inherent": "inherent", "balanced": "balanced", "records": "uneven_records", "single": "unclear", "flat": "balanced"}
    assert got["flat"]["rt_sr"] is None
    proxies = {r["stage"]: r["usable"] for r in balance.cost_proxy(spark.createDataFrame(loads(), LOAD)).collect()}
    assert proxies["records"] and not proxies["inherent"]


def test_profile_and_barrier(spark):
    df = spark.createDataFrame([("s", i, float(i), 1.0, 2.0) for i in range(1, 5)], LOAD)
    p = {r["metric"]: r for r in balance.profile(df).collect()}
    assert (p["rt"]["mean"], p["rt"]["p50"], p["rt"]["high"], p["sr"]["skew"]) == (2.5, 2.5, 4.0, 0.0)
    assert balance.profile(df, exact=False).count() == 3
    assert balance.barrier_loss(df).first()["lost"] == 6.0


def test_repacking_beats_hashing(spark):
    r = random.Random(3)
    costs = spark.createDataFrame([(i, r.expovariate(0.1)) for i in range(200)], "key long, cost double")
    place, before, after = balance.repack(costs, 8)
    total = costs.agg(F.sum("cost")).first()[0]
    assert set(place) == set(range(200)) and after <= before and after < 1.02 * total / 8
    with pytest.raises(ValueError):
        balance.repack(costs, 8, most=100)


def test_many_keys_are_repacked_by_bins(spark):
    r = random.Random(4)
    costs = spark.createDataFrame([(i, r.expovariate(0.1) + 500 * (i % 700 == 0)) for i in range(3000)], "key long, cost double")
    where = balance.repack_many(costs, 8, bins=200)
    loads = [x["c"] for x in where.join(costs, "key").groupBy("partition").agg(F.sum("cost").alias("c")).collect()]
    assert where.count() == 3000 and len(loads) == 8 and max(loads) < 1.05 * sum(loads) / 8


def test_heavy_tasks_on_slow_executors(spark):
    tasks = spark.createDataFrame(planted(30), TASK)
    rows = placement.heavy_on_slow(tasks).collect()
    assert {r["task"] for r in rows} == set(range(249, 257)) and all(r["executor"] == "6" and r["task_share"] > 0.4 for r in rows)
    assert placement.advise_stages(tasks).first()["advice"] == "keep its heavy tasks from 6"


def test_stage_classes(spark):
    rows = [("a", i, 100, 10) for i in range(3)] + [("b", i, 100 * i, 10 * i) for i in range(1, 4)] + [("c", 1, 5, 5)]
    df = spark.createDataFrame(rows, "signature string, iteration int, input_bytes long, shuffle_write_bytes long")
    assert {r["signature"]: r["class"] for r in stages.classify(df).collect()} == {"a": "equal", "b": "similar", "c": "single"}
    plan = {(r["signature"], r["iteration"]): r["n_partitions"] for r in stages.elastic_plan(df, 64, 4).collect()}
    assert [plan["b", i] for i in (1, 2, 3)] == [7, 14, 21]


RUNS = "job string, mode string, n_partitions int, repeat int, seconds double, tasks_launched long"


def test_sweet_spot_and_variation(spark):
    times = {4: (9, 9.2), 16: (4, 4.1), 64: (6, 6.1), 257: (5, 30)}
    runs = spark.createDataFrame([("tree", "static", n, i, float(s), n) for n, two in times.items() for i, s in enumerate(two)], RUNS)
    assert sweep.sweet_spot(runs).first()["n_partitions"] == 16
    v = {r["n_partitions"]: r for r in sweep.variation(runs).collect()}
    assert max(v, key=lambda n: v[n]["cv"]) == 257 and v[257]["slower"] and not v[16]["slower"]


def test_sweep_runs_and_counts_tasks(spark):
    out = sweep.run(spark, "count", "static", lambda n: spark.range(100).repartition(n, "id").groupBy((F.col("id") % 7).alias("k")).count(), [2, 5], 2).collect()
    assert len(out) == 4 and all(r["seconds"] > 0 and r["tasks_launched"] > 0 for r in out)


def test_event_log(spark):
    spark.range(0, 1000, 1, 4).selectExpr("id % 5 as k").groupBy("k").count().collect()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty(30_000)
    folder = spark.sparkContext.getConf().get("spark.eventLog.dir")
    tasks = eventlog.tasks(spark, folder)
    assert tasks.count() > 4 and tasks.where("run_ms is null and not failed").count() == 0
    found = eventlog.stages(spark, folder)
    assert found.where("n_tasks = 4").count() > 0 and found.where("signature is null").count() == 0
    rows = report.diagnose(tasks).collect()
    assert rows and {"stage", "verdict", "lost", "stragglers", "groups", "gc_share", "finding"} <= set(rows[0].asDict())
    spark.dataSource.register(eventlog.EventLogSource)
    assert spark.read.format("flowdiag_eventlog").load(folder.removeprefix("file://")).count() > 0
