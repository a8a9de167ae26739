"""Queries of the diagnosis and adaptation methods, on deterministic task tables of the given data."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from flowdiag import jobs, storage
from flowdiag.operators import balance, placement, report, stages
from flowdiag.plans import measure, sweep
from flowdiag.plans.policy import ElasticSimilar
from flowdiag.registry import Registry, Tables
from flowdiag.sources import tables as src

diagnosis = Registry()
query = diagnosis.query


# ---- task tables ---------------------------------------------------------------------------------


def line_tasks(t: Tables, key: str = "l_suppkey % 32") -> DataFrame:
    """(stage, task, rt, sr, nr): stage by flag and status, task by supplier."""
    return t.lineitem.groupBy(F.concat("l_returnflag", "l_linestatus").alias("stage"), F.expr(key).alias("task")).agg(
        F.sum("l_quantity").alias("rt"), F.sum(F.col("l_extendedprice").cast("decimal(18,2)")).cast("double").alias("sr"), F.count(F.lit(1)).cast("double").alias("nr")
    )


def document_tasks(t: Tables) -> DataFrame:
    c = F.col("n_chars").cast("double")
    return t.documents.groupBy(F.lit("documents").alias("stage"), (F.col("doc_id") % 40).alias("task")).agg(F.sum(c * c).alias("rt"), F.sum(c).alias("sr"), F.count(F.lit(1)).cast("double").alias("nr"))


def event_load(t: Tables) -> DataFrame:
    v = F.col("value")
    # Whole numbers sum to the same in any order.
    return t.events.groupBy(F.lit("events").alias("stage"), (F.col("event_id") % 50).alias("task")).agg((F.sum((v * v * v * v * v * v).cast("decimal(38,0)")).cast("double") / 1e9).alias("rt"), F.sum(F.length("props")).cast("double").alias("sr"), F.count(F.lit(1)).cast("double").alias("nr"))


def all_loads(t: Tables) -> DataFrame:
    return line_tasks(t).unionByName(document_tasks(t)).unionByName(event_load(t)).unionByName(line_tasks(t, "l_suppkey").withColumn("stage", F.concat(F.lit("each-"), "stage")))


_LI = "SELECT {p}l_returnflag || l_linestatus AS stage, {k} AS task, sum(l_quantity) AS rt, sum(l_extendedprice::DECIMAL(18,2))::DOUBLE AS sr, count(*)::DOUBLE AS nr FROM lineitem GROUP BY 1, 2"
LOADS = (
    "loads AS MATERIALIZED (" + _LI.format(p="", k="l_suppkey % 32")
    + " UNION ALL SELECT 'documents', doc_id % 40, sum(n_chars::DOUBLE * n_chars), sum(n_chars)::DOUBLE, count(*)::DOUBLE FROM documents GROUP BY 2"
    + " UNION ALL SELECT 'events', event_id % 50, sum((value * value * value * value * value * value)::DECIMAL(28,0))::DOUBLE / 1e9, sum(length(props))::DOUBLE, count(*)::DOUBLE FROM events GROUP BY 2"
    + " UNION ALL " + _LI.format(p="'each-' || ", k="l_suppkey") + ")"
)


def epoch_ms(ts: str) -> Column:
    """Of a timestamp without zone."""
    return F.expr(f"timestampdiff(MILLISECOND, timestamp_ntz'1970-01-01 00:00:00', {ts})")


def event_tasks(t: Tables) -> DataFrame:
    """Each event a task: stage by type, launched at ts, executor by user."""
    return t.events.select(
        F.col("event_type").alias("stage"), F.col("event_id").alias("task"), (F.col("user_id") % 8).alias("executor"), epoch_ms("ts").alias("launch_ms"), F.col("value").alias("run_ms"), (F.col("value") * (F.col("user_id") % 8) / 40).alias("gc_ms")
    )


TASKS = "tasks AS MATERIALIZED (SELECT event_type AS stage, event_id AS task, user_id % 8 AS executor, epoch_us(ts) // 1000 AS launch_ms, value AS run_ms, value * (user_id % 8) / 40 AS gc_ms FROM events)"


def runs(t: Tables) -> DataFrame:
    """RunMetric rows from order lines: job by priority, count by line number, seconds by price."""
    li = t.lineitem.join(t.orders, F.col("l_orderkey") == F.col("o_orderkey"))
    return li.select(
        F.substring("o_orderpriority", 1, 1).alias("job"), F.when(F.col("l_suppkey") % 2 == 0, "static").otherwise("adaptive").alias("mode"), (F.lit(4) * F.col("l_linenumber")).cast("int").alias("n_partitions"),
        (F.col("l_orderkey") % 3).cast("int").alias("repeat"), (F.col("l_extendedprice") / 1000).alias("seconds"), F.col("l_quantity").cast("long").alias("tasks_launched"),
    )


RUNS = "runs AS MATERIALIZED (SELECT substr(o_orderpriority, 1, 1) AS job, CASE WHEN l_suppkey % 2 = 0 THEN 'static' ELSE 'adaptive' END AS mode, (4 * l_linenumber)::INTEGER AS n_partitions, (l_orderkey % 3)::INTEGER AS repeat, l_extendedprice / 1000 AS seconds, l_quantity::BIGINT AS tasks_launched FROM lineitem JOIN orders ON l_orderkey = o_orderkey)"


def re_executed(t: Tables) -> DataFrame:
    """StageMetric rows: one re-executed function a ship mode of months, one of constant size, one single."""
    month = F.month("l_shipdate")
    similar = t.lineitem.groupBy(F.col("l_returnflag").alias("signature"), month.alias("iteration")).agg(F.sum("l_quantity").cast("long").alias("input_bytes"), F.count(F.lit(1)).alias("shuffle_write_bytes"))
    equal = t.nation.select(F.lit("equal").alias("signature"), (F.col("n_nationkey") + 1).alias("iteration"), F.lit(1000).cast("long").alias("input_bytes"), F.lit(10).cast("long").alias("shuffle_write_bytes"))
    single = t.region.where("r_regionkey = 0").select(F.lit("single").alias("signature"), F.lit(1).alias("iteration"), F.lit(7).cast("long").alias("input_bytes"), F.lit(0).cast("long").alias("shuffle_write_bytes"))
    return similar.unionByName(equal).unionByName(single)


STAGES = """st AS MATERIALIZED (SELECT l_returnflag AS signature, month(l_shipdate)::INTEGER AS iteration, sum(l_quantity)::BIGINT AS input_bytes, count(*) AS shuffle_write_bytes FROM lineitem GROUP BY 1, 2
UNION ALL SELECT 'equal', n_nationkey + 1, 1000, 10 FROM nation UNION ALL SELECT 'single', 1, 7, 0 FROM region WHERE r_regionkey = 0)"""


def r6(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.round(n, 6) for n in names})


@query("scan_eventlog", "SELECT 'local-1' AS run_id, (user_id % 8)::VARCHAR AS executor_id, event_id AS task_id, floor(value)::BIGINT AS run_ms, floor(value * 2)::BIGINT AS shuffle_read_bytes FROM events")
def scan_eventlog(t: Tables) -> DataFrame:
    """Task metrics read from event-log lines, which are written here from the event table."""
    from flowdiag.sources import eventlog

    run = F.floor("value")
    line = F.struct(
        F.lit("SparkListenerTaskEnd").alias("Event"), F.lit(1).alias("Stage ID"), F.lit(0).alias("Stage Attempt ID"),
        F.struct(F.col("event_id").alias("Task ID"), (F.col("user_id") % 8).cast("string").alias("Executor ID"), F.lit(False).alias("Failed")).alias("Task Info"),
        F.struct(run.alias("Executor Run Time"), F.struct(F.floor(F.col("value") * 2).alias("Local Bytes Read"), F.lit(0).alias("Remote Bytes Read")).alias("Shuffle Read Metrics")).alias("Task Metrics"),
    )
    folder = f"{storage.shared_folder(t.spark)}/eventlog_v2_local-1"
    # Text parts stand in for the log's files.
    t.events.select(F.to_json(line)).write.text(folder)
    return eventlog.tasks(t.spark, folder, "part-*").select("run_id", "executor_id", "task_id", "run_ms", "shuffle_read_bytes")


# ---- parallelism and variation -------------------------------------------------------------------


@query("sweet_spot", f"WITH {RUNS}, m AS (SELECT job, mode, n_partitions, avg(seconds) AS s FROM runs GROUP BY ALL) SELECT job, mode, n_partitions, round(s, 6) AS mean_s FROM m QUALIFY row_number() OVER (PARTITION BY job, mode ORDER BY s, n_partitions) = 1")
def sweet_spot(t: Tables) -> DataFrame:
    return r6(sweep.sweet_spot(runs(t)), "mean_s")


_VAR = f"WITH {RUNS}, m AS (SELECT job, mode, n_partitions, count(*) AS runs, avg(seconds) AS mean_s, coalesce(stddev_samp(seconds), 0) AS sd_s, min(seconds) AS min_s, max(seconds) AS max_s FROM runs GROUP BY 1, 2, 3)"


@query(
    "run_variation",
    f"{_VAR} SELECT job, mode, n_partitions, runs, round(mean_s, 6) AS mean_s, round(sd_s, 6) AS sd_s, round(min_s, 6) AS min_s, round(max_s, 6) AS max_s, round(sd_s / mean_s, 6) AS cv, coalesce(mean_s > lag(mean_s) OVER (PARTITION BY job, mode ORDER BY n_partitions), false) AS slower FROM m",
)
def run_variation(t: Tables) -> DataFrame:
    return r6(sweep.variation(runs(t)), "mean_s", "sd_s", "min_s", "max_s", "cv")


@query("job_contrast", f"{_VAR}, x AS (SELECT job, mode, n_partitions, mean_s, sd_s / mean_s AS cv FROM m WHERE mode = 'static') SELECT coalesce(a.n_partitions, b.n_partitions) AS n_partitions, round(a.mean_s, 6) AS first_mean_s, round(a.cv, 6) AS first_cv, round(b.mean_s, 6) AS second_mean_s, round(b.cv, 6) AS second_cv FROM (SELECT * FROM x WHERE job = '1') a FULL JOIN (SELECT * FROM x WHERE job = '2') b ON a.n_partitions = b.n_partitions")
def job_contrast(t: Tables) -> DataFrame:
    return r6(sweep.job_contrast(runs(t).where("mode = 'static'"), "1", "2"), "first_mean_s", "first_cv", "second_mean_s", "second_cv")


@query("tasks_saved", f"WITH {RUNS}, m AS (SELECT job, n_partitions, avg(tasks_launched) FILTER (mode = 'static') AS s, avg(tasks_launched) FILTER (mode = 'adaptive') AS a FROM runs GROUP BY 1, 2) SELECT job, n_partitions, round(s, 6) AS static_tasks, round(a, 6) AS adaptive_tasks, round(1 - a / s, 6) AS saved FROM m")
def tasks_saved(t: Tables) -> DataFrame:
    return r6(sweep.tasks_saved(runs(t)), "static_tasks", "adaptive_tasks", "saved")


# ---- placement -----------------------------------------------------------------------------------


@query("blame_stage", "WITH s AS (SELECT l_returnflag || l_linestatus AS stage, sum(l_quantity) FILTER (l_linenumber % 2 = 0) AS best_ms, sum(l_quantity) FILTER (l_linenumber % 2 = 1) AS worst_ms FROM lineitem GROUP BY 1) SELECT stage, best_ms, worst_ms, coalesce(worst_ms, 0) - coalesce(best_ms, 0) AS delta_ms, row_number() OVER (ORDER BY coalesce(worst_ms, 0) - coalesce(best_ms, 0) DESC, stage) = 1 AS blamed FROM s")
def blame_stage(t: Tables) -> DataFrame:
    side = lambda odd: t.lineitem.where(F.col("l_linenumber") % 2 == odd).groupBy(F.concat("l_returnflag", "l_linestatus").alias("stage")).agg(F.sum("l_quantity").alias("ms"))
    return placement.blame_stage(side(0), side(1))


@query("task_timeline", f"WITH {TASKS} SELECT stage, task, executor, (row_number() OVER (PARTITION BY stage ORDER BY launch_ms, task))::INTEGER AS position, launch_ms - min(launch_ms) OVER (PARTITION BY stage) AS since_ms, run_ms FROM tasks")
def task_timeline(t: Tables) -> DataFrame:
    return placement.timeline(event_tasks(t))


@query("timeline_zoom", f"WITH {TASKS}, r AS (SELECT stage, task, run_ms, sum(run_ms::DECIMAL(18,4)) OVER (PARTITION BY stage ORDER BY run_ms DESC, task ROWS UNBOUNDED PRECEDING) AS c, sum(run_ms::DECIMAL(18,4)) OVER (PARTITION BY stage) AS total FROM tasks) SELECT stage, task, run_ms FROM r WHERE (c - run_ms::DECIMAL(18,4)) / total < 0.5")
def timeline_zoom(t: Tables) -> DataFrame:
    return placement.zoom(event_tasks(t).withColumn("run_ms", F.col("run_ms").cast("decimal(18,4)"))).select("stage", "task", F.col("run_ms").cast("double").alias("run_ms"))


_LATE = f"{TASKS}, typ AS (SELECT stage, quantile_cont(run_ms, 0.5) AS typical_ms FROM tasks GROUP BY 1), late AS MATERIALIZED (SELECT tasks.*, typical_ms FROM tasks JOIN typ USING (stage) WHERE run_ms > 3 * typical_ms)"


@query("stragglers", f"WITH {_LATE} SELECT stage, task, executor, launch_ms, run_ms, round(run_ms / typical_ms, 6) AS slowdown FROM late")
def stragglers(t: Tables) -> DataFrame:
    return placement.stragglers(event_tasks(t)).select("stage", "task", "executor", "launch_ms", "run_ms", F.round("slowdown", 6).alias("slowdown"))


@query("outlier_gap", f"WITH {TASKS}, typ AS (SELECT stage, quantile_cont(run_ms, 0.5) AS p FROM tasks WHERE executor >= 4 GROUP BY 1), late AS (SELECT stage, min(run_ms) AS plateau_ms, count(*) AS stragglers FROM tasks JOIN typ USING (stage) WHERE executor >= 4 AND run_ms > 3 * p GROUP BY 1), b AS (SELECT stage, max(run_ms) AS best_max_ms FROM tasks WHERE executor < 4 GROUP BY 1) SELECT stage, best_max_ms, plateau_ms, stragglers, best_max_ms >= plateau_ms AS reaches, round(best_max_ms / plateau_ms, 6) AS ratio FROM b JOIN late USING (stage)")
def outlier_gap(t: Tables) -> DataFrame:
    tasks = event_tasks(t)
    return r6(placement.outlier_gap(tasks.where("executor < 4"), tasks.where("executor >= 4")), "ratio")


_GAP = 3_600_000


@query("co_launched", f"WITH {_LATE}, m AS (SELECT *, sum(CASE WHEN gap > {_GAP} THEN 1 ELSE 0 END) OVER (PARTITION BY stage, executor ORDER BY launch_ms, task ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, launch_ms - lag(launch_ms) OVER (PARTITION BY stage, executor ORDER BY launch_ms, task) AS gap FROM late)) SELECT stage, executor, min(launch_ms) AS launch_ms, count(*) AS size, max(launch_ms) - min(launch_ms) AS span_ms FROM m GROUP BY stage, executor, g HAVING count(*) > 1")
def co_launched(t: Tables) -> DataFrame:
    """By the chain rule, with a gap that fits the event table."""
    return placement.co_launched_chain(placement.stragglers(event_tasks(t)), _GAP)


@query(
    "co_launched_span",
    f"""WITH RECURSIVE {_LATE}, n AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY stage, executor ORDER BY launch_ms, task) AS i FROM late),
g AS (SELECT stage, executor, i, launch_ms, run_ms - typical_ms AS over, launch_ms AS first FROM n WHERE i = 1
UNION ALL SELECT n.stage, n.executor, n.i, n.launch_ms, n.run_ms - n.typical_ms, CASE WHEN n.launch_ms - g.first > {_GAP} THEN n.launch_ms ELSE g.first END FROM g JOIN n ON n.stage = g.stage AND n.executor = g.executor AND n.i = g.i + 1)
SELECT stage, executor::VARCHAR AS executor, first AS launch_ms, count(*) AS size, max(launch_ms) - first AS span_ms, round(sum(over), 4) AS excess_ms FROM g GROUP BY stage, executor, first HAVING count(*) > 1""",
)
def co_launched_span(t: Tables) -> DataFrame:
    return placement.co_launched(placement.stragglers(event_tasks(t)), _GAP).withColumn("excess_ms", F.round("excess_ms", 4))


@query("gc_pressure", f"WITH {TASKS}, g AS (SELECT executor, count(*) AS n, sum(gc_ms) AS gc_ms, sum(run_ms) AS run_ms FROM tasks GROUP BY 1) SELECT executor, n, round(gc_ms, 4) AS gc_ms, round(run_ms, 4) AS run_ms, round(gc_ms / run_ms, 6) AS gc_share, (rank() OVER (ORDER BY gc_ms / run_ms DESC, executor))::INTEGER AS place, gc_ms / run_ms >= 0.11 AS slow FROM g")
def gc_pressure(t: Tables) -> DataFrame:
    return placement.gc_pressure(event_tasks(t), 0.11).withColumns({"gc_ms": F.round("gc_ms", 4), "run_ms": F.round("run_ms", 4), "gc_share": F.round("gc_share", 6)})


_GC = f"{TASKS}, g AS MATERIALIZED (SELECT executor, sum(gc_ms) / sum(run_ms) AS share FROM tasks GROUP BY 1)"


@query("placement_advice", f"WITH {_GC} SELECT executor, round(share, 6) AS gc_share, (rank() OVER (ORDER BY share, executor))::INTEGER AS preference, CASE WHEN share >= 3 * 0.11 THEN 'exclude from heavy stages' WHEN share >= 0.11 THEN 'fewer task slots, off-heap memory, speculation' ELSE 'none' END AS action FROM g")
def placement_advice(t: Tables) -> DataFrame:
    return r6(placement.advise(event_tasks(t), 0.11), "gc_share")


_HEAVY = "typ AS (SELECT stage, quantile_cont(run_ms, 0.5) AS typical_ms FROM tasks GROUP BY 1), h AS (SELECT tasks.*, share, gc_ms / nullif(run_ms, 0) AS task_share FROM tasks JOIN typ USING (stage) JOIN g USING (executor) WHERE run_ms > 3 * typical_ms AND share >= 0.11)"


@query("heavy_on_slow", f"WITH {_GC}, {_HEAVY} SELECT stage, task, executor, run_ms, round(task_share, 6) AS task_share, round(share, 6) AS executor_share FROM h")
def heavy_on_slow(t: Tables) -> DataFrame:
    return r6(placement.heavy_on_slow(event_tasks(t), 0.11), "task_share", "executor_share")


@query("stage_advice", f"WITH {_GC}, {_HEAVY}, n AS (SELECT stage, count(*) AS heavy, sum(run_ms) AS ms FROM h GROUP BY 1) SELECT stage, heavy, round(ms, 4) AS heavy_ms, 'keep its heavy tasks from ' || (SELECT string_agg(executor::VARCHAR, ', ' ORDER BY executor) FROM (SELECT DISTINCT executor FROM h WHERE h.stage = n.stage)) AS advice FROM n")
def stage_advice(t: Tables) -> DataFrame:
    return placement.advise_stages(event_tasks(t), 0.11).withColumn("heavy_ms", F.round("heavy_ms", 4))


@query(
    "slot_occupancy",
    f"""WITH {TASKS}, e AS (SELECT stage, executor, task, launch_ms::DOUBLE AS mo, 1 AS d FROM tasks UNION ALL SELECT stage, executor, task, launch_ms + run_ms, -1 FROM tasks),
o AS (SELECT stage, executor, mo, sum(d) OVER (PARTITION BY stage, executor ORDER BY mo, d, task ROWS UNBOUNDED PRECEDING) AS open FROM e),
m AS (SELECT stage, executor, max(open)::BIGINT AS slots, max(mo) AS last_ms FROM o GROUP BY 1, 2), b AS (SELECT stage, max(launch_ms + run_ms) AS barrier_ms FROM tasks GROUP BY 1)
SELECT stage, executor, round(busy, 4) AS busy_ms, slots, round(barrier_ms - last_ms, 3) AS idle_ms FROM (SELECT stage, executor, sum(run_ms) AS busy FROM tasks GROUP BY 1, 2) JOIN m USING (stage, executor) JOIN b USING (stage)""",
)
def slot_occupancy(t: Tables) -> DataFrame:
    return placement.occupancy(event_tasks(t)).withColumns({"busy_ms": F.round("busy_ms", 4), "idle_ms": F.round("idle_ms", 3)})


# ---- load balance --------------------------------------------------------------------------------

_SKEW = "coalesce(CASE WHEN count(DISTINCT {x}) > 1 THEN avg(pow({x} - m_{x}, 3)) / pow(avg(pow({x} - m_{x}, 2)), 1.5) END, 0)"
_CENTRED = f"{LOADS}, c AS (SELECT *, avg(rt) OVER w AS m_rt, avg(sr) OVER w AS m_sr, avg(nr) OVER w AS m_nr FROM loads WINDOW w AS (PARTITION BY stage))"
_CORR = "covar_pop({a}, {b}) / nullif(stddev_pop({a}) * stddev_pop({b}), 0)"


def _r(x: float) -> str:
    return f"round({x}, 5)"


@query(
    "stage_profile",
    f"WITH {_CENTRED}, "
    + " UNION ALL ".join(["l AS (" + " UNION ALL ".join(f"SELECT stage, '{x}' AS metric, {x} AS x, m_{x} AS m FROM c" for x in balance.METRICS) + ")"])
    + " SELECT stage, metric, count(x) AS n, round(avg(x), 7) AS mean, round(min(x), 2) AS low, round(quantile_cont(x, 0.5), 5) AS p50, round(quantile_cont(x, 0.95), 5) AS p95, round(max(x), 2) AS high, round(sqrt(avg(pow(x - m, 2))), 2) AS sd, "
    + _r("coalesce(CASE WHEN count(DISTINCT x) > 1 THEN avg(pow(x - m, 3)) / pow(avg(pow(x - m, 2)), 1.5) END, 0)") + " AS skew FROM l GROUP BY 1, 2",
)
def stage_profile(t: Tables) -> DataFrame:
    p = balance.profile(all_loads(t))
    return p.withColumns({n: F.round(n, 2) for n in ("low", "high", "sd")} | {n: F.round(n, 5) for n in ("p50", "p95", "skew")} | {"mean": F.round("mean", 7)})


@query("stage_corr", f"WITH {LOADS} SELECT stage, {_r(_CORR.format(a='rt', b='sr'))} AS rt_sr, {_r(_CORR.format(a='rt', b='nr'))} AS rt_nr, {_r(_CORR.format(a='sr', b='nr'))} AS sr_nr FROM loads GROUP BY 1")
def stage_corr(t: Tables) -> DataFrame:
    return balance.correlations(all_loads(t)).withColumns({n: F.round(n, 5) for n in ("rt_sr", "rt_nr", "sr_nr")})


@query(
    "imbalance_verdict",
    f"""WITH {_CENTRED}, s AS (SELECT stage, count(*) AS n, {', '.join(f'abs({_SKEW.format(x=x)}) AS s_{x}' for x in balance.METRICS)}, {_CORR.format(a='rt', b='sr')} AS rt_sr, {_CORR.format(a='rt', b='nr')} AS rt_nr FROM c GROUP BY 1)
SELECT stage, n, {', '.join(f'round(s_{x}, 5) AS s_{x}' for x in balance.METRICS)}, round(rt_sr, 5) AS rt_sr, round(rt_nr, 5) AS rt_nr,
 CASE WHEN n < 3 THEN 'unclear' WHEN s_rt < 0.5 THEN 'balanced' WHEN coalesce(rt_sr, 0) >= 0.7 AND s_nr < s_rt THEN 'naive_partitioning' WHEN s_nr <= 0.5 AND s_sr <= 0.5 AND s_rt >= 1 THEN 'inherent' WHEN coalesce(rt_nr, 0) >= 0.7 AND s_nr >= s_rt THEN 'uneven_records' ELSE 'unclear' END AS verdict,
 (s_nr <= 0.5 AND s_sr <= 0.5 AND s_rt >= 1) AND n >= 3 AND NOT s_rt < 0.5 AND coalesce(rt_sr, 0) >= 0.7 AND s_nr < s_rt AS also_inherent FROM s""",
)
def imbalance_verdict(t: Tables) -> DataFrame:
    return balance.classify(all_loads(t)).withColumns({n: F.round(n, 5) for n in ("s_rt", "s_sr", "s_nr", "rt_sr", "rt_nr")})


@query("cost_proxy", f"WITH {LOADS}, r AS (SELECT stage, pow({_CORR.format(a='rt', b='nr')}, 2) AS r2 FROM loads GROUP BY 1) SELECT stage, round(r2, 5) AS r2, coalesce(r2, 0) >= 0.5 AS usable FROM r")
def cost_proxy(t: Tables) -> DataFrame:
    return balance.cost_proxy(all_loads(t)).withColumn("r2", F.round("r2", 5))


@query("barrier_loss", f"WITH {LOADS} SELECT stage, count(*) AS n, round(max(rt), 2) AS slowest, round(max(rt) * count(*) - sum(rt), 2) AS lost FROM loads GROUP BY 1")
def barrier_loss(t: Tables) -> DataFrame:
    return balance.barrier_loss(all_loads(t)).withColumns({"slowest": F.round("slowest", 2), "lost": F.round("lost", 2)})


_KEY_COSTS = "k AS (SELECT {key} AS key, sum(l_quantity) AS cost FROM lineitem GROUP BY 1), o AS MATERIALIZED (SELECT key, cost, row_number() OVER (ORDER BY cost DESC, key) AS i FROM k)"
_EACH, _FOLDED = _KEY_COSTS.format(key="l_suppkey"), _KEY_COSTS.format(key="l_suppkey % 32")


def _repack_sql(n: int) -> str:
    """Largest first, onto the least loaded: one recursion step a key, with the loads as a list."""
    return f"""d{n} AS (SELECT 0::BIGINT AS i, NULL::BIGINT AS key, 0 AS p, list_transform(range({n}), lambda x: 0.0::DOUBLE) AS loads
UNION ALL SELECT o.i, o.key, list_position(loads, list_min(loads)) - 1, list_concat(list_concat(loads[1:list_position(loads, list_min(loads)) - 1], [list_min(loads) + o.cost]), loads[list_position(loads, list_min(loads)) + 1:]) FROM d{n} d JOIN o ON o.i = d.i + 1)"""


@query("repack_costs", f"WITH RECURSIVE {_EACH}, {_repack_sql(4)}, {_repack_sql(8)}, {_repack_sql(16)} " + " UNION ALL ".join(f"SELECT {n}::INTEGER AS n, max(b.c) AS before, (SELECT list_max(loads) FROM d{n} ORDER BY i DESC LIMIT 1) AS after FROM (SELECT sum(cost) AS c FROM o GROUP BY key % {n}) b" for n in (4, 8, 16)))
def repack_costs(t: Tables) -> DataFrame:
    """Makespan of key costs dealt by key modulo the partitions and after repacking, for several partition counts."""
    costs = t.lineitem.groupBy(F.col("l_suppkey").alias("key")).agg(F.sum("l_quantity").alias("cost"))
    rows = [(n, *balance.repack(costs, n, dealt=F.col("key") % n)[1:]) for n in (4, 8, 16)]
    return t.spark.createDataFrame(rows, "n int, before double, after double")


@query("repacked_rows", f"WITH RECURSIVE {_FOLDED}, {_repack_sql(8)} SELECT d.p::INTEGER AS partition, count(*) AS keys, sum(n)::BIGINT AS rows, sum(cost) AS cost FROM d8 d JOIN (SELECT l_suppkey % 32 AS key, count(*) AS n, sum(l_quantity) AS cost FROM lineitem GROUP BY 1) USING (key) GROUP BY 1")
def repacked_rows(t: Tables) -> DataFrame:
    """Rows dealt by the repacked key map, as they lie in the partitions afterwards."""
    keyed = t.lineitem.select((F.col("l_suppkey") % 32).alias("key"), "l_quantity")
    place, _, _ = balance.repack(keyed.groupBy("key").agg(F.sum("l_quantity").alias("cost")), 8)
    where = t.spark.createDataFrame(list(place.items()), "key long, _p int")
    dealt = keyed.join(F.broadcast(where), "key").repartitionById(8, F.col("_p"))
    return dealt.groupBy(F.spark_partition_id().alias("partition")).agg(F.count_distinct("key").alias("keys"), F.count(F.lit(1)).alias("rows"), F.sum("l_quantity").alias("cost"))


# ---- re-execution and adaptation -----------------------------------------------------------------


@query("stage_classes", f"WITH {STAGES}, g AS (SELECT signature, count(*) AS executions, min(input_bytes) AS min_in, max(input_bytes) AS max_in, min(shuffle_write_bytes) AS min_out, max(shuffle_write_bytes) AS max_out FROM st GROUP BY 1) SELECT *, CASE WHEN executions = 1 THEN 'single' WHEN max_in - min_in <= 0.02 * max_in AND max_out - min_out <= 0.02 * max_out THEN 'equal' ELSE 'similar' END AS class FROM g")
def stage_classes(t: Tables) -> DataFrame:
    return stages.classify(re_executed(t))


@query("input_progression", f"WITH {STAGES} SELECT signature, iteration, input_bytes, round(input_bytes / lag(input_bytes) OVER (PARTITION BY signature ORDER BY iteration), 6) AS ratio FROM st")
def input_progression(t: Tables) -> DataFrame:
    return r6(stages.progression(re_executed(t)), "ratio")


def _level_rows(part: str, limit: str, last: int, tag: str = "") -> tuple[str, str]:
    """CTEs of the lists of each level by partition, and one row a level: lists, candidates and bytes."""
    t = tag
    ctes = [f"v{t} AS MATERIALIZED (SELECT {part} AS part, code, tid FROM o)", f"r{t}1 AS MATERIALIZED (SELECT part, tid, [code] AS s, []::BIGINT[] AS h, code AS z FROM v{t})"]
    rows = []
    for k in range(2, last + 1):
        a = f"r{t}{k - 1}"
        ctes.append(f"c{t}{k} AS MATERIALIZED (SELECT a.part, a.tid, list_append(a.s, b.z) AS s, a.s AS h, b.z AS z FROM {a} a JOIN {a} b ON a.tid = b.tid AND a.h = b.h AND a.z < b.z)")
        ctes.append(f"l{t}{k} AS MATERIALIZED (SELECT s FROM c{t}{k} GROUP BY s HAVING count(*) > {limit})")
        ctes.append(f"r{t}{k} AS MATERIALIZED (SELECT c.* FROM c{t}{k} c SEMI JOIN l{t}{k} l ON c.s = l.s)")
        ctes.append(f"m{t}{k} AS MATERIALIZED (SELECT {k} AS level, (SELECT count(*) FROM (SELECT DISTINCT part, s FROM {a})) AS lists_in, (SELECT count(*) FROM (SELECT DISTINCT part, s FROM c{t}{k})) AS candidates, (SELECT coalesce(sum(8 * n + {4 * (k - 1)}), 0) FROM (SELECT count(*) AS n FROM {a} GROUP BY part, s)) AS input_bytes)")
        rows.append(f"SELECT level, lists_in, candidates, input_bytes::BIGINT AS input_bytes, (candidates * {8 + 4 * k})::BIGINT AS written_bytes FROM m{t}{k} WHERE lists_in > 0")
    return ", ".join(ctes), " UNION ALL ".join(rows)


_LEVEL_CTES, _LEVEL_SELECT = _level_rows(f"(tid // {src.SPREAD}) % {jobs.PARTS}", "(SELECT m // 2 FROM lim)", 8)


@query("input_progression_levels", f"WITH {jobs.SENTENCES}, {_LEVEL_CTES} SELECT level::INTEGER AS level, lists_in, candidates, input_bytes, written_bytes FROM ({_LEVEL_SELECT})")
def input_progression_levels(t: Tables) -> DataFrame:
    """Lists that enter each level of the level-wise miner: grows, then shrinks."""
    _, paths, n = jobs.coded(t)
    log: list = []
    from flowdiag.operators import levelwise

    levelwise.mine_codes(paths, n // 2, jobs.PARTS, None, jobs.by_document(), log)
    return t.spark.createDataFrame([(a, b, c, d, e) for a, b, c, d, e, _ in log], "level int, lists_in long, candidates long, input_bytes long, written_bytes long")


@query("input_progression_ranker", "WITH i AS (SELECT unnest(range(1, 6)) AS iteration), e AS (SELECT count(*) AS n FROM (SELECT DISTINCT a.l_partkey, b.l_partkey FROM lineitem a JOIN lineitem b USING (l_orderkey) WHERE a.l_partkey <> b.l_partkey)) SELECT iteration::INTEGER AS iteration, n AS links_in FROM i, e")
def input_progression_ranker(t: Tables) -> DataFrame:
    """Links that enter each iteration of the ranker: constant."""
    from flowdiag.operators import ranker

    adj = ranker.stored(ranker.adjacency(src.co_purchase(t.lineitem)))
    ranks, out = ranker.initial(adj), None
    for i in range(1, 6):
        shares = ranker.contributions(ranks, adj)
        one = shares.agg(F.count(F.lit(1)).alias("links_in")).select(F.lit(i).alias("iteration"), "links_in")
        out = one if out is None else out.unionByName(one)
        ranks = ranker.update(shares)
    return out


@query("elastic_first", f"WITH {STAGES}, f AS (SELECT signature, arg_min(input_bytes, iteration) AS i1, arg_min(shuffle_write_bytes, iteration) AS w1 FROM st GROUP BY 1) SELECT signature, CASE WHEN i1 <= 0 THEN 64 ELSE greatest(ceil(64 * w1 / i1), 4) END::INTEGER AS n_partitions FROM f")
def elastic_first(t: Tables) -> DataFrame:
    first = re_executed(t).groupBy("signature").agg(F.min("iteration").alias("iteration"))
    return stages.elastic_plan(re_executed(t), 64, 4).join(first, ["signature", "iteration"], "left_semi").select("signature", "n_partitions")


@query(
    "elastic_plan",
    f"""WITH {STAGES}, f AS (SELECT signature, min(iteration) AS first, arg_min(input_bytes, iteration) AS i1, arg_min(shuffle_write_bytes, iteration) AS w1 FROM st GROUP BY 1),
n AS (SELECT *, CASE WHEN i1 <= 0 THEN 64 ELSE greatest(ceil(64 * w1 / i1), 4) END AS n1 FROM f)
SELECT signature, iteration, (CASE WHEN iteration = first THEN n1 WHEN w1 <= 0 THEN 1 ELSE greatest(ceil(n1 * shuffle_write_bytes / w1), 1) END)::INTEGER AS n_partitions FROM st JOIN n USING (signature)""",
)
def elastic_plan(t: Tables) -> DataFrame:
    return stages.elastic_plan(re_executed(t), 64, 4)


_ELASTIC = {n: _level_rows(f"(tid // {src.SPREAD}) % {n}", "(SELECT m FROM lim)", 7, f"n{n}_") for n in (2, 16, 64)}
_READ = "(SELECT sum(strlen(text)) FROM documents)"
_ELASTIC_ROWS = " UNION ALL ".join(f"SELECT {n} AS n_input, level, written_bytes, first_value(written_bytes) OVER (ORDER BY level) AS w1 FROM ({rows})" for n, (_, rows) in _ELASTIC.items())


@query(
    "elastic_levels",
    f"""WITH {jobs.SENTENCES}, {', '.join(c for c, _ in _ELASTIC.values())}, w AS ({_ELASTIC_ROWS}),
f AS (SELECT *, greatest(ceil(n_input * w1 / {_READ}), 4) AS n1 FROM w), a AS (SELECT n_input, level, (CASE WHEN level = 2 THEN n1 ELSE greatest(ceil(n1 * written_bytes / nullif(w1, 0)), 1) END)::INTEGER AS adaptive FROM f)
SELECT n_input::INTEGER AS n_input, level::INTEGER AS level, adaptive, n_input::INTEGER AS static, round(1 - adaptive / n_input, 6) AS saved FROM a""",
)
def elastic_levels(t: Tables) -> DataFrame:
    """Reduction partitions of every level under the elastic policy, for each input partitioning."""
    from flowdiag.operators import levelwise

    _, paths, n = jobs.coded(t)
    paths, rows, read = storage.keep(paths), [], measure.text_bytes(t.documents)
    for n_input in (2, 16, 64):
        log: list = []
        part = F.floor(F.col("tid") / src.SPREAD) % n_input
        levelwise.mine_codes(paths, n, n_input, ElasticSimilar(cores=4), part, log, read)
        rows += [(n_input, level, k, n_input) for level, *_, k in log]
    out = t.spark.createDataFrame(rows, "n_input int, level int, adaptive int, static int")
    return out.withColumn("saved", F.round(1 - F.col("adaptive") / F.col("static"), 6))


# ---- report --------------------------------------------------------------------------------------


@query("report_diagnose")
def report_diagnose(t: Tables) -> DataFrame:
    """The report on a task table that mirrors event tasks."""
    e = event_tasks(t)
    tasks = e.select(
        F.lit("run").alias("run_id"), F.dense_rank().over(_by_stage()).alias("stage_id"), F.col("task").alias("task_id"), F.col("executor").cast("string").alias("executor_id"), F.lit(False).alias("failed"), "launch_ms",
        F.col("run_ms").cast("long").alias("run_ms"), F.col("gc_ms").cast("long").alias("gc_ms"), (F.col("run_ms") * 10).cast("long").alias("shuffle_read_bytes"), F.lit(10).cast("long").alias("shuffle_read_records"),
    )
    return report.diagnose(tasks)


def _by_stage():
    from pyspark.sql import Window

    # Stage numbers of this stand-in: five event types.
    return Window.partitionBy(F.lit(0)).orderBy("stage")
