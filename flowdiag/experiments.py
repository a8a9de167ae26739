"""The experiments on measured runs: sweeps, learn and re-run, elastic against static, stage isolation, balance.

Every run is a job group; its seconds, tasks and stages come from the session's status store, and the
diagnosis operators read these tables.  Modes differ in the reduction's partition counts only: all of
them write the same rounds.
"""

from __future__ import annotations

import time
import uuid
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowdiag import jobs, schema, storage
from flowdiag.operators import balance, forest, levelwise, placement, ranker, stages
from flowdiag.plans import measure, policy, sweep
from flowdiag.plans.policy import Aqe, ElasticSimilar, Fixed, LearnedEqual, Policy, Static
from flowdiag.registry import Registry, Tables
from flowdiag.sources import livestatus
from flowdiag.sources import tables as src

experiments = Registry()
query = experiments.query

COUNTS, REPEATS = (2, 4, 8, 16, 32, 64), 3
Body = Callable[[int], DataFrame]
#: Order lines whose pairs make one part of the stored pairs.
PART_ROWS = 500_000
#: Links beyond which the rounds of the experiments go over packed adjacency; with fewer, starting Python tasks costs more.
PACKED_FROM = 20_000_000


@dataclass
class Log:
    """What runs left behind: RunMetric rows, task rows and stage rows."""

    spark: SparkSession
    runs: list[tuple] = field(default_factory=list)
    tasks: list[tuple] = field(default_factory=list)
    stages: list[tuple] = field(default_factory=list)

    def run(self, job: str, mode: str, n: int, repeat: int, body: Body, detail: bool = True) -> int:
        """Execute body(n) without keeping its rows; the number of rows it had."""
        context, run_id = self.spark.sparkContext, f"{job}-{mode}-{n}-{repeat}"
        group = f"{run_id}-{uuid.uuid4().hex[:8]}"
        context.setJobGroup(group, run_id)
        try:
            began = time.perf_counter()
            rows = body(n).count()
            seconds = time.perf_counter() - began
        finally:
            context.setLocalProperty("spark.jobGroup.id", None)
        tasks, stages_ = livestatus.rows(self.spark, run_id, group)
        self.runs.append((job, mode, n, repeat, seconds, sum(s[4] for s in stages_)))
        if detail:
            self.tasks += tasks
        self.stages += stages_
        return rows

    def sweep(self, job: str, modes: dict[str, Body], counts=COUNTS, repeats: int = REPEATS, detail: bool = False) -> Log:
        for r in range(repeats):  # repeats outermost, so that warming up falls on no single setting
            for n in counts:
                for mode, body in modes.items():
                    self.run(job, mode, n, r, body, detail)
        return self

    def table(self) -> DataFrame:
        return self.spark.createDataFrame(self.runs, schema.RUN)

    def frames(self) -> tuple[DataFrame, DataFrame]:
        return livestatus.frames(self.spark, self.tasks, self.stages)


# ---- the jobs -------------------------------------------------------------------------------------


class Workload:
    """Coded transactions and adjacency, each stored once when a job first needs it, so that runs differ in nothing else."""

    def __init__(self, t: Tables) -> None:
        self.t, self._dealt, self._packed, self._many = t, {}, {}, None

    @classmethod
    def of(cls, t: Tables) -> Workload:
        return cls(t)

    @cached_property
    def _coded(self) -> tuple[DataFrame, int]:
        _, paths, n = jobs.coded(self.t)
        return storage.keep(paths), n

    @property
    def paths(self) -> DataFrame:
        return self._coded[0]

    @cached_property
    def read_bytes(self) -> int:
        return measure.text_bytes(self.t.documents)

    @cached_property
    def lists(self) -> DataFrame:
        """Adjacency of the co-purchase links.  Orders are stored, their pairs are formed where they are counted and
        listed; into as many parts as keep a part's lists in a task's memory."""
        orders = storage.keep(src.order_parts(self.t.lineitem))
        parts = max(int(self.t.spark.conf.get("spark.sql.shuffle.partitions")), -(-self.t.lineitem.count() // PART_ROWS))
        out = storage.keep(ranker.adjacency(src.pairs_of(orders), parts=parts))
        storage.discard(orders)
        return out

    def adjacency(self, n: int) -> DataFrame:
        """The adjacency in n partitions, the same for all runs over n."""
        if n not in self._dealt:
            self._dealt[n] = ranker.stored(self.lists, n)
        return self._dealt[n]

    def rounds(self, n: int) -> DataFrame:
        """The same in the form that many rounds over n take the least time on."""
        if self._many is None:
            self._many = (self.lists.agg(F.sum("deg")).first()[0] or 0) > PACKED_FROM  # a hub's counts once a piece
        if not self._many:
            return self.adjacency(n)
        if n not in self._packed:
            self._packed[n] = ranker.packed(self.lists, n)
        return self._packed[n]

    @property
    def tree(self) -> Body:
        paths, least = self._coded  # stored here, before a run begins
        return lambda n: forest.mine_codes(paths, least, n_merge=n, n_project=n, strategy="grouped")

    def levels(self, of: Callable[[int], Policy]) -> Body:
        (paths, least), read = self._coded, self.read_bytes
        return lambda n: levelwise.mine_codes(paths, least, n, of(n), read_bytes=read)

    def ranks(self, of: Callable[[int], Policy]) -> Body:
        """Five iterations; the adjacency is there before a run begins, as it is for the iterations of one run."""
        return lambda n: ranker.rank_links(self.rounds(n), 5, n, of(n), every=1, adj=self.rounds(n))


def cores(spark: SparkSession) -> int:
    return spark.sparkContext.defaultParallelism


def sweep_tree(w: Workload, spark: SparkSession, counts=COUNTS, repeats: int = REPEATS, detail: bool = False) -> Log:
    return Log(spark).sweep("tree", {"static": w.tree}, counts, repeats, detail)


def sweep_levelwise(w: Workload, spark: SparkSession, counts=COUNTS, repeats: int = REPEATS) -> Log:
    """The user's count everywhere, the elastic policy, and adaptive coalescing."""
    modes = {"static": w.levels(Static), "adaptive": w.levels(lambda n: ElasticSimilar(cores(spark))), "coalesced": w.levels(lambda n: Aqe())}
    return Log(spark).sweep("levelwise", modes, counts, repeats)


def sweep_ranker(w: Workload, spark: SparkSession, counts=COUNTS, repeats: int = REPEATS) -> Log:
    """A static sweep; then the count found in it, replayed in every configuration, and a policy that tries
    counts in its first iterations."""
    for n in counts:
        w.rounds(n)
    log = Log(spark).sweep("ranker", {"static": w.ranks(Static)}, counts, repeats)
    best = sweep.sweet_spot(log.table()).first()["n_partitions"]
    return log.sweep("ranker", {"adaptive": w.ranks(lambda n: Fixed(best)), "learned": w.ranks(lambda n: LearnedEqual((4, 8, 16)))}, counts, repeats)


def outcome(runs: DataFrame) -> DataFrame:
    """(job, mode, n_partitions, runs, mean_s, cv, slower, best, tasks, saved): all that the sweeps are read for."""
    best = sweep.sweet_spot(runs).select("job", "mode", F.col("n_partitions").alias("best"))
    tasks = runs.groupBy("job", "mode", "n_partitions").agg(F.avg("tasks_launched").alias("tasks"))
    saved = sweep.tasks_saved(runs).select("job", "n_partitions", "saved")
    v = sweep.variation(runs).select("job", "mode", "n_partitions", "runs", "mean_s", "cv", "slower")
    return v.join(best, ["job", "mode"]).join(tasks, ["job", "mode", "n_partitions"]).join(saved, ["job", "n_partitions"], "left").withColumn("best", F.col("n_partitions") == F.col("best"))


def reductions(stage_table: DataFrame) -> DataFrame:
    """(run_id, tasks): tasks of stages that read a shuffle."""
    return stage_table.where("shuffle_read_bytes > 0").groupBy("run_id").agg(F.sum("n_tasks").alias("tasks"))


# ---- stage isolation ------------------------------------------------------------------------------


def isolate(log: Log) -> dict[str, DataFrame]:
    """From repeated runs of one setting: best and worst run, the stage to blame, its timelines, stragglers,
    whether they were launched together on one executor, and how far the best run stays below them."""
    runs = sorted(log.runs, key=lambda r: r[4])
    name = lambda r: f"{r[0]}-{r[1]}-{r[2]}-{r[3]}"
    tasks, stage_table = log.frames()
    # A stage is known by what it does and by its turn, so that two runs can be compared.
    known = stage_table.select("run_id", "stage_id", F.concat_ws("/", "signature", "iteration").alias("stage"), (F.col("complete_ms") - F.col("submit_ms")).alias("ms"))
    rows = tasks.where("not failed").join(known.drop("ms"), ["run_id", "stage_id"])
    rows = rows.select("run_id", "stage", F.col("task_id").alias("task"), F.col("executor_id").alias("executor"), "launch_ms", F.col("run_ms").cast("double").alias("run_ms"), F.col("gc_ms").cast("double").alias("gc_ms"))
    side = lambda df, r: df.where(F.col("run_id") == name(r)).drop("run_id")
    best, worst = runs[0], runs[-1]
    blame = placement.blame_stage(side(known, best).select("stage", "ms"), side(known, worst).select("stage", "ms"))
    guilty = blame.where("blamed").select("stage")
    late = placement.stragglers(side(rows, worst).join(guilty, "stage"))
    return {
        "blame": blame,
        "best_timeline": placement.timeline(side(rows, best).join(guilty, "stage")),
        "worst_timeline": placement.timeline(side(rows, worst).join(guilty, "stage")),
        "stragglers": late,
        "co_launched": placement.co_launched(late),
        "gap": placement.outlier_gap(side(rows, best).join(guilty, "stage"), side(rows, worst).join(guilty, "stage")),
        "gc": placement.gc_pressure(side(rows, worst).join(guilty, "stage")),
    }


# ---- balance of real stages -------------------------------------------------------------------------


def stage_loads(log: Log) -> DataFrame:
    """(stage, task, rt, sr, nr) of the stages that read a shuffle."""
    tasks, _ = log.frames()
    return balance.of_tasks(tasks.where("shuffle_read_records > 0"))


# ---- queries ----------------------------------------------------------------------------------------

#: Counts of the registered queries; ``main`` sweeps all of COUNTS.
FEW = (4, 16, 64)
_SETTINGS = ", ".join(f"({n})" for n in FEW[::2])


def _same(modes: dict[str, Callable[[int], DataFrame]], spark: SparkSession, counts=FEW[::2]) -> DataFrame:
    log = Log(spark)
    rows = [(mode, n, log.run("x", mode, n, 0, body, False)) for n in counts for mode, body in modes.items()]
    return spark.createDataFrame(rows, "mode string, n_partitions int, found long")


@query("x_levelwise_modes", f"WITH {jobs.SENTENCES}, {jobs._levels('o', '(SELECT m FROM lim)', 6)}, f AS (" + " UNION ALL ".join(f"SELECT s FROM l{k}" for k in range(2, 7)) + f") SELECT mode, n::INTEGER AS n_partitions, (SELECT count(*) FROM f) AS found FROM (VALUES {_SETTINGS}) v(n), (VALUES ('static'), ('adaptive'), ('coalesced')) m(mode)")
def x_levelwise_modes(t: Tables) -> DataFrame:
    """Whatever the policy and the input partitions, the same sets are found."""
    w = Workload.of(t)
    return _same({"static": w.levels(Static), "adaptive": w.levels(lambda n: ElasticSimilar(4)), "coalesced": w.levels(lambda n: Aqe())}, t.spark)


@query("x_tree_counts", f"WITH {jobs.SENTENCES}, {jobs._levels('o', '(SELECT m FROM lim)', 6)}, f AS (" + " UNION ALL ".join(["SELECT [code] AS s FROM f1", *[f"SELECT s FROM l{k}" for k in range(2, 7)]]) + f") SELECT 'static' AS mode, n::INTEGER AS n_partitions, (SELECT count(*) FROM f) AS found FROM (VALUES {_SETTINGS}) v(n)")
def x_tree_counts(t: Tables) -> DataFrame:
    return _same({"static": Workload.of(t).tree}, t.spark)


@query("x_ranker_modes", f"WITH {jobs.COP}, t AS (SELECT count(DISTINCT dst) AS c FROM e) SELECT mode, n::INTEGER AS n_partitions, c AS found FROM t, (VALUES {_SETTINGS}) v(n), (VALUES ('static'), ('replay')) m(mode)")
def x_ranker_modes(t: Tables) -> DataFrame:
    w = Workload.of(t)
    return _same({"static": w.ranks(Static), "replay": w.ranks(lambda n: Fixed(8))}, t.spark)


@query("x_reduce_tasks", "SELECT mode, n::INTEGER AS n_partitions, CASE WHEN mode = 'static' THEN n ELSE 8 END::BIGINT AS launched FROM (VALUES (4), (16), (64)) v(n), (VALUES ('static'), ('replay')) m(mode)")
def x_reduce_tasks(t: Tables) -> DataFrame:
    """Tasks that the ranker's reduction really launches in an iteration: the user's count, or the one replayed."""
    w, rows = Workload.of(t), []
    for n in (4, 16, 64):
        for mode, chosen in (("static", Static(n)), ("replay", Fixed(8))):
            log, adj = Log(t.spark), w.adjacency(n)
            # One iteration of the ranker itself, counted as it is planned there.
            log.run("ranker", mode, n, 0, lambda k, p=chosen, a=adj: ranker.rank_links(a, 1, k, p, adj=a), False)
            # The reduction is the one stage that reads the summed shares and writes the ranks out.
            launched = max((s[4] for s in log.stages if s[8] > 0 and s[10] > 0), default=0)
            rows.append((mode, n, launched))
    return t.spark.createDataFrame(rows, "mode string, n_partitions int, launched long")


@query("x_sweep_tree")
def x_sweep_tree(t: Tables) -> DataFrame:
    """Run time of the prefix-tree miner against the partition count of both shuffles, with spread and sweet spot."""
    return outcome(sweep_tree(Workload.of(t), t.spark, FEW).table())


@query("x_sweep_levelwise")
def x_sweep_levelwise(t: Tables) -> DataFrame:
    """The level-wise miner against its input partitions: static, elastic and coalesced, with tasks saved."""
    return outcome(sweep_levelwise(Workload.of(t), t.spark, FEW).table())


@query("x_sweep_ranker")
def x_sweep_ranker(t: Tables) -> DataFrame:
    """The ranker: a static sweep, and the count found there replayed in every configuration."""
    return outcome(sweep_ranker(Workload.of(t), t.spark, FEW).table())


@query("x_contrast")
def x_contrast(t: Tables) -> DataFrame:
    """Both miners side by side over the same partition counts: mean and variation."""
    w, log = Workload.of(t), Log(t.spark)
    log.sweep("tree", {"static": w.tree}, FEW).sweep("levelwise", {"static": w.levels(Static)}, FEW)
    return sweep.job_contrast(log.table(), "tree", "levelwise")


@query("x_isolate")
def x_isolate(t: Tables) -> DataFrame:
    """Five runs of the prefix-tree miner: the blamed stage of the worst against the best, and its stragglers."""
    w, log = Workload.of(t), Log(t.spark)
    for r in range(5):
        log.run("tree", "static", 16, r, w.tree)
    found = isolate(log)
    n = lambda name: found[name].agg(F.count(F.lit(1)).alias(name))
    return found["blame"].where("blamed").crossJoin(n("worst_timeline")).crossJoin(n("stragglers")).crossJoin(n("co_launched"))  # one row each


@query("x_balance")
def x_balance(t: Tables) -> DataFrame:
    """Verdict, correlations and barrier loss of the miner's own shuffle-reading stages."""
    w, log = Workload.of(t), Log(t.spark)
    log.run("tree", "static", 16, 0, w.tree)
    loads = stage_loads(log)
    return balance.classify(loads).join(balance.barrier_loss(loads).select("stage", "slowest", "lost"), "stage")


@query("x_stage_classes")
def x_stage_classes(t: Tables) -> DataFrame:
    """Classes of the jobs' own re-executed stages: the ranker's iterations are equal, the miner's levels similar."""
    w, log = Workload.of(t), Log(t.spark)
    w.rounds(16)
    log.run("ranker", "static", 16, 0, w.ranks(Static), False)
    log.run("levelwise", "static", 16, 0, w.levels(Static), False)
    _, table = log.frames()
    named = table.withColumn("signature", F.concat_ws("/", F.substring_index("run_id", "-", 1), "signature"))
    return stages.classify(named, 0.1)  # bytes as measured are compressed, so equal inputs differ a little


@query("x_selectivity")
def x_selectivity(t: Tables) -> DataFrame:
    """First reduction of the level-wise miner: bytes written to the shuffle as measured, by the payload formula,
    and the partition counts that the elastic policy draws from either."""
    w, rows = Workload.of(t), []
    for n in (4, 16, 64):
        lists = storage.cut(levelwise.verticalise(levelwise.partitioned(w.paths, n)))
        counts, log = storage.keep(levelwise.count_candidates(lists)), Log(t.spark)
        log.run("levelwise", "first", n, 0, lambda k, c=counts: storage.keep(levelwise.global_counts(c, k)), False)
        real, formula = max(s[9] for s in log.stages), measure.count_bytes(counts)
        rows.append((n, w.read_bytes, real, formula, *(policy.first_partitions(n, w.read_bytes, x, cores(t.spark)) for x in (real, formula))))
        storage.discard(lists, counts)
    return t.spark.createDataFrame(rows, "n_partitions int, read_bytes long, written long, formula long, by_written int, by_formula int")


def main(folder: str, counts=COUNTS, repeats: int = REPEATS) -> None:
    """All sweeps over a folder of tables, printed."""
    spark = SparkSession.builder.getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    w = Workload.of(Tables(spark, folder))
    for body in (sweep_tree, sweep_levelwise, sweep_ranker):
        outcome(body(w, spark, counts, repeats).table()).orderBy("job", "mode", "n_partitions").show(100, False)


if __name__ == "__main__":
    import sys

    main(sys.argv[1])
