"""Times, speed-ups, scaling, rows per round and the accuracy of estimates."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from motifjoin.graph import Graph, Stats
from motifjoin.operators.engine import Slice, Source, compile_plan, slicing, unit_matches
from motifjoin.plans.estimate import Estimator
from motifjoin.plans.pattern import Pattern
from motifjoin.plans.search import Join, Plan
from motifjoin.sources.files import let_go

MEASURES = "run string, query string, graph string, metric string, value double"


def run_timed(spark: SparkSession, work: Callable[[], DataFrame], run: str, query: str, graph: str, repeats: int = 3) -> DataFrame:
    """Means over some runs: wall seconds, the slowest task's seconds, MB shuffled and spilled, and the peak of a task's
    execution memory in MB; the work is computed whole and thrown away."""
    totals: dict[str, float] = {}
    for k in range(repeats):
        group = f"{run}-{query}-{graph}-{k}-{time.time_ns()}"
        spark.sparkContext.setJobGroup(group, group)
        began = time.time()
        work().write.format("noop").mode("overwrite").save()
        found = {"wall_s": time.time() - began, **_stage_totals(spark, group)}
        totals = {m: totals.get(m, 0.0) + v / repeats for m, v in found.items()}
    spark.sparkContext.setLocalProperty("spark.jobGroup.id", None)
    return spark.createDataFrame([(run, query, graph, m, v) for m, v in totals.items()], MEASURES)


def _stage_totals(spark: SparkSession, group: str) -> dict[str, float]:
    """What Spark's own bookkeeping has of the stages of a job group; skipped stages have nothing."""
    tracker, store = spark.sparkContext.statusTracker(), spark.sparkContext._jsc.sc().statusStore()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    out = {"slowest_task_s": 0.0, "shuffle_mb": 0.0, "spill_mb": 0.0, "peak_task_mb": 0.0}
    stages = {s for job in tracker.getJobIdsForGroup(group) if (info := tracker.getJobInfo(job)) for s in info.stageIds}
    for stage in stages:
        if tracker.getStageInfo(stage) is None:  # skipped
            continue
        last = store.lastStageAttempt(stage)
        if str(last.status()) != "COMPLETE":
            continue
        out["shuffle_mb"] += last.shuffleWriteBytes() / 1e6
        out["spill_mb"] += last.diskBytesSpilled() / 1e6
        tasks = store.taskList(stage, last.attemptId(), 1_000_000)
        for i in range(tasks.size()):
            t = tasks.apply(i)
            if t.duration().isDefined():
                out["slowest_task_s"] = max(out["slowest_task_s"], t.duration().get() / 1000)
            if t.taskMetrics().isDefined():
                out["peak_task_mb"] = max(out["peak_task_mb"], t.taskMetrics().get().peakExecutionMemory() / 1e6)
    return out


def speedup(times: DataFrame, base: str) -> DataFrame:
    """query, graph, run, speedup: seconds of run ``base`` over those of each run."""
    wall = times.where("metric = 'wall_s'")
    ref = wall.where(F.col("run") == base).select("query", "graph", F.col("value").alias("base"))
    return wall.join(ref, ["query", "graph"]).select("query", "graph", "run", (F.col("base") / F.col("value")).alias("speedup"))


def scalability(times: DataFrame) -> DataFrame:
    """From (workers, seconds): efficiency against the fewest workers."""
    w = Window.orderBy("workers").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    first = lambda c: F.first(c).over(w)
    return times.withColumn("efficiency", first("seconds") * first("workers") / (F.col("seconds") * F.col("workers")))


def closure(src: Source, stats: Stats) -> float:
    """Share of the graph's wedges whose ends are joined, from the stored local graphs."""
    inner = F.aggregate(F.map_values("fwd"), F.lit(0).cast("long"), lambda n, t: n + F.size(t))
    triangles = src.forward_maps().agg(F.sum(inner).alias("n")).first()["n"] or 0
    wedges = (stats.moments[2] - stats.moments[1]) / 2
    return 3 * triangles / wedges if wedges else 0.0


def round_metrics(spark: SparkSession, plan: Plan, g: Graph, order=None, source: Source | None = None, estimate: Estimator | None = None) -> DataFrame:
    """node, kind, edges, rows of every unit and partial query, counted while the plan runs; with ``estimate``, slice by slice
    where the plan is large."""
    order = plan.pattern.order if order is None else order
    vertex, slices = slicing(plan, estimate, False) if estimate is not None else (0, 1)
    nodes, found = _nodes(plan.tree), {}
    for k in range(slices):
        seen: dict = {}
        compile_plan(plan, source or Source(g), order, observed=seen, slice_=Slice(vertex, k, slices) if slices > 1 else None).write.format("noop").mode("overwrite").save()
        for t in {t.mask: t for t in nodes}.values():
            # What does not bind the sliced vertex is whole in every slice.
            if not k or vertex in t.vertices:
                found[t.mask] = found.get(t.mask, 0) + int(seen[t.mask].get["rows"])
        if slices > 1:
            let_go(spark)
    rows = [(n, kind, edges, found[t.mask]) for (n, kind, edges, _, _), t in zip(plan.rows(), nodes, strict=True)]
    return spark.createDataFrame(rows, "node int, kind string, edges string, rows long")


def _nodes(t) -> list:
    return [*_nodes(t.left), *_nodes(t.right), t] if isinstance(t, Join) else [t]


def _masks(t) -> list[int]:
    return [*_masks(t.left), *_masks(t.right), t.mask] if isinstance(t, Join) else [t.mask]


def q_error(spark: SparkSession, plan: Plan, g: Graph, stats: Stats, models=("er", "power_law"), source: Source | None = None) -> DataFrame:
    """node, edges, actual, model, estimate, q_error for each part of the plan; empty parts count as one row."""
    actual = round_metrics(spark, plan, g, source=source, estimate=Estimator(plan.pattern, stats, models[-1]))
    rows = []
    for model in models:
        est = Estimator(plan.pattern, stats, model)
        rows += [(n, model, float(est(m))) for n, m in enumerate(_masks(plan.tree))]
    table = spark.createDataFrame(rows, "node int, model string, estimate double")
    e, a = F.greatest("estimate", F.lit(1e-9)), F.greatest(F.col("rows").cast("double"), F.lit(1.0))
    return actual.join(table, "node").select("node", "edges", F.col("rows").alias("actual"), "model", "estimate", F.greatest(e / a, a / e).alias("q_error"))


def exact_counts(plan: Plan, g: Graph) -> dict[int, float]:
    """True sizes of a plan's parts, for the ``exact`` model."""
    src, p = Source(g), plan.pattern
    out = {u.mask: float(unit_matches(src, p, u, p.order).count()) for u in plan.units}
    for j in plan.rounds():
        out[j.mask] = float(compile_plan(Plan(p, j, 0.0, plan.model), src, p.order).count())
    return out


def exact_estimator(p: Pattern, g: Graph, plan: Plan) -> Estimator:
    return Estimator(p, Stats(0, 0, {}), "exact", known=exact_counts(plan, g))
