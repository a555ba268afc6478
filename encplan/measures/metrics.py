"""Cost and accuracy measures; each returns plain numbers or a small DataFrame (workload, strategy, measure, value, run)."""

from __future__ import annotations

import statistics
import threading
import time
import uuid
from dataclasses import replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import mapping
from ..operators.translate import to_dataframe
from ..plans.problem import TranslationPlan
from ..sources.tables import run_noop
from ..spec import PipelineGraph
from ..storage import shared_folder

SCHEMA = "workload string, strategy string, measure string, value double, run int"


class Unfinished(float):
    """Seconds that a cancelled run had: a lower bound, no time of the query."""


def exec_time(df: DataFrame, runs: int = 3, limit_s: float | None = None) -> list[float]:
    """Seconds of full executions into the noop sink, after one to warm up.

    With a limit, a run that reaches it is cancelled, and its seconds so far are all that is reported, as ``Unfinished`` (see ``over``). A run
    that fails by itself raises, at any time.
    """
    out = []
    for i in range(runs + 1):
        seconds, done = _timed(df, limit_s)
        if not done:
            return [Unfinished(seconds)]
        if i:
            out.append(seconds)
    return out


def over(seconds: float, limit_s: float | None) -> bool:
    """Whether a time is a lower bound, because the run was cancelled at the limit."""
    return isinstance(seconds, Unfinished) or limit_s is not None and seconds >= limit_s


def was_cancelled(e: Exception) -> bool:
    """Whether an error says that the run was cancelled. Where several stages were, Spark's own message does not say it: then each of the errors that it
    holds must."""
    says = lambda x: any(w in str(x).lower() for w in ("cancel", "interrupt"))
    if says(e):
        return True
    seen, inner = getattr(e, "_origin", None), []
    while seen is not None:
        inner += [seen.getCause() or seen, *seen.getSuppressed()]
        seen = seen.getCause()
    leaves = [x for x in inner if x.getCause() is None]
    return bool(leaves) and all(says(x.toString()) for x in leaves)


def _timed(df: DataFrame, limit_s: float | None) -> tuple[float, bool]:
    began = time.perf_counter()
    if limit_s is None:
        run_noop(df)
        return time.perf_counter() - began, True
    spark, tag = df.sparkSession, f"limit-{uuid.uuid4().hex}"
    late, cancelled = threading.Event(), False

    ended = threading.Event()

    def stop():
        # again and again: a run that is between two jobs (planning, compiling) has nothing to cancel just then, and would go on to its end
        while not ended.wait(0 if late.is_set() else limit_s):
            late.set()
            spark.interruptTag(tag)
            ended.wait(0.5)

    timer = threading.Thread(target=stop, daemon=True)
    timer.start()
    spark.addTag(tag)
    try:
        run_noop(df)
    except Exception as e:
        # what fails after the limit for another reason than being cancelled is a failure
        if not late.is_set() or not was_cancelled(e):
            raise
        cancelled = True
    finally:
        ended.set()
        timer.join()
        spark.removeTag(tag)
    seconds = time.perf_counter() - began
    return (max(seconds, limit_s), False) if cancelled or late.is_set() else (seconds, True)


def compile_time(select, problem) -> tuple[float, TranslationPlan]:
    began = time.perf_counter()
    plan = select(problem)
    return time.perf_counter() - began, plan


def product_time(store: mapping.MappingStore, graph: PipelineGraph, plan: TranslationPlan) -> float:
    """Seconds to build and store the composites of a plan; the store keeps them, so the query only reads them."""
    by_name = {e.name: e for e in graph.encoders}
    began = time.perf_counter()
    for g in plan.of("composite"):
        store.product([by_name[m] for m in g.members])
    return time.perf_counter() - began


def end_to_end(spark: SparkSession, df: DataFrame, graph: PipelineGraph, select, problem, runs: int = 1) -> dict[str, float]:
    """Choosing, building the products once (in a store of their own), and the median execution of the query that reads them."""
    compiled, plan = compile_time(select, problem)
    store = mapping.MappingStore(spark, f"{shared_folder(spark)}/end-to-end-{uuid.uuid4().hex}")
    products = product_time(store, graph, plan)
    executed = statistics.median(exec_time(to_dataframe(df, graph, plan, store=store), runs))
    return {"compile": compiled, "products": products, "execute": executed, "end_to_end": compiled + products + executed}


def speedup(stats: DataFrame, base: str) -> DataFrame:
    """Time of the base strategy over each strategy's, per workload; then mean, least and most. One pass with a conditional median."""
    per = stats.groupBy("workload", "strategy").agg(F.percentile("value", 0.5).alias("t"))
    reference = per.where(F.col("strategy") == base).select("workload", F.col("t").alias("b"))
    return per.join(reference, "workload").groupBy("strategy").agg(F.avg(F.col("b") / F.col("t")).alias("mean"), F.min(F.col("b") / F.col("t")).alias("least"), F.max(F.col("b") / F.col("t")).alias("most"))


def throughput(rows: int, seconds: float) -> float:
    return rows / seconds


def case_share(df: DataFrame, graph: PipelineGraph, plan: TranslationPlan, runs: int = 3) -> float:
    """Share of an all-CASE query's time spent in its encoders: against the same query with constants instead."""
    full = statistics.median(exec_time(to_dataframe(df, graph, plan), runs))
    constant = replace(graph, encoders=tuple(replace(e, rows=()) for e in graph.encoders))
    bare = statistics.median(exec_time(to_dataframe(df, constant, plan), runs))
    return max(0.0, 1 - bare / full)


def tasks(df: DataFrame) -> dict[str, int]:
    """Degree of parallelism of one execution: tasks of the stage that gives the result, as Spark ran them, and how many could run at once."""
    spark = df.sparkSession
    context, group = spark.sparkContext, f"tasks-{uuid.uuid4().hex}"
    context.setJobGroup(group, "parallelism")
    try:
        run_noop(df)
    finally:
        context.setLocalProperty("spark.jobGroup.id", None)
    tracker = context.statusTracker()
    last = [tracker.getStageInfo(max(tracker.getJobInfo(j).stageIds)) for j in tracker.getJobIdsForGroup(group)]
    widest = max((s.numTasks for s in last if s is not None), default=0)
    return {"tasks": widest, "at_once": min(widest, context.defaultParallelism)}


def equivalent(a: DataFrame, b: DataFrame, digits: int = 6) -> bool:
    """Same multiset of rows, doubles rounded."""
    rounded = lambda d: d.select(*(F.round(c, digits).alias(c) if t == "double" else F.col(c) for c, t in d.dtypes))
    x, y = rounded(a), rounded(b)
    return x.exceptAll(y).isEmpty() and y.exceptAll(x).isEmpty()


def gap(greedy: TranslationPlan, exact: TranslationPlan) -> float:
    return greedy.cost / exact.cost if exact.cost else 1.0


def break_even(compile_s: float, saved_per_run_s: float) -> float:
    """Runs after which choosing a plan has paid for itself."""
    return compile_s / saved_per_run_s if saved_per_run_s > 0 else float("inf")


def plan_summary(spark: SparkSession, plan: TranslationPlan) -> DataFrame:
    """(approach, groups, encoders)."""
    out: dict[str, list[int]] = {}
    for g in plan.groups:
        out.setdefault(g.approach, []).append(len(g.members))
    return spark.createDataFrame([(a, len(v), sum(v)) for a, v in sorted(out.items())], "approach string, n_groups bigint, n_encoders bigint")
