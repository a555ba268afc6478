"""What a review found: exact averages, cancelled runs, long CASEs, keys over the driver's limit, bounded memory outside Spark."""

from decimal import Decimal

import pytest
from pyspark.sql import functions as F


def test_entity_averages_do_not_depend_on_the_order_of_rows(spark):
    from encplan.workloads.pipelines import exact_avg

    rows = [(i % 3, x) for i, x in enumerate([0.1, 0.07, 0.09, 0.02, 0.08, 0.01, 0.05, 0.03] * 40)]
    want = {k: float(sum(Decimal(str(x)) for j, x in rows if j == k)) / sum(j == k for j, _ in rows) for k in range(3)}
    for some in (rows, rows[::-1], sorted(rows), sorted(rows, key=lambda r: -r[1])):
        frame = spark.createDataFrame(some, "k int, x double").repartition(3)
        assert {r.k: r.m for r in frame.groupBy("k").agg(exact_avg("x").alias("m")).collect()} == want


def test_cancelled_runs_have_no_rate_and_failures_raise(spark, sf):
    from encplan.measures import metrics as M
    from encplan.workloads import experiments as W

    got = W.scalability(spark, sf, names=("w2",), sizes=(100,), limit_s=0.001).collect()
    assert {r.measure for r in got} == {"seconds_at_100_over"} and len(got) == 3
    broken = spark.range(8).select(F.udf(lambda x: __import__("time").sleep(1.5) or 1 // 0, "int")("id"))
    with pytest.raises(Exception, match="ZeroDivision"):
        M.exec_time(broken, 1, limit_s=60.0)
    (late,) = M.exec_time(spark.range(8).select(F.udf(lambda x: __import__("time").sleep(20), "int")("id")), 1, limit_s=0.5)
    assert isinstance(late, M.Unfinished) and M.over(late, None)


def test_neighbouring_keys_share_a_case_branch(spark):
    from encplan.operators import encoders as E
    from encplan.operators.translate import case_branches, case_sql, to_dataframe, written_branches
    from encplan.plans.problem import Group, TranslationPlan
    from encplan.spec import ModelSpec, PipelineGraph

    keys = [*range(-50, 900), 905, 906, *range(1000, 1100), None, 7, 7]
    rows = spark.createDataFrame([(i, k) for i, k in enumerate(keys)], "id int, k bigint")
    for kind in ("label", "ordinal", "frequency", "binary"):
        (spec,) = E.fit_many(rows, [("e0", kind, "k")])
        graph = PipelineGraph("runs", (), (spec,), ModelSpec("linear", tuple((o, j + 1.0) for j, o in enumerate(spec.outputs))), ("id",))
        score = rows.unionAll(spark.createDataFrame([(-1, 902), (-2, 5000), (-3, -51)], rows.schema))
        case, join = (sorted(map(str, to_dataframe(score, graph, TranslationPlan((Group(("e0",), a),))).collect())) for a in ("case", "separate"))
        assert case == join
        if kind != "binary":
            assert len(case_branches(spec, 0)) == written_branches([spec]) <= 8 and len(case_sql(spec)[0]) < 1000


def test_external_execution_holds_no_whole_table(spark, sf, monkeypatch):
    import encplan.queries as own
    from pyspark.sql import DataFrame

    want = sorted(own.QUERIES["xlate_case_w1"](spark, sf).collect())

    def refuse(self):
        raise AssertionError("the whole table came to the driver")

    for frame in {DataFrame, type(spark.range(1))}:
        monkeypatch.setattr(frame, "toPandas", refuse)
    assert sorted(own.QUERIES["external_w1"](spark, sf).collect()) == want


def test_what_is_not_run_is_said(spark, sf, monkeypatch):
    from encplan.workloads import experiments as W

    monkeypatch.setattr(W, "CASE_LIMIT", 0)
    got = {(r.strategy, r.measure) for r in W.portability(spark, sf, names=("w1",)).collect()}
    assert ("case", "refused_branches") in got and ("separate", "duckdb") in got and ("case", "duckdb") not in got


def test_fits_over_the_driver_limit_are_stored(spark, monkeypatch):
    from encplan.operators import encoders as E
    from encplan.operators.translate import to_dataframe
    from encplan.plans import cost as C
    from encplan.plans import select as S
    from encplan.plans.problem import Group, TranslationPlan
    from encplan.spec import ModelSpec, PipelineGraph

    rows = spark.range(900).select("id", (F.col("id") * 11 % 301).alias("k"), F.concat(F.lit("x"), F.col("id") % 211).alias("t"), (F.col("id") % 5).alias("small"))
    wanted = [("e0", "label", "k"), ("e1", "binary", "t"), ("e2", "frequency", "k"), ("e3", "gray", "k"), ("e4", "base_n", "t"), ("e5", "one_hot", "small")]
    plain = E.fit_many(rows, wanted)
    monkeypatch.setattr(E, "MAX_KEYS", 400)
    monkeypatch.setattr(E, "STORE_KEYS", 100)
    stored = E.fit_many(rows, wanted)
    assert [bool(s.stored) for s in stored] == [True] * 5 + [False] and [(s.nuv, s.outputs, s.default) for s in stored] == [(s.nuv, s.outputs, s.default) for s in plain]
    got = []
    for specs in (plain, stored):
        graph = PipelineGraph("limit", (), tuple(specs), ModelSpec("linear", tuple((o, i + 1.5) for i, o in enumerate(o for s in specs for o in s.outputs))), ("id",))
        for g in (graph, graph.folded()):
            for plan in (TranslationPlan(tuple(Group((s.name,), "array") for s in specs)), S.greedy(C.Analytic(1e8).problem(g))):
                got.append(sorted((r.id, round(r.prediction, 6)) for r in to_dataframe(rows, g, plan).collect()))
    assert all(g == got[0] for g in got)
    with pytest.raises(ValueError):
        E.fit_many(rows, [("e0", "rank_hot", "k"), ("e1", "label", "t")])


def test_a_run_between_two_jobs_is_cancelled_too(spark, monkeypatch):
    from encplan.measures import metrics as M

    asked = []
    monkeypatch.setattr(type(spark), "interruptTag", lambda self, tag: asked.append(tag) or [])
    monkeypatch.setattr(M, "run_noop", lambda df: __import__("time").sleep(2.5))  # as while a query is planned and compiled
    (seconds,) = M.exec_time(spark.range(1), 1, limit_s=0.5)
    assert M.over(seconds, None) and len(asked) > 2


def test_errors_that_hold_only_cancellations_are_cancellations():
    from encplan.measures import metrics as M

    class Thrown:
        def __init__(self, text, cause=None, suppressed=()):
            self.text, self.cause, self.suppressed = text, cause, suppressed

        getCause, getSuppressed, toString = (lambda s: s.cause), (lambda s: s.suppressed), (lambda s: s.text)

    def failed(*inner):
        e = RuntimeError("Multiple failures in stage materialization.")
        e._origin = Thrown("SparkException: Multiple failures", inner[0], inner[1:])
        return e

    cancelled = Thrown("SparkException: Job 3 cancelled")
    assert M.was_cancelled(failed(cancelled, cancelled)) and not M.was_cancelled(failed(cancelled, Thrown("ZeroDivisionError"))) and not M.was_cancelled(ValueError("x"))


def test_no_cost_model_chooses_a_composite_that_is_not_built(spark):
    import math

    from encplan.operators import mapping
    from encplan.plans import cost as C
    from encplan.spec import EncoderSpec

    specs = [EncoderSpec(f"e{i}", "one_hot", "k", tuple(f"e{i}_v{j}" for j in range(40)), tuple((f"k{v}", tuple(float(v == j) for j in range(40)), 1) for v in range(40)), (0.0,) * 40, True) for i in range(3)]
    many = [EncoderSpec(f"m{i}", "label", "k", (f"m{i}_v1",), tuple((f"k{v}", (float(v),), 1) for v in range(30)), (0.0,), True) for i in range(1)]
    assert mapping.product_rows(specs + many) <= mapping.PRODUCT_LIMIT and mapping.product_bytes(specs + many) > mapping.BROADCAST_LIMIT
    for model in (C.Analytic(1e6), C.Learned(__import__("numpy").zeros(len(C.FEATURES)), 1e6), C.CatalystCost(spark.range(3))):
        assert math.isinf(model.join(specs + many)), model


def test_passes_over_a_stored_table_read_the_columns_they_need(spark):
    from encplan.storage import stored

    rows = spark.range(50).select("id", (F.col("id") % 7).alias("k"), F.lit("text").alias("t"))
    kept = stored(rows)
    plan = kept.groupBy("k").count()._jdf.queryExecution().executedPlan().toString()
    assert sorted(kept.collect()) == sorted(rows.collect()) and "FileScan parquet [k#" in plan and "ExistingRDD" not in plan


def test_workloads_on_one_view_share_its_rows(spark, sf, monkeypatch):
    from encplan.workloads import experiments as W

    made, table = [], W.scoring_table
    monkeypatch.setattr(W, "scoring_table", lambda s, d, rule: made.append(rule.name) or table(s, d, rule))
    got = {r.workload for r in W.translations(spark, sf, names=("w1", "w4", "w0", "w2")).collect()}
    assert got == {"w0", "w1", "w2", "w4"} and made == ["w1", "w0", "w2"]
    got = {(r.workload, r.strategy) for r in W.strategies(spark, sf, names=("w1", "w4"), deadline_s=1.0).collect()}
    assert len(got) == 8 and made[3:] == ["w1"]


def test_join_algorithms_fit_only_their_own_encoders(spark, sf, monkeypatch):
    from encplan.workloads import experiments as W
    from encplan.workloads import pipelines as P

    def refuse(*a, **k):
        raise AssertionError("a workload was fitted for its rows only")

    monkeypatch.setattr(P, "fitted", refuse)
    assert W.join_algorithms(spark, sf, encoders=(("one_hot", "l_returnflag"),)).count() == 5
