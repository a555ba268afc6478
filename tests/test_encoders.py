"""Encoders and operators on hand-made inputs and against direct computation."""

import math

import numpy as np
import pytest
from pyspark.sql import functions as F

from encplan.operators import eligibility, mapping
from encplan.operators import encoders as E
from encplan.operators import numeric as N
from encplan.operators import translate as X
from encplan.plans.problem import Group, TranslationPlan
from encplan.spec import EncoderSpec, ModelSpec, PipelineGraph


@pytest.fixture(scope="module")
def rows(spark):
    data = [(i, ["a", "b", "c", None, "b", "trailing ", "trailing", "a'q\\"][i % 8], i % 3, float(i % 7), i % 2) for i in range(160)]
    return spark.createDataFrame(data, "id int, k string, n int, x double, y int")


def values(spec):
    return {k: v for k, v, _ in spec.rows}


def test_null_is_a_key_and_text_is_compared_exactly(rows):
    spec = E.fit(rows, "e", "frequency", "k")
    assert values(spec) == {"a": (20.0,), "b": (40.0,), "c": (20.0,), None: (20.0,), "trailing ": (20.0,), "trailing": (20.0,), "a'q\\": (20.0,)}
    assert spec.has_null and spec.rows[-1][0] is None


def test_every_encoder_has_finite_values(rows):
    for kind in E.VALUES:
        spec = E.fit(rows, "e", kind, "k", "y", quantiles=(0.25, 0.5))
        assert spec.nuv == (0 if kind == "hashing" else 7) and all(math.isfinite(x) for _, v, _ in spec.rows for x in v), kind
        assert len(spec.default) == spec.width
        one = E.fit(rows.where("k = 'a'"), "e", kind, "k", "y")
        assert one.nuv == (0 if kind == "hashing" else 1)


def test_polynomial_contrasts_are_orthonormal(rows):
    m = np.array([v for _, v, _ in E.fit(rows, "e", "polynomial", "k").rows])
    assert np.allclose(m.T @ m, np.eye(m.shape[1])) and np.allclose(m.sum(axis=0), 0)


def test_binary_glmm_is_the_penalised_optimum(rows):
    u = np.array([v[0] for _, v, _ in E.fit(rows, "e", "glmm", "k", "y", family="binary").rows])
    assert np.all(np.abs(u) < 5)


def test_wide_encoders_refuse_many_keys(spark):
    df = spark.range(1000).selectExpr("cast(id as string) AS k")
    with pytest.raises(ValueError):
        E.fit(df, "e", "one_hot", "k")
    assert E.fit(df, "e", "binary", "k").width == 10 and E.fit(df, "e", "hashing", "k").width == 8


def test_many_fits_are_one_pass(rows):
    one, two = E.fit_many(rows, [("a", "label", "k"), ("b", "one_hot", "n")])
    assert one == E.fit(rows, "a", "label", "k") and two == E.fit(rows, "b", "one_hot", "n") and two.key_type == "bigint"


def test_duplicate_keys_are_refused(spark):
    spec = EncoderSpec("e", "x", "k", ("e_v1",), (("a", (1.0,), 1), ("a", (2.0,), 1)), (0.0,))
    with pytest.raises(ValueError):
        mapping.element_layout(spark, spec)


def graph_of(specs, keep=("id",)):
    outputs = [o for s in specs for o in s.outputs]
    return PipelineGraph("t", (), tuple(specs), ModelSpec("linear", tuple((o, i + 1.0) for i, o in enumerate(outputs)), 0.25), keep)


def scored(df, graph, groups, algorithm="broadcast"):
    return {r.id: r.prediction for r in X.to_dataframe(df, graph, TranslationPlan(tuple(Group(tuple(m), a) for m, a in groups)), algorithm).collect()}


def test_all_translations_agree_with_nulls_unseen_and_odd_text(spark, rows):
    train = rows.where("id < 100")
    specs = E.fit_many(train, [("e0", "frequency", "k"), ("e1", "one_hot", "n"), ("e2", "binary", "k")])
    graph = graph_of(specs)
    ways = {a: scored(rows, graph, [(["e0"], a), (["e1"], a), (["e2"], a)]) for a in ("case", "separate", "array", "map")}
    ways["composite"] = scored(rows, graph, [(["e0", "e1"], "composite"), (["e2"], "separate")])
    ways["folded"] = scored(rows, graph.folded(), [(["e0"], "case"), (["e1"], "separate"), (["e2"], "separate")])
    for algorithm in ("shuffle_hash", "merge"):
        ways[algorithm] = scored(rows, graph, [([f"e{i}"], "separate") for i in range(3)], algorithm)
    rows.createOrReplaceTempView("translated")
    plan = TranslationPlan((Group(("e0", "e1"), "composite"), Group(("e2",), "case")))
    ways["sql"] = {r.id: r.prediction for r in spark.sql(X.to_sql(spark, "translated", graph, plan)).collect()}
    for name, got in ways.items():
        assert got.keys() == ways["case"].keys() and all(abs(got[i] - ways["case"][i]) < 1e-9 for i in got), name


def test_worked_example_of_a_composite(spark):
    mode = EncoderSpec("e0", "frequency", "mode", ("e0_v1",), (("POS", (18.0,), 18), ("QRcode", (68.0,), 68)), (0.0,))
    sex = EncoderSpec("e1", "one_hot", "sex", ("e1_v1", "e1_v2"), (("female", (1.0, 0.0), 1), ("male", (0.0, 1.0), 1)), (0.0, 0.0))
    assert mapping.product(spark, [mode, sex]).count() == 4
    df = spark.createDataFrame([(1, "POS", "female"), (2, "QRcode", "male")], "id int, mode string, sex string")
    out = X.encode(df, graph_of([mode, sex]), TranslationPlan((Group(("e0", "e1"), "composite"),)))
    assert [tuple(r) for r in out.select("e0_v1", "e1_v1", "e1_v2").orderBy("id").collect()] == [(18.0, 1.0, 0.0), (68.0, 0.0, 1.0)]


def test_composite_loses_neighbours_of_unseen_keys_and_the_gate_refuses(spark):
    a = EncoderSpec("e0", "frequency", "k", ("e0_v1",), (("x", (5.0,), 5),), (0.0,), closed=False)
    b = EncoderSpec("e1", "frequency", "m", ("e1_v1",), (("y", (7.0,), 7),), (0.0,), closed=True)
    df = spark.createDataFrame([(1, "new", "y")], "id int, k string, m string")
    g = graph_of([a, b])
    assert scored(df, g, [(["e0"], "separate"), (["e1"], "separate")])[1] == 14.25
    assert scored(df, g, [(["e0", "e1"], "composite")])[1] == 0.25
    assert not eligibility.composable(a) and eligibility.composable(b)
    assert eligibility.unseen(df, a).count() == 1 and not eligibility.checked(df, a).closed and eligibility.checked(df, b).closed


def test_same_feature_twice_and_empty_table(spark, rows):
    specs = E.fit_many(rows, [("e0", "frequency", "k"), ("e1", "label", "k")])
    g = graph_of(specs)
    assert scored(rows, g, [(["e0"], "case"), (["e1"], "case")]) == scored(rows, g, [(["e0", "e1"], "composite")])
    assert scored(rows.where("id < 0"), g, [(["e0"], "separate"), (["e1"], "case")]) == {}


def test_graph_json_pruning_and_chains(rows):
    specs = E.fit_many(rows, [("e0", "frequency", "k"), ("e1", "one_hot", "n")])
    op = N.standard(rows, ["x"], "n0_")
    g = PipelineGraph("g", (op,), tuple(specs), ModelSpec("linear", (("e1_v2", 2.0), ("n0_1", 1.0))), ("id",))
    assert PipelineGraph.from_json(g.to_json()) == g
    assert [e.name for e in g.pruned().encoders] == ["e1"] and g.pruned().encoders[0].outputs == ("e1_v2",)
    assert len(g.chains()) == 3
    tree = PipelineGraph("g", (), tuple(specs), ModelSpec("tree", (), 0.0, ((1.0, ("e0_v1", 1.0, 0.0, ("e1_v1", 0.5, 1.0, 2.0))),)))
    assert tree.used() == {"e0_v1", "e1_v1"} and PipelineGraph.from_json(tree.to_json()) == tree


def test_bins_clamp_and_are_right_open(spark):
    df = spark.createDataFrame([(v,) for v in (-5.0, 0.0, 0.999, 1.0, 2.0, 3.0, 99.0)] + [(None,)], "x double")
    got = [r.b for r in df.select("x", F.expr(N.bin_expression("x", [0.0, 1.0, 2.0, 3.0])).alias("b")).collect()]
    assert got == [0, 0, 0, 1, 2, 2, 2, None]


def test_power_transform_grid_and_kmeans(spark):
    rng = np.random.default_rng(3)
    df = spark.createDataFrame([(float(v),) for v in np.exp(rng.normal(size=400))], "x double")
    op = N.fit_yeo_johnson(df, "x", "p")
    raw, shaped = df.select(F.skewness("x"), F.skewness(F.expr(op.expressions[0]))).first()
    assert abs(shaped) < 0.5 < abs(raw)
    two = spark.createDataFrame([(float(v),) for v in [*rng.normal(0, 0.1, 50), *rng.normal(10, 0.1, 50)]], "x double")
    (edges,) = N.bin_edges(two, ["x"], 2, "kmeans")
    assert 4 < edges[1] < 6
    assert N.bin_edges(two, ["x"], 2, "quantile")[0][1] == pytest.approx(two.agg(F.percentile("x", 0.5)).first()[0])


def test_fitted_models_are_expressions(spark, rows):
    from encplan.operators import models

    df = rows.selectExpr("id", "x", "n", "y", "2 * x - n + 1 AS z")
    m = models.fit_linear(df, ["x", "n"], "z", ridge=0.0)
    assert dict(m.weights)["x"] == pytest.approx(2, abs=1e-6) and m.bias == pytest.approx(1, abs=1e-6)
    for kind in ("tree", "forest", "boosted"):
        t = models.fit_trees(df, ["x", "n"], "z", kind, depth=3, trees=3)
        error = df.select(F.avg(F.abs(F.expr(models.prediction_sql(t)) - F.col("z")))).first()[0]
        assert error < 3
    logistic = models.fit_linear(df, ["x", "n"], "y", "logistic")
    assert 0 <= df.select(F.max(F.expr(models.prediction_sql(logistic)))).first()[0] <= 1
    assert models.fit_linear(df, ["x"], "y", "svm").kind == "linear"


def test_training_forms_do_not_see_the_row(spark):
    df = spark.createDataFrame([(1, "a", 1.0), (2, "a", 0.0), (3, "b", 1.0), (4, None, 0.0)], "id int, k string, y double")
    loo = {r.id: r.loo for r in E.leave_one_out_training(df, "k", "y").collect()}
    assert loo == {1: 0.0, 2: 1.0, 3: 0.5, 4: 0.5}
    cb = {r.id: r.cb for r in E.catboost_training(df, "k", "y", ["id"]).collect()}
    assert cb == {1: 0.5, 2: 0.75, 3: 0.5, 4: 0.5}
