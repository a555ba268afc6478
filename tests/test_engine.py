"""The front end, stored tables, open domains, formulas, exact quantiles, calibrated costs, limits."""

import math
from dataclasses import replace

import pytest
from pyspark.sql import functions as F

from encplan import storage
from encplan.measures import metrics as M
from encplan.operators import eligibility, mapping
from encplan.operators import encoders as E
from encplan.operators import numeric as N
from encplan.operators.translate import encode, to_dataframe, to_sql
from encplan.pipeline import FittedPipeline, Pipeline, Step
from encplan.plans import cost as C
from encplan.plans import select as S
from encplan.plans.problem import Group, TranslationPlan
from encplan.spec import ModelSpec, PipelineGraph


@pytest.fixture
def rows(spark):
    data = [(i, "abcd"[i % 4] if i % 9 else None, i % 7, float(i % 11) if i % 5 else None, float(i * i % 101)) for i in range(400)]
    return spark.createDataFrame(data, "id long, k string, n long, x double, y double")


def test_pipeline_of_chains(spark, rows):
    """Imputer > bins > one-hot is one chain; scoring needs no column in between; a saved pipeline scores the same."""
    steps = [
        Step("impute", ("x",), "q", strategy="median"),
        Step("kbins", ("q",), "b", n=4, strategy="quantile"),
        Step("one_hot", ("b",), "e0", closed=True),
        Step("target", ("k",), "e1"),
        Step("summary", ("k",), "e2"),
        Step("hashing", ("k",), "e3", columns=4),
        Step("standard", ("y", "q"), "s"),
        Step("robust", ("q[1]",), "r"),
    ]
    fitted = Pipeline("demo", steps, "linear", ("id",)).fit(rows, label="y")
    chains = {tuple(r) for r in fitted.chains(spark).collect()}
    assert ("x", "impute > kbins > one_hot", 4, 4) in chains and ("k", "summary", 5, 3) in chains and ("y, x", "impute > standard", 0, 2) in chains
    plans = [S.fixed(C.Analytic(1e6).problem(fitted.graph), a) for a in ("case", "separate", "array")]
    first = fitted.predict(rows, plans[0])
    assert all(M.equivalent(first, fitted.predict(rows, p)) for p in plans[1:]) and first.columns == ["id", "prediction"]
    where = f"{storage.shared_folder(spark)}/pipeline-test"
    fitted.save(spark, where)
    assert M.equivalent(first, FittedPipeline.load(spark, where).predict(rows))
    fitted.plan(1e6)
    fitted.plan(1e6)
    assert fitted.cache.hits == 1
    with pytest.raises(ValueError):
        Step("no such step", ("x",), "z")
    with pytest.raises(ValueError):
        Pipeline("two", [Step("log1p", ("y",), "a"), Step("log1p", ("y",), "a")])
    with pytest.raises(ValueError):
        Pipeline("no target", [Step("target", ("k",), "a")], ModelSpec("linear")).fit(rows)


@pytest.mark.parametrize("kind", ["logistic", "svm", "tree"])
def test_models_are_fitted_on_encoded_features(rows, kind):
    steps = [Step("frequency", ("k",), "e0"), Step("minmax", ("y",), "m")]
    fitted = Pipeline("model", steps, kind, ("id",)).fit(rows, label="CASE WHEN n > 3 THEN 1 ELSE 0 END")
    assert fitted.predict(rows).where("prediction IS NULL").count() == 0


def test_exact_quantiles_match_percentile(spark, rows):
    columns, levels = ["y", "x", "n", "CAST(NULL AS DOUBLE)", "5E0", "y * 1E300 - 1E302"], [0.0, 0.1, 0.25, 0.5, 0.77, 1.0]
    got = N.exact_quantiles(rows, columns, levels, buckets=8)
    for c, q in zip(columns, got, strict=True):
        want = rows.agg(F.percentile(F.expr(c).cast("double"), F.array(*(F.lit(p) for p in levels)))).first()[0]
        assert want is None and q == [0.0] * 6 or all(a == pytest.approx(b, rel=1e-12) for a, b in zip(q, want, strict=True))


def test_hashing_needs_no_training(spark, rows):
    spec = E.hashing_encoder("e0", "k", 5)
    assert spec == E.fit(rows.limit(0), "e0", "hashing", "k", columns=5) and not eligibility.composable(spec)
    graph = PipelineGraph("h", (), (spec,), ModelSpec("linear", tuple((o, float(j + 1)) for j, o in enumerate(spec.outputs))), ("k",))
    new = spark.createDataFrame([("zz",), (None,), ("a",)], "k string")
    for approach in ("case", "separate", "map"):
        got = {r.k: r.prediction for r in to_dataframe(new, graph, TranslationPlan((Group(("e0",), approach),))).collect()}
        assert got == {k: E.hash_column("" if k is None else k, 5) + 1.0 for k in ("zz", None, "a")}
    assert {r.k: r.prediction for r in to_dataframe(new, graph.folded(), TranslationPlan((Group(("e0",), "case"),))).collect()} == got
    assert S.adaptive(C.Analytic(1e6).problem(graph)).groups[0].approach == "case"


def test_composites_are_built_once(spark, rows, tmp_path):
    specs = E.fit_many(rows, [("e0", "frequency", "n", {"closed": True}), ("e1", "label", "n % 3", {"closed": True})])
    graph = PipelineGraph("c", (), tuple(specs), ModelSpec("linear", (("e0_v1", 1.0), ("e1_v1", 2.0))), ("id",))
    plan = TranslationPlan((Group(("e0", "e1"), "composite"),))
    store = mapping.MappingStore(spark, f"file://{tmp_path}/m")
    one = to_dataframe(rows, graph, plan, store=store)
    (name, (members, n, seconds)), = store.entries.items()
    assert members == "e0,e1" and n == 21 and seconds > 0 and store.catalogue().count() == 1
    again = mapping.MappingStore(spark, f"file://{tmp_path}/m")
    two = to_dataframe(rows, graph, plan, store=again)
    assert again.entries[name][2] == 0.0 and M.equivalent(one, two)  # found, not built
    changed = replace(specs[0], rows=tuple((k, (v[0] + 1,), c) for k, v, c in specs[0].rows))
    again.product([changed, specs[1]])
    assert len(again.entries) == 2
    with pytest.raises(ValueError):
        again.product([replace(specs[0], rows=tuple((i, (0.0,), 1) for i in range(3_000_000))), specs[1]])


def test_composites_over_the_broadcast_limit_are_built_where_asked(spark, rows, tmp_path):
    names = tuple(f"e{i}" for i in range(18))
    specs = E.fit_many(rows, [("e0", "label", "k", {"closed": True})] + [(e, "label", f"shiftright(id, {i % 8}) % 2", {"closed": True}) for i, e in enumerate(names[1:])])
    graph = PipelineGraph("m", (), tuple(specs), ModelSpec("linear", tuple((f"{e}_v1", 2.0**i) for i, e in enumerate(names))), ("id",))
    plan = TranslationPlan((Group(names, "composite"),))
    assert specs[0].has_null and mapping.product_rows(specs) == 5 * 2**17 and mapping.product_bytes(specs) > mapping.BROADCAST_LIMIT
    with pytest.raises(ValueError):
        to_dataframe(rows, graph, plan, store=mapping.MappingStore(spark, f"file://{tmp_path}/m"))
    store = mapping.MappingStore(spark, f"file://{tmp_path}/m", limit=math.inf)
    case = TranslationPlan(tuple(Group((e,), "case") for e in names))
    assert M.equivalent(to_dataframe(rows, graph, case), to_dataframe(rows, graph, plan, "merge", store=store))


def test_group_sizes_measures_what_has_few_enough_rows(spark, sf):
    from encplan.workloads import experiments as W

    got = {(r.workload, r.strategy, r.measure): r["value"] for r in W.group_sizes(spark, sf, nuvs=(2, 3), sizes=(1, 10, 20), rows=2000).collect()}
    timed = {(u, s) for u, s, m in got if m.startswith("execute")}
    assert timed == {("u2", "size_1"), ("u2", "size_10"), ("u2", "size_20"), ("u3", "size_1"), ("u3", "size_10")}
    assert {k: v for k, v in got.items() if k[2] in ("merged_bytes", "refused_rows")} == {("u2", "size_20", "merged_bytes"): 2.0**20 * 640, ("u3", "size_20", "refused_rows"): 3.0**20}


def test_domains_are_open_unless_closed(spark, rows):
    train, score = rows.where("n < 6"), rows
    specs = E.fit_many(train, [("e0", "frequency", "n"), ("e1", "frequency", "k")])
    graph = PipelineGraph("o", (), tuple(specs), ModelSpec("linear", (("e0_v1", 1.0), ("e1_v1", 1.0))), ("id",))
    costs = C.Analytic(1e9, branch=10.0, extra_key=0.0)
    assert not S.by_group(costs.problem(graph)).of("composite")
    checked = eligibility.checked_graph(score, graph)
    assert [e.closed for e in checked.encoders] == [False, True]
    assert [e.closed for e in eligibility.checked_graph(train, graph, {"e0"}).encoders] == [True, False]
    assert S.by_group(costs.problem(eligibility.checked_graph(train, graph))).of("composite")


def test_stored_tables_of_many_keys(spark, rows, tmp_path):
    for kind in ("ordinal", "label", *E.STORED_SQL):
        own = E.fit_stored(rows, "e", kind, "n", f"file://{tmp_path}/{kind}", "CASE WHEN y > 50 THEN 1 ELSE 0 END")
        plain = E.fit(rows, "e", kind, "n", "CASE WHEN y > 50 THEN 1 ELSE 0 END")
        assert own.nuv == plain.nuv and own.default == pytest.approx(plain.default, nan_ok=True) if plain.default[0] is not None else own.default == plain.default
        assert {r.k: r.v1 for r in mapping.element_layout(spark, own).collect()} == pytest.approx({k: v[0] for k, v, _ in plain.rows})
        graph = PipelineGraph("s", (), (own,), ModelSpec("linear", (("e_v1", 1.0),)), ("id",))
        plan = S.adaptive(C.Analytic(1e6).problem(graph))
        assert plan.groups[0].approach == "separate" and not eligibility.composable(own)
        assert to_dataframe(rows, graph, plan).count() == rows.count()
    with pytest.raises(ValueError):
        to_dataframe(rows, graph, TranslationPlan((Group(("e",), "case"),)))


def test_rows_between_joins_are_narrow(spark, rows):
    specs = E.fit_many(rows, [(f"e{i}", "one_hot", f"(n + {i}) % 7") for i in range(9)])
    graph = PipelineGraph("wide", (), tuple(specs), ModelSpec("linear", tuple((o, 0.5) for s in specs for o in s.outputs)), ("id",))
    p = C.Analytic(1e6).problem(graph)
    frame = to_dataframe(rows, graph, S.fixed(p, "separate"))
    text = frame._jdf.queryExecution().optimizedPlan().toString()
    assert text.count("Join") == 9 and "transform" in text and " x#" not in text.split("Join")[0]
    assert M.equivalent(frame, to_dataframe(rows, graph, S.fixed(p, "case")))
    assert encode(rows, graph, S.fixed(p, "separate"), base=["id"]).columns == ["id", *(o for s in specs for o in s.outputs)]


def test_text_for_another_engine(spark, rows):
    duckdb = pytest.importorskip("duckdb")
    specs = E.fit_many(rows, [("e0", "frequency", "k"), ("e1", "label", "n")])
    graph = PipelineGraph("other", (), tuple(specs), ModelSpec("linear", (("e0_v1", 1.0), ("e1_v1", 2.0))), ("id",))
    tables = {}
    text = to_sql(spark, "t", graph, TranslationPlan((Group(("e0",), "separate"), Group(("e1",), "case"))), dialect="standard", tables=tables)
    con = duckdb.connect()
    con.register("t", rows.toArrow())
    for name, frame in tables.items():
        con.register(name, frame.toArrow())
    want = {r.id: r.prediction for r in to_dataframe(rows, graph, TranslationPlan((Group(("e0",), "case"), Group(("e1",), "separate")))).collect()}
    assert dict(con.execute(text).fetchall()) == want


def test_calibrated_constants_rank_like_the_profile():
    from collections import namedtuple

    Row = namedtuple("Row", "rows entries n_keys m key_bytes algo work seconds")
    truth = lambda r: 0.05 + 1e-8 * r.rows + (3e-8 * r.rows + 4e-9 * r.rows * r.m + 1e-8 * r.rows * (r.n_keys - 1) + 1e-7 * r.entries if r.algo != "case" else 5e-9 * r.work)
    some = [Row(n, e, k, m, 8, a, float(n * m * (e + 1) / 2), 0.0) for n in (1e5, 4e5, 1e6) for e in (4, 64, 1000) for k in (1, 2) for m in (1, 4) for a in ("join", "case") if a == "join" or k == 1]
    model = C.Analytic.calibrated([r._replace(seconds=truth(r)) for r in some], 1e6)
    assert (model.probe, model.column, model.extra_key, model.build, model.branch) == pytest.approx((3e-8, 4e-9, 1e-8, 1e-7, 5e-9), rel=1e-3)
    assert model.at(5).rows == 5.0


def test_optimisers_cost_can_drive_a_plan(spark, rows):
    specs = E.fit_many(rows, [("e0", "frequency", "k", {"closed": True}), ("e1", "label", "n", {"closed": True})])
    graph = PipelineGraph("cat", (), tuple(specs), ModelSpec("linear", (("e0_v1", 1.0), ("e1_v1", 2.0))), ("id",))
    plan = S.by_group(C.CatalystCost(rows).problem(graph))
    assert 0 < plan.cost < math.inf and to_dataframe(rows, graph, plan).count() == 400


def test_limits_and_deadlines(spark, rows):
    slow = rows.crossJoin(rows.select(F.col("id").alias("a"))).crossJoin(rows.select(F.col("id").alias("b"))).select(F.sha2(F.concat("id", "a", "b"), 512).alias("h")).where("h < '0'")
    (seconds,) = M.exec_time(slow, 3, limit_s=0.2)
    assert M.over(seconds, 0.2) and len(M.exec_time(rows, 2, limit_s=60.0)) == 2
    specs = E.fit_many(rows, [(f"e{i}", "label", f"(n + {i}) % 7", {"closed": True}) for i in range(17)])
    graph = PipelineGraph("d", (), tuple(specs), ModelSpec("linear"), ("id",))
    for choose in (S.by_group, S.by_split, S.exhaustive):
        with pytest.raises(S.Deadline):
            choose(C.Analytic(1e6).problem(graph), deadline_s=0.2)
    with pytest.raises(ValueError):
        S.by_group(C.Analytic(1e6).problem(graph))
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        assert M.tasks(rows.repartition(3))["tasks"] == 3
    finally:
        spark.conf.set("spark.sql.adaptive.enabled", "true")
