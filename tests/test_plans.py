"""Plan selection on stub and analytic costs; physical plans; cost models."""

import random
from math import inf

import pytest

from encplan.operators import translate as X
from encplan.plans import cost as C
from encplan.plans import select as S
from encplan.plans.problem import PlanProblem, bell, candidates, compose, partitions
from encplan.spec import EncoderSpec


def encoder(name, nuv=2, closed=True):
    return EncoderSpec(name, "stub", name, (f"{name}_v1",), tuple((f"k{i}", (float(i + 1),), 1) for i in range(nuv)), (0.0,), closed)


def stub(nuvs, case, join, closed=None):
    some = [encoder(f"e{i}", n, closed is None or closed[i]) for i, n in enumerate(nuvs)]
    return PlanProblem(some, lambda e: case[e.name], lambda es: join(frozenset(e.name for e in es)))


def shape(plan):
    return sorted((g.approach, g.members) for g in plan.groups)


def worked():
    table = {frozenset({"e0"}): 16, frozenset({"e1"}): 10, frozenset({"e2"}): 10, frozenset({"e3"}): 9, frozenset({"e1", "e2"}): 17, frozenset({"e0", "e1", "e2"}): 45}
    return stub([50, 2, 3, 4], {"e0": 99, "e1": 99, "e2": 99, "e3": 5}, lambda s: table.get(s, 1000))


def test_worked_example():
    want = [("case", ("e3",)), ("composite", ("e1", "e2")), ("separate", ("e0",))]
    for f in (S.greedy, S.by_group, S.by_split, S.exhaustive):
        plan = f(worked())
        assert shape(plan) == want and plan.cost == 38


def test_candidate_counts():
    assert [candidates(n) for n in (1, 2, 3, 11)] == [2, 5, 15, 4213597] and bell(15) == 1382958545
    for n in range(6):
        assert sum(1 for _ in compose(n)) == candidates(n)
        assert sum(1 for _ in partitions((1 << n) - 1)) == bell(n)


@pytest.mark.parametrize("seed", range(25))
def test_dynamic_programs_find_the_optimum(seed):
    rng = random.Random(seed)
    n = rng.randint(0, 6)
    costs = {}

    def join(s):
        return costs.setdefault(s, rng.choice([inf, rng.uniform(1, 10) * len(s) ** rng.uniform(0.3, 1.5)]) if len(s) > 2 else rng.uniform(1, 10))

    p = stub([rng.randint(1, 50) for _ in range(n)], {f"e{i}": rng.uniform(1, 12) for i in range(n)}, join, [rng.random() < 0.8 for _ in range(n)])
    best = S.exhaustive(p).cost
    for f in (S.by_group, S.by_split):
        plan = f(p)
        assert plan.cost == pytest.approx(best)
        assert sorted(m for g in plan.groups for m in g.members) == [f"e{i}" for i in range(n)]
        assert all(g.approach == "composite" or len(g.members) == 1 for g in plan.groups)
    for f in (S.greedy, S.local_only, lambda q: S.greedy(q, True)):
        assert f(p).cost >= best - 1e-9
    assert S.greedy(p).cost <= S.local_only(p).cost + 1e-9
    assert S.local_only(p).cost <= min(S.fixed(p, "case").cost, S.fixed(p, "separate").cost) + 1e-9


def test_open_domains_stay_single_and_limits_hold():
    p = stub([2, 2, 2], {f"e{i}": 100 for i in range(3)}, lambda s: 1.0, [True, False, True])
    for f in (S.by_group, S.by_split, S.greedy, S.exhaustive):
        assert shape(f(p)) == [("composite", ("e0", "e2")), ("separate", ("e1",))]
    assert shape(S.single_composite(p)) == [("composite", ("e0", "e2")), ("separate", ("e1",))]
    with pytest.raises(ValueError):
        S.by_group(stub([2] * 17, {f"e{i}": 1 for i in range(17)}, lambda s: 1.0))
    with pytest.raises(S.Deadline):
        S.exhaustive(stub([2] * 11, {f"e{i}": 1 for i in range(11)}, lambda s: 1.0), 0.05)


def test_adaptive_switches_at_six():
    p = lambda n: stub([2] * n, {f"e{i}": 100 for i in range(n)}, lambda s: 1.0)
    assert S.adaptive(p(5)).strategy == "dp" and S.adaptive(p(6)).strategy == "greedy" and S.adaptive(p(6), 9).strategy == "dp"


def test_plans_turn_with_the_number_of_rows(spark, sf):
    from encplan.workloads.pipelines import pipeline

    _, graph = pipeline(spark, sf, "w1")
    few, many = (S.adaptive(C.Analytic(rows).problem(graph)) for rows in (100.0, 1e8))
    assert all(g.approach == "case" for g in few.groups) and any(g.approach != "case" for g in many.groups)
    assert few.to_df(spark, graph).count() == 3


def test_group_size_curve_falls_then_rises():
    curve = [c for _, c in C.group_size_curve(3, 20, 1e7)]
    low = curve.index(min(curve))
    assert 0 < low < 19 and curve[:low + 1] == sorted(curve[:low + 1], reverse=True) and curve[low:] == sorted(curve[low:])


def test_capacity_refuses_products(spark):
    from encplan.operators import mapping

    big = [encoder(f"e{i}", 300) for i in range(3)]
    assert C.Analytic(1e8).join(big) == inf
    with pytest.raises(ValueError):
        mapping.product(spark, big)


def test_physical_plans(spark, sf):
    from encplan.plans.problem import Group, TranslationPlan
    from encplan.workloads.pipelines import pipeline

    df, graph = pipeline(spark, sf, "w1")
    flat = df.select("l_returnflag", "p_brand", "p_size", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "p_retailprice", "l_linestatus")
    plan = TranslationPlan(tuple(Group((e.name,), "separate") for e in graph.encoders))
    text = lambda p, a="broadcast": X.to_dataframe(flat, graph, p, a)._jdf.queryExecution().executedPlan().toString()
    base = flat._jdf.queryExecution().executedPlan().toString()
    count = lambda t, n: t.count(n) - base.count(n)
    assert count(text(plan), "BroadcastHashJoin") == 3 and count(text(plan), "Exchange hashpartitioning") <= 0
    assert count(text(plan, "merge"), "SortMergeJoin") == 3 and count(text(plan, "shuffle_hash"), "ShuffledHashJoin") == 3
    assert count(text(plan, "nested_loop"), "BroadcastNestedLoopJoin") == 3
    one = TranslationPlan((Group(("e0", "e1", "e2"), "composite"),))
    assert count(text(one), "BroadcastHashJoin") == 1
    assert count(text(TranslationPlan(tuple(Group((e.name,), "case") for e in graph.encoders))), "Join") == 0


def test_accuracy_and_learned_model(spark):
    stats = C.profile(spark, (5_000, 20_000), (4, 64), runs=1)
    assert stats.columns == [c.split()[0] for c in C.PROFILE_SCHEMA.split(", ")] and stats.count() >= 12
    model = C.Learned.fit(stats, 1e6)
    small, large = [encoder("a", 4)], [encoder("a", 1000), encoder("b", 1000)]
    assert 0 < model.join(small) < inf and model.case(encoder("a", 4)) > 0 and model.join([*large, encoder("c", 1000)]) == inf
    assert S.greedy(PlanProblem(small, model.case, model.join)).cost > 0
    frame = spark.createDataFrame([("a", 2.0, 4.0), ("a", 4.0, 4.0), ("a", 6.0, 3.0), ("b", 1.0, 5.0)], "workload string, estimate double, actual double")
    row = C.accuracy(frame).first()
    assert row.mae == 2.25 and row.mean_median_q == 3.5
    assert C.catalyst_bytes(frame) > 0
