"""The experiments: each returns rows of (workload, strategy, measure, value, run).

A run that reaches its time limit is cancelled; then its measure ends in ``_over`` and the value is the time it had, a lower bound.
"""

from __future__ import annotations

import statistics
import time
from collections.abc import Iterator

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..baselines.inference import predict_arrow_udf, predict_external_files, predict_row_udf
from ..measures import metrics as M
from ..operators import encoders as E
from ..operators import mapping
from ..operators.translate import CASE_LIMIT, plan_branches, to_dataframe, to_sql
from ..plans import cost as C
from ..plans import select as S
from ..plans.problem import Group, TranslationPlan
from ..sources.tables import WIDE_SQL, read, replicate
from ..spec import ModelSpec, PipelineGraph
from .pipelines import RULES, pipeline, scoring_table
from .pipelines import graph as fit_graph

ALL = ("w1", "w2", "w3", "w4", "w5", "w6", "w7", "w8")
LIMIT_S = 20.0
DUCKDB = {"memory_limit": "400MB", "threads": 4, "preserve_insertion_order": False}  # beside a driver of 1.5 GB


def _rows(spark: SparkSession, rows: list[tuple]) -> DataFrame:
    return spark.createDataFrame([(w, s, m, float(v), run) for w, s, m, v, run in rows], M.SCHEMA)


def _written(graph: PipelineGraph, plan: TranslationPlan) -> float:
    """CASE branches (or literal entries) of a plan; over ``CASE_LIMIT`` the library refuses to write the query."""
    return float(plan_branches(graph, plan))


def _timing(name: str, strategy: str, frame: DataFrame, runs: int, limit_s: float | None, measure: str = "execute") -> list[tuple]:
    out = []
    for run, s in enumerate(M.exec_time(frame, runs, limit_s)):
        out.append((name, strategy, measure + ("_over" if M.over(s, limit_s) else ""), s, run))
    return out


def _each(spark: SparkSession, sf_dir: str, names, times: int = 1, parts: bool = False) -> Iterator[tuple[str, DataFrame, PipelineGraph, float]]:
    """(name, T, graph, rows) of each workload, with T in memory, so that a time is the query's own and fitting doesn't join the tables anew in each
    pass. Workloads on the same view have one T, computed once. w8 is folded: unfolded it has some 1,500 outputs.
    parts: only parts of T are timed, so w8's, which is wide and stored already, is not put into memory as a whole."""
    held: tuple = ()
    for name in names:
        view = name if name in ("w0", "w8") else "wide"
        if not held or held[0] != view:
            for frame in held[1:3]:
                frame.unpersist()
            base = scoring_table(spark, sf_dir, RULES[name])
            base = base if parts and name == "w8" else base.persist()
            df = replicate(base, times).persist() if times > 1 else base
            held = (view, df, base, float(df.count()))
        graph = fit_graph(held[2], RULES[name])
        yield name, held[1], graph.folded() if name == "w8" else graph, held[3]
    for frame in held[1:3]:
        frame.unpersist()


def ladder_plans(graph: PipelineGraph) -> list[tuple[str, TranslationPlan]]:
    """The motivation ladder on the fraud example's encoders e0..e3."""
    g = lambda approach, *m: Group(m, approach)
    return [
        ("all CASE", TranslationPlan(tuple(g("case", f"e{i}") for i in range(4)))),
        ("three joins", TranslationPlan((g("separate", "e0"), g("separate", "e1"), g("separate", "e2"), g("case", "e3")))),
        ("one composite", TranslationPlan((g("composite", "e0", "e2"), g("separate", "e1"), g("case", "e3")))),
        ("two composites", TranslationPlan((g("composite", "e0", "e2"), g("composite", "e1", "e3")))),
        ("one of all", TranslationPlan((g("composite", "e0", "e1", "e2", "e3"),))),
    ]


def ladder(spark: SparkSession, sf_dir: str, times: int = 1, runs: int = 1) -> DataFrame:
    out = []
    for _, df, graph, _ in _each(spark, sf_dir, ("w0",), times):
        by_name = {e.name: e for e in graph.encoders}
        for name, plan in ladder_plans(graph):
            most = max((mapping.product_rows([by_name[m] for m in g.members]) for g in plan.of("composite")), default=0)
            if most > mapping.PRODUCT_LIMIT:  # refused before anything is built
                out.append(("w0", name, "refused_rows", float(most), 0))
                continue
            out += _timing("w0", name, to_dataframe(df, graph, plan), runs, None)
    return _rows(spark, out)


def translations(spark: SparkSession, sf_dir: str, names=ALL, times: int = 1, runs: int = 1, limit_s: float | None = LIMIT_S) -> DataFrame:
    """Every encoder the same way: CASE, separate joins, array joins, literal maps; and one composite of all that may be in one."""
    out = []
    for name, df, graph, rows in _each(spark, sf_dir, names, times):
        p = C.Analytic(rows).problem(graph)
        plans = [(a, S.fixed(p, a)) for a in ("case", "separate", "array", "map")]
        one = S.single_composite(p)
        if one.cost < float("inf"):
            plans.append(("composite", one))
        else:  # refused before anything is built
            out.append((name, "composite", "refused_rows", float(mapping.product_rows([e for i, e in enumerate(graph.encoders) if not p.open >> i & 1])), 0))
        for strategy, plan in plans:
            if _written(graph, plan) > CASE_LIMIT:
                out.append((name, strategy, "refused_branches", _written(graph, plan), 0))
                continue
            out += _timing(name, strategy, to_dataframe(df, graph, plan), runs, limit_s)
    return _rows(spark, out)


def selection(spark: SparkSession, sf_dir: str, names=ALL, rows: float = 1e8, deadline_s: float = 10.0) -> DataFrame:
    """Time to choose, cost of what is chosen, and plans looked at, by strategy. A strategy is stopped at the deadline (the paper's experiment gives an hour)."""
    out = []
    for name in names:
        _, graph = pipeline(spark, sf_dir, name)
        for strategy, f in S.STRATEGIES.items():
            p = C.Analytic(rows).problem(graph)
            began = time.perf_counter()
            try:
                plan = f(p, deadline_s=deadline_s) if strategy in ("exhaustive", "dp", "dp_split") else f(p)
            except S.Deadline:
                out.append((name, strategy, "compile_over", time.perf_counter() - began, 0))
                continue
            out += [(name, strategy, "compile", plan.seconds, 0), (name, strategy, "cost", plan.cost, 0), (name, strategy, "evaluated", float(plan.evaluated), 0), (name, strategy, "cost_calls", float(p.cost_calls), 0)]
    return _rows(spark, out)


def strategies(spark: SparkSession, sf_dir: str, names=ALL, times: int = 1, runs: int = 1, deadline_s: float = 10.0) -> DataFrame:
    """End-to-end time of each selection strategy's plan; subset planning is stopped at the deadline."""
    out = []
    for name, df, graph, rows in _each(spark, sf_dir, names, times):
        cost = C.Analytic(rows)
        for strategy in ("dp", "local", "greedy", "adaptive"):
            choose = (lambda p: S.by_group(p, deadline_s=deadline_s)) if strategy == "dp" else S.STRATEGIES[strategy]
            try:
                out += [(name, strategy, k, v, 0) for k, v in M.end_to_end(spark, df, graph, choose, cost.problem(graph), runs).items()]
            except S.Deadline:
                out.append((name, strategy, "compile_over", deadline_s, 0))
    return _rows(spark, out)


def scalability(spark: SparkSession, sf_dir: str, names=("w2", "w8"), sizes=(100, 1000, 10_000, 100_000, 600_000, 1_000_000), runs: int = 1, limit_s: float | None = LIMIT_S) -> DataFrame:
    """Rows per second against the number of rows (the table is repeated where it has fewer), for all-CASE, all joins and the chosen plan.

    A run that is cancelled has no rate: it gives ``seconds_at_<rows>_over``. CASEs that the library refuses give ``refused_branches_at_<rows>``.
    """
    out = []
    for name, df, graph, have in _each(spark, sf_dir, names, parts=True):
        for n in sizes:
            part = replicate(df, -(-n // int(have))).limit(n).repartition(min(spark.sparkContext.defaultParallelism, 1 + n // 10_000)).persist()
            part.count()
            p = C.Analytic(float(n)).problem(graph)
            for strategy, plan in (("case", S.fixed(p, "case")), ("separate", S.fixed(p, "separate")), ("adaptive", S.adaptive(p))):
                if _written(graph, plan) > CASE_LIMIT:
                    out.append((name, strategy, f"refused_branches_at_{n}", _written(graph, plan), 0))
                    continue
                s = statistics.median(M.exec_time(to_dataframe(part, graph, plan), runs, limit_s))
                out.append((name, strategy, f"seconds_at_{n}_over", s, 0) if M.over(s, limit_s) else (name, strategy, f"rows_per_second_at_{n}", n / s, 0))
            part.unpersist()
    return _rows(spark, out)


def in_duckdb(spark: SparkSession, sf_dir: str, graph: PipelineGraph, plan: TranslationPlan, runs: int = 1) -> tuple[list[tuple], list[float]]:
    """The generated text in a second engine: (sorted digest rows, seconds). T is the wide view of the same files, as a table of the columns that the
    text names. The engine keeps its tables in a file and sorts and joins beside it, so that the driver's memory does not grow with T."""
    import re
    import tempfile

    import duckdb

    tables: dict[str, DataFrame] = {}
    text = to_sql(spark, "scoring", graph, plan, dialect="standard", tables=tables)
    base = sf_dir.removeprefix("file:").rstrip("/")
    with tempfile.TemporaryDirectory(prefix="encplan-duckdb-") as folder, duckdb.connect(f"{folder}/scoring.db", config=DUCKDB | {"temp_directory": f"{folder}/spill"}) as con:
        for t in ("lineitem", "orders", "customer", "part", "supplier", "nation", "region"):
            con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{base}/{t}.parquet')")
        have = [r[0] for r in con.execute(f"DESCRIBE {WIDE_SQL}").fetchall()]
        words = set(re.findall(r"\w+", text))
        con.execute(f"CREATE TABLE scoring AS SELECT {', '.join(c for c in have if c in words)} FROM ({WIDE_SQL})")
        for name, frame in tables.items():
            con.register("incoming", frame.toArrow())  # a mapping table, of checked size
            con.execute(f"CREATE TABLE {name} AS SELECT * FROM incoming")
            con.unregister("incoming")
        seconds = []
        for _ in range(runs):
            began = time.perf_counter()
            con.execute(f"CREATE OR REPLACE TEMP TABLE result AS {text}")
            seconds.append(time.perf_counter() - began)
        keep = ", ".join(graph.keep)
        rows = con.execute(f"SELECT {keep}, count(*), CAST(sum(CAST(floor(prediction * 10000 + 0.5) AS BIGINT)) AS BIGINT) FROM result GROUP BY {keep}").fetchall()
    return sorted(rows), seconds


def portability(spark: SparkSession, sf_dir: str, names=("w1", "w2", "w3", "w4", "w5", "w7"), runs: int = 1) -> DataFrame:
    """The same plans in a second engine (DuckDB, if it is installed) and in Spark without generated code; the setting is put back."""
    out, key = [], "spark.sql.codegen.wholeStage"
    before = spark.conf.get(key)
    for name, df, graph, rows in _each(spark, sf_dir, names):
        p = C.Analytic(rows).problem(graph)
        plans = [("case", S.fixed(p, "case")), ("separate", S.fixed(p, "separate")), ("greedy", S.greedy(p))]
        for s, plan in plans:  # said, not left out; the library writes all others
            if _written(graph, plan) > CASE_LIMIT:
                out.append((name, s, "refused_branches", _written(graph, plan), 0))
        plans = [(s, plan) for s, plan in plans if _written(graph, plan) <= CASE_LIMIT]
        for profile in ("true", "false"):
            try:
                spark.conf.set(key, profile)
                for strategy, plan in plans:
                    out += _timing(name, strategy, to_dataframe(df, graph, plan), runs, LIMIT_S, f"codegen_{profile}")
            finally:
                spark.conf.set(key, before)
        try:
            for strategy, plan in plans:
                _, seconds = in_duckdb(spark, sf_dir, graph, plan, runs + 1)
                out.append((name, strategy, "duckdb", statistics.median(seconds[1:]), 0))
        except ImportError:
            pass
    return _rows(spark, out)


def udfs(spark: SparkSession, sf_dir: str, names=("w0", "w1", "w2", "w3", "w4", "w5"), runs: int = 1) -> DataFrame:
    """The chosen plan against a row UDF, an Arrow UDF, a literal map and external execution."""
    out = []
    for name, df, graph, rows in _each(spark, sf_dir, names):
        p = C.Analytic(rows).problem(graph)
        frames = {"adaptive": to_dataframe(df, graph, S.adaptive(p)), "row_udf": predict_row_udf(df, graph), "arrow_udf": predict_arrow_udf(df, graph)}
        if _written(graph, S.fixed(p, "map")) <= 5000:
            frames["literal_map"] = to_dataframe(df, graph, S.fixed(p, "map"))
        for k, f in frames.items():
            out += _timing(name, k, f, runs, LIMIT_S)
        _, seconds = predict_external_files(df, graph)
        out += [(name, "external", k, v, 0) for k, v in seconds.items()]
    return _rows(spark, out)


#: Encoders of the join-algorithm experiment, (kind, key); two to some 15,000 keys at sf0.1.
TWENTY_SIX = (
    [("one_hot", k) for k in ("l_linestatus", "l_returnflag", "o_orderstatus", "ship_quarter", "c_region", "p_type", "l_linenumber", "tax", "size10", "disc", "ship_month", "c_nation", "p_brand")]
    + [("label", k) for k in ("ship_day", "p_size", "l_suppkey", "l_partkey", "o_custkey", "p_name", "ship_date")]
    + [("binary", k) for k in ("p_brand", "p_size", "l_suppkey", "l_partkey", "o_custkey", "order_date")]
)


def join_algorithms(spark: SparkSession, sf_dir: str, encoders=tuple(TWENTY_SIX), runs: int = 1, limit_s: float = 30.0) -> DataFrame:
    """26 encoders, each alone, as CASE and under the four join algorithms."""
    df = scoring_table(spark, sf_dir, RULES["w4"]).persist()
    specs = E.fit_many(df, [(f"e{i}", kind, key) for i, (kind, key) in enumerate(encoders)])
    out = []
    for (kind, key), spec in zip(encoders, specs, strict=True):
        graph = PipelineGraph(spec.name, (), (spec,), ModelSpec("linear", tuple((o, 1.0) for o in spec.outputs)))
        ways = [("case", TranslationPlan((Group((spec.name,), "case"),)), "broadcast")] + [(a, TranslationPlan((Group((spec.name,), "separate"),)), a) for a in ("broadcast", "shuffle_hash", "merge", "nested_loop")]
        for strategy, plan, algorithm in ways:
            out += _timing(f"{kind}({key}) nuv {spec.nuv}", strategy, to_dataframe(df, graph, plan, algorithm, keep=[]), runs, limit_s)
    df.unpersist()
    return _rows(spark, out)


def group_sizes(spark: SparkSession, sf_dir: str, nuvs=(2, 3, 4), n: int = 20, sizes=(1, 2, 4, 5, 10, 20), rows: int = 200_000, runs: int = 1) -> DataFrame:
    """n encoders of u keys each in equal groups: time against group size, next to the analytic curve; composites of too many rows are refused.

    Composites of too many bytes to be sent everywhere, which no planner chooses, are built all the same, since the curve's rise is the subject:
    they are joined by sorting and merging, which spills where a hash table would not fit, and ``merged_bytes`` names them.
    """
    df = read(spark, sf_dir, "lineitem")
    df = replicate(df, -(-rows // max(df.count(), 1))).limit(rows).repartition(spark.sparkContext.defaultParallelism)
    store = mapping.MappingStore(spark, limit=float("inf"))
    out = []
    for u in nuvs:
        part = df.select(*(F.expr(f"pmod({2 * i + 3} * l_orderkey + {2 * i + 5} * l_partkey + {2 * i + 1} * l_linenumber, {u})").alias(f"c{i}") for i in range(n))).persist()
        specs = E.fit_many(part, [(f"e{i}", "label", f"c{i}", {"closed": True}) for i in range(n)])
        graph = PipelineGraph(f"groups{u}", (), tuple(specs), ModelSpec("linear", tuple((s.outputs[0], 1.0) for s in specs)))
        curve = dict(C.group_size_curve(u, n, float(rows)))
        for size in sizes:
            out.append((f"u{u}", f"size_{size}", "analytic", curve[size], 0))
            members = [specs[at : at + size] for at in range(0, n, size)]
            most = max(mapping.product_rows(m) for m in members)
            if most > mapping.PRODUCT_LIMIT:
                out.append((f"u{u}", f"size_{size}", "refused_rows", float(most), 0))
                continue
            groups = tuple(Group(tuple(s.name for s in m), "composite" if len(m) > 1 else "separate") for m in members)
            algorithm, largest = "broadcast", max(mapping.product_bytes(m) for m in members)
            if largest > mapping.BROADCAST_LIMIT:
                algorithm = "merge"
                out.append((f"u{u}", f"size_{size}", "merged_bytes", float(largest), 0))
            out += _timing(f"u{u}", f"size_{size}", to_dataframe(part, graph, TranslationPlan(groups), algorithm, [], store), runs, LIMIT_S)
        part.unpersist()
    return _rows(spark, out)


def cost_model(spark: SparkSession, rows_grid=(50_000, 200_000), nuv_grid=(4, 64, 512), holdout: int = 4) -> DataFrame:
    """mae, r2, mean median Q-error of the learned model on every ``holdout``-th profile row."""
    stats = C.profile(spark, rows_grid, nuv_grid).collect()
    model = C.Learned.fit(spark.createDataFrame([r for i, r in enumerate(stats) if i % holdout], C.PROFILE_SCHEMA), 1e6)
    test = [r for i, r in enumerate(stats) if not i % holdout]
    x = np.array([C.features(r.rows, r.entries, r.n_keys, r.m, r.key_bytes, r.algo == "case", r.work) for r in test])
    rows = [(f"rows_{r.rows}", float(e), float(r.seconds)) for r, e in zip(test, model.predict(x), strict=True)]
    return C.accuracy(spark.createDataFrame(rows, "workload string, estimate double, actual double"))


def cost_models(spark: SparkSession, sf_dir: str, names=("w1", "w2", "w4", "w7"), runs: int = 1) -> DataFrame:
    """The plans that four cost models choose, and how long these take: fixed and calibrated constants, the regression, the optimiser's own."""
    stats = C.profile(spark, (50_000, 200_000), (4, 64, 512), runs=1).collect()
    learned = C.Learned.fit(spark.createDataFrame(stats, C.PROFILE_SCHEMA), 1e6)
    calibrated = C.Analytic.calibrated(stats, 1e6)
    out = []
    for name, df, graph, rows in _each(spark, sf_dir, names):
        models = {"analytic": C.Analytic(rows), "calibrated": calibrated.at(rows), "learned": C.Learned(learned.coefficients, rows), "catalyst": C.CatalystCost(df)}
        for strategy, model in models.items():
            plan = S.greedy(model.problem(graph))
            out.append((name, strategy, "joins", float(len([g for g in plan.groups if g.approach != "case"])), 0))
            out += _timing(name, strategy, to_dataframe(df, graph, plan), runs, LIMIT_S)
    return _rows(spark, out)


def layouts(spark: SparkSession, sf_dir: str, key: str = "l_quantity", runs: int = 1) -> DataFrame:
    """One wide encoder in element and in array layout."""
    df = read(spark, sf_dir, "lineitem")
    spec = E.fit(df, "e0", "one_hot", f"CAST({key} AS BIGINT)")
    graph = PipelineGraph("layouts", (), (spec,), ModelSpec("linear", tuple((o, 1.0) for o in spec.outputs)))
    out = []
    for approach in ("separate", "array", "case"):
        frame = to_dataframe(df, graph, TranslationPlan((Group(("e0",), approach),)), keep=[])
        out.append(("layouts", approach, "execute", statistics.median(M.exec_time(frame, runs)), 0))
    return _rows(spark, out)


def encoder_share(spark: SparkSession, sf_dir: str, names=("w0", "w1", "w2", "w3", "w4", "w7"), runs: int = 1) -> DataFrame:
    """Share of an all-CASE query's time that its encoders take."""
    out = []
    for name, df, graph, rows in _each(spark, sf_dir, names):
        plan = S.fixed(C.Analytic(rows).problem(graph), "case")
        out.append((name, "case", "share", M.case_share(df, graph, plan, runs), 0))
    return _rows(spark, out)


def mapping_times(spark: SparkSession, sf_dir: str, names=ALL) -> DataFrame:
    """Seconds of fitting and of storing every mapping table; the tables' bytes; and seconds of building the greedy plan's products."""
    import uuid

    from ..storage import shared_folder

    out = []
    for name in names:
        began = time.perf_counter()
        df, graph = pipeline(spark, sf_dir, name)
        fitted = time.perf_counter()
        store = mapping.MappingStore(spark, f"{shared_folder(spark)}/mapping-times-{uuid.uuid4().hex}")
        for e in graph.encoders:
            store.element(e, always=True)
        built = time.perf_counter()
        plan = S.greedy(C.Analytic(1e8).problem(graph))
        out += [(name, "fit", "seconds", fitted - began, 0), (name, "tables", "seconds", built - fitted, 0), (name, "tables", "bytes", float(sum(e.table_bytes() for e in graph.encoders)), 0)]
        out.append((name, "products", "seconds", M.product_time(store, graph, plan), 0))
    return _rows(spark, out)


def parallelism(spark: SparkSession, sf_dir: str, names=("w1", "w4")) -> DataFrame:
    """Tasks that ran, for the chosen plan and for an Arrow UDF."""
    out = []
    for name in names:
        df, graph = pipeline(spark, sf_dir, name)
        p = C.Analytic(1e8).problem(graph)
        for strategy, frame in (("adaptive", to_dataframe(df, graph, S.adaptive(p))), ("arrow_udf", predict_arrow_udf(df, graph))):
            out += [(name, strategy, k, float(v), 0) for k, v in M.tasks(frame).items()]
    return _rows(spark, out)

