"""Every query with SQL against DuckDB on the smallest tables; streams, measures, baselines and sources."""

import os

import pytest

import __spark_entry__ as entry
from encplan import queries as own

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.fixture(scope="module")
def duck(sf):
    import duckdb

    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    return con


def canonical(frame, columns):
    value = lambda v: repr(round(float(v), 7)) if isinstance(v, (int, float)) and not isinstance(v, bool) else repr(v)
    clean = frame[columns].astype(object)
    clean = clean.where(clean.notna(), None)
    return sorted(map(tuple, clean.map(value).values.tolist()))


@pytest.mark.parametrize("name", sorted(own.SQL))
def test_matches_sql(spark, sf, duck, name):
    got, want = own.QUERIES[name](spark, sf).toPandas(), duck.execute(own.SQL[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    columns = sorted(got.columns)
    assert canonical(got, columns) == canonical(want, columns)


def test_entry_and_names(spark):
    assert entry.entry(spark).columns == ["l_orderkey", "l_linenumber", "prediction"]
    assert set(entry.oracle_sql()) <= set(entry.queries()) and set(own.QUERIES) <= set(entry.queries())


def test_fitting_sees_one_scan_and_scoring_keeps_rows(spark, sf):
    from encplan.workloads import pipelines as P

    df, graph = P.pipeline(spark, sf, "w4")
    assert len(graph.encoders) == 11 and df.count() == spark.read.parquet(f"{sf}/lineitem.parquet").count()
    shapes = {n: (sum(len(c) for _, c in r.numeric), len(r.encoders) + len(r.bins)) for n, r in P.RULES.items()}
    assert shapes == {"w0": (1, 4), "w1": (5, 3), "w2": (0, 9), "w3": (0, 14), "w4": (3, 11), "w5": (5, 17), "w6": (13, 20), "w7": (0, 22), "w8": (95, 67)}


def test_measures(spark, sf):
    from encplan.measures import metrics as M
    from encplan.operators.translate import to_dataframe
    from encplan.plans import cost as C
    from encplan.plans import select as S
    from encplan.workloads import pipelines as P

    df, graph = P.pipeline(spark, sf, "w1")
    p = C.Analytic(1e8).problem(graph)
    case, dp = S.fixed(p, "case"), S.by_group(p)
    a, b = to_dataframe(df, graph, case), to_dataframe(df, graph, dp)
    assert M.equivalent(a, b) and not M.equivalent(a, a.limit(10))
    assert len(M.exec_time(a, 1)) == 1 and 0 <= M.case_share(df, graph, case, 1) <= 1 and M.tasks(a)["tasks"] >= 1
    times = M.end_to_end(spark, df, graph, S.greedy, p)
    assert times["end_to_end"] >= times["execute"]
    assert M.gap(S.greedy(p), dp) >= 1 and M.break_even(10, 2) == 5 and M.break_even(1, 0) == float("inf") and M.throughput(10, 2) == 5
    stats = spark.createDataFrame([("w", "case", "execute", 4.0, 0), ("w", "dp", "execute", 2.0, 0)], M.SCHEMA)
    assert {r.strategy: r["mean"] for r in M.speedup(stats, "case").collect()} == {"case": 1.0, "dp": 2.0}
    assert C.gain(dp, S.fixed(p, "separate")) >= 0 and C.terms(graph, case) == {"probes": 0, "entries": 0, "cases": 3}


def test_external_refuses_large_tables(spark, sf):
    from encplan.baselines.inference import predict_external
    from encplan.workloads import pipelines as P

    df, graph = P.pipeline(spark, sf, "w1")
    with pytest.raises(MemoryError):
        predict_external(df, graph, max_rows=100)


def test_streams(spark, sf, tmp_path):
    from pyspark.sql import functions as F

    from encplan.operators import encoders as E
    from encplan.streaming import score as ST

    batch = spark.read.parquet(f"{sf}/events.parquet")
    spec = E.fit(batch.where("event_type <> 'purchase'"), "e", "frequency", "event_type")
    seen = ST.run_available(ST.unseen_monitor(ST.events(spark, sf), spec), output_mode="complete").agg(F.sum("unseen").alias("u"), F.sum("total").alias("t")).first()
    assert (seen.u, seen.t) == (batch.where("event_type = 'purchase'").count(), batch.count())
    sessions = ST.run_available(ST.session_counts(ST.events(spark, sf), "user_id", watermark="1 second"), output_mode="complete")
    assert sessions.agg(F.sum("n")).first()[0] == batch.count()
    counts = ST.run_available(ST.running_counts(ST.events(spark, sf), "user_id"), output_mode="update")
    assert {r.user_id: r.n for r in counts.collect()} == {r.user_id: r["count"] for r in batch.groupBy("user_id").count().collect()}
    ST.to_parquet(ST.events(spark, sf), str(tmp_path / "out"), str(tmp_path / "check")).awaitTermination()
    assert spark.read.parquet(str(tmp_path / "out")).count() == batch.count()
    got = []
    ST.rescore_batches(ST.events(spark, sf), lambda frame, n: got.append(frame.count()), str(tmp_path / "each")).awaitTermination()
    assert sum(got) == batch.count()


def test_sources_and_functions(spark, sf, tmp_path):
    from encplan.functions import relational as R
    from encplan.operators import encoders as E
    from encplan.operators import mapping
    from encplan.plans import cost as C
    from encplan.plans import select as S
    from encplan.sources import tables as T
    from encplan.workloads import pipelines as P

    nation = T.read(spark, sf, "nation")
    for fmt in ("orc", "json", "csv"):
        T.write(nation, str(tmp_path / f"nation.{fmt}"), fmt)
        assert T.read(spark, str(tmp_path), "nation", fmt, schema=nation.schema).count() == 25
    T.write(nation, str(tmp_path / "by_region"), partition_by=("n_regionkey",))
    assert os.path.isdir(tmp_path / "by_region" / "n_regionkey=0")
    assert T.replicate(nation, 3).count() == 75
    spec = E.fit(T.read(spark, sf, "part"), "e", "frequency", "p_brand")
    assert mapping.materialize(mapping.element_layout(spark, spec), str(tmp_path / "em")).count() == 25
    R.register_encoder(spark, "brand_count", spec)
    assert spark.sql("SELECT brand_count('no such brand')").first()[0] == 0.0
    df, graph = P.pipeline(spark, sf, "w1")
    R.register(df, "scored_w1", graph, S.adaptive(C.Analytic(1e6).problem(graph)))
    assert spark.sql("SELECT count(prediction) FROM scored_w1").first()[0] == df.count()
    versions = spark.createDataFrame([(10, "v1"), (20, "v2")], "ts int, version string")
    rows = spark.createDataFrame([(5,), (10,), (19,), (25,)], "ts int")
    assert [r.version for r in R.asof_join(rows, versions, "ts", "version").orderBy("ts").collect()] == [None, "v1", "v1", "v2"]


def test_stored_graphs_cached_plans_and_table_functions(spark, sf, tmp_path):
    from encplan.functions import relational as R
    from encplan.operators import encoders as E
    from encplan.operators import mapping
    from encplan.plans import cost as C
    from encplan.plans import select as S
    from encplan.workloads import pipelines as P

    _, graph = P.pipeline(spark, sf, "w1")
    mapping.save_graph(spark, graph, str(tmp_path / "g"))
    assert mapping.load_graph(spark, str(tmp_path / "g")) == graph
    cache, calls = S.PlanCache(), []
    choose = lambda: calls.append(1) or S.adaptive(C.Analytic(1e6).problem(graph))
    assert cache.get(graph, 1e6, choose) is cache.get(graph, 1.01e6, choose) and len(calls) == 1 and cache.hits == 1
    cache.get(graph, 1e9, choose)
    assert len(calls) == 2
    spec = E.fit(spark.read.parquet(f"{sf}/lineitem.parquet"), "e", "one_hot", "l_returnflag")
    R.register_exploder(spark, "flag_outputs", spec)
    assert [tuple(r) for r in spark.sql("SELECT * FROM flag_outputs('A')").collect()] == [("e_v1", 1.0), ("e_v2", 0.0), ("e_v3", 0.0)]
