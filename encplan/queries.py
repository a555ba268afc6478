"""Queries of the engine's own methods and, where SQL can say it, the same in DuckDB's SQL."""

from __future__ import annotations

import uuid
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .baselines import inference
from .functions import relational as R
from .measures import metrics as M
from .operators import eligibility, mapping
from .operators import encoders as E
from .operators import numeric as N
from .operators import translate as X
from .plans import cost as C
from .plans import select as S
from .plans.problem import Group, TranslationPlan, candidates
from .pipeline import Pipeline, Step
from .sources.tables import read
from .spec import EncoderSpec, ModelSpec, PipelineGraph
from .storage import shared_folder
from .streaming import score as ST
from .workloads import experiments as W
from .workloads import pipelines as P

QUERIES: dict = {}
SQL: dict[str, str] = {}


def add(name: str, f, sql: str | None = None) -> None:
    QUERIES[name] = f
    if sql:
        SQL[name] = sql


# ---- encoders: mapping tables in long form (k, j, v) ----

_UNSUPERVISED = {"ordinal": "i", "label": "i", "frequency": "n", "one_hot": "CASE WHEN j = i + 1 THEN 1 ELSE 0 END", "rank_hot": "CASE WHEN j <= i + 1 THEN 1 ELSE 0 END"}
_WIDTH = {"ordinal": "1", "label": "1", "frequency": "1", "one_hot": "nuv", "rank_hot": "nuv"}
_UNSUPERVISED |= {
    "backward_difference": "CASE WHEN i < j THEN -(nuv - j) ELSE j END / nuv",
    "helmert": "CASE WHEN i < j THEN -1 WHEN i = j THEN j ELSE 0 END",
    "deviation": "CASE WHEN i = nuv - 1 THEN -1 WHEN j = i + 1 THEN 1 ELSE 0 END",
    "binary": "((i + 1) >> CAST(m - j AS INT)) % 2",
    "gray": "((xor(i + 1, (i + 1) >> 1)) >> CAST(m - j AS INT)) % 2",
    "base_n": "CAST(floor((i + 1) / pow(3, m - j)) AS BIGINT) % 3",
    "hashing": "CASE WHEN CAST('0x' || substr(md5(k), 1, 8) AS BIGINT) % 8 = j - 1 THEN 1 ELSE 0 END",
}
_WIDTH |= {"backward_difference": "nuv - 1", "helmert": "nuv - 1", "deviation": "nuv - 1", "binary": "m", "gray": "m", "base_n": "m", "hashing": "8"}
_PLACES = {"base_n": "CAST(ceil(round(ln(nuv + 1) / ln(3), 9)) AS BIGINT)"}
_SUPERVISED = {
    "target": "(1 / (1 + exp(-(n - 20) / 10))) * s / n + (1 - 1 / (1 + exp(-(n - 20) / 10))) * mu",
    "woe": "ln(((s + 1) / (mu * total + 2)) / ((n - s + 1) / (total - mu * total + 2)))",
    "leave_one_out": "CASE WHEN n = 1 THEN mu ELSE s / n END",
    "m_estimate": "(s + mu) / (n + 1)",
    "catboost": "(s + mu) / (n + 1)",
    "james_stein": "CASE WHEN n = 1 THEN mu ELSE (1 - v / (v + var)) * s / n + v / (v + var) * mu END",
}


def long_form(spark: SparkSession, spec: EncoderSpec) -> DataFrame:
    table = mapping.element_layout(spark, spec)
    pairs = F.array(*(F.struct(F.lit(j + 1).cast("long").alias("j"), F.col(f"v{j + 1}").alias("v")) for j in range(spec.width)))
    return table.select(F.col("k").cast("string").alias("k"), F.explode(pairs).alias("p")).select("k", "p.j", (F.round("p.v", 6) + 0.0).alias("v"))


def _encoder(kind: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    if kind in E.SUPERVISED:
        rows = read(spark, sf_dir, "documents").select("doc_id", "source").join(read(spark, sf_dir, "labels"), "doc_id")
        options = {"family": "binary"} if kind == "glmm_binary" else {}
        quantiles = (0.25, 0.5, 0.75) if kind == "summary" else (0.5,)
        return long_form(spark, E.fit(rows, "e", kind, "source", "quality", quantiles=quantiles, **options))
    if kind == "hashing":
        return _hashing(spark, sf_dir)
    return long_form(spark, E.fit(read(spark, sf_dir, "part"), "e", kind, "p_brand"))


def _hashing(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The formula on every key."""
    spec = E.hashing_encoder("e", "p_brand")
    cells = F.array(*(F.struct(F.lit(j + 1).cast("long").alias("j"), F.expr(f).alias("v")) for j, f in enumerate(spec.formula)))
    return read(spark, sf_dir, "part").select("p_brand").distinct().select(F.col("p_brand").alias("k"), F.explode(cells).alias("p")).select("k", "p.j", "p.v")


def _glmm_binary(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "documents").select("doc_id", "source").join(read(spark, sf_dir, "labels"), "doc_id")
    return long_form(spark, E.fit(rows, "e", "glmm", "source", "toxic", family="binary"))


def _embedding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return long_form(spark, E.embedding(read(spark, sf_dir, "embeddings"), "e", "l_suppkey", "vec_id", "embedding"))


_UNSUP_SQL = """WITH g AS (SELECT p_brand AS k, count(*) AS n FROM part GROUP BY 1),
    r AS (SELECT k, n, row_number() OVER (ORDER BY k) - 1 AS i, count(*) OVER () AS nuv FROM g),
    s AS (SELECT *, {places} AS m FROM r)
    SELECT k, j, round(CAST({value} AS DOUBLE), 6) + 0.0 AS v FROM s, (SELECT unnest(range(1, 65)) AS j) WHERE j <= {width}"""
_SUP_CTE = """WITH d AS (SELECT source AS k, CAST(quality AS DOUBLE) AS y FROM documents JOIN labels USING (doc_id)),
    t AS (SELECT avg(y) AS mu, count(*)::DOUBLE AS total, var_samp(y) AS var FROM d),
    g AS (SELECT k, count(*)::DOUBLE AS n, sum(y) AS s, coalesce(var_samp(y), 0) AS v FROM d GROUP BY k)"""

for _kind in E.VALUES:
    if _kind in _UNSUPERVISED:
        _sql = _UNSUP_SQL.format(places=_PLACES.get(_kind, "CAST(floor(log2(nuv)) AS BIGINT) + 1"), value=_UNSUPERVISED[_kind], width=_WIDTH[_kind])
    elif _kind in _SUPERVISED:
        _sql = f"{_SUP_CTE} SELECT k, 1::BIGINT AS j, round({_SUPERVISED[_kind]}, 6) + 0.0 AS v FROM g, t"
    elif _kind == "glmm":
        _sql = f"""{_SUP_CTE}, a AS (SELECT sum(v * (n - 1)) / (max(total) - count(*)) AS w, max(total) - sum(n * n) / max(total) AS c, sum(n * (s / n - mu) ** 2) AS b, count(*) AS kk FROM g, t),
            z AS (SELECT w, greatest(0, (b - (kk - 1) * w) / c) AS tau FROM a)
            SELECT k, 1::BIGINT AS j, round(CASE WHEN tau > 0 THEN n * tau / (n * tau + w) * (s / n - mu) ELSE 0 END, 6) + 0.0 AS v FROM g, t, z"""
    elif _kind in ("quantile", "summary"):
        _qs = (0.25, 0.5, 0.75) if _kind == "summary" else (0.5,)
        _sql = _SUP_CTE + " " + " UNION ALL ".join(f"SELECT k, {j + 1}::BIGINT AS j, round((count(*) * quantile_cont(y, {q}) + (SELECT quantile_cont(y, {q}) FROM d)) / (count(*) + 1), 6) + 0.0 AS v FROM d GROUP BY k" for j, q in enumerate(_qs))
    elif _kind == "polynomial":
        # orthonormal polynomials of 1..n by their three-term recurrence
        _sql = """WITH RECURSIVE g AS (SELECT p_brand AS k, row_number() OVER (ORDER BY p_brand) AS r, count(*) OVER () AS n FROM part GROUP BY 1),
            p(k, r, n, j, v, b) AS (SELECT k, r, n, 0::BIGINT, 1 / sqrt(n::DOUBLE), 0::DOUBLE FROM g
                UNION ALL SELECT k, r, n, j + 1, ((r - (n + 1) / 2) * v - CASE WHEN j = 0 THEN 0 ELSE j / 2 * sqrt((n * n - j * j)::DOUBLE / (4 * j * j - 1)) * b END)
                    / ((j + 1) / 2 * sqrt((n * n - (j + 1) * (j + 1))::DOUBLE / (4 * (j + 1) * (j + 1) - 1))), v FROM p WHERE j < n - 1)
            SELECT k, j, round(v, 6) + 0.0 AS v FROM p WHERE j > 0"""
    else:
        _sql = None
    add(f"enc_{_kind}", partial(_encoder, _kind), _sql)
# the whole iteration in one row of lists: 25 rounds of five Newton steps, then a new variance
_GLMM_P = "(1 / (1 + exp(-(base + u[i]))))"
add(
    "enc_glmm_binary",
    _glmm_binary,
    f"""WITH RECURSIVE d AS (SELECT source AS k, CAST(toxic AS DOUBLE) AS y FROM documents JOIN labels USING (doc_id)),
    a AS (SELECT list(k ORDER BY k) AS ks, list(n ORDER BY k) AS n, list(s ORDER BY k) AS s FROM (SELECT k, count(*)::DOUBLE AS n, sum(y) AS s FROM d GROUP BY k)),
    t AS (SELECT ln(greatest(avg(y), 1e-9) / greatest(1 - avg(y), 1e-9)) AS base FROM d),
    z(step, u, tau) AS (SELECT 0::BIGINT, list_transform(ks, lambda x: 0::DOUBLE), 1::DOUBLE FROM a
        UNION ALL SELECT step + 1,
            CASE WHEN step % 6 < 5 THEN list_transform(range(1, len(u) + 1), lambda i: u[i] - (n[i] * {_GLMM_P} - s[i] + u[i] / tau) / (n[i] * {_GLMM_P} * (1 - {_GLMM_P}) + 1 / tau)) ELSE u END,
            CASE WHEN step % 6 < 5 THEN tau ELSE greatest(1e-6, list_avg(list_transform(range(1, len(u) + 1), lambda i: u[i] * u[i] + 1 / (n[i] * {_GLMM_P} * (1 - {_GLMM_P}) + 1 / tau)))) END
        FROM z, a, t WHERE step < 150)
    SELECT unnest(ks) AS k, 1::BIGINT AS j, round(unnest(u), 6) + 0.0 AS v FROM z, a WHERE step = 150""",
)
add("enc_embedding", _embedding, "SELECT CAST(vec_id AS VARCHAR) AS k, j, round(CAST(embedding[j] AS DOUBLE), 6) + 0.0 AS v FROM embeddings, (SELECT unnest(range(1, 65)) AS j)")


def _training_forms(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = read(spark, sf_dir, "documents").select("doc_id", "source").join(read(spark, sf_dir, "labels"), "doc_id").select("doc_id", "source", F.col("quality").cast("double").alias("y"))
    out = E.catboost_training(E.leave_one_out_training(rows, "source", "y"), "source", "y", ["doc_id"])
    return out.select("doc_id", F.round("loo", 6).alias("loo"), F.round("cb", 6).alias("cb"))


add(
    "enc_training_forms",
    _training_forms,
    """WITH d AS (SELECT doc_id, source, CAST(quality AS DOUBLE) AS y FROM documents JOIN labels USING (doc_id)), t AS (SELECT avg(y) AS mu FROM d),
    w AS (SELECT *, count(*) OVER (PARTITION BY source) AS n, sum(y) OVER (PARTITION BY source) AS s,
        coalesce(sum(y) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS bs,
        count(*) OVER (PARTITION BY source ORDER BY doc_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS bn FROM d)
    SELECT doc_id, round(CASE WHEN n > 1 THEN (s - y) / (n - 1) ELSE mu END, 6) AS loo, round((bs + mu) / (bn + 1), 6) AS cb FROM w, t""",
)

# ---- numeric operators: exact sums of ten-thousandths per line number ----


def _operator(make, spark: SparkSession, sf_dir: str) -> DataFrame:
    df = read(spark, sf_dir, "lineitem")
    op = make(df)
    cells = [F.sum(F.floor(F.expr(e).cast("double") * 10000 + 0.5).cast("bigint")).alias(f"c{i + 1}") for i, e in enumerate(op.expressions)]
    return df.groupBy("l_linenumber").agg(F.count("*").alias("n"), *cells)


def _operator_sql(stats: str, *expressions: str) -> str:
    cells = ", ".join(f"CAST(sum(CAST(floor(({e}) * 10000 + 0.5) AS BIGINT)) AS BIGINT) AS c{i + 1}" for i, e in enumerate(expressions))
    return f"WITH s AS (SELECT {stats} FROM lineitem) SELECT l_linenumber, count(*) AS n, {cells} FROM lineitem, s GROUP BY l_linenumber"


_Q, _P = "l_quantity", "l_extendedprice"
for _name, _make, _stats, _exprs in (
    ("standard", lambda d: N.standard(d, [_Q, _P], "x"), "avg(l_quantity) a, stddev_pop(l_quantity) b, avg(l_extendedprice) c, stddev_pop(l_extendedprice) d", ("(l_quantity - a) / b", "(l_extendedprice - c) / d")),
    ("minmax", lambda d: N.minmax(d, [_Q, _P], "x"), "min(l_quantity) a, max(l_quantity) b, min(l_extendedprice) c, max(l_extendedprice) d", ("(l_quantity - a) / (b - a)", "(l_extendedprice - c) / (d - c)")),
    ("maxabs", lambda d: N.maxabs(d, [_P], "x"), "max(abs(l_extendedprice)) a", ("l_extendedprice / a",)),
    ("robust", lambda d: N.robust(d, [_P], "x"), "quantile_cont(l_extendedprice, 0.5) a, quantile_cont(l_extendedprice, 0.75) - quantile_cont(l_extendedprice, 0.25) b", ("(l_extendedprice - a) / b",)),
    ("log1p", lambda d: N.log1p([_P], "x"), "count(*) AS one", ("ln(1 + l_extendedprice)",)),
    ("yeo_johnson", lambda d: N.yeo_johnson([_Q], "x", 0.5), "count(*) AS one", ("(pow(l_quantity + 1, 0.5) - 1) / 0.5",)),
    ("row_norm", lambda d: N.row_norm([_Q, _P], "x", "l1"), "count(*) AS one", ("l_quantity / (abs(l_quantity) + abs(l_extendedprice))", "l_extendedprice / (abs(l_quantity) + abs(l_extendedprice))")),
    ("kbins_uniform", lambda d: N.kbins(d, [_P], "x", 8), "min(l_extendedprice) a, max(l_extendedprice) b", ("list_sum(list_transform(range(1, 8), lambda x: CASE WHEN l_extendedprice >= a + (b - a) * x / 8 THEN 1 ELSE 0 END))",)),
    ("kbins_quantile", lambda d: N.kbins(d, [_P], "x", 4, "quantile"), "quantile_cont(l_extendedprice, 0.25) a, quantile_cont(l_extendedprice, 0.5) b, quantile_cont(l_extendedprice, 0.75) c", ("CASE WHEN l_extendedprice < a THEN 0 WHEN l_extendedprice < b THEN 1 WHEN l_extendedprice < c THEN 2 ELSE 3 END",)),
    ("kbins_kmeans", lambda d: N.kbins(d, [_P], "x", 4, "kmeans"), None, None),
    ("binarize", lambda d: N.binarize([_Q], "x", 25.0), "count(*) AS one", ("CASE WHEN l_quantity > 25 THEN 1 ELSE 0 END",)),
    ("impute_mean", lambda d: N.impute(d, ["nullif(l_quantity, 10)"], "x"), "avg(nullif(l_quantity, 10)) a", ("coalesce(nullif(l_quantity, 10), a)",)),
    ("impute_median", lambda d: N.impute(d, ["nullif(l_quantity, 10)"], "x", "median"), "quantile_cont(nullif(l_quantity, 10), 0.5) a", ("coalesce(nullif(l_quantity, 10), a)",)),
    (
        "quantile_transform",
        lambda d: N.quantile_transform(d, _P, "x", 4),
        "quantile_cont(l_extendedprice, [0, 0.25, 0.5, 0.75, 1]) q",
        ("CASE WHEN l_extendedprice <= q[1] THEN 0 WHEN l_extendedprice <= q[2] THEN (l_extendedprice - q[1]) / (q[2] - q[1]) / 4 WHEN l_extendedprice <= q[3] THEN 0.25::DOUBLE + (l_extendedprice - q[2]) / (q[3] - q[2]) / 4 "
         "WHEN l_extendedprice <= q[4] THEN 0.5::DOUBLE + (l_extendedprice - q[3]) / (q[4] - q[3]) / 4 ELSE 0.75::DOUBLE + (l_extendedprice - q[4]) / (q[5] - q[4]) / 4 END",),
    ),
    ("row_norm_l2", lambda d: N.row_norm([_Q, _P], "x", "l2"), "count(*) AS one", ("l_quantity / sqrt(l_quantity * l_quantity + l_extendedprice * l_extendedprice)", "l_extendedprice / sqrt(l_quantity * l_quantity + l_extendedprice * l_extendedprice)")),
    ("row_norm_max", lambda d: N.row_norm([_Q, _P], "x", "max"), "count(*) AS one", ("l_quantity / greatest(abs(l_quantity), abs(l_extendedprice))", "l_extendedprice / greatest(abs(l_quantity), abs(l_extendedprice))")),
    ("impute_constant", lambda d: N.impute(d, ["nullif(l_quantity, 10)"], "x", "constant", 3.0), "count(*) AS one", ("coalesce(nullif(l_quantity, 10), 3)",)),
    ("impute_mode", lambda d: N.impute(d, ["nullif(l_linenumber, 1)", "nullif(l_quantity, 10)"], "x", "mode"), "(SELECT x FROM (SELECT nullif(l_linenumber, 1) AS x, count(*) AS n FROM lineitem GROUP BY 1) WHERE x IS NOT NULL ORDER BY n DESC, x LIMIT 1) a, (SELECT x FROM (SELECT nullif(l_quantity, 10) AS x, count(*) AS n FROM lineitem GROUP BY 1) WHERE x IS NOT NULL ORDER BY n DESC, x LIMIT 1) b, count(*) AS one", ("coalesce(nullif(l_linenumber, 1), a)", "coalesce(nullif(l_quantity, 10), b)")),
):
    add(f"op_{_name}", partial(_operator, _make), _operator_sql(_stats, *_exprs) if _stats else None)


def _fitted_tree(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A fixed tree on the features of w1: nested CASE."""
    df, graph = P.pipeline(spark, sf_dir, "w1")
    f = graph.features()
    tree = (f[0], 0.0, (f[5], 0.5, 1.0, 2.0), ("e1_v1", 70.0, 3.0, ("e2_v1", 1190.0, 4.0, 5.0)))
    from dataclasses import replace

    graph = replace(graph, model=ModelSpec("tree", (), 0.0, ((1.0, tree),))).pruned()
    return P.digest(X.to_dataframe(df, graph, S.fixed(C.Analytic(1e6).problem(graph), "separate")), graph.keep)


add(
    "model_tree_w1",
    _fitted_tree,
    f"""WITH base AS ({P.WIDE_SQL}), s AS (SELECT avg(l_quantity) AS a, stddev_pop(l_quantity) AS b, min(l_returnflag) AS flag FROM base),
    f AS (SELECT p_brand, count(*) AS n FROM base GROUP BY 1), z AS (SELECT p_size, count(*) AS n FROM base GROUP BY 1),
    p AS (SELECT base.l_returnflag, l_linestatus, CASE WHEN (l_quantity - a) / b <= 0 THEN CASE WHEN l_returnflag = flag THEN 2.0 ELSE 1.0 END ELSE CASE WHEN f.n <= 70 THEN 3.0 WHEN z.n <= 1190 THEN 4.0 ELSE 5.0 END END AS prediction
        FROM base JOIN f USING (p_brand) JOIN z ON base.p_size = z.p_size, s)
    SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(floor(prediction * 10000 + 0.5) AS BIGINT)) AS BIGINT) AS checksum FROM p GROUP BY 1, 2""",
)

# ---- translations ----


def _plan_of(how: str, graph: PipelineGraph, rows: float = 1e8) -> TranslationPlan:
    p = C.Analytic(rows).problem(graph)
    if how in ("case", "separate", "array", "map"):
        return S.fixed(p, how)
    if how == "composite":
        return S.single_composite(p)
    return S.STRATEGIES[how](p)


def _translated(how: str, name: str, spark: SparkSession, sf_dir: str, algorithm: str = "broadcast", fold: bool = False) -> DataFrame:
    df, graph = P.pipeline(spark, sf_dir, name)
    if fold:
        graph = graph.folded()
    if how == "array":
        plan = TranslationPlan(tuple(Group((e.name,), "array") for e in graph.encoders))
    else:
        plan = _plan_of(how, graph)
    return P.digest(X.to_dataframe(df, graph, plan, algorithm), graph.keep)


def _by_text(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    df, graph = P.pipeline(spark, sf_dir, name)
    df.createOrReplaceTempView(f"scoring_{name}")
    return P.digest(spark.sql(X.to_sql(spark, f"scoring_{name}", graph, _plan_of("greedy", graph))), graph.keep)


_ORACLE = {n: P.oracle(n) for n in P.RULES if n != "w8"}  # w8 is scored with folded weights only
for _w in _ORACLE:
    _ways = ["separate", "array", "greedy", "local"] + (["case"] if _w != "w6" else []) + (["composite"] if _w in ("w0", "w1") else [])  # w6 as CASE takes minutes: exp_translations has it, with a limit
    for _how in _ways:
        add(f"xlate_{_how}_{_w}", partial(_translated, _how, _w), _ORACLE[_w])
    add(f"xlate_folded_{_w}", partial(_translated, "separate", _w, fold=True), _ORACLE[_w])
for _w in ("w0", "w1", "w2", "w4"):
    add(f"xlate_dp_{_w}", partial(_translated, "dp", _w), _ORACLE[_w])
for _w in ("w0", "w1"):
    add(f"xlate_map_{_w}", partial(_translated, "map", _w), _ORACLE[_w])
    add(f"xlate_sql_text_{_w}", partial(_by_text, _w), _ORACLE[_w])
add("xlate_folded_w8", partial(_translated, "greedy", "w8", fold=True), P.oracle("w8"))


def _second_engine(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The generated text, run by DuckDB on the same files."""
    _, graph = P.pipeline(spark, sf_dir, name)
    rows, _ = W.in_duckdb(spark, sf_dir, graph, _plan_of("greedy", graph))
    return spark.createDataFrame(rows, "l_returnflag string, l_linestatus string, n bigint, checksum bigint")


for _w in ("w1", "w4"):
    add(f"xlate_second_engine_{_w}", partial(_second_engine, _w), _ORACLE[_w])


def _predicted(spark: SparkSession, sf_dir: str) -> DataFrame:
    """w2 through the front end: steps, fit, stored tables, predict."""
    df = P.scoring_table(spark, sf_dir, P.RULES["w2"])
    model = P.fitted(df, P.RULES["w2"])
    plan = model.plan(1e8)
    model.store(spark, plan=plan)
    return P.digest(model.predict(df, plan), model.graph.keep)


add("fit_predict_w2", _predicted, _ORACLE["w2"])
for _a in X.ALGORITHMS:
    add(f"join_{_a}_w1", partial(_translated, "separate", "w1", algorithm=_a), _ORACLE["w1"])


def _flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scored rows of w1 under the adaptively chosen plan."""
    df, graph = P.pipeline(spark, sf_dir, "w1")
    out = X.to_dataframe(df, graph, S.adaptive(C.Analytic(1e8).problem(graph)), keep=["l_orderkey", "l_linenumber"])
    return out.withColumn("prediction", F.floor(F.col("prediction") * 10000 + 0.5).cast("bigint"))


add("score_rows_w1", _flagship, f"SELECT l_orderkey, l_linenumber, CAST(floor(prediction * 10000 + 0.5) AS BIGINT) AS prediction FROM ({P.oracle_scores('w1').replace('SELECT t.l_returnflag, t.l_linestatus,', 'SELECT t.l_orderkey, t.l_linenumber,')})")

# ---- unseen keys ----


def _split(spark: SparkSession, sf_dir: str):
    rows = read(spark, sf_dir, "lineitem")
    early = F.col("l_shipdate") < F.lit("2000-01-01").cast("timestamp_ntz")
    return rows.where(early), rows.where(~early)


def _unseen_report(spark: SparkSession, sf_dir: str) -> DataFrame:
    train, score = _split(spark, sf_dir)
    out = None
    for key in ("l_orderkey", "l_partkey"):
        one = eligibility.unseen_rate(score, E.fit(train, key, "frequency", key)).select("encoder", "unseen_rows", "total_rows")
        out = one if out is None else out.unionAll(one)
    return out


def _unseen_scored(approach: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """An unseen order key with a seen return flag: separate joins keep the flag's value, a composite would lose it."""
    train, score = _split(spark, sf_dir)
    specs = E.fit_many(train, [("e0", "frequency", "l_orderkey"), ("e1", "frequency", "l_returnflag")])
    graph = PipelineGraph("unseen", (), tuple(specs), ModelSpec("linear", (("e0_v1", 1.0), ("e1_v1", 1.0))), ("l_returnflag",))
    plan = TranslationPlan((Group(("e0",), approach), Group(("e1",), approach)))
    return P.digest(X.to_dataframe(score, graph, plan), graph.keep)


_SPLIT = "WITH a AS (SELECT * FROM lineitem WHERE l_shipdate < TIMESTAMP '2000-01-01'), b AS (SELECT * FROM lineitem WHERE l_shipdate >= TIMESTAMP '2000-01-01')"
add("unseen_report", _unseen_report, f"{_SPLIT} " + " UNION ALL ".join(f"SELECT '{k}' AS encoder, CAST(count(*) FILTER ({k} NOT IN (SELECT {k} FROM a)) AS BIGINT) AS unseen_rows, count(*) AS total_rows FROM b" for k in ("l_orderkey", "l_partkey")))
add(
    "unseen_separate",
    partial(_unseen_scored, "separate"),
    f"""{_SPLIT}, x AS (SELECT l_orderkey, count(*) n FROM a GROUP BY 1), y AS (SELECT l_returnflag, count(*) n FROM a GROUP BY 1)
    SELECT b.l_returnflag, count(*) AS n, CAST(sum((coalesce(x.n, 0) + coalesce(y.n, 0)) * 10000) AS BIGINT) AS checksum FROM b LEFT JOIN x USING (l_orderkey) LEFT JOIN y ON b.l_returnflag = y.l_returnflag GROUP BY 1""",
)



def _gated(how: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """The same under a chosen plan: open domains keep the planner from composites; "checked" closes the domains in which the rows to score bring nothing new."""
    train, score = _split(spark, sf_dir)
    specs = E.fit_many(train, [("e0", "frequency", "l_orderkey"), ("e1", "frequency", "l_returnflag"), ("e2", "frequency", "l_linestatus"), ("e3", "hashing", "l_orderkey", {"columns": 4})])
    weights = tuple((o, 1.0) for s in specs[:2] for o in s.outputs) + (("e2_v1", 0.5),) + tuple((f"e3_v{j}", float(j)) for j in range(1, 5))
    graph = PipelineGraph("unseen", (), tuple(specs), ModelSpec("linear", weights), ("l_returnflag",))
    if how == "checked":
        graph = eligibility.checked_graph(score, graph)
        assert [e.closed for e in graph.encoders] == [False, True, True, False]
    plan = S.by_group(C.Analytic(1e8, branch=1.0, extra_key=0.0).problem(graph))
    assert bool(plan.of("composite")) == (how == "checked")
    return P.digest(X.to_dataframe(score, graph, plan), graph.keep)


_GATED = f"""{_SPLIT}, x AS (SELECT l_orderkey, count(*) n FROM a GROUP BY 1), y AS (SELECT l_returnflag, count(*) n FROM a GROUP BY 1), z AS (SELECT l_linestatus, count(*) n FROM a GROUP BY 1)
    SELECT b.l_returnflag, count(*) AS n, CAST(sum((coalesce(x.n, 0) + coalesce(y.n, 0)) * 10000 + coalesce(z.n, 0) * 5000 + (CAST('0x' || substr(md5(CAST(b.l_orderkey AS VARCHAR)), 1, 8) AS BIGINT) % 4 + 1) * 10000) AS BIGINT) AS checksum
    FROM b LEFT JOIN x USING (l_orderkey) LEFT JOIN y ON b.l_returnflag = y.l_returnflag LEFT JOIN z ON b.l_linestatus = z.l_linestatus GROUP BY 1"""
for _how in ("open", "checked"):
    add(f"unseen_{_how}", partial(_gated, _how), _GATED)


def _stored(kind: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """An encoder of customer keys whose table never leaves the cluster, joined from storage."""
    df = P.scoring_table(spark, sf_dir, P.RULES["w1"])
    spec = E.fit_stored(df, "e0", kind, "o_custkey", f"{shared_folder(spark)}/stored-{kind}-{uuid.uuid4().hex}", "l_quantity")
    graph = PipelineGraph("stored", (), (spec,), ModelSpec("linear", (("e0_v1", 1.0),)), ("l_returnflag", "l_linestatus"))
    return P.digest(X.to_dataframe(df, graph, S.adaptive(C.Analytic(1e8).problem(graph))), graph.keep)


for _kind, _value in (("label", "dense_rank() OVER (ORDER BY o_custkey) - 1"), ("frequency", "count(*) OVER w"), ("m_estimate", "(sum(l_quantity) OVER w + avg(l_quantity) OVER ()) / (count(*) OVER w + 1)"), ("james_stein", "CASE WHEN count(*) OVER w = 1 THEN avg(l_quantity) OVER () ELSE avg(l_quantity) OVER () + (avg(l_quantity) OVER w - avg(l_quantity) OVER ()) * var_samp(l_quantity) OVER () / (var_samp(l_quantity) OVER w + var_samp(l_quantity) OVER ()) END")):
    add(f"enc_stored_{_kind}", partial(_stored, _kind), f"SELECT l_returnflag, l_linestatus, count(*) AS n, CAST(sum(CAST(floor(v * 10000 + 0.5) AS BIGINT)) AS BIGINT) AS checksum FROM (SELECT l_returnflag, l_linestatus, {_value} AS v FROM ({P.WIDE_SQL}) WINDOW w AS (PARTITION BY o_custkey)) GROUP BY 1, 2")

# ---- plans and costs ----


def _plan(strategy: str, name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    _, graph = P.pipeline(spark, sf_dir, name)
    p = C.Analytic(1e8).problem(graph)
    plan = S.STRATEGIES[strategy](p)
    return plan.to_df(spark, graph).select("approach", "encoders", "nuv_product", F.round("cost", 3).alias("cost"))


# w1 has three encoders: costs of the seven groups and fifteen plans, from the data alone
_PLAN_CTE = f"""WITH base AS ({P.WIDE_SQL}),
    k AS (SELECT 0 AS e, l_returnflag AS k, count(*) AS n FROM base GROUP BY 2 UNION ALL SELECT 1, p_brand, count(*) FROM base GROUP BY 2 UNION ALL SELECT 2, CAST(p_size AS VARCHAR), count(*) FROM base GROUP BY 2),
    o AS (SELECT *, row_number() OVER (PARTITION BY e ORDER BY n DESC, k) AS r, sum(n) OVER (PARTITION BY e)::DOUBLE AS t, count(*) OVER (PARTITION BY e) AS nuv FROM k),
    st AS (SELECT e, max(nuv) AS nuv, CASE WHEN e = 0 THEN max(nuv) ELSE 1 END AS width, CASE WHEN e = 2 THEN 8 ELSE max(strlen(k)) END AS kb,
        CASE WHEN e = 0 THEN max(nuv) ELSE sum(r * n / t) END AS tested, max(nuv) AS branches FROM o GROUP BY e),
    one AS (SELECT e, nuv, width, kb + 8 * width + 16 AS w, 1e8 * 0.12 * (CASE WHEN branches > 128 THEN 2 ELSE 1 END) * tested + 4000.0 * branches AS c_case, 1e6 + 1e8 * (1 + 0.12 * width) + 6.0 * nuv + 0.02 * nuv * (kb + 8 * width + 16) AS c_join FROM st),
    g AS (SELECT 1 << e AS mask, 'e' || e AS encoders, nuv AS p, CASE WHEN c_case <= c_join THEN 'case' ELSE 'separate' END AS approach, least(c_case, c_join) AS cost FROM one
        UNION ALL SELECT (1 << a.e) + (1 << b.e), 'e' || a.e || ',e' || b.e, a.nuv * b.nuv, 'composite', 1e6 + 1e8 * (1.25 + 0.12 * (a.width + b.width)) + 6.0 * a.nuv * b.nuv + 0.02 * a.nuv * b.nuv * (a.w + b.w) FROM one a JOIN one b ON a.e < b.e
        UNION ALL SELECT 7, 'e0,e1,e2', a.nuv * b.nuv * c.nuv, 'composite', 1e6 + 1e8 * (1.5 + 0.12 * (a.width + b.width + c.width)) + 6.0 * a.nuv * b.nuv * c.nuv + 0.02 * a.nuv * b.nuv * c.nuv * (a.w + b.w + c.w) FROM one a, one b, one c WHERE a.e = 0 AND b.e = 1 AND c.e = 2)"""
_PLAN_SQL = _PLAN_CTE + """,
    plans AS (SELECT * FROM (VALUES (1, [1, 2, 4]), (2, [3, 4]), (3, [5, 2]), (4, [6, 1]), (5, [7])) v(id, masks)),
    total AS (SELECT id, sum(cost) AS cost FROM (SELECT id, unnest(masks) AS mask FROM plans) JOIN g USING (mask) GROUP BY id),
    best AS (SELECT masks FROM plans JOIN total USING (id) ORDER BY total.cost LIMIT 1)
    SELECT approach, encoders, CAST(p AS BIGINT) AS nuv_product, round(CAST(cost AS DOUBLE), 3) AS cost FROM g WHERE list_contains((SELECT masks FROM best), mask)"""
for _s in ("exhaustive", "dp", "dp_split", "adaptive"):
    add(f"plan_{_s}_w1", partial(_plan, _s, "w1"), _PLAN_SQL)
_PLAN_OUT = "SELECT approach, encoders, CAST(p AS BIGINT) AS nuv_product, round(CAST(cost AS DOUBLE), 3) AS cost FROM g"
add("plan_local_w1", partial(_plan, "local", "w1"), f"{_PLAN_CTE} {_PLAN_OUT} WHERE mask IN (1, 2, 4)")
add(
    "plan_greedy_w1",
    partial(_plan, "greedy", "w1"),
    f"""{_PLAN_CTE}, j AS (SELECT e, row_number() OVER (ORDER BY nuv, e) AS r FROM one WHERE c_case > c_join),
    sets AS (SELECT coalesce(sum(1 << e) FILTER (r <= 2), 0) AS pair, coalesce(sum(1 << e) FILTER (r = 3), 0) AS third, count(*) AS n FROM j),
    one_merge AS (SELECT *, n >= 2 AND (SELECT cost FROM g WHERE mask = pair) < (SELECT sum(c_join) FROM one WHERE (pair::BIGINT >> e) & 1 = 1) AS ok1 FROM sets),
    two_merges AS (SELECT *, ok1 AND n = 3 AND (SELECT cost FROM g WHERE mask = 7) < (SELECT cost FROM g WHERE mask = pair) + (SELECT c_join FROM one WHERE 1 << e = third) AS ok2 FROM one_merge)
    {_PLAN_OUT}, two_merges WHERE CASE WHEN ok2 THEN mask = 7 WHEN ok1 THEN mask = pair OR (mask IN (1, 2, 4) AND (mask & pair::BIGINT) = 0) ELSE mask IN (1, 2, 4) END""",
)
add("plan_greedy_w6", partial(_plan, "greedy", "w6"))
add("plan_dp_w4", partial(_plan, "dp", "w4"))
add("plan_adaptive_w4", partial(_plan, "adaptive", "w4"))


def _local_sql(name: str) -> str:
    """CASE or separate join for each one-hot and label encoder of a pipeline, at 10^8 rows, from the data alone."""
    keys = P.RULES[name].encoders
    some = " UNION ALL ".join(f"SELECT {i} AS e, '{kind}' AS kind, CAST({key} AS VARCHAR) AS k, any_value(typeof({key})) AS t, count(*) AS n FROM base GROUP BY {key}" for i, (kind, key) in enumerate(keys))
    return f"""WITH base AS ({P.WIDE_SQL}), k AS ({some}),
    o AS (SELECT *, row_number() OVER (PARTITION BY e ORDER BY n DESC, k) AS r, sum(n) OVER (PARTITION BY e)::DOUBLE AS total FROM k),
    st AS (SELECT e, any_value(kind) AS kind, count(*) AS nuv, CASE WHEN any_value(kind) = 'one_hot' THEN count(*) ELSE 1 END AS width, CASE WHEN any_value(t) = 'VARCHAR' THEN max(strlen(k)) ELSE 8 END AS kb,
        CASE WHEN any_value(kind) = 'one_hot' THEN count(*) ELSE sum(r * n / total) END AS tested FROM o GROUP BY e),
    c AS (SELECT e, nuv, 1e8 * 0.12 * (CASE WHEN nuv > 128 THEN 2 ELSE 1 END) * tested + 4000.0 * nuv AS c_case, 1e6 + 1e8 * (1 + 0.12 * width) + 6.0 * nuv + 0.02 * nuv * (kb + 8 * width + 16) AS c_join FROM st),
    l AS (SELECT 'e' || e AS encoders, nuv, CASE WHEN c_case <= c_join THEN 'case' ELSE 'separate' END AS approach, least(c_case, c_join) AS cost FROM c)"""


for _w in ("w4", "w5"):
    add(f"plan_local_{_w}", partial(_plan, "local", _w), _local_sql(_w) + " SELECT approach, encoders, CAST(nuv AS BIGINT) AS nuv_product, round(CAST(cost AS DOUBLE), 3) AS cost FROM l")


def _plan_count(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.createDataFrame([(n, candidates(n)) for n in range(1, 12)], "n bigint, plans bigint")


add(
    "plan_count",
    _plan_count,
    """WITH RECURSIVE c(n, k, v) AS (SELECT 0::BIGINT, 0::BIGINT, 1::BIGINT UNION ALL SELECT CASE WHEN k < n THEN n ELSE n + 1 END, CASE WHEN k < n THEN k + 1 ELSE 0 END,
        CASE WHEN k < n THEN v * (n - k) // (k + 1) ELSE 1 END FROM c WHERE n < 13),
    s(n, r, done) AS (SELECT 0::BIGINT, [1::BIGINT], false UNION ALL SELECT n + 1, list_append(r, (SELECT CAST(sum(c.v * s.r[c.k + 1]) AS BIGINT) FROM c WHERE c.n = s.n AND c.k <= s.n)), false FROM s WHERE n < 12)
    SELECT unnest(range(1, 12)) AS n, unnest(r[3:13]) AS plans FROM s WHERE n = 12""",
)


def _cost_terms(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, graph = P.pipeline(spark, sf_dir, "w1")
    rows = []
    for how in ("case", "separate", "composite"):
        t = C.terms(graph, _plan_of(how, graph))
        rows.append((how, t["probes"], t["entries"], t["cases"]))
    return spark.createDataFrame(rows, "strategy string, probes bigint, entries bigint, cases bigint")


add(
    "cost_terms_w1",
    _cost_terms,
    """WITH n AS (SELECT count(DISTINCT l_returnflag) a FROM lineitem), b AS (SELECT count(DISTINCT p_brand) b, count(DISTINCT p_size) c FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem))
    SELECT 'case' AS strategy, 0::BIGINT AS probes, 0::BIGINT AS entries, 3::BIGINT AS cases UNION ALL SELECT 'separate', 3, a + b + c, 0 FROM n, b UNION ALL SELECT 'composite', 1, a * b * c, 0 FROM n, b""",
)
add("group_size_curve", lambda s, d: s.createDataFrame([(k, float(v)) for k, v in C.group_size_curve(3, 20, 1e7)], "size bigint, cost double"), "SELECT size, 1e7::DOUBLE * 20 / size + 6.0::DOUBLE * (20::DOUBLE / size) * pow(3::DOUBLE, size) AS cost FROM (SELECT unnest(range(1, 21)) AS size)")


def _q_error(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = spark.createDataFrame([("a", 2.0, 4.0), ("a", 4.0, 4.0), ("a", 6.0, 3.0), ("b", 1.0, 5.0)], "workload string, estimate double, actual double")
    return C.accuracy(rows).select(F.round("mae", 6).alias("mae"), F.round("r2", 6).alias("r2"), F.round("mean_median_q", 6).alias("mean_median_q"))


add(
    "metric_accuracy",
    _q_error,
    """WITH r AS (SELECT * FROM (VALUES ('a', 2.0::DOUBLE, 4.0::DOUBLE), ('a', 4, 4), ('a', 6, 3), ('b', 1, 5)) t(w, e, a)),
    m AS (SELECT avg(a) AS m FROM r), q AS (SELECT avg(q) AS q FROM (SELECT w, quantile_cont(greatest(e / a, a / e), 0.5) AS q FROM r GROUP BY w))
    SELECT round(avg(abs(e - a)), 6) AS mae, round(1 - sum((e - a) ** 2) / sum((a - m) ** 2), 6) AS r2, round(max(q), 6) AS mean_median_q FROM r, m, q""",
)


def _mapping_sizes(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, graph = P.pipeline(spark, sf_dir, "w5")
    return mapping.sizes(spark, list(graph.encoders)).select("encoder", "kind", "nuv", "width")


_W5 = P.RULES["w5"].encoders
add("mapping_sizes_w5", _mapping_sizes, f"WITH base AS ({P.WIDE_SQL}) " + " UNION ALL ".join(f"SELECT 'e{i}' AS encoder, '{kind}' AS kind, count(DISTINCT {key}) AS nuv, {'count(DISTINCT ' + key + ')' if kind == 'one_hot' else '1::BIGINT'} AS width FROM base" for i, (kind, key) in enumerate(_W5)))


def _chains(name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    return P.fitted(P.scoring_table(spark, sf_dir, P.RULES[name]), P.RULES[name]).chains(spark)


def _chains_sql(name: str) -> str:
    rule = P.RULES[name]
    rows = [f"SELECT '{', '.join(c)}' AS feature, '{kind}' AS steps, 0::BIGINT AS nuv, {len(c)}::BIGINT AS outputs" for kind, c in rule.numeric]
    rows += [f"SELECT '{key}' AS feature, '{kind}' AS steps, count(DISTINCT {key}) AS nuv, {'count(DISTINCT ' + key + ')' if kind == 'one_hot' else '1::BIGINT'} AS outputs FROM base" for kind, key in rule.encoders]
    for c, n in rule.bins:
        cell = f"list_sum(list_transform(range(1, {n}), lambda x: CASE WHEN {c}::DOUBLE >= lo + (hi - lo) * x / {n} THEN 1 ELSE 0 END))"
        rows.append(f"SELECT '{c}' AS feature, 'kbins > one_hot', count(DISTINCT {cell}), count(DISTINCT {cell}) FROM base, (SELECT min({c}::DOUBLE) AS lo, max({c}::DOUBLE) AS hi FROM base)")
    return f"WITH base AS ({P.WIDE_SQL}) " + " UNION ALL ".join(rows)


for _w in ("w1", "w2", "w3", "w5"):
    add(f"chains_{_w}", partial(_chains, _w), _chains_sql(_w))
add("plan_summary_w5", lambda s, d: M.plan_summary(s, _plan_of("local", P.pipeline(s, d, "w5")[1])), _local_sql("w5") + " SELECT approach, count(*) AS n_groups, count(*) AS n_encoders FROM l GROUP BY approach")

# ---- measures on given numbers ----

_TIMES = [("a", "case", 4.0), ("a", "case", 6.0), ("a", "separate", 2.0), ("b", "case", 9.0), ("b", "separate", 4.5), ("b", "greedy", 3.0), ("a", "greedy", 2.5)]


def _speedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = M.speedup(spark.createDataFrame([(w, s, "execute", v, i) for i, (w, s, v) in enumerate(_TIMES)], M.SCHEMA), "case")
    return out.select("strategy", *(F.round(c, 6).alias(c) for c in ("mean", "least", "most")))


add(
    "metric_speedup",
    _speedup,
    f"""WITH x(w, s, v) AS (VALUES {', '.join(f"('{w}', '{s}', {v}::DOUBLE)" for w, s, v in _TIMES)}), p AS (SELECT w, s, quantile_cont(v, 0.5) AS t FROM x GROUP BY w, s)
    SELECT p.s AS strategy, round(avg(b.t / p.t), 6) AS mean, round(min(b.t / p.t), 6) AS least, round(max(b.t / p.t), 6) AS most FROM p JOIN p b ON p.w = b.w AND b.s = 'case' GROUP BY p.s""",
)


def _plan_measures(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Gap of the greedy to the exact plan, gain over all joins, and break-even after a second of choosing, at 10^8 rows of w1."""
    _, graph = P.pipeline(spark, sf_dir, "w1")
    p = C.Analytic(1e8).problem(graph)
    greedy, exact, separate = S.greedy(p), S.by_group(p), S.fixed(p, "separate")
    rows = [("gap", M.gap(greedy, exact)), ("gain", C.gain(exact, separate)), ("break_even", M.break_even(1.0, C.gain(exact, separate) / 1e8)), ("throughput", M.throughput(600, 1.5))]
    return spark.createDataFrame(rows, "measure string, value double").select("measure", F.round("value", 3).alias("value"))


_BEST = "(SELECT min(total.cost) FROM total)"
add(
    "metric_plan_w1",
    _plan_measures,
    f"""{_PLAN_CTE}, plans AS (SELECT * FROM (VALUES (1, [1, 2, 4]), (2, [3, 4]), (3, [5, 2]), (4, [6, 1]), (5, [7])) v(id, masks)),
    total AS (SELECT id, sum(cost) AS cost FROM (SELECT id, unnest(masks) AS mask FROM plans) JOIN g USING (mask) GROUP BY id),
    greedy AS (SELECT sum(cost) AS cost FROM ({SQL["plan_greedy_w1"]})), joins AS (SELECT sum(c_join) AS cost FROM one)
    SELECT 'gap' AS measure, round(CAST(greedy.cost / {_BEST} AS DOUBLE), 3) AS value FROM greedy UNION ALL SELECT 'gain', round(CAST(cost - {_BEST} AS DOUBLE), 3) FROM joins
    UNION ALL SELECT 'break_even', round(CAST(1e8 / (cost - {_BEST}) AS DOUBLE), 3) FROM joins UNION ALL SELECT 'throughput', 400.0::DOUBLE""",
)


def _equivalence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Whether each translation gives the scores of all-CASE; and whether a changed weight is noticed."""
    from dataclasses import replace

    df, graph = P.pipeline(spark, sf_dir, "w1")
    one = X.to_dataframe(df, graph, _plan_of("case", graph))
    rows = [(how, M.equivalent(one, X.to_dataframe(df, graph, _plan_of(how, graph)))) for how in ("separate", "composite", "greedy")]
    other = replace(graph, model=replace(graph.model, bias=graph.model.bias + 0.01))
    rows.append(("other bias", M.equivalent(one, X.to_dataframe(df, other, _plan_of("case", other)))))
    return spark.createDataFrame(rows, "translation string, equal boolean")


add("metric_equivalence_w1", _equivalence, "SELECT * FROM (VALUES ('separate', true), ('composite', true), ('greedy', true), ('other bias', false)) t(translation, equal)")

# ---- baselines outside the query ----


def _udf(f, name: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    df, graph = P.pipeline(spark, sf_dir, name)
    return P.digest(f(df, graph), graph.keep)


def _external(spark: SparkSession, sf_dir: str) -> DataFrame:
    df, graph = P.pipeline(spark, sf_dir, "w1")
    scored, _ = inference.predict_external_files(df, graph)
    return P.digest(scored, graph.keep)


for _w in ("w0", "w1", "w4"):
    add(f"udf_row_{_w}", partial(_udf, inference.predict_row_udf, _w), _ORACLE[_w])
    add(f"udf_arrow_{_w}", partial(_udf, inference.predict_arrow_udf, _w), _ORACLE[_w])
add("external_w1", _external, _ORACLE["w1"])

# ---- experiments (measurements: no SQL) ----

for _e in ("ladder", "translations", "selection", "strategies", "scalability", "portability", "udfs", "join_algorithms", "group_sizes", "cost_models", "layouts", "encoder_share", "mapping_times", "parallelism"):
    add(f"exp_{_e}", getattr(W, _e))
add("exp_cost_model", lambda s, d: W.cost_model(s))

# ---- supervised and learned encoders in a scoring query ----


_W20_KINDS = ("target", "woe", "leave_one_out", "m_estimate", "james_stein", "catboost", "glmm", "quantile", "summary")
_W20_WEIGHTS = (1.0, 0.5, -1.0, 0.7, 0.3, -0.2, 2.0, 0.25, 0.1)


def _supervised(approach: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """w20: documents scored by the nine supervised encoders of their source, fitted on the labelled ones through the front end."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "source", "lang")
    train = docs.join(read(spark, sf_dir, "labels"), "doc_id")
    steps = [Step(kind, ("source",), f"e{i}", closed=approach == "composite" and i < 2) for i, kind in enumerate(_W20_KINDS)]
    weights = tuple((f"e{i}_v{j + 1}", w) for i, w in enumerate(_W20_WEIGHTS) for j in range(3 if _W20_KINDS[i] == "summary" else 1))
    graph = Pipeline("w20", steps, ModelSpec("linear", weights, 0.25), ("lang",)).fit(train, target="quality").graph
    rest = tuple(Group((f"e{i}",), "separate" if approach == "composite" else approach) for i in range(2, 9))
    first = (Group(("e0", "e1"), "composite"),) if approach == "composite" else tuple(Group((f"e{i}",), approach) for i in range(2))
    return P.digest(X.to_dataframe(docs, graph, TranslationPlan((*first, *rest))), graph.keep)


_W20_TERMS = " + ".join(f"{w}::DOUBLE * ({_SUPERVISED[k]})" for k, w in zip(_W20_KINDS[:6], _W20_WEIGHTS[:6], strict=True))
_W20 = f"""{_SUP_CTE}, a AS (SELECT sum(v * (n - 1)) / (max(total) - count(*)) AS w, max(total) - sum(n * n) / max(total) AS c, sum(n * (s / n - mu) ** 2) AS b, count(*) AS kk FROM g, t),
    z AS (SELECT w, greatest(0, (b - (kk - 1) * w) / c) AS tau FROM a),
    q AS (SELECT k, quantile_cont(y, 0.25) AS q1, quantile_cont(y, 0.5) AS q2, quantile_cont(y, 0.75) AS q3 FROM d GROUP BY k), o AS (SELECT quantile_cont(y, 0.25) AS o1, quantile_cont(y, 0.5) AS o2, quantile_cont(y, 0.75) AS o3 FROM d),
    e AS (SELECT g.k, {_W20_TERMS} + 2.0::DOUBLE * (CASE WHEN tau > 0 THEN n * tau / (n * tau + w) * (s / n - mu) ELSE 0 END)
        + 0.25::DOUBLE * (n * q2 + o2) / (n + 1) + 0.1::DOUBLE * ((n * q1 + o1) / (n + 1) + (n * q2 + o2) / (n + 1) + (n * q3 + o3) / (n + 1)) AS x FROM g JOIN q ON g.k = q.k, t, z, o),
    u AS (SELECT mu * (1.0 - 1.0 + 0.7 + 0.3 - 0.2)::DOUBLE + 0.25::DOUBLE * o2 + 0.1::DOUBLE * (o1 + o2 + o3) AS x FROM t, o),
    p AS (SELECT documents.lang, 0.25::DOUBLE + coalesce(e.x, u.x) AS prediction FROM documents CROSS JOIN u LEFT JOIN e ON documents.source = e.k)
    SELECT lang, count(*) AS n, CAST(sum(CAST(floor(prediction * 10000 + 0.5) AS BIGINT)) AS BIGINT) AS checksum FROM p GROUP BY lang"""
for _how in ("case", "separate", "composite"):
    add(f"xlate_{_how}_w20", partial(_supervised, _how), _W20)


def _learned(approach: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """w21: supplier keys become the 64 numbers of a given vector."""
    df = read(spark, sf_dir, "lineitem")
    spec = E.embedding(read(spark, sf_dir, "embeddings"), "e0", "l_suppkey % 500", "vec_id", "embedding")
    graph = PipelineGraph("w21", (), (spec,), ModelSpec("linear", tuple((o, P.weight(0, j + 1)) for j, o in enumerate(spec.outputs))), ("l_returnflag",))
    return P.digest(X.to_dataframe(df, graph, TranslationPlan((Group(("e0",), approach),))), graph.keep)


_W21 = """WITH v AS (SELECT vec_id, list_sum(list_transform(range(1, 65), lambda j: CAST(embedding[j] AS DOUBLE) * ((j * 11) % 19 - 9)::DOUBLE / 10)) AS z FROM embeddings),
    p AS (SELECT l_returnflag, coalesce(z, 0) AS prediction FROM lineitem LEFT JOIN v ON l_suppkey % 500 = vec_id)
    SELECT l_returnflag, count(*) AS n, CAST(sum(CAST(floor(prediction * 10000 + 0.5) AS BIGINT)) AS BIGINT) AS checksum FROM p GROUP BY 1"""
for _how in ("separate", "array"):
    add(f"xlate_{_how}_w21", partial(_learned, _how), _W21)


def _fitted(kind: str, spark: SparkSession, sf_dir: str) -> DataFrame:
    """w1 with a model fitted by Spark's library on the order's total (not a feature), in place of fixed weights."""
    from dataclasses import replace

    from .operators import models

    df, graph = P.pipeline(spark, sf_dir, "w1")
    features = X.encode(df, graph, _plan_of("separate", graph)).select(*graph.features(), "o_totalprice")
    fit = models.fit_linear if kind == "linear" else models.fit_trees
    fitted = replace(graph, model=fit(features, graph.features(), "o_totalprice", kind)).pruned()
    return P.digest(X.to_dataframe(df, fitted, _plan_of("separate", fitted)), graph.keep)


for _kind in ("linear", "tree", "forest", "boosted"):
    add(f"model_fitted_{_kind}_w1", partial(_fitted, _kind))
add("udf_map_in_arrow_w1", partial(_udf, inference.predict_map_in_arrow, "w1"), _ORACLE["w1"])

# ---- streams ----


def _stream_scores(spark: SparkSession, sf_dir: str) -> DataFrame:
    _, graph = P.pipeline(spark, sf_dir, "w0")
    scored = ST.score(ST.events(spark, sf_dir), graph, _plan_of("greedy", graph))
    return P.digest(ST.run_available(scored), graph.keep)


def _stream_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    counts = ST.window_counts(ST.events(spark, sf_dir), "event_type", "1 day", watermark="1 day")
    return ST.run_available(counts, output_mode="complete").select(F.date_format("start", "yyyy-MM-dd").alias("day"), "event_type", "n")


add("stream_score_w0", _stream_scores, _ORACLE["w0"])
add("stream_window_counts", _stream_windows, "SELECT strftime(ts, '%Y-%m-%d') AS day, event_type, count(*) AS n FROM events GROUP BY 1, 2")

# ---- around the methods ----

add("rel_multi_feature_counts", lambda s, d: R.multi_feature_counts(read(s, d, "lineitem"), ["l_returnflag", "l_linestatus", "l_linenumber"]), " UNION ALL ".join(f"SELECT '{c}' AS feature, CAST({c} AS VARCHAR) AS key, count(*) AS n FROM lineitem GROUP BY {c}" for c in ("l_returnflag", "l_linestatus", "l_linenumber")))
add("rel_rollup", lambda s, d: R.rollup(read(s, d, "lineitem"), ["l_returnflag", "l_linestatus"], n="count(*)"), "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
add("rel_top_or_other", lambda s, d: R.top_or_other(read(s, d, "part"), "p_brand", 5).groupBy("p_brand").agg(F.count("*").alias("n")), "WITH c AS (SELECT p_brand, count(*) n FROM part GROUP BY 1), r AS (SELECT *, row_number() OVER (ORDER BY n DESC, p_brand) AS r FROM c) SELECT CASE WHEN r <= 5 THEN p_brand ELSE 'other' END AS p_brand, CAST(sum(n) AS BIGINT) AS n FROM r GROUP BY 1")
add(
    "rel_running",
    lambda s, d: R.running(read(s, d, "events").select("event_id", "user_id", F.floor("value").cast("bigint").alias("v")), ["user_id"], ["event_id"], "v"),
    "SELECT event_id, user_id, CAST(floor(value) AS BIGINT) AS v, row_number() OVER w AS row_number, CAST(sum(CAST(floor(value) AS BIGINT)) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running, lag(CAST(floor(value) AS BIGINT)) OVER w AS before FROM events WINDOW w AS (PARTITION BY user_id ORDER BY event_id)",
)


def _range(spark: SparkSession, sf_dir: str) -> DataFrame:
    bins = spark.createDataFrame([(i, 10.0 * i, 10.0 * (i + 1)) for i in range(6)], "bin bigint, low double, high double")
    return R.range_join(read(spark, sf_dir, "lineitem"), "l_quantity", bins).groupBy("bin").agg(F.count("*").alias("n"))


def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = read(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    right = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("last_purchase"))
    return R.asof_join(e.select("event_id", "user_id", "ts"), right, "ts", "last_purchase", "user_id").select("event_id", "last_purchase")


add("rel_range_join", _range, "SELECT CAST(floor(l_quantity / 10) AS BIGINT) AS bin, count(*) AS n FROM lineitem GROUP BY 1")
add("rel_asof_join", _asof, "WITH p AS (SELECT user_id, ts, max(event_id) AS last_purchase FROM events WHERE event_type = 'purchase' GROUP BY 1, 2) SELECT e.event_id, p.last_purchase FROM events e ASOF LEFT JOIN p ON e.user_id = p.user_id AND e.ts >= p.ts")
add("rel_json_keys", lambda s, d: read(s, d, "events").select(F.get_json_object("props", "$.k").cast("bigint").alias("k")).groupBy("k").agg(F.count("*").alias("n")), "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, count(*) AS n FROM events GROUP BY 1")
add("rel_except_all", lambda s, d: read(s, d, "lineitem").select("l_orderkey").exceptAll(read(s, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"))), "SELECT l_orderkey FROM lineitem EXCEPT ALL SELECT o_orderkey FROM orders")
