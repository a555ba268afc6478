"""Fitting of the 23 categorical encoders.

One aggregation per table gathers, for every encoder at once, counts (and target sums) by (column, key): the columns are stacked, so T is
read once however many encoders there are, and the map side combines before the shuffle.  What comes back is one row per key; its
number is checked before it is fetched.  Values are then arithmetic on those rows.
"""

from __future__ import annotations

import hashlib
import math
import re
import uuid
from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..spec import EncoderSpec, number
from ..storage import cut, shared_folder

MAX_KEYS = 1_000_000  # keys of one fit on the driver; above, ``fit_many`` stores the large tables, which then never leave the cluster
STORE_KEYS = 50_000  # what counts as large then
WIDE_LIMIT = 256  # keys of encoders whose width grows with the number of keys


@dataclass(frozen=True)
class Stats:
    """Per key, in sorted order: count, target sum, sum of squares, target quantiles; and the totals of training."""

    keys: list
    n: np.ndarray
    s: np.ndarray
    ss: np.ndarray
    q: np.ndarray
    total: int
    mean: float
    variance: float
    overall_q: tuple[float, ...] = ()


def _sorted_key(k):
    return (k is None, k)


def gather(df: DataFrame, keys: dict[str, str], target: str | None = None, quantiles: tuple[float, ...] = (), exact: bool = True, store=None) -> dict[str, Stats]:
    """Statistics for every named key expression in one pass. keys: name -> SQL expression.

    Of more than ``MAX_KEYS`` keys, the columns with over ``STORE_KEYS`` are left out of the result and given to ``store`` instead:
    (name, frame of k, n, s, ss, whether the key is integral, totals N, mu, var).
    """
    y = F.expr(target).cast("double") if target else F.lit(None).cast("double")
    typed = df.select(*(F.expr(e).alias(n) for n, e in keys.items()), y.alias("_y"))
    types = dict(typed.dtypes)
    numeric = {n for n in keys if types[n] in ("int", "bigint", "smallint", "tinyint")}
    pairs = ", ".join(f"'{n}', CAST(`{n}` AS STRING)" for n in keys)
    stacked = typed.select("_y", F.expr(f"stack({len(keys)}, {pairs}) AS (_c, _k)"))
    aggs = [F.count("*").alias("n")]
    if target:
        aggs += [F.sum("_y").alias("s"), F.sum(F.col("_y") * F.col("_y")).alias("ss")]
        if quantiles:
            levels = F.array(*(F.lit(float(p)) for p in quantiles))
            aggs.append((F.percentile("_y", levels) if exact else F.percentile_approx("_y", levels, 10_000)).alias("q"))
    grouped = stacked.groupBy("_c", "_k").agg(*aggs).persist()
    sizes = {r._c: r.m for r in grouped.groupBy("_c").agg(F.count("*").alias("m")).collect()}
    large = [n for n, m in sizes.items() if m > STORE_KEYS] if sum(sizes.values()) > MAX_KEYS else []
    if sum(m for n, m in sizes.items() if n not in large) > MAX_KEYS or large and (store is None or quantiles):
        grouped.unpersist()
        raise ValueError(f"more than {MAX_KEYS} keys: use fit_stored or the hashing encoder")
    rows = (grouped.where(~F.col("_c").isin(large)) if large else grouped).collect()
    total, mean, variance, overall = 0, 0.0, 0.0, ()
    if target:
        more = [F.percentile("_y", F.array(*(F.lit(float(p)) for p in quantiles))).alias("q")] if quantiles else []
        t = typed.agg(F.count("*").alias("n"), F.avg("_y").alias("m"), F.var_samp("_y").alias("v"), *more).first()
        total, mean, variance, overall = t.n, t.m or 0.0, t.v or 0.0, tuple(t.q) if quantiles else ()
    for name in large:
        y_sums = [F.col("s"), F.col("ss")] if target else [F.lit(0.0).alias("s"), F.lit(0.0).alias("ss")]
        own = grouped.where(F.col("_c") == name).select(F.col("_k").cast("bigint" if name in numeric else "string").alias("k"), "n", *y_sums)
        store(name, own, name in numeric, {"N": float(total), "mu": mean, "var": variance})
    grouped.unpersist()
    by_name: dict[str, list] = {name: [] for name in keys}
    for r in rows:
        by_name[r._c].append(r)
    out = {}
    for name in keys:
        if name in large:
            continue
        own = [(None if r._k is None else int(r._k) if name in numeric else r._k, r) for r in by_name[name]]
        own.sort(key=lambda p: _sorted_key(p[0]))
        n = np.array([r.n for _, r in own], dtype=np.float64)
        s = np.array([r.s or 0.0 for _, r in own]) if target else np.zeros(len(own))
        ss = np.array([r.ss or 0.0 for _, r in own]) if target else np.zeros(len(own))
        q = np.array([list(r.q) for _, r in own]) if quantiles and target else np.zeros((len(own), 0))
        out[name] = Stats([k for k, _ in own], n, s, ss, q, total or int(n.sum()), mean, variance, overall)
    return out


# ---- values: Stats -> (matrix of keys x outputs, values of an unseen key) ----


def ordinal(t: Stats, start: int = 0, unknown: float = -1.0):
    return (np.arange(len(t.keys), dtype=float) + start)[:, None], [unknown]


def label(t: Stats):
    """Ordinal without unknowns: an unseen key has no value."""
    return np.arange(len(t.keys), dtype=float)[:, None], [None]


def frequency(t: Stats, normalize: bool = False):
    return (t.n / t.total if normalize else t.n)[:, None], [0.0]


def _rates(t: Stats):
    return t.s / t.n


def target(t: Stats, min_leaf: float = 20.0, smooth: float = 10.0):
    trust = 1 / (1 + np.exp(-(t.n - min_leaf) / smooth))
    return (trust * _rates(t) + (1 - trust) * t.mean)[:, None], [t.mean]


def woe(t: Stats, r: float = 1.0):
    positive = t.mean * t.total
    negative = t.total - positive
    return np.log(((t.s + r) / (positive + 2 * r)) / ((t.n - t.s + r) / (negative + 2 * r)))[:, None], [0.0]


def leave_one_out(t: Stats):
    return np.where(t.n == 1, t.mean, _rates(t))[:, None], [t.mean]


def m_estimate(t: Stats, m: float = 1.0):
    return ((t.s + m * t.mean) / (t.n + m))[:, None], [t.mean]


def james_stein(t: Stats):
    var = np.where(t.n > 1, (t.ss - t.s * t.s / t.n) / np.maximum(t.n - 1, 1), 0.0)
    b = np.where(var + t.variance > 0, var / np.where(var + t.variance > 0, var + t.variance, 1), 0.0)
    return np.where(t.n == 1, t.mean, (1 - b) * _rates(t) + b * t.mean)[:, None], [t.mean]


def catboost(t: Stats, a: float = 1.0):
    return ((t.s + a * t.mean) / (t.n + a))[:, None], [t.mean]


def glmm(t: Stats, family: str = "linear", steps: int = 25):
    """Random intercept per key. linear: moment estimates of both variances; binary: penalised Newton steps on (count, positives)."""
    k = len(t.keys)
    if family == "linear":
        within = float((t.ss - t.s * t.s / t.n).sum() / max(t.total - k, 1))
        c = t.total - float((t.n * t.n).sum()) / t.total
        between = max(0.0, (float((t.n * (_rates(t) - t.mean) ** 2).sum()) - (k - 1) * within) / c) if c > 0 else 0.0
        shrink = t.n * between / (t.n * between + within) if between > 0 else np.zeros(k)
        return (shrink * (_rates(t) - t.mean))[:, None], [0.0]
    base = math.log(max(t.mean, 1e-9) / max(1 - t.mean, 1e-9))
    u, tau = np.zeros(k), 1.0
    for _ in range(steps):
        for _ in range(5):
            p = 1 / (1 + np.exp(-(base + u)))
            u = u - (t.n * p - t.s + u / tau) / (t.n * p * (1 - p) + 1 / tau)
        p = 1 / (1 + np.exp(-(base + u)))
        tau = max(1e-6, float((u * u + 1 / (t.n * p * (1 - p) + 1 / tau)).mean()))
    return u[:, None], [0.0]


def quantile(t: Stats, m: float = 1.0):
    """The first gathered quantile, shrunk towards the overall one."""
    return ((t.n * t.q[:, 0] + m * t.overall_q[0]) / (t.n + m))[:, None], [t.overall_q[0]]


def summary(t: Stats, m: float = 1.0):
    return (t.n[:, None] * t.q + m * np.array(t.overall_q)) / (t.n[:, None] + m), list(t.overall_q)


def _wide(t: Stats) -> int:
    if len(t.keys) > WIDE_LIMIT:
        raise ValueError(f"{len(t.keys)} keys: width grows with keys, the limit is {WIDE_LIMIT}")
    return len(t.keys)


def one_hot(t: Stats):
    n = _wide(t)
    return np.eye(n), [0.0] * n


def _digits(codes: np.ndarray, base: int, m: int) -> np.ndarray:
    return np.stack([codes // base ** (m - 1 - j) % base for j in range(m)], axis=1).astype(float) if m else np.zeros((len(codes), 0))


def _places(n: int, base: int) -> int:
    m = 1
    while base**m < n + 1:
        m += 1
    return m


def base_n(t: Stats, base: int = 3):
    m = _places(len(t.keys), base)
    return _digits(np.arange(1, len(t.keys) + 1), base, m), [0.0] * m


def binary(t: Stats):
    return base_n(t, 2)


def gray(t: Stats):
    i = np.arange(1, len(t.keys) + 1)
    m = _places(len(t.keys), 2)
    return _digits(i ^ (i >> 1), 2, m), [0.0] * m


def hash_column(key, columns: int) -> int:
    return int(hashlib.md5(str(key).encode()).hexdigest()[:8], 16) % columns


def hash_formulas(key: str, columns: int = 8) -> tuple[str, ...]:
    """1 in the column of the key's hash, as expressions of the key: any key has its column, whether it was seen in training or not."""
    cell = f"CAST(conv(substring(md5(coalesce(CAST({key} AS STRING), '')), 1, 8), 16, 10) AS BIGINT) % {columns}"
    return tuple(f"CASE WHEN {cell} = {j} THEN 1E0 ELSE 0E0 END" for j in range(columns))


def hashing(t: Stats, columns: int = 8):
    out = np.zeros((len(t.keys), columns))
    for i, k in enumerate(t.keys):
        out[i, hash_column("" if k is None else k, columns)] = 1
    return out, [0.0] * columns


def rank_hot(t: Stats):
    n = _wide(t)
    return np.tril(np.ones((n, n))), [0.0] * n


def backward_difference(t: Stats):
    n = _wide(t)
    i, j = np.arange(n)[:, None], np.arange(1, n)[None, :]
    return np.where(i < j, -(n - j) / n, j / n), [0.0] * (n - 1)


def helmert(t: Stats):
    n = _wide(t)
    i, j = np.arange(n)[:, None], np.arange(1, n)[None, :]
    return np.where(i < j, -1.0, np.where(i == j, j, 0.0)), [0.0] * (n - 1)


def deviation(t: Stats):
    n = _wide(t)
    out = np.eye(n)[:, : n - 1]
    out[n - 1] = -1.0
    return out, [0.0] * (n - 1)


def polynomial(t: Stats, max_degree: int | None = None):
    """Orthonormal polynomials of 1..n, by QR of the centred Vandermonde matrix; leading coefficients positive."""
    n = _wide(t)
    degree = min(n - 1, max_degree or n - 1)
    x = np.arange(1, n + 1, dtype=float)
    q, r = np.linalg.qr(np.vander(x - x.mean(), degree + 1, increasing=True))
    return (q * np.sign(np.diag(r)))[:, 1:], [0.0] * degree


VALUES = {"ordinal": ordinal, "label": label, "frequency": frequency, "target": target, "woe": woe, "leave_one_out": leave_one_out, "m_estimate": m_estimate, "james_stein": james_stein, "catboost": catboost, "glmm": glmm, "quantile": quantile, "one_hot": one_hot, "binary": binary, "base_n": base_n, "gray": gray, "hashing": hashing, "rank_hot": rank_hot, "backward_difference": backward_difference, "helmert": helmert, "deviation": deviation, "polynomial": polynomial, "summary": summary}
SUPERVISED = {"target", "woe", "leave_one_out", "m_estimate", "james_stein", "catboost", "glmm", "quantile", "summary"}


def make(name: str, kind: str, key: str, stats: Stats, closed: bool = False, **options) -> EncoderSpec:
    """An encoder from gathered statistics. Its domain counts as open unless it is declared closed (or checked, see ``eligibility``)."""
    if kind == "hashing":
        return hashing_encoder(name, key, **options)
    matrix, default = VALUES[kind](stats, **options)
    outputs = tuple(f"{name}_v{j + 1}" for j in range(matrix.shape[1]))
    rows = tuple((k, tuple(v), int(n)) for k, v, n in zip(stats.keys, matrix.tolist(), stats.n.tolist(), strict=True))
    kinds = {type(k) for k in stats.keys if k is not None}
    return EncoderSpec(name, kind, key, outputs, rows, tuple(default), closed, "bigint" if kinds == {int} else "string")


def hashing_encoder(name: str, key: str, columns: int = 8) -> EncoderSpec:
    """Needs no training: the function is an expression of the key."""
    return EncoderSpec(name, "hashing", key, tuple(f"{name}_v{j + 1}" for j in range(columns)), (), (0.0,) * columns, formula=hash_formulas(key, columns))


def fit(df: DataFrame, name: str, kind: str, key: str, target: str | None = None, closed: bool = False, quantiles: tuple[float, ...] = (0.5,), exact: bool = True, **options) -> EncoderSpec:
    """One encoder. ``exact=False``: quantiles of the target per key have a rank error of at most 1/10,000 and bounded memory."""
    if kind == "hashing":
        return hashing_encoder(name, key, **options)
    stats = gather(df, {name: key}, target if kind in SUPERVISED else None, quantiles if kind in ("quantile", "summary") else (), exact)
    return make(name, kind, key, stats[name], closed, **options)


def fit_many(df: DataFrame, wanted: list[tuple], target: str | None = None, quantiles: tuple[float, ...] = (), exact: bool = True) -> list[EncoderSpec]:
    """wanted: (name, kind, key expression[, options]); options may hold ``closed``. One pass over df for all of them."""
    wanted = [(*w, {})[:4] if len(w) < 4 else w for w in wanted]
    tables = [w for w in wanted if w[1] != "hashing"]
    by_name, stored = {w[0]: w for w in tables}, {}

    def store(name, grouped, integral, totals):
        _, kind, key, options = by_name[name]
        if set(options) - {"closed"} or kind not in STORED_KINDS:
            raise ValueError(f"encoder {name} ({kind}): more than {MAX_KEYS} keys in one fit; use the hashing encoder")
        stored[name] = replace(_store(grouped, name, kind, key, f"{shared_folder(df.sparkSession)}/fitted-{uuid.uuid4().hex}", integral, totals), closed=options.get("closed", False))

    stats = gather(df, {w[0]: w[2] for w in tables}, target if any(w[1] in SUPERVISED for w in tables) else None, quantiles, exact, store) if tables else {}
    return [stored[name] if name in stored else make(name, kind, key, stats.get(name), **options) for name, kind, key, options in wanted]


#: Values of one key as SQL over its count n, target sum s and sum of squares ss, and the totals N, mu, var.
STORED_SQL = {
    "frequency": "CAST(n AS DOUBLE)",
    "target": "s / n / (1 + exp(-(n - 20) / 10)) + mu * (1 - 1 / (1 + exp(-(n - 20) / 10)))",
    "woe": "ln(((s + 1) / (mu * N + 2)) / ((n - s + 1) / (N - mu * N + 2)))",
    "leave_one_out": "CASE WHEN n = 1 THEN mu ELSE s / n END",
    "m_estimate": "(s + mu) / (n + 1)",
    "james_stein": "CASE WHEN n = 1 THEN mu WHEN (ss - s * s / n) / (n - 1) + var > 0 THEN mu + (s / n - mu) * var / ((ss - s * s / n) / (n - 1) + var) ELSE s / n END",
    "catboost": "(s + mu) / (n + 1)",
}


def fit_stored(df: DataFrame, name: str, kind: str, key: str, path: str, target: str | None = None) -> EncoderSpec:
    """An encoder whose mapping table is made and kept in storage: no key comes to the driver, however many there are.

    Ordinal and label codes need the rank of a key: keys are sorted by range partitions, and a partition's first rank is the number of keys in those before it.
    """
    y = F.expr(target).cast("double") if target else F.lit(0.0)
    rows = df.select(F.expr(key).alias("k"), y.alias("_y"))
    integral = dict(rows.dtypes)["k"] in ("int", "bigint", "smallint", "tinyint")
    rows = rows.withColumn("k", F.col("k").cast("bigint" if integral else "string"))
    grouped = rows.groupBy("k").agg(F.count("*").alias("n"), F.sum("_y").alias("s"), F.sum(F.col("_y") * F.col("_y")).alias("ss"))
    totals = None
    if kind in STORED_SQL:
        total = rows.agg(F.count("*").alias("n"), F.avg("_y").alias("m"), F.var_samp("_y").alias("v")).first()
        totals = {"N": float(total.n), "mu": total.m or 0.0, "var": total.v or 0.0}
    return _store(grouped, name, kind, key, path, integral, totals)


DIGITS = {"binary": 2, "base_n": 3, "gray": 2}
STORED_KINDS = {"ordinal", "label", *STORED_SQL, *DIGITS}


def _store(grouped: DataFrame, name: str, kind: str, key: str, path: str, integral: bool, totals: dict[str, float] | None) -> EncoderSpec:
    """grouped: (k, n, s, ss), one row per key; totals: N, mu, var of training, which codes do not need."""
    spark = grouped.sparkSession
    default: list[float | None] = [0.0]
    if kind in STORED_SQL:
        expression = re.sub(r"\b(N|mu|var)\b", lambda m: number(totals[m.group()]), STORED_SQL[kind])
        table = grouped.select("k", F.expr(expression).cast("double").alias("v1"))
        default = [0.0 if kind in ("frequency", "woe") else totals["mu"]]
    else:
        placed = cut(grouped.select("k").repartitionByRange(F.col("k").asc_nulls_last()).sortWithinPartitions(F.col("k").asc_nulls_last()).withColumn("_p", F.spark_partition_id()))
        counts = sorted((r["_p"], r["n"]) for r in placed.groupBy("_p").agg(F.count("*").alias("n")).collect())  # one row a partition
        starts, upto = [], 0
        for p, n in counts:
            starts.append((p, upto))
            upto += n
        offsets = spark.createDataFrame(starts, "_p int, _o bigint")
        own = W.partitionBy("_p").orderBy(F.col("k").asc_nulls_last())
        ranked = placed.withColumn("_r", F.row_number().over(own)).join(F.broadcast(offsets), "_p").select("k", (F.col("_o") + F.col("_r")).alias("_r"))
        if kind in DIGITS:
            m = _places(upto, DIGITS[kind])
            code = "_r ^ shiftright(_r, 1)" if kind == "gray" else "_r"
            table = ranked.select("k", *(F.expr(f"CAST(({code}) div {DIGITS[kind] ** (m - 1 - j)} % {DIGITS[kind]} AS DOUBLE)").alias(f"v{j + 1}") for j in range(m)))
            default = [0.0] * m
        else:
            table = ranked.select("k", (F.col("_r") - 1).cast("double").alias("v1"))
            default = [-1.0 if kind == "ordinal" else None]
    table.write.mode("overwrite").parquet(path)
    n = spark.read.parquet(path).count()
    return EncoderSpec(name, kind, key, tuple(f"{name}_v{j + 1}" for j in range(len(default))), (), tuple(default), False, "bigint" if integral else "string", stored=path, keys=n)


def embedding(vectors: DataFrame, name: str, key: str, id_col: str, vector_col: str, dim: int | None = None) -> EncoderSpec:
    """A learned vector per key, from a table of vectors (checked to be of driver size)."""
    rows = vectors.select(F.col(id_col).alias("k"), F.col(vector_col).alias("v")).limit(MAX_KEYS + 1).collect()
    if len(rows) > MAX_KEYS:
        raise ValueError("too many vectors")
    dim = dim or max((len(r.v) for r in rows), default=0)
    values = tuple((r.k, tuple(float(x) for x in r.v[:dim]), 1) for r in sorted(rows, key=lambda r: _sorted_key(r.k)))
    return EncoderSpec(name, "embedding", key, tuple(f"{name}_v{j + 1}" for j in range(dim)), values, (0.0,) * dim, False, "bigint" if rows and isinstance(rows[0].k, int) else "string")


# ---- forms that training uses: a row must not see its own target ----


def leave_one_out_training(df: DataFrame, key: str, y: str) -> DataFrame:
    """Adds loo: the mean target of the other rows of the key; the overall mean for singletons. One aggregate joined back."""
    sums = df.groupBy(F.expr(key).alias("_g")).agg(F.sum(F.expr(y)).alias("_s"), F.count("*").alias("_n"))
    mean = df.agg(F.avg(F.expr(y)).alias("_m"))
    joined = df.withColumn("_k", F.expr(key)).join(sums, F.col("_k").eqNullSafe(F.col("_g")), "left").crossJoin(F.broadcast(mean))
    return joined.withColumn("loo", F.when(F.col("_n") > 1, (F.col("_s") - F.expr(y)) / (F.col("_n") - 1)).otherwise(F.col("_m"))).drop("_k", "_g", "_s", "_n", "_m")


def catboost_training(df: DataFrame, key: str, y: str, order: list[str], a: float = 1.0) -> DataFrame:
    """Adds cb: smoothed mean of the target over earlier rows of the key.

    Rows are sorted by (key, order) into range partitions, so a frequent key spreads over several: a row adds what its partition has before it
    to what the key has in the partitions before.
    """
    placed = df.withColumns({"_k": F.expr(key), "_y": F.expr(y).cast("double")}).repartitionByRange(F.col("_k"), *order).withColumn("_p", F.spark_partition_id())
    placed = cut(placed)
    totals = placed.groupBy(F.col("_k").alias("_g"), F.col("_p").alias("_q")).agg(F.sum("_y").alias("_s"), F.count("*").alias("_n"))
    earlier = W.partitionBy("_g").orderBy("_q").rowsBetween(W.unboundedPreceding, -1)  # at most one row a partition
    totals = totals.select("_g", "_q", F.coalesce(F.sum("_s").over(earlier), F.lit(0.0)).alias("_s"), F.coalesce(F.sum("_n").over(earlier), F.lit(0)).alias("_n"))
    mean = placed.agg(F.avg("_y").alias("_m"))
    inside = W.partitionBy("_k", "_p").orderBy(*order).rowsBetween(W.unboundedPreceding, -1)
    own = placed.withColumns({"_a": F.coalesce(F.sum("_y").over(inside), F.lit(0.0)), "_b": F.count(F.lit(1)).over(inside)})
    joined = own.join(totals, F.col("_k").eqNullSafe(F.col("_g")) & (F.col("_p") == F.col("_q"))).crossJoin(F.broadcast(mean))
    return joined.select(*(F.col(f"`{c}`") for c in df.columns), ((F.col("_s") + F.col("_a") + a * F.col("_m")) / (F.col("_n") + F.col("_b") + a)).alias("cb"))
