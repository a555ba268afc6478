"""Numeric and branching operators as SQL expressions: fitting is one aggregate for all columns, scoring is arithmetic or CASE."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import OperatorSpec, number


def _stats(df: DataFrame, columns: list[str], **aggs):
    row = df.agg(*(f(F.expr(c).cast("double")).alias(f"{n}{i}") for i, c in enumerate(columns) for n, f in aggs.items())).first()
    return [{n: row[f"{n}{i}"] for n in aggs} for i in range(len(columns))]


def exact_quantiles(df: DataFrame, columns: list[str], levels: list[float], buckets: int = 1024) -> list[list[float]]:
    """Exact quantiles (linear between neighbouring values, nulls left out) of several columns, in a few passes of bounded memory.

    Each pass counts the values in equal buckets between the bounds of every wanted rank, for all columns at once, and goes on with the one
    bucket that holds the rank, until that bucket has one value.  What comes to the driver is at most ``buckets`` rows for each open rank.
    """
    x = [F.expr(c).cast("double") for c in columns]
    head = df.agg(*(f(v).alias(f"{n}{i}") for i, v in enumerate(x) for n, f in (("n", F.count), ("a", F.min), ("b", F.max)))).first()
    value: dict[tuple[int, int], float] = {}
    work: dict[tuple[int, float, float], list[tuple[int, int]]] = {}  # (column, low, high) -> (rank, values below low)
    for i in range(len(columns)):
        n, low, high = head[f"n{i}"], head[f"a{i}"], head[f"b{i}"]
        for p in levels if n else ():
            at = p * (n - 1)
            for rank in {math.floor(at), math.ceil(at)}:
                if low == high:
                    value[i, rank] = low
                elif (rank, 0) not in work.setdefault((i, low, high), []):
                    work[i, low, high].append((rank, 0))
    cells = F.explode(F.array(*(F.struct(F.lit(i).alias("c"), v.alias("x")) for i, v in enumerate(x))))
    stacked = df.select(cells.alias("s")).select("s.c", "s.x").where("x IS NOT NULL")
    while work:
        spans = list(work)
        bounds = df.sparkSession.createDataFrame([(j, i, low, high) for j, (i, low, high) in enumerate(spans)], "id int, c2 int, low double, high double")
        inside = (F.col("c") == F.col("c2")) & (F.col("x") >= F.col("low")) & (F.col("x") <= F.col("high"))
        # halves, so that the width of the widest span does not overflow
        bucket = F.least(F.floor((F.col("x") / 2 - F.col("low") / 2) / (F.col("high") / 2 - F.col("low") / 2) * buckets), F.lit(buckets - 1))
        counted = stacked.join(F.broadcast(bounds), inside).groupBy("id", bucket.alias("b")).agg(F.count("*").alias("n"), F.min("x").alias("lo"), F.max("x").alias("hi"))
        found: dict[int, list] = {}
        for r in counted.collect():
            found.setdefault(r.id, []).append((r.b, r.n, r.lo, r.hi))
        following: dict[tuple[int, float, float], list[tuple[int, int]]] = {}
        for j, span in enumerate(spans):
            for rank, below in work[span]:
                for _, n, lo, hi in sorted(found[j]):
                    if rank < below + n:
                        if lo == hi:
                            value[span[0], rank] = lo
                        else:
                            following.setdefault((span[0], lo, hi), []).append((rank, below))
                        break
                    below += n
        work = following
    out = []
    for i in range(len(columns)):
        n, own = head[f"n{i}"], []
        for p in levels:
            at = p * (n - 1)
            low, high = (value[i, math.floor(at)], value[i, math.ceil(at)]) if n else (0.0, 0.0)
            own.append(low + (high - low) * (at - math.floor(at)))
        out.append(own)
    return out


def _spec(kind: str, columns: list[str], prefix: str, expressions: list[str]) -> OperatorSpec:
    return OperatorSpec(kind, tuple(columns), tuple(f"{prefix}{i + 1}" for i in range(len(expressions))), tuple(expressions))


def linear(kind: str, columns: list[str], prefix: str, centre: list[float], scale: list[float]) -> OperatorSpec:
    """(x - centre) / scale; a zero scale counts as one."""
    return _spec(kind, columns, prefix, [f"((CAST({c} AS DOUBLE) - {number(m)}) / {number(s or 1.0)})" for c, m, s in zip(columns, centre, scale, strict=True)])


def standard(df, columns, prefix):
    t = _stats(df, columns, m=F.avg, s=F.stddev_pop)
    return linear("standard", columns, prefix, [x["m"] for x in t], [x["s"] for x in t])


def minmax(df, columns, prefix):
    t = _stats(df, columns, a=F.min, b=F.max)
    return linear("minmax", columns, prefix, [x["a"] for x in t], [x["b"] - x["a"] for x in t])


def maxabs(df, columns, prefix):
    t = _stats(df, columns, b=lambda c: F.max(F.abs(c)))
    return linear("maxabs", columns, prefix, [0.0] * len(columns), [x["b"] for x in t])


def robust(df, columns, prefix):
    t = exact_quantiles(df, list(columns), [0.25, 0.5, 0.75])
    return linear("robust", columns, prefix, [m for _, m, _ in t], [b - a for a, _, b in t])


def log1p(columns, prefix):
    return _spec("log1p", columns, prefix, [f"ln(1E0 + CAST({c} AS DOUBLE))" for c in columns])


def yeo_johnson(columns, prefix, lam: float):
    """Power transform with a given exponent."""

    def one(c):
        x = f"CAST({c} AS DOUBLE)"
        up = f"ln({x} + 1E0)" if lam == 0 else f"(pow({x} + 1E0, {number(lam)}) - 1E0) / {number(lam)}"
        down = f"-ln(1E0 - {x})" if lam == 2 else f"-((pow(1E0 - {x}, {number(2 - lam)}) - 1E0) / {number(2 - lam)})"
        return f"(CASE WHEN {x} >= 0E0 THEN {up} ELSE {down} END)"

    return _spec("yeo_johnson", columns, prefix, [one(c) for c in columns])


def fit_yeo_johnson(df: DataFrame, column: str, prefix: str, grid=(-1.0, -0.5, 0.0, 0.5, 1.0, 1.5, 2.0)) -> OperatorSpec:
    """The exponent of the grid with the largest normal log-likelihood; the whole grid is one aggregate."""
    x = F.expr(column).cast("double")
    slope = F.avg(F.signum(x) * F.log1p(F.abs(x)))
    row = df.agg(slope.alias("g"), *(F.var_pop(F.expr(yeo_johnson([column], "p", g).expressions[0])).alias(f"v{i}") for i, g in enumerate(grid))).first()
    fit = [-0.5 * math.log(max(row[f"v{i}"], 1e-300)) + (g - 1) * row.g for i, g in enumerate(grid)]
    return yeo_johnson([column], prefix, grid[max(range(len(grid)), key=fit.__getitem__)])


def quantile_transform(df, column: str, prefix: str, n: int = 10) -> OperatorSpec:
    """Share of values below, linear between n + 1 exact quantiles."""
    (edges,) = exact_quantiles(df, [column], [i / n for i in range(n + 1)])
    x = f"CAST({column} AS DOUBLE)"
    parts = [f"WHEN {x} <= {number(edges[0])} THEN 0E0"]
    for i in range(n):
        if edges[i + 1] > edges[i]:
            parts.append(f"WHEN {x} <= {number(edges[i + 1])} THEN {number(i / n)} + ({x} - {number(edges[i])}) / {number(edges[i + 1] - edges[i])} / {number(n)}")
    return _spec("quantile_transform", [column], prefix, [f"(CASE {' '.join(parts)} ELSE 1E0 END)"])


def row_norm(columns, prefix, norm: str = "l2"):
    values = [f"CAST({c} AS DOUBLE)" for c in columns]
    if norm == "l2":
        size = "sqrt(" + " + ".join(f"{v} * {v}" for v in values) + ")"
    elif norm == "l1":
        size = "(" + " + ".join(f"abs({v})" for v in values) + ")"
    else:
        size = "greatest(" + ", ".join(f"abs({v})" for v in values) + ")"
    return _spec(f"norm_{norm}", columns, prefix, [f"coalesce({v} / nullif({size}, 0E0), 0E0)" for v in values])


FINE = 1000  # cells of the histogram that one-dimensional k-means works on


def bin_edges(df: DataFrame, columns: list[str], n: int, strategy: str = "uniform") -> list[list[float]]:
    """n + 1 edges for each column; all columns share their passes over df. uniform: equal width; quantile: exact quantiles; kmeans:
    one-dimensional Lloyd on a histogram of ``FINE`` cells."""
    if strategy == "quantile":
        return exact_quantiles(df, columns, [i / n for i in range(n + 1)])
    ends = [(t["a"], t["b"]) for t in _stats(df, columns, a=F.min, b=F.max)]
    if strategy == "uniform":
        return [[low + (high - low) * i / n for i in range(n + 1)] for low, high in ends]
    cells = []
    for i, (c, (low, high)) in enumerate(zip(columns, ends, strict=True)):
        x = F.expr(c).cast("double")
        cells.append(F.struct(F.lit(i).alias("c"), F.least(F.floor((x - low) / ((high - low) / FINE or 1.0)), F.lit(FINE - 1)).alias("b"), x.alias("x")))
    counted = df.select(F.explode(F.array(*cells)).alias("s")).where("s.x IS NOT NULL").groupBy("s.c", "s.b").agg(F.count("*").alias("n"), F.sum("s.x").alias("t")).orderBy("c", "b").collect()
    return [_lloyd([(r.t / r.n, r.n) for r in counted if r.c == i], low, high, n) for i, (low, high) in enumerate(ends)]


def _lloyd(cells: list[tuple[float, int]], low: float, high: float, n: int) -> list[float]:
    centres = [low + (high - low) * (i + 0.5) / n for i in range(n)]
    for _ in range(100):
        sums = [[0.0, 0.0] for _ in centres]
        for v, m in cells:
            j = min(range(n), key=lambda i: abs(centres[i] - v))
            sums[j][0] += v * m
            sums[j][1] += m
        new = sorted(s / m if m else c for (s, m), c in zip(sums, centres, strict=True))
        if max(abs(a - b) for a, b in zip(new, centres, strict=True)) < 1e-12 * max(1.0, abs(high)):
            break
        centres = new
    return [low, *((a + b) / 2 for a, b in zip(centres[:-1], centres[1:], strict=True)), high]


def bin_expression(column: str, edges: list[float]) -> str:
    """Bin number: right-open bins, values outside go to the first or last bin; null stays null."""
    x = f"CAST({column} AS DOUBLE)"
    inner = " ".join(f"WHEN {x} < {number(e)} THEN {i}" for i, e in enumerate(edges[1:-1]))
    return f"(CASE WHEN {column} IS NULL THEN NULL {inner} ELSE {max(len(edges) - 2, 0)} END)"


def kbins(df, columns, prefix, n: int, strategy: str = "uniform"):
    return _spec("kbins", columns, prefix, [bin_expression(c, e) for c, e in zip(columns, bin_edges(df, list(columns), n, strategy), strict=True)])


def binarize(columns, prefix, threshold: float = 0.0):
    return _spec("binarize", columns, prefix, [f"(CASE WHEN CAST({c} AS DOUBLE) > {number(threshold)} THEN 1E0 ELSE 0E0 END)" for c in columns])


def impute(df, columns, prefix, strategy: str = "mean", constant: float = 0.0):
    if strategy == "constant":
        fill = [constant] * len(columns)
    elif strategy == "mode":
        cells = F.explode(F.array(*(F.struct(F.lit(i).alias("c"), F.expr(c).cast("double").alias("x")) for i, c in enumerate(columns))))
        counted = df.select(cells.alias("s")).where("s.x IS NOT NULL").groupBy("s.c", "s.x").agg(F.count("*").alias("n"))
        best = {r.c: r.m.x for r in counted.groupBy("c").agg(F.max(F.struct("n", (-F.col("x")).alias("y"), "x")).alias("m")).collect()}
        fill = [best[i] for i in range(len(columns))]
    elif strategy == "median":
        fill = [q for (q,) in exact_quantiles(df, list(columns), [0.5])]
    else:
        fill = [x["m"] for x in _stats(df, columns, m=F.avg)]
    return _spec(f"impute_{strategy}", columns, prefix, [f"coalesce(CAST({c} AS DOUBLE), {number(v)})" for c, v in zip(columns, fill, strict=True)])
