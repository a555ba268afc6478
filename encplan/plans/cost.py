"""Costs of CASE expressions and mapping joins: analytic, learned from profiled joins, and Catalyst's own estimate."""

from __future__ import annotations

import math
from dataclasses import dataclass, replace

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import mapping
from ..spec import EncoderSpec, PipelineGraph
from .problem import PlanProblem, TranslationPlan


@dataclass(frozen=True)
class Analytic:
    """Closed form with a few constants; by default in units of one hash probe of one row.

    join(G) = start + rows * (probe + extra_key * (keys - 1) + column * outputs) + build * product + sent * bytes;   infinite above the capacity.
    case(e) = rows * branch * (mean of tested branches, summed over output columns + tests inside the key's own expression, which every output column
    evaluates) , times ``slow`` beyond ``jit_branches`` (long chains miss the instruction cache), + compile * branches.

    The defaults are ratios measured with ``session.SETTINGS``; ``calibrated`` measures them anew, in seconds, from profiled joins and CASEs.
    """

    rows: float
    start: float = 1e6
    probe: float = 1.0
    extra_key: float = 0.25
    column: float = 0.12
    build: float = 6.0
    sent: float = 0.02
    branch: float = 0.12
    slow: float = 2.0
    jit_branches: int = 128
    compile: float = 4e3
    capacity: int = mapping.PRODUCT_LIMIT

    @staticmethod
    def calibrated(stats: DataFrame | list, rows: float) -> Analytic:
        """Least squares of relative errors over profile rows (see ``profile``): start, probe, column, extra key, build and branch, in seconds."""
        data = stats.collect() if isinstance(stats, DataFrame) else stats
        x, y = [], []
        for r in data:
            join = r.algo != "case"
            x.append([1.0, float(r.rows), r.rows * join, r.rows * r.m * join, r.rows * (r.n_keys - 1) * join, r.entries * join, r.work * (not join)])
            y.append(max(r.seconds, 1e-4))
        a, scale = np.array(x), np.array(y)
        free, constant = list(range(a.shape[1])), np.zeros(a.shape[1])
        while free:  # constants cannot be negative: those that come out so are dropped
            got = np.linalg.lstsq(a[:, free] / scale[:, None], np.ones(len(y)), rcond=None)[0]
            if (got >= 0).all():
                constant[free] = got
                break
            free = [f for f, g in zip(free, got, strict=True) if g >= 0]
        _, _, probe, column, extra, build, branch = constant.tolist()
        probe = probe or 1e-9
        own = Analytic(rows)
        unit = probe / own.probe  # seconds of what the default counts as one
        return Analytic(rows, own.start * unit, probe, extra or own.extra_key * unit, column or own.column * unit, build or own.build * unit, own.sent * unit, branch or own.branch * unit, compile=own.compile * unit)

    def at(self, rows: float) -> Analytic:
        return replace(self, rows=float(rows))

    def join(self, specs: list[EncoderSpec]) -> float:
        if any(s.formula for s in specs):
            return math.inf
        n = mapping.product_rows(specs)
        size = n * sum(s.key_bytes + 8 * s.width + 16 for s in specs)
        probe = self.probe + self.column * sum(s.width for s in specs)
        if n > self.capacity or size > mapping.BROADCAST_LIMIT:
            # a single table over the limit is shuffled with T, which costs several probes a row; a composite is not built at all
            return math.inf if len(specs) > 1 else self.start + self.rows * probe * 8 + self.build * n
        return self.start + self.rows * (probe + self.extra_key * (len(specs) - 1)) + self.build * n + self.sent * size

    def case(self, spec: EncoderSpec) -> float:
        if spec.formula or spec.stored:
            return self.rows * self.probe * spec.width if spec.formula else math.inf
        branches = case_branches(spec)
        factor = self.slow if branches > self.jit_branches else 1.0
        tested = tested_branches(spec) + spec.width * spec.key.count("WHEN") / 2
        return self.rows * self.branch * factor * tested + self.compile * branches

    def problem(self, graph: PipelineGraph) -> PlanProblem:
        return PlanProblem(graph.encoders, self.case, self.join)


def refused(specs: list[EncoderSpec], capacity: int) -> bool:
    """Whether a composite has too many rows or bytes to be built."""
    return len(specs) > 1 and (mapping.product_rows(specs) > capacity or mapping.product_bytes(specs) > mapping.BROADCAST_LIMIT)


def case_branches(spec: EncoderSpec) -> int:
    """WHENs over all output columns; values equal to the default need none."""
    return sum(1 for _, v, _ in spec.rows for j, x in enumerate(v) if x != spec.default[j])


def tested_branches(spec: EncoderSpec) -> float:
    """Expected tests per row, summed over output columns, with branches in order of frequency."""
    total = max(sum(n for _, _, n in spec.rows), 1)
    out = 0.0
    ordered = spec.by_frequency()
    for j in range(spec.width):
        tested, left = 0, total
        for _, v, n in ordered:
            if v[j] != spec.default[j]:
                tested += left
                left -= n
        out += tested / total
    return out


def gain(plan: TranslationPlan, separate: TranslationPlan) -> float:
    return separate.cost - plan.cost


def terms(graph: PipelineGraph, plan: TranslationPlan) -> dict[str, int]:
    """Probes per row and table entries of a plan: what its time is made of."""
    nuv = {e.name: max(e.nuv, 1) for e in graph.encoders}
    joins = [g for g in plan.groups if g.approach not in ("case", "map")]
    entries = 0
    for g in joins:
        n = 1
        for m in g.members:
            n *= nuv[m]
        entries += n
    return {"probes": len(joins), "entries": entries, "cases": sum(len(g.members) for g in plan.groups if g.approach == "case")}


def group_size_curve(u: int, n: int, rows: float, probe: float = 1.0, build: float = 6.0) -> list[tuple[int, float]]:
    """(group size, cost) of n encoders with u keys each in equal groups: fewer probes against larger tables."""
    return [(size, probe * rows * n / size + build * (n / size) * float(u) ** size) for size in range(1, n + 1)]


# ---- learned ----

FEATURES = ("1", "log_rows", "log_entries", "n_keys", "m", "key_bytes", "is_case", "case_log_work")


def features(rows: float, entries: float, n_keys: int, m: int, key_bytes: float, is_case: bool, work: float) -> list[float]:
    return [1.0, math.log(max(rows, 1)), math.log(max(entries, 1)) * (not is_case), n_keys * 1.0, m / 10, key_bytes / 16, float(is_case), math.log(max(work, 1)) * is_case]


@dataclass
class Learned:
    """Log-linear regression of seconds, fitted once on profiled joins; a whole matrix of groups is one product."""

    coefficients: np.ndarray
    rows: float
    capacity: int = mapping.PRODUCT_LIMIT

    @staticmethod
    def fit(stats: DataFrame, rows: float) -> Learned:
        """stats: profile rows (see ``profile``), one per measurement."""
        data = stats.collect()
        x = np.array([features(r.rows, r.entries, r.n_keys, r.m, r.key_bytes, r.algo == "case", r.work) for r in data])
        y = np.log(np.array([max(r.seconds, 1e-4) for r in data]))
        ridge = 1e-3 * np.eye(x.shape[1])
        return Learned(np.linalg.solve(x.T @ x + ridge, x.T @ y), rows)

    def predict(self, x: np.ndarray) -> np.ndarray:
        return np.exp(x @ self.coefficients)

    def join(self, specs: list[EncoderSpec]) -> float:
        n = mapping.product_rows(specs)
        if any(s.formula for s in specs) or refused(specs, self.capacity):
            return math.inf
        x = features(self.rows, n, len(specs), sum(s.width for s in specs), sum(s.key_bytes for s in specs), False, 0)
        return float(self.predict(np.array([x]))[0])

    def case(self, spec: EncoderSpec) -> float:
        if spec.stored:
            return math.inf
        x = features(self.rows, 1, 1, spec.width, spec.key_bytes, True, tested_branches(spec) * self.rows)
        return float(self.predict(np.array([x]))[0])

    def problem(self, graph: PipelineGraph) -> PlanProblem:
        return PlanProblem(graph.encoders, self.case, self.join)


PROFILE_SCHEMA = "rows bigint, entries bigint, n_keys int, key_bytes int, m int, algo string, work double, run int, seconds double"


def profile(spark: SparkSession, rows_grid=(100_000, 400_000), nuv_grid=(4, 64, 1024), widths=(1, 4), keys_grid=(1, 2), runs: int = 2, case_limit: int = 64) -> DataFrame:
    """Time joins and CASEs over generated tables into the noop sink: once for each deployment."""
    import time

    from ..operators.translate import encode
    from ..sources.tables import run_noop
    from ..spec import ModelSpec
    from .problem import Group

    out = []
    for rows in rows_grid:
        base = spark.range(rows).select(*(F.expr(f"concat('k', id * {2 * i + 7} % 1048573)").alias(f"c{i}") for i in range(2)))
        base = base.persist()
        run_noop(base)
        for nuv in nuv_grid:
            for width in widths:
                for n_keys in keys_grid:
                    specs = []
                    for i in range(n_keys):
                        table = tuple((f"k{v}", tuple(float(v + j + 1) for j in range(width)), 1) for v in range(nuv))
                        key = f"concat('k', CAST(substring(c{i}, 2, 9) AS BIGINT) % {nuv})"
                        specs.append(EncoderSpec(f"e{i}", "profile", key, tuple(f"e{i}_v{j + 1}" for j in range(width)), table, (0.0,) * width, True))
                    ways = [("composite" if n_keys > 1 else "separate", "join")] + ([("case", "case")] if n_keys == 1 and nuv <= case_limit else [])
                    if mapping.product_rows(specs) > mapping.PRODUCT_LIMIT:
                        continue
                    for approach, algo in ways:
                        graph = PipelineGraph("profile", (), tuple(specs), ModelSpec("linear"))
                        plan = TranslationPlan((Group(tuple(s.name for s in specs), approach),))
                        for run in range(runs):
                            frame = encode(base, graph, plan).select(*(o for s in specs for o in s.outputs))
                            began = time.perf_counter()
                            run_noop(frame)
                            seconds = time.perf_counter() - began
                            out.append((rows, mapping.product_rows(specs), n_keys, sum(s.key_bytes for s in specs), width * n_keys, algo, float(sum(tested_branches(s) for s in specs) * rows), run, seconds))
        base.unpersist()
    return spark.createDataFrame(out, PROFILE_SCHEMA)


# ---- Catalyst ----


@dataclass
class CatalystCost:
    """The optimiser's own estimate as a planner's input: bytes that a group's query reads and makes, by Catalyst's statistics.

    A join is charged what the optimiser thinks comes out of it, with table statistics in place (``cbo``); a CASE adds only its output columns to T's
    rows and so looks nearly free.  It is here to be compared with: it knows nothing of branches tested or of hash tables.
    """

    df: DataFrame
    capacity: int = mapping.PRODUCT_LIMIT

    def _bytes(self, specs: list[EncoderSpec], approach: str) -> float:
        from ..operators.translate import encode
        from ..spec import ModelSpec
        from .problem import Group

        graph = PipelineGraph("estimate", (), tuple(specs), ModelSpec("linear"))
        plan = TranslationPlan((Group(tuple(s.name for s in specs), approach),))
        return catalyst_bytes(encode(self.df, graph, plan, base=[]))

    def join(self, specs: list[EncoderSpec]) -> float:
        n = mapping.product_rows(specs)
        if any(s.formula for s in specs) or refused(specs, self.capacity):
            return math.inf
        if len(specs) > 1:
            # the product is not built to be estimated: one probe with the first table, and the product's own bytes
            return self._bytes(specs[:1], "separate") / max(specs[0].table_bytes(), 1) * n + n * sum(s.key_bytes + 8 * s.width + 16 for s in specs)
        return self._bytes(specs, "separate")

    def case(self, spec: EncoderSpec) -> float:
        return math.inf if spec.stored else self._bytes([spec], "case")

    def problem(self, graph: PipelineGraph) -> PlanProblem:
        return PlanProblem(graph.encoders, self.case, self.join)


def catalyst_bytes(df: DataFrame) -> float:
    """The optimiser's size estimate of a query. Without table statistics it multiplies sizes at every join, so it ranks plans badly."""
    return float(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))


def catalyst_text(df: DataFrame) -> str:
    return df._sc._jvm.PythonSQLUtils.explainString(df._jdf.queryExecution(), "cost")


def accuracy(stats: DataFrame, estimate: str = "estimate", actual: str = "actual", group: str = "workload") -> DataFrame:
    """mae, r2, and the mean over workloads of the median Q-error, as one row."""
    e, a = F.col(estimate), F.col(actual)
    q = stats.withColumn("_q", F.greatest(e / a, a / e))
    medians = q.groupBy(group).agg(F.percentile("_q", 0.5).alias("_m")).agg(F.avg("_m").alias("mean_median_q"))
    mean = stats.agg(F.avg(a).alias("_mean"))
    errors = stats.crossJoin(F.broadcast(mean)).agg(F.avg(F.abs(e - a)).alias("mae"), (1 - F.sum((e - a) ** 2) / F.sum((a - F.col("_mean")) ** 2)).alias("r2"))
    return errors.crossJoin(medians)
