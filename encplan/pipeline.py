"""Describe, fit, predict: a pipeline as a list of steps, and what it becomes once trained.

    pipeline = Pipeline("demo", [
        Step("impute", ("nullif(l_quantity, 10)",), "q", strategy="median"),
        Step("kbins", ("q",), "b", n=8),          # reads the step before: a chain
        Step("one_hot", ("b",), "e0"),
        Step("frequency", ("p_brand",), "e1"),
        Step("standard", ("l_tax",), "t"),
    ], model="linear")
    fitted = pipeline.fit(train, label="l_extendedprice")
    scored = fitted.predict(rows)

A step reads columns, SQL expressions, or earlier steps by name.  Fitting parses the steps into chains: a step that another one reads is written
into that one's expressions, so that scoring needs no columns in between; steps that nobody reads are the features.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .operators import encoders as E
from .operators import mapping, models
from .operators import numeric as N
from .operators.eligibility import checked_graph
from .operators.translate import encode, to_dataframe
from .plans import cost as C
from .plans import select as S
from .plans.problem import TranslationPlan
from .spec import EncoderSpec, ModelSpec, OperatorSpec, PipelineGraph


class Step:
    """One operator or encoder. ``name`` prefixes its outputs; options go to the operator (encoders: also ``closed``)."""

    def __init__(self, kind: str, columns: tuple[str, ...], name: str, /, **options):
        self.kind, self.columns, self.name, self.options = kind, tuple(columns), name, options
        if kind not in FITS and kind not in E.VALUES and kind != "embedding":
            raise ValueError(f"unknown step {kind}")

    @property
    def is_encoder(self) -> bool:
        return self.kind not in FITS


#: Operators by kind: (df, columns, prefix, options) -> OperatorSpec.
FITS = {
    "standard": lambda d, c, p, o: N.standard(d, c, p),
    "minmax": lambda d, c, p, o: N.minmax(d, c, p),
    "maxabs": lambda d, c, p, o: N.maxabs(d, c, p),
    "robust": lambda d, c, p, o: N.robust(d, c, p),
    "log1p": lambda d, c, p, o: N.log1p(c, p),
    "yeo_johnson": lambda d, c, p, o: N.yeo_johnson(c, p, o["lam"]) if "lam" in o else _together("yeo_johnson", p, [N.fit_yeo_johnson(d, x, p) for x in c]),
    "quantile_transform": lambda d, c, p, o: _together("quantile_transform", p, [N.quantile_transform(d, x, p, **o) for x in c]),
    "row_norm": lambda d, c, p, o: N.row_norm(c, p, **o),
    "kbins": lambda d, c, p, o: N.kbins(d, c, p, **o),
    "binarize": lambda d, c, p, o: N.binarize(c, p, **o),
    "impute": lambda d, c, p, o: N.impute(d, c, p, **o),
}


def _together(kind: str, prefix: str, some: list[OperatorSpec]) -> OperatorSpec:
    expressions = tuple(e for s in some for e in s.expressions)
    return OperatorSpec(kind, tuple(i for s in some for i in s.inputs), tuple(f"{prefix}{i + 1}" for i in range(len(expressions))), expressions)


@dataclass(frozen=True)
class Chain:
    """The way from one column (or key) to its features."""

    feature: str
    steps: tuple[str, ...]
    nuv: int
    outputs: int


@dataclass
class FittedPipeline:
    graph: PipelineGraph
    chain_list: tuple[Chain, ...] = ()
    cache: S.PlanCache = field(default_factory=S.PlanCache)

    def chains(self, spark: SparkSession) -> DataFrame:
        rows = [(c.feature, " > ".join(c.steps), c.nuv, c.outputs) for c in self.chain_list]
        return spark.createDataFrame(rows, "feature string, steps string, nuv bigint, outputs bigint")

    def plan(self, rows: float, strategy: str = "adaptive", costs=None) -> TranslationPlan:
        """The plan for a number of rows; remembered, so that repeated scoring does not choose again."""
        return self.cache.get(self.graph, rows, lambda: S.STRATEGIES[strategy]((costs or C.Analytic(float(rows))).problem(self.graph)), strategy if costs is None else f"{strategy}/{type(costs).__name__}")

    def predict(self, df: DataFrame, plan: TranslationPlan | None = None, rows: float = 1e8, keep: list[str] | None = None, algorithm: str = "broadcast") -> DataFrame:
        """Scored rows, lazily. ``rows``: about how many there are, which the choice of a plan depends on."""
        return to_dataframe(df, self.graph, plan or self.plan(rows), algorithm, keep)

    def closed_on(self, df: DataFrame) -> FittedPipeline:
        """With the domain of every encoder checked against the rows to score."""
        return FittedPipeline(checked_graph(df, self.graph), self.chain_list)

    def store(self, spark: SparkSession, path: str | None = None, plan: TranslationPlan | None = None) -> mapping.MappingStore:
        """Write every mapping table, and the composites of a plan, right after training."""
        store = mapping.MappingStore(spark, path)
        by_name = {e.name: e for e in self.graph.encoders}
        for e in self.graph.encoders:
            if not e.formula:
                store.element(e, always=True)
        for g in plan.of("composite") if plan else ():
            store.product([by_name[m] for m in g.members])
        return store

    def save(self, spark: SparkSession, path: str) -> None:
        mapping.save_graph(spark, self.graph, path)

    @staticmethod
    def load(spark: SparkSession, path: str) -> FittedPipeline:
        return FittedPipeline(mapping.load_graph(spark, path))


class Pipeline:
    """steps, and a model: weights that are given, or a kind ("linear", "logistic", "svm", "tree", "forest", "boosted") fitted on a label."""

    def __init__(self, name: str, steps: list[Step], model: ModelSpec | str = "linear", keep: tuple[str, ...] = ()):
        names = [s.name for s in steps]
        if len(set(names)) != len(names):
            raise ValueError("two steps have one name")
        self.name, self.steps, self.model, self.keep = name, list(steps), model, tuple(keep)

    def _reads(self, step: Step, names: set[str]) -> list[str]:
        return [c for c in step.columns if re.sub(r"\[\d+\]$", "", c) in names]

    def fit(self, df: DataFrame, label: str | None = None, target: str | None = None) -> FittedPipeline:
        """``target``: expression that supervised encoders learn from (default: the label)."""
        target = target or label
        known: dict[str, OperatorSpec] = {}
        path: dict[str, tuple[str, tuple[str, ...]]] = {}  # step -> (feature, kinds so far)
        read = {re.sub(r"\[\d+\]$", "", c) for s in self.steps for c in s.columns}
        operators, wanted, order = [], [], []
        for step in self.steps:
            columns, feature, kinds = [], [], ()
            for c in step.columns:
                base, place = re.sub(r"\[\d+\]$", "", c), re.search(r"\[(\d+)\]$", c)
                if base in known:
                    some = known[base].expressions
                    columns += [some[int(place.group(1)) - 1]] if place else list(some)
                    feature.append(path[base][0])
                    kinds = path[base][1]
                else:
                    columns.append(c)
                    feature.append(c)
            path[step.name] = (", ".join(dict.fromkeys(feature)), (*kinds, step.kind))
            if step.is_encoder:
                if len(columns) != 1:
                    raise ValueError(f"encoder {step.name} needs one key")
                wanted.append((step, columns[0]))
                continue
            known[step.name] = FITS[step.kind](df, columns, step.name, step.options)
            if step.name not in read:
                operators.append(known[step.name])
                order.append(step.name)
        encoders = self._encoders(df, wanted, target)
        chain_list = tuple(Chain(*path[n], 0, len(known[n].outputs)) for n in order) + tuple(Chain(*path[e.name], e.nuv, e.width) for e in encoders)
        graph = PipelineGraph(self.name, tuple(operators), tuple(encoders), ModelSpec("linear"), self.keep)
        if isinstance(self.model, ModelSpec):
            return FittedPipeline(replace(graph, model=self.model), chain_list)
        if label is None:
            raise ValueError("a model can only be fitted on a label")
        plan = S.local_only(C.Analytic(1e6).problem(graph))
        features = graph.features()
        table = encode(df.withColumn("_label", F.expr(label)), graph, plan, base=["_label"]).select("_label", *features)
        if self.model in ("linear", "logistic", "svm"):
            model = models.fit_linear(table, features, "_label", self.model)
        else:
            model = models.fit_trees(table, features, "_label", self.model)
        return FittedPipeline(replace(graph, model=model).pruned(), chain_list)

    def _encoders(self, df: DataFrame, wanted: list[tuple[Step, str]], target: str | None) -> list[EncoderSpec]:
        """All encoders from at most three passes: plain, supervised, and those that need quantiles of the target."""
        out: dict[str, EncoderSpec] = {}
        groups: dict[str, list] = {"plain": [], "supervised": [], "quantile": []}
        for step, key in wanted:
            options = dict(step.options)
            if step.kind == "embedding":
                out[step.name] = replace(E.embedding(options["vectors"], step.name, key, options["id_col"], options["vector_col"], options.get("dim")), closed=options.get("closed", False))
            elif "path" in options:
                out[step.name] = E.fit_stored(df, step.name, step.kind, key, options["path"], target)
            else:
                group = "quantile" if step.kind in ("quantile", "summary") else "supervised" if step.kind in E.SUPERVISED else "plain"
                groups[group].append((step.name, step.kind, key, options))
        if target is None and (groups["supervised"] or groups["quantile"]):
            raise ValueError("supervised encoders need a target")
        for specs in (E.fit_many(df, groups["plain"]), E.fit_many(df, groups["supervised"], target)):
            out |= {s.name: s for s in specs}
        for levels in dict.fromkeys(tuple(o.get("levels", (0.5,) if k == "quantile" else (0.25, 0.5, 0.75))) for _, k, _, o in groups["quantile"]):
            some = [(n, k, c, {x: y for x, y in o.items() if x not in ("levels", "exact")}) for n, k, c, o in groups["quantile"] if tuple(o.get("levels", (0.5,) if k == "quantile" else (0.25, 0.5, 0.75))) == levels]
            exact = all(o.get("exact", True) for _, _, _, o in groups["quantile"])
            out |= {s.name: s for s in E.fit_many(df, some, target, levels, exact)}
        return [out[step.name] for step, _ in wanted]
