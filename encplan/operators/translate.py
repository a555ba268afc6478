"""Translation of a pipeline into one relational query.

Each encoder becomes CASE expressions, a left join with its mapping table (element or array layout), a literal map, or part of a composite
join; numeric operators and the model become expressions.  Joins keep T's row count and order of appearance, so all of them sit between
one scan and one select.  ``to_dataframe`` and ``to_sql`` use the same fragments.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.problem import TranslationPlan
from ..spec import EncoderSpec, PipelineGraph, number, text_literal
from . import mapping
from .models import prediction_sql

CASE_LIMIT = 40_000  # branches of one query: with more, parsing and compiling it takes longer than most runs
CODE_BUDGET = 60  # joins * 4 + looked-up columns that share one generated method
ALGORITHMS = ("broadcast", "shuffle_hash", "merge", "nested_loop")


@dataclass
class Fragment:
    """Tables to join (alias, frame, pairs of key expression and table column, null-safe flags) and columns to add after."""

    joins: list = field(default_factory=list)
    outputs: dict[str, str] = field(default_factory=dict)


def key_sql(spec: EncoderSpec) -> str:
    return f"CAST({spec.key} AS {'BIGINT' if spec.key_type == 'bigint' else 'STRING'})"


def case_sql(spec: EncoderSpec) -> list[str]:
    """One CASE per output; branches by descending training frequency (see ``case_branches``); branches that give the default are left out."""
    if spec.formula:
        return [f"({f})" for f in spec.formula]
    if spec.stored:
        raise ValueError(f"encoder {spec.name} has {spec.nuv} stored keys: it can only be joined")
    out = []
    for j in range(spec.width):
        branches = [f"WHEN {test} THEN {value}" for test, value in case_branches(spec, j)]
        out.append(f"(CASE {' '.join(branches)} ELSE {number(spec.default[j])} END)" if branches else f"({number(spec.default[j])})")
    return out


RUN = 3  # neighbouring integer keys from which one branch is written for all


def case_branches(spec: EncoderSpec, j: int) -> list[tuple[str, str]]:
    """(test, value) of output j. Integer keys without a gap whose values are equal, or rise by one with the key, share a branch: codes of
    a dense key need one, however many keys there are. A value that rises is its key plus a whole number, exact below 2^53."""
    default, key = spec.default[j], key_sql(spec)
    rows = [(k, v[j], n) for k, v, n in spec.rows if default is None or v[j] != default]
    runs: list[list] = []  # [first key, last key, first value, step, training count]
    for k, x, n in sorted((r for r in rows if r[0] is not None), key=lambda r: r[0]) if spec.key_type == "bigint" else ():
        whole = x is not None and float(x).is_integer() and max(abs(k), abs(x)) < 1 << 53
        last = runs[-1] if runs else None
        if last and k == last[1] + 1:
            size = last[1] - last[0] + 1
            steps = [d for d in (0, 1) if (size == 1 or last[3] == d) and x is not None and x == last[2] + d * size and (d == 0 or whole and last[5])]
            if steps:
                last[1], last[3], last[4] = k, steps[0], last[4] + n
                continue
        runs.append([k, k, x, 0, n, whole])
    out = []
    for first, last, x, step, n, _ in runs:
        if last - first + 1 < RUN:
            out += [(n, f"{key} = {text_literal(k)}", number(x + step * (k - first) if step else x)) for k in range(first, last + 1)]
        else:
            value = f"CAST({key} AS DOUBLE) + {number(x - first)}" if step else number(x)
            out.append((n, f"{key} >= {first} AND {key} <= {last}", value))
    covered = spec.key_type == "bigint"
    for k, x, n in rows:
        if k is None or not covered:
            out.append((n, f"{spec.key} IS NULL" if k is None else f"{key} = {text_literal(k)}", number(x)))
    return [(test, value) for _, test, value in sorted(out, key=lambda b: -b[0])]


def written_branches(specs, approach: str = "case") -> int:
    """WHENs (or entries of a literal map) that a query would have, over all output columns."""
    n = sum(s.nuv * s.width for s in specs if s.stored)  # they cannot be written at all
    if approach == "map":
        return n + sum(1 for s in specs for _, v, _ in s.rows for j, x in enumerate(v) if s.default[j] is None or x != s.default[j])
    return n + sum(len(case_branches(s, j)) for s in specs if not s.formula for j in range(s.width))


def plan_branches(graph: PipelineGraph, plan: TranslationPlan) -> int:
    """``written_branches`` of a plan's CASEs and literal maps."""
    how = {m: g.approach for g in plan.groups for m in g.members}
    return sum(written_branches([e], how[e.name]) for e in graph.encoders if how.get(e.name) in ("case", "map"))


def check_branches(graph: PipelineGraph, plan: TranslationPlan) -> None:
    """Refuses a plan whose CASEs and map literals would make a text that no engine should be given, before it is written."""
    n = plan_branches(graph, plan)
    if n > CASE_LIMIT:
        raise ValueError(f"{n} CASE branches are over the limit of {CASE_LIMIT}: join these encoders")


def literal_map_sql(spec: EncoderSpec) -> list[str]:
    """element_at over a map literal: the nearest built-in to a compiled look-up function."""
    out = []
    for j in range(spec.width):
        pairs = ", ".join(f"{text_literal(k)}, {number(v[j])}" for k, v, _ in spec.rows if k is not None)
        hit = f"element_at(map({pairs}), {key_sql(spec)})" if pairs else "CAST(NULL AS DOUBLE)"
        nulls = [v[j] for k, v, _ in spec.rows if k is None]
        null_value = number(nulls[0]) if nulls else number(spec.default[j])
        out.append(f"(CASE WHEN {spec.key} IS NULL THEN {null_value} ELSE coalesce({hit}, {number(spec.default[j])}) END)")
    return out


def fragment(spark: SparkSession, specs: list[EncoderSpec], approach: str, alias: str, store: mapping.MappingStore | None = None) -> Fragment:
    store = store or mapping.default_store(spark)
    if len(specs) == 1 and specs[0].formula:
        approach = "case"
    if approach == "case":
        return Fragment([], {o: e for s in specs for o, e in zip(s.outputs, case_sql(s), strict=True)})
    if approach == "map":
        return Fragment([], {o: e for s in specs for o, e in zip(s.outputs, literal_map_sql(s), strict=True)})
    fall_back = lambda column, d: f"coalesce({column}, {number(d)})" if d is not None else column
    if approach in ("array", "separate"):
        (s,) = specs
        frame = store.element(s)
        if approach == "array":
            frame = frame.select(F.col("k").alias(f"{alias}_k"), F.array(*(f"v{j + 1}" for j in range(s.width))).alias(f"{alias}_v"))
            outputs = {o: fall_back(f"element_at({alias}_v, {j + 1})", s.default[j]) for j, o in enumerate(s.outputs)}
        else:
            frame = frame.select(F.col("k").alias(f"{alias}_k"), *(F.col(f"v{j + 1}").alias(f"{alias}_v{j + 1}") for j in range(s.width)))
            outputs = {o: fall_back(f"{alias}_v{j + 1}", s.default[j]) for j, o in enumerate(s.outputs)}
        return Fragment([(alias, frame, [(key_sql(s), f"{alias}_k", s.has_null or bool(s.stored))], s.table_bytes())], outputs)
    if approach == "composite":
        frame = store.product(specs)
        frame = frame.select(*(F.col(c).alias(f"{alias}_{c}") for c in frame.columns))
        pairs = [(key_sql(s), f"{alias}_{s.name}_k", s.has_null) for s in specs]
        outputs = {o: fall_back(f"{alias}_{s.name}_v{j + 1}", s.default[j]) for s in specs for j, o in enumerate(s.outputs)}
        return Fragment([(alias, frame, pairs, mapping.product_bytes(specs))], outputs)
    raise ValueError(f"unknown approach {approach}")


def fragments(spark: SparkSession, graph: PipelineGraph, plan: TranslationPlan, store: mapping.MappingStore | None = None) -> list[Fragment]:
    check_branches(graph, plan)
    by_name = {e.name: e for e in graph.encoders}
    return [fragment(spark, [by_name[n] for n in g.members], g.approach, f"g{i}", store) for i, g in enumerate(plan.groups)]


def _hinted(frame: DataFrame, algorithm: str, size: int) -> DataFrame:
    if algorithm in ("broadcast", "nested_loop"):
        if size <= mapping.BROADCAST_LIMIT:
            return F.broadcast(frame)
        if algorithm == "nested_loop":
            raise ValueError(f"a table of {size} bytes is too large to be sent everywhere, which a nested loop needs")
        return frame.hint("shuffle_hash")  # a table over the limit is shuffled instead
    return frame.hint(algorithm)


def prepared(df: DataFrame, graph: PipelineGraph) -> DataFrame:
    """T with the outputs of the numeric operators, which later keys and the model may read."""
    for op in graph.operators:
        df = df.withColumns({o: F.expr(e) for o, e in zip(op.outputs, op.expressions, strict=True)})
    return df


def _probe(rows: DataFrame, join: tuple, algorithm: str) -> DataFrame:
    """One left join; the key columns <alias>_p<i> are there already."""
    alias, frame, pairs, size = join
    test = F.lit(True)
    for i, (_, column, nulls) in enumerate(pairs):
        left, right = F.col(f"{alias}_p{i}"), F.col(column)
        if algorithm == "nested_loop":
            test = test & (left <= right) & (left >= right)  # Spark plans a hash join for any plain equality
        else:
            test = test & (left.eqNullSafe(right) if nulls else left == right)
    return rows.join(_hinted(frame, algorithm, size), test, "left")


def _key_columns(parts: list[Fragment]) -> dict[str, str]:
    return {f"{alias}_p{i}": key for part in parts for alias, _, pairs, _ in part.joins for i, (key, _, _) in enumerate(pairs)}


def encode(df: DataFrame, graph: PipelineGraph, plan: TranslationPlan, algorithm: str = "broadcast", store: mapping.MappingStore | None = None, base: list[str] | None = None) -> DataFrame:
    """T (or its columns ``base``) with every feature of the graph.

    All keys and CASEs are computed in one projection before the first join; a key goes as soon as it has been looked up, so rows
    carry nothing that is not needed any more.
    """
    rows = prepared(df, graph)
    base = list(rows.columns) if base is None else [*base, *(o for op in graph.operators for o in op.outputs if o not in base)]
    parts = fragments(df.sparkSession, graph, plan, store)
    keys = _key_columns(parts)
    done = [F.expr(e).alias(o) for part in parts if not part.joins for o, e in part.outputs.items()]
    names = [o for part in parts if not part.joins for o in part.outputs]
    out = rows.select(*(F.col(f"`{c}`") for c in base), *done, *(F.expr(k).alias(n) for n, k in keys.items()))
    for part in parts:
        for join in part.joins:
            for n in range(len(join[2])):
                keys.pop(f"{join[0]}_p{n}")
            out = _probe(out, join, algorithm).select(*(F.col(f"`{c}`") for c in base), *names, *(F.expr(e).alias(o) for o, e in part.outputs.items()), *keys)
            names += list(part.outputs)
    return out.select(*(F.col(f"`{c}`") for c in base), *graph_outputs(graph))


def graph_outputs(graph: PipelineGraph) -> list[str]:
    return [o for e in graph.encoders for o in e.outputs]


def _scored(df: DataFrame, graph: PipelineGraph, plan: TranslationPlan, algorithm: str, names: list[str], store) -> DataFrame:
    """Linear and logistic models: the weighted sum grows join by join, so that between joins a row is its kept columns, the keys still to be
    looked up, and one number.

    Spark puts a chain of broadcast joins into one method, and one over 8,000 bytes is never compiled.  So after some joins the sum goes through
    a higher-order function, which whole-stage code cannot hold: the chain becomes several methods of a size that the JVM compiles (22 joins at sf0.1:
    2.1 s instead of 5.1 s).
    """
    parts = fragments(df.sparkSession, graph, plan, store)
    weight: dict[str, float] = {}
    for f, w in graph.model.weights:
        weight[f] = weight.get(f, 0.0) + w
    keys = _key_columns(parts)
    encoded = {o for part in parts for o in part.outputs}
    term = lambda f, e: f"{number(weight[f])} * {e}"
    z = [number(graph.model.bias), *(term(f, f) for f in weight if f not in encoded)]
    z += [term(o, e) for part in parts if not part.joins for o, e in part.outputs.items() if o in weight]
    out = prepared(df, graph).select(*names, F.expr(" + ".join(z)).alias("_z"), *(F.expr(k).alias(n) for n, k in keys.items()))
    code = 0
    for part in parts:
        for join in part.joins:
            for n in range(len(join[2])):
                keys.pop(f"{join[0]}_p{n}")
            more = " + ".join(["_z", *(term(o, e) for o, e in part.outputs.items() if o in weight)])
            code += len(part.outputs) + 4
            if code > CODE_BUDGET and keys:
                more, code = f"transform(array({more}), x -> x)[0]", 0
            out = _probe(out, join, algorithm).select(*names, F.expr(more).alias("_z"), *keys)
    link = "1E0 / (1E0 + exp(-_z))" if graph.model.kind == "logistic" else "_z"
    return out.select(*names, F.expr(link).alias("prediction"))


def to_dataframe(df: DataFrame, graph: PipelineGraph, plan: TranslationPlan, algorithm: str = "broadcast", keep: list[str] | None = None, store: mapping.MappingStore | None = None) -> DataFrame:
    """The scored rows: kept columns and ``prediction``, one lazy query."""
    names = list(keep if keep is not None else graph.keep)
    if graph.model.kind in ("linear", "logistic"):
        return _scored(df, graph, plan, algorithm, names, store)
    scored = encode(df, graph, plan, algorithm, store, names)
    return scored.select(*names, F.expr(prediction_sql(graph.model)).alias("prediction"))


def to_sql(spark: SparkSession, table: str, graph: PipelineGraph, plan: TranslationPlan, prefix: str = "encplan", dialect: str = "spark", tables: dict | None = None) -> str:
    """The same as one SQL text over ``table``.

    dialect "spark": mapping tables are registered as temporary views named by the prefix.  Any other: the text has no hints and uses the standard's
    null-safe comparison; the mapping tables, by name, are put into ``tables`` for the caller to load into that engine.
    """
    layers, source = [], table
    for i, op in enumerate(graph.operators):
        layers.append(f"o{i} AS (SELECT *, {', '.join(f'{e} AS {o}' for o, e in zip(op.outputs, op.expressions, strict=True))} FROM {source})")
        source = f"o{i}"
    joins, outputs, small = [], {}, []
    for part in fragments(spark, graph, plan):
        for alias, frame, pairs, size in part.joins:
            view = f"{prefix}_{graph.name}_{alias}"
            if dialect == "spark":
                frame.createOrReplaceTempView(view)
            elif tables is not None:
                tables[view] = frame
            if size <= mapping.BROADCAST_LIMIT:
                small.append(view)
            same = "<=>" if dialect == "spark" else "IS NOT DISTINCT FROM"
            test = " AND ".join(f"{key} {same if nulls else '='} {column}" for key, column, nulls in pairs)
            joins.append(f"LEFT JOIN {view} ON {test}")
        outputs |= part.outputs
    features = ", ".join(["*", *(f"{e} AS {o}" for o, e in outputs.items())])
    hint = f"/*+ BROADCAST({', '.join(small)}) */ " if small and dialect == "spark" else ""
    layers.append(f"encoded AS (SELECT {hint}{features} FROM {source} {' '.join(joins)})")
    return f"WITH {', '.join(layers)} SELECT {', '.join([*graph.keep, f'{prediction_sql(graph.model)} AS prediction'])} FROM encoded"
