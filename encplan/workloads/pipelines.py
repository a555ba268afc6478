"""The fraud example (w0) and eight scoring pipelines (w1 .. w8) on the given tables, with fixed weights.

A pipeline is a rule: numeric operators, encoders as (kind, key), binned columns, and weights by place.  ``graph`` fits it on a table in a few
aggregations, however many encoders it has; ``oracle`` says the same in DuckDB's SQL, from the rule and not from the translation.
"""

from __future__ import annotations

import re
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..pipeline import FittedPipeline, Pipeline, Step
from ..sources.tables import WIDE_SQL, derived, joined, read, wide
from ..spec import ModelSpec, PipelineGraph
from ..storage import stored


def weight(place: int, j: int) -> float:
    """Weight of output j of the place-th step."""
    return ((place * 37 + j * 11) % 19 - 9) / 10


@dataclass(frozen=True)
class Rule:
    name: str
    numeric: tuple[tuple[str, tuple[str, ...]], ...] = ()  # (operator, columns)
    encoders: tuple[tuple[str, str], ...] = ()  # (kind, key expression)
    bins: tuple[tuple[str, int], ...] = ()  # (column, number of uniform bins), each one-hot encoded
    model: str = "linear"
    keep: tuple[str, ...] = ("l_returnflag", "l_linestatus")
    tags: tuple[str, ...] = field(default=())


def ohe(*keys):
    return tuple(("one_hot", k) for k in keys)


def le(*keys):
    return tuple(("label", k) for k in keys)


_W6_NUMERIC = ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "o_totalprice", "c_acctbal", "s_acctbal", "p_retailprice", "unit_price", "revenue", "charge", "order_share", "ship_days")
_SMALL = ("l_linestatus", "l_returnflag", "o_orderstatus", "o_orderpriority", "c_mktsegment", "c_region", "s_region", "p_type", "l_linenumber", "tax", "disc", "ship_year", "ship_quarter", "ship_month", "ship_dow", "order_year", "order_quarter", "order_month", "order_dow", "word1", "word2", "size10")

ENTITIES = ("o_custkey", "l_partkey", "l_suppkey", "l_orderkey", "p_brand", "c_nation")
ENTITY_STATS = tuple((f, m, k) for k in ENTITIES for m in ("l_quantity", "l_extendedprice", "l_discount", "l_tax") for f in ("avg", "min", "max"))
LOGS = ("l_quantity", "l_extendedprice", "o_totalprice", "p_retailprice", "unit_price", "revenue", "charge", "order_share", "p_size", "l_linenumber")

RULES = {
    "w0": Rule("w0", (("standard", ("value",)),), (("ordinal", "user_id"), ("frequency", "CAST(get_json_object(props, '$.k') AS BIGINT)"), ("frequency", "event_type"), ("one_hot", "CASE WHEN hour(ts) < 12 THEN 'am' ELSE 'pm' END")), model="logistic", keep=("event_id",)),
    "w1": Rule("w1", (("standard", ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "p_retailprice")),), (*ohe("l_returnflag"), ("frequency", "p_brand"), ("frequency", "p_size"))),
    "w2": Rule("w2", (), ohe("l_returnflag", "o_orderstatus", "o_orderpriority", "c_mktsegment", "p_type", "l_linenumber", "tax", "ship_month"), (("l_extendedprice", 20),)),
    "w3": Rule("w3", (), ohe("l_linestatus", "l_returnflag", "o_orderstatus", "o_orderpriority", "c_mktsegment", "p_type", "p_brand", "c_nation"), (("l_extendedprice", 5), ("o_totalprice", 8), ("c_acctbal", 10), ("s_acctbal", 16), ("p_retailprice", 20), ("l_quantity", 40))),
    "w4": Rule("w4", (("standard", ("l_quantity", "l_extendedprice", "o_totalprice")),), le("l_linestatus", "l_returnflag", "o_orderstatus", "o_orderpriority", "c_mktsegment", "p_type", "c_region", "p_brand", "c_nation", "p_size", "l_suppkey")),
    "w5": Rule("w5", (("minmax", ("l_quantity", "l_extendedprice", "o_totalprice", "c_acctbal", "p_retailprice")),), ohe("l_linestatus", "l_returnflag", "o_orderstatus", "o_orderpriority", "c_mktsegment", "c_region", "p_type", "l_linenumber", "tax", "disc", "ship_month") + le("p_name", "l_suppkey", "l_partkey", "o_custkey", "ship_day", "p_size")),
    "w6": Rule("w6", (("standard", _W6_NUMERIC),), ohe("l_returnflag", "o_orderstatus", "o_orderpriority", "c_mktsegment", "p_type", "l_linenumber", "c_region") + tuple(("binary", k) for k in ("o_custkey", "l_partkey", "l_suppkey", "order_date", "ship_date", "p_name", "p_size", "c_nation", "p_brand")) + le("l_orderkey", "brand_type", "s_nation", "ship_day")),
    "w7": Rule("w7", (), ohe(*_SMALL)),
}


def _w8() -> Rule:
    """The widest: 95 numeric features (72 of them averages and extremes over entities), 53 one-hot and 14 label encoders."""
    stats = tuple(f"{f}_{m}_{k}" for f, m, k in ENTITY_STATS)
    logs = tuple(f"log_{c}" for c in LOGS)
    numeric = _W6_NUMERIC + stats + logs
    crosses = [(a, b) for i, a in enumerate(_SMALL[:10]) for b in _SMALL[i + 1 : 10]][:31]
    keys = ohe(*_SMALL) + tuple(("one_hot", f"concat({a}, '/', {b})") for a, b in crosses)
    mid = le("p_brand", "c_nation", "s_nation", "p_size", "p_name", "ship_day", "order_day", "l_suppkey", "o_custkey", "l_partkey", "ship_date", "order_date", "concat(p_brand, '/', c_region)", "concat(c_nation, '/', l_returnflag)")
    return Rule("w8", (("kbins10", numeric[:46]), ("standard", numeric[46:])), keys + mid)


RULES["w8"] = _w8()


SENT_ENTITIES = 200_000  # entities whose averages and extremes are broadcast: some 30 MB


def exact_avg(column: str):
    """Average whose sum is added up in decimals of 18 places: the same in any order of rows, so that a value on a bin's edge stays on its side."""
    x = F.col(column)
    return F.sum(x.cast("decimal(38,18)")).cast("double") / F.count(x)


def scoring_table(spark: SparkSession, sf_dir: str, rule: Rule) -> DataFrame:
    if rule.name == "w0":
        return read(spark, sf_dir, "events")
    if rule.name != "w8":
        return wide(spark, sf_dir)
    # a feature table of this width is stored: each entity aggregate and each fitting pass would compute the joins anew
    rows = stored(joined(spark, sf_dir))
    fs = {"avg": exact_avg, "min": F.min, "max": F.max}
    tables = []
    for key in ENTITIES:
        # one aggregate per entity, joined back: a window over a hot entity would hold all its rows in one task
        own = stored(rows.groupBy(key).agg(*(fs[f](m).alias(f"{f}_{m}_{k}") for f, m, k in ENTITY_STATS if k == key)))
        tables.append((own.count(), key, own))
    for n, key, own in sorted(tables, key=lambda t: -t[0]):  # those that deal out all rows come first, while rows are narrow
        rows = rows.join(F.broadcast(own) if n <= SENT_ENTITIES else own, key)
    rows = derived(stored(rows))
    return rows.withColumns({f"log_{c}": F.log1p(F.col(c).cast("double")) for c in LOGS})


#: Keys that new rows may bring new values of; all others have a domain that is fixed by the schema of the given tables.
OPEN_KEYS = frozenset({"user_id", "o_custkey", "l_partkey", "l_suppkey", "l_orderkey", "order_date", "ship_date", "p_name"})


def steps(rule: Rule, closed: bool | None = None) -> list[Step]:
    """The rule as a pipeline's steps. closed: None as declared by ``OPEN_KEYS``, else the same for all encoders."""
    out = []
    for kind, columns in rule.numeric:
        out.append(Step("kbins", columns, f"n{len(out)}_", n=10) if kind == "kbins10" else Step(kind, columns, f"n{len(out)}_"))
    keys = [(kind, key) for kind, key in rule.encoders]
    for i, (column, n) in enumerate(rule.bins):
        out.append(Step("kbins", (column,), f"b{i}_", n=n))
        keys.append(("one_hot", f"b{i}_"))
    for i, (kind, key) in enumerate(keys):
        out.append(Step(kind, (key,), f"e{i}", closed=key not in OPEN_KEYS if closed is None else closed))
    return out


def fitted(df: DataFrame, rule: Rule, closed: bool | None = None) -> FittedPipeline:
    """The rule trained on a table, with its fixed weights by the place of each step's outputs."""
    result = Pipeline(rule.name, steps(rule, closed), ModelSpec(rule.model), rule.keep).fit(df)
    weights, place = [], 0
    for op in result.graph.operators:
        for o in op.outputs:
            weights.append((o, weight(place, 0)))
            place += 1
    for s in result.graph.encoders:
        weights += [(o, weight(place, j + 1)) for j, o in enumerate(s.outputs)]
        place += 1
    result.graph = replace(result.graph, model=ModelSpec(rule.model, tuple(weights), 0.5))
    return result


def graph(df: DataFrame, rule: Rule, closed: bool | None = None) -> PipelineGraph:
    return fitted(df, rule, closed).graph


def pipeline(spark: SparkSession, sf_dir: str, name: str, closed: bool | None = None) -> tuple[DataFrame, PipelineGraph]:
    rule = RULES[name]
    df = scoring_table(spark, sf_dir, rule)
    return df, graph(df, rule, closed)


def digest(scored: DataFrame, keep: tuple[str, ...]) -> DataFrame:
    """Row counts and an exact checksum of scores per kept key: predictions as whole ten-thousandths."""
    return scored.groupBy(*keep).agg(F.count("*").alias("n"), F.sum(F.floor(F.col("prediction") * 10000 + 0.5).cast("bigint")).alias("checksum"))


def _duck(key: str) -> str:
    return re.sub(r"CAST\(get_json_object\((\w+), '([^']*)'\) AS BIGINT\)", r"CAST(json_extract_string(\1, '\2') AS BIGINT)", key)


def oracle_scores(name: str) -> str:
    """DuckDB SQL of the scored rows (kept columns and prediction), from the rule alone."""
    rule = RULES[name]
    base = "SELECT * FROM events" if name == "w0" else WIDE_SQL
    if name == "w8":
        stats = ", ".join(f"{f}({m}) OVER (PARTITION BY {k}) AS {f}_{m}_{k}" for f, m, k in ENTITY_STATS)
        base = f"SELECT *, {stats}, {', '.join(f'ln(1 + {c}::DOUBLE) AS log_{c}' for c in LOGS)} FROM ({WIDE_SQL})"
    ctes, terms, joins, place = [f"base AS ({base})"], ["0.5::DOUBLE"], [], 0
    w = lambda expr: f"((({expr}) % 19 - 9)::DOUBLE / 10)"
    for kind, columns in rule.numeric:
        for c in columns:
            if kind == "kbins10":
                terms.append(f"{w(place * 37)} * list_sum(list_transform(range(1, 10), lambda x: CASE WHEN t.{c}::DOUBLE >= s.a{place} + (s.b{place} - s.a{place}) * x / 10 THEN 1 ELSE 0 END))")
                joins.append((f"min({c}::DOUBLE) AS a{place}", f"max({c}::DOUBLE) AS b{place}"))
                place += 1
                continue
            a, b = ("avg", "stddev_pop") if kind == "standard" else ("min", "max")
            scale = f"coalesce(nullif(s.b{place}, 0), 1)" if kind == "standard" else f"(s.b{place} - s.a{place})"
            terms.append(f"{w(place * 37)} * ((t.{c}::DOUBLE - s.a{place}) / {scale})")
            joins.append((f"{a}({c}::DOUBLE) AS a{place}", f"{b}({c}::DOUBLE) AS b{place}"))
            place += 1
    keys = [(k, _duck(e), None) for k, e in rule.encoders] + [("one_hot", c, n) for c, n in rule.bins]
    numbers = [x for pair in joins for x in pair]
    numbers += [x for i, (c, _) in enumerate(rule.bins) for x in (f"min({c}::DOUBLE) AS lo{i}", f"max({c}::DOUBLE) AS hi{i}")]
    ctes.append(f"s AS (SELECT {', '.join(numbers) or 'count(*) AS one'} FROM base)")
    # keys get their rank and count by windows: one row per scored row throughout, so no join order can go wrong
    columns, ranks, widths, bin_no = [], [], [], 0
    for i, (kind, key, bins) in enumerate(keys):
        if bins:
            key = f"list_sum(list_transform(range(1, {bins}), lambda x: CASE WHEN {key}::DOUBLE >= s.lo{bin_no} + (s.hi{bin_no} - s.lo{bin_no}) * x / {bins} THEN 1 ELSE 0 END))"
            bin_no += 1
        columns.append(f"{key} AS k{i}")
        ranks.append(f"count(*) OVER (PARTITION BY k{i}) AS i{i}" if kind == "frequency" else f"dense_rank() OVER (ORDER BY k{i}) - 1 AS i{i}")
        if kind in ("ordinal", "label", "frequency"):
            terms.append(f"{w(f'{place * 37} + 11')} * t.i{i}")
        elif kind == "one_hot":
            terms.append(w(f"{place * 37} + (t.i{i} + 1) * 11"))
        elif kind == "binary":
            widths.append(f"CAST(floor(log2(max(i{i}) + 1)) AS BIGINT) + 1 AS m{i}")
            terms.append(f"list_sum(list_transform(range(1, u.m{i} + 1), lambda j: CASE WHEN ((t.i{i} + 1) >> CAST(u.m{i} - j AS INT)) % 2 = 1 THEN {w(f'{place * 37} + j * 11')} ELSE 0 END))")
        place += 1
    numeric = sorted({c for _, some in rule.numeric for c in some} - set(rule.keep))
    also = ["l_orderkey", "l_linenumber"] if name != "w0" else []
    ctes.append(f"q AS (SELECT {', '.join(dict.fromkeys([*rule.keep, *numeric, *also]))}, {', '.join(columns)} FROM base, s)")
    ctes.append(f"t AS (SELECT *, {', '.join(ranks)} FROM q)")
    ctes.append(f"u AS (SELECT {', '.join(widths) or '1 AS one'} FROM t {'' if widths else 'LIMIT 1'})")
    z = " + ".join(terms)
    prediction = f"1 / (1 + exp(-({z})))" if rule.model == "logistic" else z
    return f"WITH {', '.join(ctes)} SELECT {', '.join('t.' + k for k in rule.keep)}, {prediction} AS prediction FROM t CROSS JOIN s CROSS JOIN u"


def oracle(name: str) -> str:
    keep = ", ".join(RULES[name].keep)
    return f"SELECT {keep}, count(*) AS n, CAST(sum(CAST(floor(prediction * 10000 + 0.5) AS BIGINT)) AS BIGINT) AS checksum FROM ({oracle_scores(name)}) GROUP BY {keep}"
