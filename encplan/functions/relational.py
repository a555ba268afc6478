"""Operations around the methods: counts of many features, roll-ups, windows, range and as-of joins, top keys, registration in SQL."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.translate import to_dataframe
from ..plans.problem import TranslationPlan
from ..spec import PipelineGraph


MAX_BINS = 10_000  # rows of a table that every row looks through


def multi_feature_counts(df: DataFrame, columns: list[str]) -> DataFrame:
    """(feature, key, n) of several columns in one pass over df."""
    pairs = ", ".join(f"'{c}', CAST({c} AS STRING)" for c in columns)
    return df.select(F.expr(f"stack({len(columns)}, {pairs}) AS (feature, key)")).groupBy("feature", "key").agg(F.count("*").alias("n"))


def rollup(df: DataFrame, columns: list[str], **aggs) -> DataFrame:
    return df.rollup(*columns).agg(*(F.expr(e).alias(n) for n, e in aggs.items()))


def top_or_other(df: DataFrame, column: str, keep: int, other: str = "other") -> DataFrame:
    """Bounds a feature's keys: all but the most frequent become one bucket. The kept keys (few) are broadcast."""
    top = df.groupBy(column).agg(F.count("*").alias("_n")).orderBy(F.desc("_n"), column).limit(keep).select(F.col(column).alias("_t"))
    return df.join(F.broadcast(top), F.col(column) == F.col("_t"), "left").withColumn(column, F.coalesce(F.col("_t"), F.lit(other))).drop("_t")


def running(df: DataFrame, partition: list[str], order: list[str], column: str) -> DataFrame:
    w = Window.partitionBy(*partition).orderBy(*order)
    return df.withColumns({"row_number": F.row_number().over(w).cast("bigint"), "running": F.sum(column).over(w.rowsBetween(Window.unboundedPreceding, 0)), "before": F.lag(column).over(w)})


def range_join(df: DataFrame, value: str, bins: DataFrame, low: str = "low", high: str = "high") -> DataFrame:
    """value in [low, high): each row looks into the bin table, which is sent everywhere and refused if it is too large for that."""
    n = bins.limit(MAX_BINS + 1).count()
    if n > MAX_BINS:
        raise ValueError(f"more than {MAX_BINS} bins: give them a key to join on")
    return df.join(F.broadcast(bins), (F.col(value) >= F.col(low)) & (F.col(value) < F.col(high)), "left")


def asof_join(left: DataFrame, right: DataFrame, time: str, value: str, by: str | None = None) -> DataFrame:
    """Each left row with the newest ``value`` of right at or before its time: one union, one window, no range join.

    Without ``by`` all versions are in one order: then right must be small (mapping versions; checked), and is collected into an array that is broadcast.
    """
    if by is None:
        if right.limit(MAX_BINS + 1).count() > MAX_BINS:
            raise ValueError(f"more than {MAX_BINS} versions in one order: give a column to join by")
        versions = right.agg(F.sort_array(F.collect_list(F.struct(F.col(time).alias("t"), F.col(value).alias("v"))), asc=False).alias("_all"))
        found = F.filter("_all", lambda x: x["t"] <= F.col(time))
        return left.crossJoin(F.broadcast(versions)).withColumn(value, F.try_element_at(F.transform(found, lambda x: x["v"]), F.lit(1))).drop("_all")
    cols = left.columns
    a = left.withColumns({"_side": F.lit(1), value: F.lit(None).cast(dict(right.dtypes)[value])})
    b = right.select(*(F.col(c) if c in (time, by) else F.lit(None).cast(dict(left.dtypes)[c]).alias(c) for c in cols), F.lit(0).alias("_side"), value)
    w = Window.partitionBy(by).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, 0)
    return a.select(*cols, "_side", value).unionAll(b).withColumn(value, F.last(value, ignorenulls=True).over(w)).where("_side = 1").select(*cols, value)


def register(df: DataFrame, name: str, graph: PipelineGraph, plan: TranslationPlan) -> DataFrame:
    """A compiled pipeline as a SQL view of its scored rows."""
    scored = to_dataframe(df, graph, plan)
    scored.createOrReplaceTempView(name)
    return scored


def register_encoder(spark: SparkSession, name: str, spec) -> None:
    """One output of an encoder as a SQL function over Arrow batches: SELECT name(key)."""
    table, default = {k: v[0] for k, v, _ in spec.rows}, spec.default[0]

    @F.pandas_udf("double")
    def look_up(keys: pd.Series) -> pd.Series:
        return keys.map(lambda k: table.get(k, default)).astype("float64")

    spark.udf.register(name, look_up)


def register_exploder(spark: SparkSession, name: str, spec) -> None:
    """An encoder as a SQL table function: SELECT * FROM name(key) gives (output, value) rows."""
    from pyspark.sql.functions import udtf

    table, default, outputs = {k: v for k, v, _ in spec.rows}, spec.default, spec.outputs

    class Outputs:
        def eval(self, key):
            yield from zip(outputs, table.get(key, default), strict=True)

    spark.udtf.register(name, udtf(Outputs, returnType="output string, value double"))
