"""Which encoders may join a composite, and what unseen keys do.

A composite finds nothing if ONE of its keys is unseen, and then loses the values of all its encoders; so only encoders whose key
cannot be unseen are admitted."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..spec import EncoderSpec, PipelineGraph
from . import mapping


def composable(spec: EncoderSpec) -> bool:
    return spec.closed and spec.nuv > 0 and not spec.formula and not spec.stored


def unseen(df: DataFrame, spec: EncoderSpec) -> DataFrame:
    """Distinct keys of df that the mapping lacks, with their rows: keys are counted first, so only they meet the table."""
    keys = df.groupBy(F.expr(spec.key).alias("k")).agg(F.count("*").alias("n"))
    known = mapping.element_layout(df.sparkSession, spec).select(F.col("k").alias("m"))
    known = F.broadcast(known) if spec.table_bytes() <= mapping.BROADCAST_LIMIT else known
    return keys.join(known, keys.k.eqNullSafe(F.col("m")), "left_anti")


def unseen_rate(df: DataFrame, spec: EncoderSpec) -> DataFrame:
    """(encoder, unseen_rows, total_rows)."""
    total = df.agg(F.count("*").alias("total_rows"))
    return unseen(df, spec).agg(F.coalesce(F.sum("n"), F.lit(0)).alias("unseen_rows")).crossJoin(total).select(F.lit(spec.name).alias("encoder"), "unseen_rows", "total_rows")


def checked(df: DataFrame, spec: EncoderSpec) -> EncoderSpec:
    """The encoder with ``closed`` as the data say."""
    return replace(spec, closed=not spec.formula and unseen(df, spec).isEmpty())


def checked_graph(df: DataFrame, graph: PipelineGraph, candidates: set[str] | None = None) -> PipelineGraph:
    """The graph with ``closed`` of its encoders (or of the named ones) as the rows to score say; holds for these rows only."""
    return replace(graph, encoders=tuple(checked(df, e) if candidates is None or e.name in candidates else e for e in graph.encoders))
