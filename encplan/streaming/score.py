"""Scoring and monitoring of streams: the same query as for batches, against static mapping tables."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import mapping
from ..operators.translate import key_sql, to_dataframe
from ..plans.problem import TranslationPlan
from ..spec import EncoderSpec, PipelineGraph
from ..storage import shared_folder


def score(stream: DataFrame, graph: PipelineGraph, plan: TranslationPlan, keep: list[str] | None = None) -> DataFrame:
    """A streaming DataFrame of scored rows: stream-static left joins, append mode, no state."""
    return to_dataframe(stream, graph, plan, keep=keep)


def run_available(df: DataFrame, sink: str = "memory", output_mode: str = "append", checkpoint: str | None = None) -> DataFrame:
    """Process what is there and stop; returns the sink's rows (a memory table: for tests and small results)."""
    spark = df.sparkSession
    name = f"stream_{uuid.uuid4().hex}"
    where = checkpoint or f"{shared_folder(spark)}/stream-{name}"
    query = df.writeStream.format(sink).queryName(name).outputMode(output_mode).option("checkpointLocation", where).trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.table(name)


def to_parquet(df: DataFrame, path: str, checkpoint: str):
    """Exactly-once files; returns the running query."""
    return df.writeStream.format("parquet").option("path", path).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()


def window_counts(df: DataFrame, key: str, size: str = "1 hour", slide: str | None = None, watermark: str = "2 hours") -> DataFrame:
    """Tumbling or sliding counts per key; rows later than the watermark are dropped."""
    window = F.window("ts", size, slide) if slide else F.window("ts", size)
    return df.withWatermark("ts", watermark).groupBy(window.alias("w"), F.col(key)).agg(F.count("*").alias("n")).select("w.start", "w.end", key, "n")


def session_counts(df: DataFrame, key: str, gap: str = "30 minutes", watermark: str = "2 hours") -> DataFrame:
    return df.withWatermark("ts", watermark).groupBy(F.session_window("ts", gap).alias("w"), F.col(key)).agg(F.count("*").alias("n")).select("w.start", "w.end", key, "n")


def unseen_monitor(df: DataFrame, spec: EncoderSpec, size: str = "1 day", watermark: str = "2 days") -> DataFrame:
    """Rows with unseen keys per time window."""
    known = mapping.element_layout(df.sparkSession, spec).select(F.col("k").alias("_m"), F.lit(1).alias("_seen"))
    known = F.broadcast(known) if spec.table_bytes() <= mapping.BROADCAST_LIMIT else known
    rows = df.withColumn("_k", F.expr(key_sql(spec))).join(known, F.col("_k").eqNullSafe(F.col("_m")), "left")
    return rows.withWatermark("ts", watermark).groupBy(F.window("ts", size).alias("w")).agg(F.count("*").alias("total"), F.sum(F.when(F.col("_seen").isNull(), 1).otherwise(0)).alias("unseen")).select("w.start", "total", "unseen")


def running_counts(df: DataFrame, key: str) -> DataFrame:
    """Per key, the count so far after each batch: keyed state in pandas."""
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    kind = dict(df.dtypes)[key]

    def step(k, frames, state):
        n = state.get[0] if state.exists else 0
        n += sum(len(f) for f in frames)
        state.update((n,))
        yield pd.DataFrame({key: [k[0]], "n": [n]})

    return df.groupBy(key).applyInPandasWithState(step, f"{key} {kind}, n bigint", "n bigint", "update", GroupStateTimeout.NoTimeout)


def rescore_batches(stream: DataFrame, score_batch, checkpoint: str):
    """foreachBatch: ``score_batch(frame, id)`` may read the newest mapping version for every micro-batch."""
    return stream.writeStream.foreachBatch(score_batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    from ..sources.tables import stream

    return stream(spark, sf_dir, "events")
