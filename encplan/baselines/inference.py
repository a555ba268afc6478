"""Baselines that leave the query: row UDF, Arrow UDF, and external execution."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..operators.encoders import hash_column
from ..operators.translate import key_sql, prepared
from ..spec import PipelineGraph


def _inputs(df: DataFrame, graph: PipelineGraph) -> tuple[DataFrame, list[str], list[str]]:
    """T with one column per encoder key and the numeric features; the UDF does the rest."""
    rows = prepared(df, graph).withColumns({f"_k{i}": F.expr(key_sql(e)) for i, e in enumerate(graph.encoders)})
    numeric = [o for op in graph.operators for o in op.outputs]
    return rows, [f"_k{i}" for i in range(len(graph.encoders))], numeric


def _tables(graph: PipelineGraph):
    """Per encoder: key -> weighted sum of its outputs, for linear models."""
    weight = dict(graph.model.weights)
    out = []
    for e in graph.encoders:
        if e.stored:
            raise ValueError(f"encoder {e.name} has {e.nuv} stored keys: a UDF would need them all in every worker")
        if e.formula:
            out.append((_Hashed([weight.get(o, 0.0) for o in e.outputs]), 0.0))
            continue
        w = [weight.get(o, 0.0) for o in e.outputs]
        dot = lambda v: sum(a * b for a, b in zip(w, v, strict=True) if b is not None)  # noqa: B023, E731
        out.append(({k: dot(v) for k, v, _ in e.rows}, dot(e.default)))
    return out


class _Hashed:
    """A hashing encoder as a look-up: any key has a column."""

    def __init__(self, weights: list[float]):
        self.weights = weights

    def get(self, key, default):
        return self.weights[hash_column("" if key is None else key, len(self.weights))]


def predict_row_udf(df: DataFrame, graph: PipelineGraph, keep: list[str] | None = None) -> DataFrame:
    """One Python call per row."""
    rows, keys, numeric = _inputs(df, graph)
    tables, weight, bias, logistic = _tables(graph), dict(graph.model.weights), graph.model.bias, graph.model.kind == "logistic"
    w = [weight.get(c, 0.0) for c in numeric]

    def score(*values):
        z = bias + sum(a * (b or 0.0) for a, b in zip(w, values[: len(w)], strict=True))
        z += sum(t.get(k, d) for (t, d), k in zip(tables, values[len(w) :], strict=True))
        return 1 / (1 + math.exp(min(-z, 700.0))) if logistic else float(z)

    return rows.select(*(keep or graph.keep), F.udf(score, T.DoubleType())(*numeric, *keys).alias("prediction"))


def _score_frame(frame: pd.DataFrame, tables, w, bias, logistic, numeric, keys) -> np.ndarray:
    z = np.full(len(frame), bias, dtype=np.float64)
    for c, a in zip(numeric, w, strict=True):
        z += a * frame[c].to_numpy(dtype=np.float64, na_value=0.0)
    for (table, default), k in zip(tables, keys, strict=True):
        column = frame[k].astype(object).where(frame[k].notna(), None)
        z += column.map(lambda x, t=table, d=default: t.get(x, d)).to_numpy(dtype=np.float64) if len(frame) else 0.0
    return 1 / (1 + np.exp(np.minimum(-z, 700.0))) if logistic else z


def predict_arrow_udf(df: DataFrame, graph: PipelineGraph, keep: list[str] | None = None) -> DataFrame:
    """Arrow batches; look-up tables are built once per worker and shared by its batches."""
    rows, keys, numeric = _inputs(df, graph)
    tables, weight = _tables(graph), dict(graph.model.weights)
    w, bias, logistic = [weight.get(c, 0.0) for c in numeric], graph.model.bias, graph.model.kind == "logistic"
    names = [*numeric, *keys]

    @F.pandas_udf(T.DoubleType())
    def score(batches: Iterator[tuple[pd.Series, ...]]) -> Iterator[pd.Series]:
        for columns in batches:
            frame = pd.concat(columns, axis=1) if len(columns) > 1 else columns[0].to_frame()
            frame.columns = names
            yield pd.Series(_score_frame(frame, tables, w, bias, logistic, numeric, keys))

    return rows.select(*(keep or graph.keep), score(*names).alias("prediction"))


def predict_external(df: DataFrame, graph: PipelineGraph, max_rows: int = 5_000_000, keep: list[str] | None = None) -> tuple[pd.DataFrame, dict[str, float]]:
    """Pull T out and score it in memory; refuses more rows than fit. Returns the result and seconds of load and of scoring."""
    import time

    rows, keys, numeric = _inputs(df, graph)
    names = list(keep or graph.keep)
    began = time.perf_counter()
    local = rows.select(*names, *numeric, *keys).limit(max_rows + 1).toPandas()
    if len(local) > max_rows:
        raise MemoryError(f"more than {max_rows} rows: external execution would not fit")
    loaded = time.perf_counter()
    weight = dict(graph.model.weights)
    local["prediction"] = _score_frame(local, _tables(graph), [weight.get(c, 0.0) for c in numeric], graph.model.bias, graph.model.kind == "logistic", numeric, keys)
    done = time.perf_counter()
    return local[[*names, "prediction"]], {"load": loaded - began, "score": done - loaded}


def predict_external_files(df: DataFrame, graph: PipelineGraph, keep: list[str] | None = None, batch_rows: int = 1 << 16) -> tuple[DataFrame, dict[str, float]]:
    """External execution of a table of any size: T is handed out as files in the shared folder, this process scores them batch by batch, and the
    scored rows come back as a file. Memory holds a few batches. Returns the result and seconds of load (handing out and reading) and of scoring."""
    import time
    import uuid

    import pyarrow as pa
    import pyarrow.parquet as pq
    from pyarrow import fs

    from ..storage import shared_folder

    spark = df.sparkSession
    rows, keys, numeric = _inputs(df, graph)
    names = list(keep or graph.keep)
    tables, weight = _tables(graph), dict(graph.model.weights)
    w, bias, logistic = [weight.get(c, 0.0) for c in numeric], graph.model.bias, graph.model.kind == "logistic"
    folder = f"{shared_folder(spark)}/external-{uuid.uuid4().hex}"
    chosen = rows.select(*names, *numeric, *keys)
    began = time.perf_counter()
    chosen.write.option("parquet.block.size", str(16 << 20)).parquet(f"{folder}/rows")
    place, root = fs.FileSystem.from_uri(folder if "://" in folder else "file://" + folder.removeprefix("file:"))
    place.create_dir(f"{root}/scored")
    load, score, out = time.perf_counter() - began, 0.0, None
    schema = T.StructType([*(chosen.schema[c] for c in names), T.StructField("prediction", T.DoubleType())])
    for info in sorted(place.get_file_info(fs.FileSelector(f"{root}/rows")), key=lambda i: i.path):
        if not info.path.endswith(".parquet"):
            continue
        with place.open_input_file(info.path) as source:
            batches = pq.ParquetFile(source).iter_batches(batch_rows)
            while True:
                began = time.perf_counter()
                batch = next(batches, None)
                load += time.perf_counter() - began
                if batch is None:
                    break
                began = time.perf_counter()
                z = _score_frame(batch.select([*numeric, *keys]).to_pandas(), tables, w, bias, logistic, numeric, keys)
                score += time.perf_counter() - began
                done = pa.Table.from_arrays([*(batch.column(c) for c in names), pa.array(z)], names=[*names, "prediction"])
                out = out or pq.ParquetWriter(f"{root}/scored/part.parquet", done.schema, filesystem=place)
                out.write_table(done)
    if out is None:
        return spark.createDataFrame([], schema), {"load": load, "score": score}
    out.close()
    return spark.read.schema(schema).parquet(f"{folder}/scored"), {"load": load, "score": score}


def predict_map_in_arrow(df: DataFrame, graph: PipelineGraph, keep: list[str] | None = None) -> DataFrame:
    """Whole record batches through Python, kept columns included: the cost of moving rows out and back."""
    import pyarrow as pa

    rows, keys, numeric = _inputs(df, graph)
    names = list(keep or graph.keep)
    tables, weight = _tables(graph), dict(graph.model.weights)
    w, bias, logistic = [weight.get(c, 0.0) for c in numeric], graph.model.bias, graph.model.kind == "logistic"
    chosen = rows.select(*names, *numeric, *keys)
    schema = T.StructType([*(chosen.schema[c] for c in names), T.StructField("prediction", T.DoubleType())])

    def run(batches):
        for batch in batches:
            z = _score_frame(batch.select([*numeric, *keys]).to_pandas(), tables, w, bias, logistic, numeric, keys)
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in names), pa.array(z)], names=[*names, "prediction"])

    return chosen.mapInArrow(run, schema)
