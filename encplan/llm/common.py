"""Helpers shared by the operators: tables, shared storage, even placement of partitions."""

from __future__ import annotations

import tempfile
import uuid
from contextlib import contextmanager

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

WORD = r"[^\x20\x09-\x0D]+"  # fixed value: a word is a maximal run without these separators


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir``; a local one only where that is unset."""
    where = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir", None)
    if where:
        return where.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    where = f"file://{tempfile.mkdtemp(prefix='encplan-shared-')}"
    spark.conf.set("spark.checkpoint.dir", where)
    return where


STAGED: list[str] = []  # tables this process has written and not dropped


def stage(df: DataFrame, name: str, codec: str = "zstd", level: int | None = None) -> DataFrame:
    """Write to a table in shared storage and read it again: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/stage-{name}-{uuid.uuid4().hex}"
    writer = df.write.option("compression", codec)
    if level is not None:
        writer = writer.option("parquet.compression.codec.zstd.level", str(level))
    writer.parquet(path)
    STAGED.append(path)
    return spark.read.schema(df.schema).parquet(path)


@contextmanager
def small_batches(spark: SparkSession, rows: int):
    """Plans made inside hand Python at most so many rows at once; the session's own number holds again afterwards."""
    key = "spark.sql.execution.arrow.maxRecordsPerBatch"
    before = spark.conf.get(key)
    spark.conf.set(key, min(rows, int(before)) if int(before) > 0 else rows)
    try:
        yield
    finally:
        spark.conf.set(key, before)


def drop_staged(spark: SparkSession, paths: list[str]) -> None:
    """Delete staged tables that nothing will read again."""
    for path in paths:
        place = spark._jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(spark._jsc.hadoopConfiguration()).delete(place, True)
        if path in STAGED:
            STAGED.remove(path)


def input_bytes(df: DataFrame) -> int:
    """Catalyst's size estimate of a plan (file sizes for a scan); no job is run. Joins multiply the estimates of their sides, so it counts
    for no more than twice what the plan's tables hold."""
    plan = df._jdf.queryExecution().optimizedPlan()
    leaves = plan.collectLeaves()
    held = sum(int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))
    return min(int(str(plan.stats().sizeInBytes())), 2 * held)


def shuffle_width(df: DataFrame, bytes_each: int) -> int:
    """Partitions for a shuffle of about the input's bytes: the session's number, or more for large inputs. A plan of unknown
    size (Catalyst then says the largest long) gets the session's number."""
    size = input_bytes(df)
    return max(int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")), 0 if size >= 1 << 60 else -(-size // bytes_each))


def _murmur_long(x: np.ndarray, seed: int = 42) -> np.ndarray:
    """Spark's ``hash()`` of a bigint (public Murmur3 x86 32), as signed 32-bit."""
    u32 = np.uint32
    low, high = (x & 0xFFFFFFFF).astype(u32), (x.astype(np.uint64) >> np.uint64(32)).astype(u32)
    rotl = lambda v, r: (v << u32(r)) | (v >> u32(32 - r))
    h = np.full(len(x), seed, dtype=u32)
    for part in (low, high):
        h = h ^ rotl(part * u32(0xCC9E2D51), 15) * u32(0x1B873593)
        h = rotl(h, 13) * u32(5) + u32(0xE6546B64)
    h ^= u32(8)
    h = (h ^ (h >> u32(16))) * u32(0x85EBCA6B)
    h = (h ^ (h >> u32(13))) * u32(0xC2B2AE35)
    return (h ^ (h >> u32(16))).view(np.int32)


def placement(n: int) -> np.ndarray:
    """Bigints key[0..n) such that ``repartition(n, key)`` sends key[t] to partition t: one group a partition."""
    out, have, at = np.full(n, -1, dtype=np.int64), 0, 0
    while have < n:
        x = np.arange(at, at + 4 * n + 64, dtype=np.int64)
        where = np.mod(_murmur_long(x).astype(np.int64), n)
        for v, t in zip(x.tolist(), where.tolist(), strict=True):
            if out[t] < 0:
                out[t], have = v, have + 1
        at += len(x)
    return out


def arrow_rows(schema: pa.Schema, limit: int = 4 << 20):
    """A collector of rows that hands out record batches of about ``limit`` bytes; call with None to flush."""
    columns, size = [[] for _ in schema], 0

    def put(row, weight: int = 64):
        nonlocal size
        out = []
        if row is not None:
            for c, v in zip(columns, row, strict=True):
                c.append(v)
            size += weight
        if columns and columns[0] and (row is None or size >= limit):
            out.append(pa.RecordBatch.from_arrays([pa.array(c, type=f.type) for c, f in zip(columns, schema, strict=True)], schema=schema))
            for c in columns:
                c.clear()
            size = 0
        return out

    return put


def text_bytes(value: str | None) -> bytes:
    return b"" if value is None else value.encode("utf-8", "surrogatepass")


def give_back() -> None:
    """Return freed memory to the system: workers are kept between stages, and what they hold idle counts against their executor."""
    import ctypes

    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):
        pass  # not glibc


def slices(it, rows: int = 1024, limit: int = 8 << 20):
    """Record batches cut into pieces of bounded rows and bytes, without copying."""
    for batch in it:
        step = rows
        if batch.num_rows and batch.nbytes > limit:
            step = max(1, min(rows, int(rows * limit / batch.nbytes), batch.num_rows * limit // batch.nbytes))
        for at in range(0, batch.num_rows, step):
            yield batch.slice(at, step)
        del batch
    give_back()


def pick(df: DataFrame, **columns: str) -> DataFrame:
    """Only the named columns, under the operator's own names: extra columns and clashing names go."""
    return df.select(*(F.col(f"`{source}`").alias(name) for name, source in columns.items()))


BUCKETS = 1 << 20


def _bucket(column):
    return F.pmod(F.xxhash64(column), F.lit(BUCKETS))


def _by_bucket(df: DataFrame, ids: DataFrame, id_col: str):
    """(rows whose id's hash bucket holds none of ``ids``, the other rows). At most BUCKETS buckets exist, so their broadcast is bounded."""
    buckets = ids.select(_bucket(F.col(id_col)).alias("_b")).distinct()
    hit = _bucket(F.col(f"`{id_col}`")) == F.col("_b")
    return df.join(F.broadcast(buckets), hit, "left_anti"), df.join(F.broadcast(buckets), hit, "left_semi")


def semi_by_id(df: DataFrame, ids: DataFrame, id_col: str) -> DataFrame:
    """Rows of df whose id is in ``ids`` (distinct, column ``id_col``). Only rows that share a hash bucket with some id are shuffled."""
    return _by_bucket(df, ids, id_col)[1].join(ids, id_col, "left_semi").select(*(F.col(f"`{c}`") for c in df.columns))


def anti_by_id(df: DataFrame, ids: DataFrame, id_col: str) -> DataFrame:
    """Rows of df whose id is not in ``ids``; rows whose bucket is free of ids stay where they are."""
    clear, others = _by_bucket(df, ids, id_col)
    return clear.unionAll(others.join(ids, id_col, "left_anti").select(*(F.col(f"`{c}`") for c in df.columns)))
