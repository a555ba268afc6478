"""Mapping tables: element layout, array layout, and the product of several (composite)."""

from __future__ import annotations

import hashlib
import time

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..spec import EncoderSpec
from ..storage import exists, shared_folder

BROADCAST_LIMIT = 256 << 20  # bytes of a table that is sent to every executor
PRODUCT_LIMIT = 2_000_000  # rows of a composite
LOCAL_KEYS = 50_000  # a mapping table with more keys is read from storage, not sent with the plan


def schema(spec: EncoderSpec, array: bool = False) -> T.StructType:
    key = T.StructField("k", T.LongType() if spec.key_type == "bigint" else T.StringType())
    if array:
        return T.StructType([key, T.StructField("v", T.ArrayType(T.DoubleType()))])
    return T.StructType([key, *(T.StructField(f"v{j + 1}", T.DoubleType()) for j in range(spec.width))])


def check_keys(spec: EncoderSpec) -> None:
    keys = [r[0] for r in spec.rows]
    if len(set(keys)) != len(keys):
        raise ValueError(f"encoder {spec.name}: a key has two values")


def element_layout(spark: SparkSession, spec: EncoderSpec) -> DataFrame:
    """(k, v1 .. vm), one row per key: the stored table, or the spec's own rows through Arrow as a local relation."""
    if spec.stored:
        return spark.read.schema(schema(spec)).parquet(spec.stored)
    check_keys(spec)
    keys = pa.array([r[0] for r in spec.rows], type=pa.int64() if spec.key_type == "bigint" else pa.string())
    columns = [pa.array([r[1][j] for r in spec.rows], type=pa.float64()) for j in range(spec.width)]
    return spark.createDataFrame(pa.Table.from_arrays([keys, *columns], names=["k", *(f"v{j + 1}" for j in range(spec.width))]), schema(spec))


def array_layout(spark: SparkSession, spec: EncoderSpec) -> DataFrame:
    """(k, v): the values as one array column."""
    return element_layout(spark, spec).select("k", F.array(*(f"v{j + 1}" for j in range(spec.width))).alias("v"))


def product_rows(specs) -> int:
    n = 1
    for s in specs:
        n *= max(s.nuv, 1)
    return n


def product_bytes(specs) -> int:
    return product_rows(specs) * sum(s.key_bytes + 8 * s.width + 16 for s in specs)


def check_product(specs: list[EncoderSpec], limit: float = BROADCAST_LIMIT) -> None:
    n, size = product_rows(specs), product_bytes(specs)
    if n > PRODUCT_LIMIT or size > limit:
        raise ValueError(f"composite of {n} rows and about {size} bytes is over the capacity")


def product(spark: SparkSession, specs: list[EncoderSpec], limit: float = BROADCAST_LIMIT) -> DataFrame:
    """Cartesian product: (<e>_k .. , <e>_v1 ..) for every combination of keys. Refused above the capacity, before anything runs."""
    check_product(specs, limit)
    out = None
    for s in sorted(specs, key=lambda s: -s.nuv):
        own = element_layout(spark, s).select(F.col("k").alias(f"{s.name}_k"), *(F.col(f"v{j + 1}").alias(f"{s.name}_v{j + 1}") for j in range(s.width)))
        out = own if out is None else out.crossJoin(F.broadcast(own))
    order = [f"{s.name}_k" for s in specs] + [f"{s.name}_v{j + 1}" for s in specs for j in range(s.width)]
    return out.select(*order)


class MappingStore:
    """Mapping and composite tables in shared storage: each is written once, right after training, and read by every later query.

    A table's name is a hash of its content, so a changed encoder gets a new table and equal encoders share one.  ``entries`` is the
    catalogue: (name, members, rows, seconds to build).  ``limit`` is the most bytes of a composite (``PRODUCT_LIMIT`` holds for
    any); over ``BROADCAST_LIMIT`` it is shuffled.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, limit: float = BROADCAST_LIMIT):
        self.spark = spark
        self.limit = limit
        self.path = (path or f"{shared_folder(spark)}/mappings").rstrip("/")
        self.entries: dict[str, tuple[str, int, float]] = {}
        self._hashes: dict[int, tuple[EncoderSpec, str]] = {}

    def _hash(self, spec: EncoderSpec) -> str:
        known = self._hashes.get(id(spec))
        if known is None or known[0] is not spec:
            known = (spec, hashlib.sha256(repr((spec.name, spec.key_type, spec.width, spec.rows, spec.stored)).encode()).hexdigest()[:20])
            self._hashes[id(spec)] = known
        return known[1]

    def _kept(self, name: str, members: str, rows: int, make) -> DataFrame:
        path = f"{self.path}/{name}"
        if name not in self.entries:
            seconds = 0.0
            if not exists(self.spark, path):
                began = time.perf_counter()
                make().write.mode("overwrite").parquet(path)
                seconds = time.perf_counter() - began
            self.entries[name] = (members, rows, seconds)
        return self.spark.read.parquet(path)

    def element(self, spec: EncoderSpec, always: bool = False) -> DataFrame:
        """(k, v1 .. vm). Small tables travel with the plan unless ``always``."""
        if spec.stored or (not always and spec.nuv <= LOCAL_KEYS):
            return element_layout(self.spark, spec)
        check_keys(spec)
        return self._kept(f"element-{self._hash(spec)}", spec.name, spec.nuv, lambda: element_layout(self.spark, spec).coalesce(1 + spec.nuv // 1_000_000))

    def product(self, specs: list[EncoderSpec]) -> DataFrame:
        """The composite of some encoders, refused above the capacity before anything runs."""
        check_product(specs, self.limit)
        name = "product-" + hashlib.sha256("|".join(self._hash(s) for s in specs).encode()).hexdigest()[:20]
        return self._kept(name, ",".join(s.name for s in specs), product_rows(specs), lambda: product(self.spark, specs, self.limit).coalesce(1 + product_rows(specs) // 1_000_000))

    def catalogue(self) -> DataFrame:
        return self.spark.createDataFrame([(n, *v) for n, v in sorted(self.entries.items())], "table string, members string, rows bigint, seconds double")


_stores: dict[str, MappingStore] = {}


def default_store(spark: SparkSession) -> MappingStore:
    """The session's store."""
    return _stores.setdefault(spark.sparkContext.applicationId, MappingStore(spark))


def materialize(df: DataFrame, path: str) -> DataFrame:
    """Store a mapping table once, right after training; it changes only with the model."""
    df.coalesce(1).write.mode("overwrite").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def sizes(spark: SparkSession, specs: list[EncoderSpec]) -> DataFrame:
    """One row per encoder: keys, width, bytes."""
    rows = [(s.name, s.kind, s.nuv, s.width, s.table_bytes()) for s in specs]
    return spark.createDataFrame(rows, "encoder string, kind string, nuv bigint, width bigint, bytes bigint")


def save_graph(spark: SparkSession, graph, path: str) -> None:
    """A fitted pipeline in storage: its description as one JSON line, and each mapping table under its encoder's name."""
    spark.createDataFrame([(graph.to_json(),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/graph")
    for e in graph.encoders:
        materialize(element_layout(spark, e), f"{path}/tables/{e.name}")


def load_graph(spark: SparkSession, path: str):
    from ..spec import PipelineGraph

    return PipelineGraph.from_json(spark.read.text(f"{path}/graph").first().value)
