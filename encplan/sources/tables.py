"""Readers, the wide scoring view, replication, streams and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..storage import cut  # noqa: F401 (also offered here)

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def read(spark: SparkSession, sf_dir: str, name: str, fmt: str = "parquet", **options) -> DataFrame:
    """A table of a folder; csv and json need a schema (no inference)."""
    schema = options.pop("schema", None)
    reader = spark.read.format(fmt).options(**options)
    return (reader.schema(schema) if schema else reader).load(f"{sf_dir.rstrip('/')}/{name}.{fmt}")


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, low: int, high: int, parts: int) -> DataFrame:
    """A database table in parallel ranges of one column."""
    return spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=column, lowerBound=low, upperBound=high, numPartitions=parts).load()


def stream(spark: SparkSession, sf_dir: str, name: str = "events", files_per_trigger: int = 1) -> DataFrame:
    """A folder of parquet files as a stream, with the batch table's schema; ``ts`` becomes a zoned timestamp (watermarks need one)."""
    schema = spark.read.parquet(f"{sf_dir.rstrip('/')}/{name}.parquet").schema
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", f"{name}*.parquet").parquet(sf_dir)
    return rows.withColumn("ts", F.col("ts").cast("timestamp")) if "ts" in rows.columns else rows


def write(df: DataFrame, path: str, fmt: str = "parquet", mode: str = "overwrite", partition_by: tuple[str, ...] = ()) -> None:
    writer = df.write.format(fmt).mode(mode)
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def run_noop(df: DataFrame) -> None:
    """Execute fully, keep nothing: what timings use."""
    df.write.format("noop").mode("overwrite").save()


def replicate(df: DataFrame, times: int) -> DataFrame:
    """Every row ``times`` times, without a shuffle."""
    return df.withColumn("_r", F.explode(F.sequence(F.lit(1), F.lit(times)))).drop("_r") if times > 1 else df


SMALL_FILE = 1 << 20  # bytes of a dimension's files up to which it is sent everywhere: some 25 MB as rows


def _sent(dimension: DataFrame, files: DataFrame) -> DataFrame:
    size = int(str(files._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return F.broadcast(dimension) if size <= SMALL_FILE else dimension


def joined(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Lineitem with its order, customer, part, supplier and their nations and regions: the columns of the tables.

    Customers join the orders first, so that lineitem's rows are dealt out once for both. Small dimensions are broadcast; Catalyst shuffles the others.
    """
    t = {n: read(spark, sf_dir, n) for n in ("lineitem", "orders", "customer", "part", "supplier", "nation", "region")}
    n, r = t["nation"], t["region"]
    place = n.join(r, n.n_regionkey == r.r_regionkey).select("n_nationkey", "n_name", "r_name")
    c = t["customer"].join(F.broadcast(place), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "c_acctbal", "c_mktsegment", F.col("n_name").alias("c_nation"), F.col("r_name").alias("c_region"))
    s = t["supplier"].join(F.broadcast(place), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "s_acctbal", F.col("n_name").alias("s_nation"), F.col("r_name").alias("s_region"))
    orders = t["orders"].join(_sent(c, t["customer"]), F.col("o_custkey") == F.col("c_custkey"))
    return t["lineitem"].join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(_sent(t["part"], t["part"]), F.col("l_partkey") == F.col("p_partkey")).join(_sent(s, t["supplier"]), F.col("l_suppkey") == F.col("s_suppkey"))


def wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The scoring view: the joined tables with what is derived from their columns."""
    return derived(joined(spark, sf_dir))


def derived(rows: DataFrame) -> DataFrame:
    return rows.withColumns(
        {
            "tax": F.round(F.col("l_tax") * 100).cast("int"),
            "disc": F.round(F.col("l_discount") * 100).cast("int"),
            "ship_year": F.year("l_shipdate"),
            "ship_quarter": F.quarter("l_shipdate"),
            "ship_month": F.month("l_shipdate"),
            "ship_day": F.dayofmonth("l_shipdate"),
            "ship_dow": F.dayofweek("l_shipdate") - 1,
            "order_year": F.year("o_orderdate"),
            "order_quarter": F.quarter("o_orderdate"),
            "order_month": F.month("o_orderdate"),
            "order_day": F.dayofmonth("o_orderdate"),
            "order_dow": F.dayofweek("o_orderdate") - 1,
            "ship_date": F.date_format("l_shipdate", "yyyy-MM-dd"),
            "order_date": F.date_format("o_orderdate", "yyyy-MM-dd"),
            "ship_days": F.datediff(F.to_date("l_shipdate"), F.to_date("o_orderdate")),
            "word1": F.split_part("p_name", F.lit(" "), F.lit(1)),
            "word2": F.split_part("p_name", F.lit(" "), F.lit(2)),
            "size10": F.floor((F.col("p_size") - 1) / 5).cast("int"),
            "brand_type": F.concat("p_brand", F.lit("/"), "p_type"),
            "unit_price": F.col("l_extendedprice") / F.col("l_quantity"),
            "revenue": F.col("l_extendedprice") * (1 - F.col("l_discount")),
            "charge": F.col("l_extendedprice") * (1 - F.col("l_discount")) * (1 + F.col("l_tax")),
            "order_share": F.col("l_extendedprice") / F.col("o_totalprice"),
        }
    )


#: The same view for DuckDB.
WIDE_SQL = """
    SELECT l.*, o_custkey, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority, c_acctbal, c_mktsegment, cn.n_name AS c_nation, cr.r_name AS c_region,
        p_name, p_brand, p_type, p_size, p_retailprice, s_acctbal, sn.n_name AS s_nation, sr.r_name AS s_region,
        CAST(round(l_tax * 100) AS INT) AS tax, CAST(round(l_discount * 100) AS INT) AS disc,
        year(l_shipdate) AS ship_year, quarter(l_shipdate) AS ship_quarter, month(l_shipdate) AS ship_month, day(l_shipdate) AS ship_day, dayofweek(l_shipdate) AS ship_dow,
        year(o_orderdate) AS order_year, quarter(o_orderdate) AS order_quarter, month(o_orderdate) AS order_month, day(o_orderdate) AS order_day, dayofweek(o_orderdate) AS order_dow,
        strftime(l_shipdate, '%Y-%m-%d') AS ship_date, strftime(o_orderdate, '%Y-%m-%d') AS order_date, date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE)) AS ship_days,
        split_part(p_name, ' ', 1) AS word1, split_part(p_name, ' ', 2) AS word2, (p_size - 1) // 5 AS size10, p_brand || '/' || p_type AS brand_type,
        l_extendedprice / l_quantity AS unit_price, l_extendedprice * (1 - l_discount) AS revenue, l_extendedprice * (1 - l_discount) * (1 + l_tax) AS charge, l_extendedprice / o_totalprice AS order_share
    FROM lineitem l JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey
        JOIN nation cn ON c_nationkey = cn.n_nationkey JOIN region cr ON cn.n_regionkey = cr.r_regionkey JOIN nation sn ON s_nationkey = sn.n_nationkey JOIN region sr ON sn.n_regionkey = sr.r_regionkey
"""
