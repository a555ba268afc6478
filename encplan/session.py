"""Session settings of the engine. All are runtime SQL settings: a session that is already running takes them too."""

from __future__ import annotations

from pyspark.sql import SparkSession

#: hugeMethodLimit: HotSpot never compiles methods over 8000 bytes of bytecode, and a projection of many CASEs in whole-stage code is one
#: method.  With this limit Spark leaves whole-stage code there and splits the expressions into small methods, which are compiled.
#: maxFields: features of one pipeline may well be more than 100.
SETTINGS = {"spark.sql.codegen.hugeMethodLimit": "8000", "spark.sql.codegen.maxFields": "400", "spark.sql.adaptive.enabled": "true"}


def tune(spark: SparkSession) -> SparkSession:
    """Apply the engine's runtime settings to a session."""
    for k, v in SETTINGS.items():
        spark.conf.set(k, v)
    return spark


def build(master: str = "local[*]", **conf: str) -> SparkSession:
    builder = SparkSession.builder.master(master).config("spark.sql.session.timeZone", "UTC")
    for k, v in {**SETTINGS, **{k.replace("__", "."): v for k, v in conf.items()}}.items():
        builder = builder.config(k, v)
    return tune(builder.getOrCreate())
