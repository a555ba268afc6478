"""Connected components of a link table by alternating large and small stars, as DataFrame operations.

Public method (components in a logarithmic number of map-reduce rounds): a round links every larger neighbour of a node to the node's
smallest neighbour, then every smaller neighbour likewise, until the links are stars.  Minima are partial aggregates and the joins are
salted, so one node with very many links is no bottleneck.  Each round is written to shared
storage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stage


def _state(links: DataFrame) -> tuple[int, int]:
    row = links.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
    return int(row[0]), int(row[1] or 0)


SALTS = 16


def _meet(links: DataFrame, low: DataFrame) -> DataFrame:
    """links with the minimum of their u, joined by (u, salt): a node's links meet its one minimum in several tasks."""
    salted = low.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    # a merge join: the salted rows compress so well that their shuffle would look small enough to broadcast
    return links.withColumn("salt", F.pmod(F.hash("v"), F.lit(SALTS))).join(salted.hint("merge"), ["u", "salt"])


def components(links: DataFrame, most_rounds: int = 60) -> DataFrame:
    """links: (u, v) bigint, any order, loops and repeats allowed. Returns (node, root) for nodes with a link other than
    the root itself; root is the smallest node of the component."""
    now = stage(links.where("u <> v").select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct(), "links")
    state = _state(now)
    for _ in range(most_rounds):
        if state[0] == 0:
            break
        both = now.unionAll(now.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = _meet(both, low).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        small = _meet(large, low).where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionAll(low.select("u", F.col("m").alias("v"))).distinct()
        now = stage(small, "links")
        before, state = state, _state(now)
        if before == state:
            break
    else:
        raise RuntimeError("components did not settle")
    return now.select(F.col("u").alias("node"), F.col("v").alias("root"))
