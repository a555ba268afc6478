"""Mixing sources to target weights by hash-threshold histograms (operator 10).

Every document has a fixed hash of its id.  A source's target is a whole number of copies of everything plus a
rest; the rest is taken from the documents whose hash lies below the source's threshold.  The threshold is found
without sorting: sum sizes by (source, hash bucket), find the bucket where the running sum passes the
rest, and look only into that boundary bucket with the next ten bits of the hash.  After all levels one hash value is left.

Definitions: null text has size 0; a null source is a source of its own, last in order; a null doc_id hashes as the empty
string; repeated rows have equal hashes and are taken or left together; empty input gives an empty result; columns other
than those named are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from .common import WORD, pick, stage

BITS, LEVELS = 10, 6
SALTS = 32  # a source's documents meet its threshold in so many groups, so one large source is no single task


def word_count(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def id_hash(doc_id: Column) -> Column:
    """60 bits of the md5 of the id as text: the same in every engine."""
    digest = F.md5(F.coalesce(doc_id.cast("string"), F.lit("")).cast("binary"))
    return F.conv(F.substring(digest, 1, 15), 16, 10).cast("long")


def source_targets(sized: DataFrame, weights=(5.0, 2.0, 1.0), share: float = 1.5, ceiling: float = 2.0) -> DataFrame:
    """One row per source: source_size, target.

    Targets share ``share`` of all words by weight; a target stops at ``ceiling`` times its source and the excess is
    shared again.  The fixed point is a water level: a source is at its ceiling exactly if filling every source up to this one's
    level needs no more than the total.  The windows run over one row per source.
    """
    by_source = sized.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = W.Window.orderBy(F.col("source").asc_nulls_last())
    wheel = F.array(*(F.lit(float(w)) for w in weights))
    everything = W.Window.partitionBy()
    level = W.Window.orderBy("fill", "rank").rowsBetween(W.Window.unboundedPreceding, 0)
    after = W.Window.orderBy("fill", "rank").rowsBetween(1, W.Window.unboundedFollowing)
    ranked = (
        by_source.withColumn("rank", F.row_number().over(order))
        .withColumn("weight", F.element_at(wheel, ((F.col("rank") - 1) % len(weights) + 1).cast("int")))
        .withColumn("most", F.col("source_size") * F.lit(float(ceiling)))
        .withColumn("fill", F.col("most") / F.col("weight"))
        .withColumn("total", F.sum("source_size").over(everything) * F.lit(float(share)))
        .withColumn("needed", F.sum("most").over(level) + F.col("fill") * F.coalesce(F.sum("weight").over(after), F.lit(0.0)))
        .withColumn("full", F.col("needed") <= F.col("total"))
    )
    rest = F.col("total") - F.sum(F.when(F.col("full"), F.col("most")).otherwise(0.0)).over(everything)
    open_weight = F.sum(F.when(F.col("full"), 0.0).otherwise(F.col("weight"))).over(everything)
    target = F.when(F.col("full"), F.col("most")).otherwise(rest * F.col("weight") / open_weight)
    return ranked.withColumn("target", target).select("source", "source_size", "target")


def thresholds(sized: DataFrame, targets: DataFrame, bits: int = BITS, levels: int = LEVELS) -> DataFrame:
    """One row per source: whole (copies of every document), below (documents with a smaller hash get one more)."""
    whole = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(F.lit(0)).cast("long")
    state = (
        targets.withColumn("whole", whole)
        .withColumn("rest", F.col("target") - F.col("whole") * F.col("source_size"))
        .select(F.struct("source").alias("key"), "whole", "rest", F.lit(0).cast("long").alias("prefix"), F.lit(0).cast("long").alias("edge"))
    )
    salts = F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1)))
    rows = sized.select(F.struct("source").alias("key"), "size", "hash", F.pmod(F.col("hash"), F.lit(SALTS)).cast("int").alias("salt"))
    ordered = W.Window.partitionBy("key").orderBy("bucket")
    for level in range(1, levels + 1):
        shift = bits * (levels - level)
        inside = rows.join(state.withColumn("salt", salts), ["key", "salt"]).where(F.shiftright("hash", shift + bits) == F.col("prefix"))
        summed = inside.groupBy("key", "whole", "rest", F.shiftright("hash", shift).alias("bucket")).agg(F.sum("size").alias("amount"))
        running = summed.withColumn("upto", F.sum("amount").over(ordered.rowsBetween(W.Window.unboundedPreceding, 0)))
        # the boundary is the first bucket whose running sum passes the rest; if none does, the level ends behind its last bucket
        passed = F.col("upto") > F.col("rest")
        first = F.min(F.when(passed, F.struct("bucket", "upto", "amount")))
        last = F.max(F.struct("bucket", "upto"))
        found = running.groupBy("key", "whole", "rest").agg(first.alias("first"), last.alias("last"))
        state = found.select(
            "key",
            "whole",
            F.when(F.col("first").isNotNull(), F.col("rest") - (F.col("first.upto") - F.col("first.amount"))).otherwise(F.col("rest")).alias("rest"),
            F.when(F.col("first").isNotNull(), F.col("first.bucket")).otherwise(F.col("last.bucket") + 1).alias("prefix"),
            F.when(F.col("first").isNotNull(), F.col("first.amount")).otherwise(F.lit(0)).cast("long").alias("edge"),
        )
        if level < levels:
            # a source whose documents all fit keeps an empty boundary bucket: carry it past the next level's inner join
            done = state.where(F.col("edge") == 0).select("key", "whole", F.shiftleft("prefix", shift).alias("below"))
            finished = done if level == 1 else finished.unionByName(done)
            state = state.where(F.col("edge") > 0)
    # the boundary hash goes in if that comes nearer to the rest than leaving it out
    closer = (F.col("edge") - F.col("rest")) < F.col("rest")
    ended = state.select("key", "whole", (F.col("prefix") + F.when((F.col("edge") > 0) & closer, 1).otherwise(0)).alias("below"))
    return finished.unionByName(ended) if levels > 1 else ended


def _plan(docs: DataFrame, id_col: str, text_col: str, source_col: str, weights, share: float, ceiling: float) -> tuple[DataFrame, DataFrame]:
    """(documents with size and hash, one row per source with its target and threshold), both stored."""
    rows = pick(docs, doc_id=id_col, text=text_col, source=source_col)
    sized = stage(rows.select("doc_id", "source", word_count(F.col("text")).alias("size"), id_hash(F.col("doc_id")).alias("hash")), "mix")
    targets = stage(source_targets(sized, weights, share, ceiling).coalesce(1), "targets")
    edges = thresholds(sized, targets)
    return sized, stage(targets.withColumn("key", F.struct("source")).drop("source").join(edges, "key", "left"), "edges")


def _copies():
    return F.coalesce(F.col("whole"), F.lit(0)) + F.when(F.col("hash") < F.coalesce(F.col("below"), F.lit(0)), 1).otherwise(0)


def mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=(5.0, 2.0, 1.0), share: float = 1.5, ceiling: float = 2.0) -> DataFrame:
    """Per document: doc_id, size, source, source_size, target, copies, taken."""
    sized, per_source = _plan(docs, id_col, text_col, source_col, weights, share, ceiling)
    out = sized.withColumn("key", F.struct("source")).join(per_source, "key", "left")
    return out.select("doc_id", "size", "source", "source_size", "target", _copies().alias("copies"), (_copies() * F.col("size")).alias("taken"))


def take(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights=(5.0, 2.0, 1.0), share: float = 1.5, ceiling: float = 2.0) -> DataFrame:
    """The mixed corpus: every document as often as the mix takes it; the columns of ``docs``."""
    _, per_source = _plan(docs, id_col, text_col, source_col, weights, share, ceiling)
    names = {c: f"_{i}" for i, c in enumerate(docs.columns)}
    rows = docs.select(*(F.col(f"`{c}`").alias(n) for c, n in names.items()))
    rows = rows.withColumn("hash", id_hash(F.col(names[id_col]))).withColumn("key", F.struct(F.col(names[source_col]).alias("source")))
    out = rows.join(per_source.select("key", "whole", "below"), "key", "left").withColumn("copy", F.explode(F.array_repeat(F.lit(0), _copies().cast("int"))))
    return out.select(*(F.col(n).alias(c) for c, n in names.items()))
