"""Joins in time: the latest row before another, and rows within a span before another; both safe against hot keys."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def _seconds(ts: str) -> Column:
    return F.unix_seconds(F.col(ts).cast("timestamp"))


def asof(left: DataFrame, right: DataFrame, key: str, ts: str, value: str, block_seconds: int = 3600) -> DataFrame:
    """left with `value` of the latest row of right with the same key and an earlier ts; of equal ts the largest value, null without any.

    A key's rows are dealt over blocks of time: the latest row of a block is found within it, and what a block hands on to
    the next ones is one row a block, so that no task holds a hot key's rows.
    """
    cols = left.columns
    block = F.floor(_seconds(ts) / block_seconds).alias("_block")
    row = F.struct(*[F.col(c) for c in cols])
    rows = left.select(F.col(key).alias("_k"), F.col(ts).alias("_t"), block, row.alias("_row"), F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(0).alias("_side"))
    rows = rows.unionByName(right.select(F.col(key).alias("_k"), F.col(ts).alias("_t"), block, F.lit(None).cast(rows.schema["_row"].dataType).alias("_row"), F.col(value).alias("_v"), F.lit(1).alias("_side")))
    # at one time the left rows come first: only an earlier time counts
    inside = W.partitionBy("_k", "_block").orderBy("_t", "_side", "_v").rowsBetween(W.unboundedPreceding, 0)
    handed = rows.where("_side = 1").groupBy("_k", "_block").agg(F.max_by("_v", F.struct("_t", "_v")).alias("_last"))
    blocks = rows.select("_k", "_block").distinct().join(handed, ["_k", "_block"], "left")
    before = blocks.select("_k", "_block", F.last("_last", ignorenulls=True).over(W.partitionBy("_k").orderBy("_block").rowsBetween(W.unboundedPreceding, -1)).alias("_before"))
    found = rows.withColumn("_in", F.last("_v", ignorenulls=True).over(inside)).where("_side = 0")
    return found.join(before, ["_k", "_block"]).select("_row.*", F.coalesce("_in", "_before").alias(f"last_{value}"))


def within(left: DataFrame, right: DataFrame, key: str, ts: str, seconds: int) -> DataFrame:
    """Pairs of rows (left's columns, right's with the prefix r_) with the same key where right lies up to `seconds` before left, ends included.

    An equi-join on blocks as long as the span: a left row asks its own block and the one before.
    """
    block = F.floor(_seconds(ts) / seconds)
    asked = left.withColumn("_block", F.explode(F.array(block, block - 1)))
    held = right.select(*[F.col(c).alias(f"r_{c}") for c in right.columns]).withColumn("_block", F.floor(_seconds(f"r_{ts}") / seconds))
    near = (F.col(f"r_{ts}") <= F.col(ts)) & (F.col(f"r_{ts}") >= F.col(ts) - F.expr(f"interval {seconds} seconds"))
    return asked.join(held, (F.col(key) == F.col(f"r_{key}")) & (asked["_block"] == held["_block"]) & near).drop("_block")
