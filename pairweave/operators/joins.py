"""Joins that stand beside matching: ranges, intervals, and the nearest row in time."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.inputs import micros


def range_join(points: DataFrame, ranges: DataFrame, at: str, low: str, high: str, width: float) -> DataFrame:
    """Points with the ranges [low, high] that hold them: both are dealt into bins of ``width``, an equi-join, then a check.

    A range goes to every bin that it touches, so ``width`` should be about the ranges' usual length.
    """
    a = points.withColumn("__bin", F.floor(F.col(at) / width))
    b = ranges.withColumn("__bin", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    return a.join(b, "__bin").filter((F.col(at) >= F.col(low)) & (F.col(at) <= F.col(high))).drop("__bin")


def interval_join(r: DataFrame, s: DataFrame, keys: Sequence[str], r_ts: str, s_ts: str, seconds: int) -> DataFrame:
    """Rows of one key with 0 < s - r <= ``seconds``: equi-join on time buckets of that length and the one after, then a check."""
    a = r.select(*(F.col(k) for k in keys), *(F.col(c).alias(f"r_{c}") for c in r.columns if c not in keys))
    b = s.select(*(F.col(k) for k in keys), *(F.col(c).alias(f"s_{c}") for c in s.columns if c not in keys))
    length = seconds * 1_000_000
    at_r, at_s = micros(F.col(f"r_{r_ts}"), r.schema[r_ts].dataType), micros(F.col(f"s_{s_ts}"), s.schema[s_ts].dataType)
    first = F.floor(at_r / length)
    a = a.withColumn("__b", F.explode(F.array(first, first + 1)))
    b = b.withColumn("__b", F.floor(at_s / length))
    gap = at_s - at_r
    return a.join(b, [*keys, "__b"]).filter((gap > 0) & (gap <= length)).drop("__b")


def asof_pairs(r: DataFrame, s: DataFrame, keys: Sequence[str], r_ts: str, s_ts: str, r_id: str, s_id: str, direction: str = "later") -> DataFrame:
    """(rid, sid): each R row with the nearest strictly later (or earlier) S row of its key, which others may share. One union and one window."""
    cols = [F.col(k) for k in keys]
    a = r.select(*cols, F.col(r_ts).alias("ts"), F.col(r_id).alias("rid"), F.lit(None).cast(s.schema[s_id].dataType).alias("sid"), F.lit(0).alias("side"))
    b = s.select(*cols, F.col(s_ts).alias("ts"), F.lit(None).cast(r.schema[r_id].dataType).alias("rid"), F.col(s_id).alias("sid"), F.lit(1).alias("side"))
    t = a.unionByName(b)
    order = [F.col("ts").desc(), F.col("side").asc(), F.col("sid").desc()] if direction == "later" else [F.col("ts").asc(), F.col("side").asc(), F.col("sid").asc()]
    w = Window.partitionBy(*keys).orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return t.withColumn("near", F.last("sid", ignorenulls=True).over(w)).filter("side = 0 AND near IS NOT NULL").select("rid", F.col("near").alias("sid"))
