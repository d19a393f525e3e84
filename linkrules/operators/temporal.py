"""Joins in time that Spark has no operator for, as compositions of windows and equality joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F


def asof_join(left: DataFrame, right: DataFrame, keys: list[str], at: str, values: list[str]) -> DataFrame:
    """Each left row with the values of the latest right row of its keys that is not later; null without one.

    Both sides are put into one stream sorted by key and time, so there is one shuffle and no pair is made. Of right
    rows at the same time, the one with the greatest values counts.
    """
    a = left.select(*left.columns, F.lit(None).cast(right.select(F.struct(*values).alias("s")).schema["s"].dataType).alias("held__"), F.lit(1).alias("side__"))
    b = right.select(*keys, at, F.struct(*values).alias("held__"), F.lit(0).alias("side__"))
    both = a.unionByName(b, allowMissingColumns=True)
    order = W.partitionBy(*keys).orderBy(at, "side__", F.col("held__").asc_nulls_last()).rowsBetween(W.unboundedPreceding, 0)
    seen = both.withColumn("held__", F.last("held__", ignorenulls=True).over(order)).where("side__ = 1")
    return seen.select(*left.columns, *(F.col(f"held__.{v}").alias(v) for v in values))


def interval_join(left: DataFrame, right: DataFrame, keys: list[str], at: str, then: str, seconds: int) -> DataFrame:
    """Pairs of equal keys with at <= then <= at + seconds, by buckets of that length."""
    micros = lambda c: F.unix_micros(F.col(c).cast("timestamp"))
    bucket = lambda c: F.floor(micros(c) / (seconds * 1_000_000))
    a = left.withColumn("bucket__", F.explode(F.array(bucket(at), bucket(at) + 1)))
    b = right.withColumn("bucket__", bucket(then))
    gap = micros(then) - micros(at)
    return a.join(b, [*keys, "bucket__"]).where((gap >= 0) & (gap <= seconds * 1_000_000)).drop("bucket__")
