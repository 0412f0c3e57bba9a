"""Joins that the engine lacks: as-of and interval joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F


def asof_previous(df: DataFrame, key: str, time: str, identity: str, value: str) -> DataFrame:
    """``df`` with previous_value: the value of the last earlier row of the
    same key (ties in time by identity)."""
    w = Window.partitionBy(key).orderBy(time, identity)
    return df.withColumn("previous_value", F.lag(value).over(w))


def asof(left: DataFrame, right: DataFrame, key: str, time: str, value: str) -> DataFrame:
    """``left`` with the value of the latest right row at or before its time:
    both sides in one window, so each row moves once."""
    a = left.select("*", F.lit(None).cast(right.schema[value].dataType).alias("_v"), F.lit(1).alias("_side"))
    b = right.select(*[F.col(c) if c in (key, time) else F.lit(None).cast(left.schema[c].dataType).alias(c) for c in left.columns], F.col(value).alias("_v"), F.lit(0).alias("_side"))
    w = Window.partitionBy(key).orderBy(time, "_side").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return a.unionByName(b).withColumn(f"asof_{value}", F.last("_v", ignorenulls=True).over(w)).filter("_side = 1").drop("_v", "_side")


def within(left: DataFrame, right: DataFrame, key: str, at: str, start: str, days: int) -> DataFrame:
    """Pairs of one key whose left date lies within so many days after the
    right one (an equi-join, then the interval)."""
    return left.join(right, key).filter((F.col(at) >= F.col(start)) & (F.col(at) <= F.col(start) + F.make_dt_interval(F.lit(days))))
