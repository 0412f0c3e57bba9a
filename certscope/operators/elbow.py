"""The choice of K from the curve of squared errors."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

RULES = {"first_difference": "marginal_decrease", "second_difference": "second_difference", "chord": "chord_distance"}


def curve(sse: DataFrame) -> DataFrame:
    """k, sse, marginal_decrease (from K - 1), second_difference (how much the
    decrease falls off after K) and chord_distance, over the few rows of a
    curve (one window over all of them)."""
    w = Window.orderBy("k")
    drop = F.lag("sse").over(w) - F.col("sse")
    out = sse.withColumn("marginal_decrease", drop)
    out = out.withColumn("second_difference", F.col("marginal_decrease") - F.lead("marginal_decrease").over(w))
    ends = sse.agg(F.min("k").alias("k0"), F.max("k").alias("k1"), F.max("sse").alias("s0"), F.min("sse").alias("s1"))
    x = F.try_divide(F.col("k") - F.col("k0"), F.col("k1") - F.col("k0"))
    y = F.try_divide(F.col("sse") - F.col("s1"), F.col("s0") - F.col("s1"))
    return out.join(F.broadcast(ends)).withColumn("chord_distance", F.coalesce(F.abs(x + y - 1), F.lit(0.0))).select("k", "sse", "marginal_decrease", "second_difference", "chord_distance")


def pick_k(curve_rows: DataFrame, rule: str = "chord") -> DataFrame:
    """One row (rule, k): the K at which the rule's measure is greatest; of
    equals the smallest."""
    measure = F.round(F.col(RULES[rule]), 9)
    best = curve_rows.filter(measure.isNotNull()).agg(F.max(F.struct(measure.alias("m"), (-F.col("k")).alias("k"))).alias("b"))
    return best.select(F.lit(rule).alias("rule"), (-F.col("b.k")).alias("k"))
