"""Exact quantiles without a global sort or a map of all values.

A sketch brackets every wanted rank of every group; a second pass counts what
lies between the brackets and groups only the values inside them."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

#: Accuracy of the sketch: a bracket holds about 8 / ACCURACY of a group's rows,
#: or the whole of a group of no more than ACCURACY rows.
ACCURACY = 10_000


def _on(keys: list[str], a: str, b: str) -> Column:
    return reduce(lambda x, y: x & y, [F.col(f"{a}.{k}").eqNullSafe(F.col(f"{b}.{k}")) for k in keys], F.lit(True))


def quantile_table(rows: DataFrame, keys: list[str], qs: list[float], value: str = "value", accuracy: int = ACCURACY, few: bool = False) -> DataFrame:
    """One row per group (one in all without keys): keys, n, q (array of the
    interpolated quantiles, equal to ``percentile``'s; null without values).

    One plan of two passes over ``rows`` for all groups and quantiles. What is
    outside of all brackets is one count a gap between them and a task; what is
    inside meets by value. ``few`` says that there are few groups whatever the
    input: their brackets then travel to the rows, which stay where they are."""
    v = rows.select(*keys, F.col(value).cast("double").alias("v")).filter("v IS NOT NULL")
    ends = [p for q in qs for p in (max(0.0, q - 4 / accuracy), min(1.0, q + 4 / accuracy))]
    marks = v.groupBy(*keys).agg(F.count("v").alias("n"), F.min("v").alias("least"), F.max("v").alias("most"), F.percentile_approx("v", ends, accuracy).alias("m"))
    # A group no larger than the sketch is a bracket of its own: there the
    # ranks on both sides of a quantile may be far apart in share.
    small = F.col("n") <= accuracy
    brackets = F.array(*[F.struct(F.lit(i).alias("i"), F.when(small, F.col("least")).otherwise(F.col("m")[2 * i]).alias("lo"), F.when(small, F.col("most")).otherwise(F.col("m")[2 * i + 1]).alias("hi"), (F.lit(float(q)) * (F.col("n") - 1)).alias("place")) for i, q in enumerate(qs)])
    marks = marks.select(*keys, "n", brackets.alias("b"))
    near = marks if keys and not few else F.broadcast(marks)
    lo, hi = ([F.col("b")[i][side] for i in range(len(qs))] for side in ("lo", "hi"))
    inside = reduce(lambda x, y: x | y, [(F.col("v") >= a) & (F.col("v") <= z) for a, z in zip(lo, hi, strict=True)])
    # A value outside stands after the last bracket below it (null for none).
    below = F.greatest(F.lit(None).cast("double"), *[F.when(F.col("v") > z, z) for z in hi])
    named = [F.col(f"v.{k}").alias(k) for k in keys]
    slots = v.alias("v").join(near.alias("k"), _on(keys, "v", "k")).select(*named, F.when(inside, F.col("v")).otherwise(below).alias("v"), inside.alias("inside"))
    slots = slots.groupBy(*keys, "v", "inside").agg(F.count(F.lit(1)).alias("c"))
    placed = slots.alias("v").join(near.alias("k"), _on(keys, "v", "k")).select(*named, "v.v", "inside", "c", F.explode("b").alias("b"))
    placed = placed.filter(F.when(F.col("inside"), F.col("v") <= F.col("b.hi")).otherwise(F.col("v").isNull() | (F.col("v") < F.col("b.hi"))))
    counted = placed.groupBy(*keys, F.col("b.i").alias("i"), F.when(F.col("inside") & (F.col("v") >= F.col("b.lo")), F.col("v")).alias("v")).agg(F.sum("c").alias("c"), F.first("b.place").alias("place"))
    upto = F.sum("c").over(Window.partitionBy(*keys, "i").orderBy(F.asc_nulls_first("v")))
    low, high = (F.min(F.when(F.col("upto") > f("place"), F.col("v"))) for f in (F.floor, F.ceil))
    picked = counted.withColumn("upto", upto).groupBy(*keys, "i").agg(low.alias("low"), high.alias("high"), F.first("place").alias("place"))
    each = picked.withColumn("q", F.col("low") + (F.col("high") - F.col("low")) * (F.col("place") - F.floor("place")))
    found = each.groupBy(*keys).agg(F.transform(F.sort_array(F.collect_list(F.struct("i", "q"))), lambda x: x["q"]).alias("q"))
    joined = marks.alias("a").join((found if keys else F.broadcast(found)).alias("f"), _on(keys, "a", "f"), "left")
    out = joined.select(*[F.col(f"a.{k}").alias(k) for k in keys], "a.n", "f.q")
    return out.withColumn("q", F.when(F.col("n") > 0, F.col("q")))


def exact_quantiles(df: DataFrame, col: str, qs: list[float], accuracy: int = ACCURACY) -> list[float | None]:
    """Interpolated quantiles of one column, on the driver."""
    found = quantile_table(df.select(F.col(col).alias("value")), [], qs, accuracy=accuracy).first()["q"]
    return list(found) if found else [None] * len(qs)


def sketch_table(rows: DataFrame, keys: list[str], qs: list[float], value: str = "value", accuracy: int = ACCURACY) -> DataFrame:
    """The same columns from a mergeable sketch, one pass, not exact."""
    v = rows.select(*keys, F.col(value).cast("double").alias("v")).filter("v IS NOT NULL")
    return v.groupBy(*keys).agg(F.count("v").alias("n"), F.percentile_approx("v", list(qs), accuracy).alias("q"))
