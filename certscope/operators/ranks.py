"""Running sums in an order, without one task for a whole group.

Rows are dealt by ranges of (group, order); each range sums up its own, and the
few totals of ranges (one row a range and group) say what came before it."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from certscope.session import cut

#: Rows of a range.
RANGE_ROWS = 1_000_000


def running(df: DataFrame, group: list[str], order: str, sums: list[str], range_rows: int = RANGE_ROWS) -> DataFrame:
    """``df`` with up_<c> for each column of ``sums``: its sum over the group's
    rows up to and including this one by ``order`` (peers count in)."""
    rows = cut(df)
    ranges = max(1, -(-rows.count() // range_rows))
    dealt = rows
    if ranges > 1:
        dealt = cut(rows.repartitionByRange(ranges, *group, order).withColumn("_range", F.spark_partition_id()))
    else:
        dealt = rows.withColumn("_range", F.lit(0))
    own = Window.partitionBy(*group, "_range").orderBy(order)
    out = dealt.withColumns({f"up_{c}": F.sum(c).over(own) for c in sums})
    if ranges == 1:
        return out.drop("_range")
    totals = dealt.groupBy(*group, "_range").agg(*[F.sum(c).alias(f"_t_{c}") for c in sums])
    before = Window.partitionBy(*group).orderBy("_range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = totals.select(*[F.col(g).alias(f"_g_{g}") for g in group], F.col("_range").alias("_r"), *[F.coalesce(F.sum(f"_t_{c}").over(before), F.lit(0)).alias(f"_b_{c}") for c in sums])
    match = F.col("_range") == F.col("_r")
    for g in group:
        match &= F.col(g).eqNullSafe(F.col(f"_g_{g}"))
    joined = out.join(offsets, match).withColumns({f"up_{c}": F.col(f"up_{c}") + F.col(f"_b_{c}") for c in sums})
    return joined.drop("_range", "_r", *[f"_g_{g}" for g in group], *[f"_b_{c}" for c in sums])


def percent_rank(df: DataFrame, group: str, value: str, name: str) -> DataFrame:
    """``df`` with the share of its group's other rows that are smaller.
    Equal values are counted before they are ranked."""
    counts = df.groupBy(F.col(group).alias("_g"), F.col(value).alias("_v")).agg(F.count(F.lit(1)).alias("_n"))
    ranked = cut(running(counts, ["_g"], "_v", ["_n"]))
    totals = ranked.groupBy(F.col("_g").alias("_tg")).agg(F.max("up__n").alias("_total"))
    places = ranked.join(totals, F.col("_g").eqNullSafe(F.col("_tg"))).select("_g", "_v", (F.col("up__n") - F.col("_n")).alias("_smaller"), "_total")
    share = F.coalesce(F.try_divide(F.col("_smaller"), F.col("_total") - 1), F.lit(0.0))
    return df.join(places, F.col(group).eqNullSafe(F.col("_g")) & F.col(value).eqNullSafe(F.col("_v"))).withColumn(name, share).drop("_g", "_v", "_smaller", "_total")
