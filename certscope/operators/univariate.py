"""Univariate outliers: boxplot, median absolute deviation, value filters."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from certscope.config import Outliers
from certscope.operators.quantile import quantile_table, sketch_table


def long_form(df: DataFrame, cols: list[str], keep: list[str] = ()) -> DataFrame:
    """(attribute, value) rows of several columns, one pass over the input."""
    pairs = F.explode(F.array(*[F.struct(F.lit(c).alias("attribute"), F.col(c).cast("double").alias("value")) for c in cols]))
    return df.select(*keep, pairs.alias("p")).select(*keep, "p.attribute", "p.value")


def quantiles_of(rows: DataFrame, keys: list[str], qs: list[float], exact: bool) -> DataFrame:
    """keys, n, q: exact by brackets, or from a mergeable sketch. Groups by
    attribute alone are few."""
    return quantile_table(rows, keys, qs, few=keys == ["attribute"]) if exact else sketch_table(rows, keys, qs)


def _same(keys: list[str], a: str, b: str) -> Column:
    return reduce(lambda x, y: x & y, [F.col(f"{a}.{k}").eqNullSafe(F.col(f"{b}.{k}")) for k in keys])


def _with(rows: DataFrame, found: DataFrame, keys: list[str], how: str = "inner") -> DataFrame:
    """``rows`` with the further columns of ``found``; null keys are keys."""
    more = [c for c in found.columns if c not in keys]
    return rows.alias("r").join(found.alias("f"), _same(keys, "r", "f"), how).select("r.*", *[f"f.{c}" for c in more])


def boxplot_bounds(df: DataFrame, cols: list[str], whisker: float = Outliers.whisker, by: list[str] = (), exact: bool = True) -> DataFrame:
    """Five numbers and fences per attribute and group, exact by brackets or
    (``exact=False``) from a mergeable sketch in one pass less."""
    keys = ["attribute", *by]
    rows = long_form(df, cols, list(by)).filter("value IS NOT NULL")
    ends = rows.groupBy(*keys).agg(F.min("value").alias("min"), F.max("value").alias("max"))
    out = _with(quantiles_of(rows, keys, [0.25, 0.5, 0.75], exact), ends, keys)
    iqr = F.col("q")[2] - F.col("q")[0]
    return out.select("attribute", *by, "n", "min", F.col("q")[0].alias("q1"), F.col("q")[1].alias("median"), F.col("q")[2].alias("q3"), "max", (F.col("q")[0] - whisker * iqr).alias("lower_fence"), (F.col("q")[2] + whisker * iqr).alias("upper_fence"))


def boxplot_summary(df: DataFrame, cols: list[str], whisker: float = Outliers.whisker, by: list[str] = (), exact: bool = True) -> DataFrame:
    """``boxplot_bounds`` with the number of points beyond the fences."""
    bounds = boxplot_bounds(df, cols, whisker, by, exact)
    keys = ["attribute", *by]
    beyond = _with(long_form(df, cols, list(by)), bounds.select(*keys, "lower_fence", "upper_fence"), keys).filter("value < lower_fence OR value > upper_fence").groupBy(*keys).agg(F.count(F.lit(1)).alias("n_outliers"))
    return _with(bounds, beyond, keys, "left").withColumn("n_outliers", F.coalesce("n_outliers", F.lit(0).cast("long")))


def boxplot_flag(df: DataFrame, col: str, whisker: float = Outliers.whisker, exact: bool = True) -> DataFrame:
    """``df`` with is_outlier: beyond the fences. Nulls are no outliers."""
    bounds = boxplot_bounds(df, [col], whisker, exact=exact).select("lower_fence", "upper_fence")
    flag = F.coalesce((F.col(col) < F.col("lower_fence")) | (F.col(col) > F.col("upper_fence")), F.lit(False))
    return df.join(F.broadcast(bounds), how="left").withColumn("is_outlier", flag).drop("lower_fence", "upper_fence")


def value_filter(df: DataFrame, bounds: dict[str, tuple[float | None, float | None]]) -> DataFrame:
    """Rows within bounds that an analyst has set; None leaves a side open."""
    tests = [F.col(c) >= lo for c, (lo, _) in bounds.items() if lo is not None] + [F.col(c) <= hi for c, (_, hi) in bounds.items() if hi is not None]
    return df.filter(reduce(lambda a, b: a & b, tests)) if tests else df


def mad_stats(df: DataFrame, cols: list[str], cutoff: float = Outliers.mad_cutoff, scale: float = Outliers.mad_scale, by: list[str] = (), exact: bool = True) -> DataFrame:
    """attribute, group, median, mad, n_outliers. Where the deviation's median
    is zero or unknown nothing is an outlier."""
    keys = ["attribute", *by]
    rows = long_form(df, cols, list(by)).filter("value IS NOT NULL")
    medians = quantiles_of(rows, keys, [0.5], exact).select(*keys, F.col("q")[0].alias("median"))
    deviations = _with(rows, medians, keys).withColumn("off", F.abs(F.col("value") - F.col("median")))
    mads = quantiles_of(deviations.select(*keys, F.col("off").alias("value")), keys, [0.5], exact).select(*keys, F.col("q")[0].alias("mad"))
    mads = _with(medians, mads, keys)
    beyond = _with(deviations, mads.select(*keys, "mad"), keys).filter((F.col("mad") > 0) & (scale * F.col("off") / F.col("mad") > cutoff)).groupBy(*keys).agg(F.count(F.lit(1)).alias("n_outliers"))
    return _with(mads, beyond, keys, "left").withColumn("n_outliers", F.coalesce("n_outliers", F.lit(0).cast("long")))


def mad_flag(df: DataFrame, col: str, cutoff: float = Outliers.mad_cutoff, scale: float = Outliers.mad_scale, exact: bool = True) -> DataFrame:
    """``df`` with score and is_outlier (score strictly above the cut-off)."""
    median = quantiles_of(df.select(F.col(col).cast("double").alias("value")), [], [0.5], exact).select(F.col("q")[0].alias("_median"))
    off = F.abs(F.col(col) - F.col("_median"))
    placed = df.join(F.broadcast(median), how="left")
    mad = quantiles_of(placed.select(off.alias("value")), [], [0.5], exact).select(F.col("q")[0].alias("_mad"))
    score = F.when(F.col("_mad") > 0, scale * off / F.col("_mad"))
    return placed.join(F.broadcast(mad), how="left").withColumn("score", score).withColumn("is_outlier", F.coalesce(F.col("score") > cutoff, F.lit(False))).drop("_median", "_mad")


def combine(df: DataFrame, flags: list[str], rule: str = "any") -> DataFrame:
    """``df`` with is_outlier out of several flag columns."""
    votes = reduce(lambda a, b: a + b, [F.col(f).cast("int") for f in flags])
    least = {"any": 1, "all": len(flags), "majority": len(flags) // 2 + 1}[rule]
    return df.withColumn("is_outlier", votes >= least)


def drop(df: DataFrame, col: str, mode: str = "row") -> DataFrame:
    """Remove what is flagged: whole rows, or only the value (then null)."""
    if mode == "row":
        return df.filter(~F.col("is_outlier")).drop("is_outlier")
    return df.withColumn(col, F.when(~F.col("is_outlier"), F.col(col))).drop("is_outlier")
