"""Generalised extreme studentised deviates.

The value farthest from the mean is always the least or the greatest one left,
so k tests need the k smallest and k largest values and three sums."""

from __future__ import annotations

import math
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from certscope.config import Outliers
from certscope.functions.numbers import student_quantile

STEPS = "step int, removed_id string, removed_value double, statistic double, critical double, exceeds boolean, n_outliers int"


@dataclass(frozen=True)
class Step:
    step: int
    removed_id: str
    removed_value: float
    statistic: float
    critical: float


def tests(low: list[tuple[float, str]], high: list[tuple[float, str]], n: int, mean: float, squares: float, k: int, alpha: float, side: str = "both") -> list[Step]:
    """The k tests from both ends (each sorted outwards in) and the moments.

    ``side`` limits the test to the high or the low end (then one-sided).
    Ends that are equally far: the high one goes. At most n - 2 tests are made;
    they stop when the deviation is zero."""
    out: list[Step] = []
    lo = hi = 0
    used: set[str] = set()
    for i in range(1, min(k, n - 2) + 1):
        if squares <= 1e-12 * max(1.0, mean * mean):
            break
        while lo < len(low) and low[lo][1] in used:
            lo += 1
        while hi < len(high) and high[hi][1] in used:
            hi += 1
        left = n - i + 1
        (a, a_id), (b, b_id) = low[lo], high[hi]
        up = b - mean >= mean - a if side == "both" else side == "high"
        x, who = (b, b_id) if up else (a, a_id)
        used.add(who)
        statistic = (x - mean if up else mean - x) / math.sqrt(squares / (left - 1))
        t = student_quantile(1 - alpha / (left * (2 if side == "both" else 1)), left - 2)
        out.append(Step(i, who, x, statistic, (left - 1) * t / math.sqrt((left - 2 + t * t) * left)))
        after = (left * mean - x) / (left - 1)
        squares -= (x - mean) * (x - after)
        mean = after
    return out


def outliers_found(steps: list[Step]) -> int:
    """The last test that exceeds its critical value counts, not the first failure."""
    return max((s.step for s in steps if s.statistic > s.critical), default=0)


def _rows(steps: list[Step]) -> list[tuple]:
    found = outliers_found(steps)
    return [(s.step, s.removed_id, s.removed_value, s.statistic, s.critical, s.statistic > s.critical, found) for s in steps]


def run(df: DataFrame, col: str, identity: str, k: int = Outliers.gesd_k, alpha: float = Outliers.gesd_alpha, side: str = "both") -> DataFrame:
    """The steps of the test over a whole column (``STEPS``). The driver sees
    2k values and one row of moments, whatever the input's size."""
    values = df.select(F.col(col).cast("double").alias("v"), F.col(identity).cast("string").alias("id")).filter("v IS NOT NULL AND NOT isnan(v)")
    m = values.agg(F.count("v").alias("n"), F.avg("v").alias("mean"), F.var_pop("v").alias("var")).first()
    low = [(r["v"], r["id"]) for r in values.orderBy("v", "id").limit(k).collect()]
    high = [(r["v"], r["id"]) for r in values.orderBy(F.desc("v"), "id").limit(k).collect()]
    steps = tests(low, high, m["n"], m["mean"] or 0.0, (m["var"] or 0.0) * m["n"], k, alpha, side)
    return df.sparkSession.createDataFrame(_rows(steps), STEPS)


def run_by(df: DataFrame, col: str, identity: str, by: str, k: int = Outliers.gesd_k, alpha: float = Outliers.gesd_alpha) -> DataFrame:
    """The test in every group: only 2k rows of a group reach its task."""
    values = df.select(F.col(by).cast("string").alias("grp"), F.col(col).cast("double").alias("v"), F.col(identity).cast("string").alias("id")).filter("v IS NOT NULL AND NOT isnan(v)")
    moments = values.groupBy("grp").agg(F.count("v").alias("n"), F.avg("v").alias("mean"), F.var_pop("v").alias("var"))
    up, down = Window.partitionBy("grp").orderBy("v", "id"), Window.partitionBy("grp").orderBy(F.desc("v"), "id")
    ends = values.withColumn("up", F.row_number().over(up)).filter(F.col("up") <= k).drop("up").withColumn("side", F.lit(0)).unionByName(values.withColumn("down", F.row_number().over(down)).filter(F.col("down") <= k).drop("down").withColumn("side", F.lit(1)))

    def one(frame: pd.DataFrame) -> pd.DataFrame:
        low = frame[frame["side"] == 0].sort_values(["v", "id"])
        high = frame[frame["side"] == 1].sort_values(["v", "id"], ascending=[False, True])
        first = frame.iloc[0]
        steps = tests(list(zip(low["v"], low["id"], strict=True)), list(zip(high["v"], high["id"], strict=True)), int(first["n"]), first["mean"], first["var"] * first["n"], k, alpha)
        out = pd.DataFrame(_rows(steps), columns=[x.split()[0] for x in STEPS.split(", ")])
        out.insert(0, "grp", first["grp"])
        return out

    return ends.join(moments, "grp").groupBy("grp").applyInPandas(one, f"grp string, {STEPS}")


def flag(df: DataFrame, col: str, identity: str, k: int = Outliers.gesd_k, alpha: float = Outliers.gesd_alpha, side: str = "both") -> DataFrame:
    """``df`` with is_outlier, by identity, so that ties stay apart."""
    found = run(df, col, identity, k, alpha, side).filter("step <= n_outliers").select(F.col("removed_id").alias("_id"))
    return df.join(F.broadcast(found), F.col(identity).cast("string") == F.col("_id"), "left").withColumn("is_outlier", F.col("_id").isNotNull()).drop("_id")
