"""Selection of certificates by what a user asks for."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from certscope.config import LEVELS


@dataclass(frozen=True)
class QuerySpec:
    """What to select: attributes, one area, an intended use, a period
    [since, until) and value ranges (None leaves a side open)."""

    attributes: tuple[str, ...] = ()
    level: str | None = None
    area: str | None = None
    use: str | None = None
    since: str | None = None
    until: str | None = None
    ranges: dict[str, tuple[float | None, float | None]] = field(default_factory=dict)


def select(df: DataFrame, spec: QuerySpec) -> DataFrame:
    """Plain filters and a projection, all of which reach the scan."""
    out = df
    if spec.level and spec.area is not None:
        out = out.filter(F.col(spec.level) == spec.area)
    if spec.use is not None:
        out = out.filter(F.col("p_type") == spec.use)
    if spec.since is not None:
        out = out.filter(F.col("o_orderdate") >= F.lit(spec.since).cast("timestamp_ntz"))
    if spec.until is not None:
        out = out.filter(F.col("o_orderdate") < F.lit(spec.until).cast("timestamp_ntz"))
    for column, (low, high) in spec.ranges.items():
        if low is not None:
            out = out.filter(F.col(column) >= low)
        if high is not None:
            out = out.filter(F.col(column) <= high)
    return out.select(*spec.attributes) if spec.attributes else out


def drill(df: DataFrame, level: str, area: str | None, value: str) -> DataFrame:
    """The areas one level below an area of ``level`` (below the whole
    collection where area is None), each with its number and mean."""
    below = LEVELS[0] if area is None else LEVELS[LEVELS.index(level) + 1]
    inside = df if area is None else df.filter(F.col(level) == area)
    return inside.groupBy(F.col(below).alias("area")).agg(F.count(F.lit(1)).alias("n"), F.avg(value).alias("mean_value")).select(F.lit(below).alias("level"), "area", "n", "mean_value")


def extreme_areas(df: DataFrame, level: str, value: str, k: int, worst: bool = True) -> DataFrame:
    """The k areas with the greatest (worst) or smallest mean of a value."""
    means = df.groupBy(F.col(level).alias("area")).agg(F.count(F.lit(1)).alias("n"), F.avg(value).alias("mean_value"))
    order = F.desc(F.round("mean_value", 6)) if worst else F.asc(F.round("mean_value", 6))
    return means.orderBy(order, "area").limit(k)


def area_counts(df: DataFrame, levels: tuple[str, ...] = LEVELS) -> DataFrame:
    """(level, n_areas): how many different areas each level has; the level
    unit counts every row."""
    finest = df.groupBy(*levels).agg(F.count(F.lit(1)).alias("_n"))
    one = finest.agg(*[F.count_distinct(c).alias(c) for c in levels], F.coalesce(F.sum("_n"), F.lit(0)).alias("unit"))
    return one.select(F.explode(F.array(*[F.struct(F.lit(c).alias("level"), F.col(c).alias("n_areas")) for c in (*levels, "unit")])).alias("l")).select("l.*")
