"""User-defined functions that SQL text can call after ``register``."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.StringType())
def grey_hex(level: pd.Series) -> pd.Series:
    """Grey level as a colour: 0 is #000000."""
    return level.map(lambda g: None if pd.isna(g) else f"#{int(g):02x}{int(g):02x}{int(g):02x}")


@F.pandas_udf(T.DoubleType())
def median_deviation(values: pd.Series) -> float:
    """Median absolute deviation of a group that fits a task."""
    return float((values - values.median()).abs().median())


@F.udtf(returnType=T.StructType([T.StructField("level", T.StringType()), T.StructField("area", T.StringType())]))
class DrillPath:
    """The areas from city to neighbourhood that lead to a unit."""

    def eval(self, city: str, district: str, neighbourhood: str):
        yield "city", city
        yield "district", district
        yield "neighbourhood", neighbourhood


def register(spark: SparkSession) -> None:
    spark.udf.register("grey_hex", grey_hex)
    spark.udf.register("median_deviation", median_deviation)
    spark.udtf.register("drill_path", DrillPath)
