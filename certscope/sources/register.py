"""Street registers: from files or tables, or acquired once by a hook."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

COLUMNS = {"street": "string", "house_no": "int", "zip": "string", "lat": "double", "lon": "double"}


def acquire_register(spark: SparkSession, city: str, folder: str, fetch: Callable[[str], DataFrame | list[tuple]]) -> DataFrame:
    """The register of a city, acquired once. ``fetch`` gets the city's name
    and gives its rows (a DataFrame, or tuples in the order of ``COLUMNS``),
    from a download or whatever else the caller has; they are stored under
    ``folder`` and read from there ever after. Nothing here opens a network."""
    path = f"{folder.rstrip('/')}/register_{''.join(c if c.isalnum() else '_' for c in city)}"
    place = spark._jvm.org.apache.hadoop.fs.Path(f"{path}/_SUCCESS")
    if not place.getFileSystem(spark._jsc.hadoopConfiguration()).exists(place):
        rows = fetch(city)
        if not isinstance(rows, DataFrame):
            rows = spark.createDataFrame(rows, ", ".join(f"{c} {t}" for c, t in COLUMNS.items()))
        load_register(spark, rows).write.mode("overwrite").parquet(path)
    return load_register(spark, path)


def load_register(spark: SparkSession, source: str | DataFrame, city: str | None = None, fmt: str = "parquet") -> DataFrame:
    """The register of a city from a table or a file (parquet, csv or json)."""
    if isinstance(source, DataFrame):
        rows = source
    elif fmt == "csv":
        rows = spark.read.csv(source, header=True)
    else:
        rows = spark.read.format(fmt).load(source)
    missing = set(COLUMNS) - set(rows.columns)
    if missing:
        raise ValueError(f"the register lacks {sorted(missing)}")
    if city is not None:
        rows = rows.filter(F.col("city") == city)
    return rows.select([F.col(c).cast(t).alias(c) for c, t in COLUMNS.items()])
