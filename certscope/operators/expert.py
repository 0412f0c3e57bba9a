"""Defaults taken over from the configurations that experts have used."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window
from pyspark.sql import functions as F

#: Attributes for which suggestions are made: aspect ratio, both U-values,
#: distribution and generation efficiency.
COVERED = ("p_size", "l_discount", "l_tax", "o_totalprice", "c_acctbal")
LOG = "user_id long, role string, attribute string, method string, params map<string,string>, used_at timestamp_ntz"


def record(spark: SparkSession, entries: list[tuple], path: str) -> None:
    """Append configurations (fields of ``LOG``) to the stored log."""
    spark.createDataFrame(entries, LOG).write.mode("append").parquet(path)


def suggest(log: DataFrame, univariate: bool = True) -> DataFrame:
    """attribute, method, n_uses, params (JSON): per attribute the method used
    most, of equals the one used last, then by name; with it the parameters
    used most often with the method. ``log`` has attribute, method, props, ts."""
    rows = log.filter(F.col("attribute").isin(*COVERED))
    if univariate:
        rows = rows.filter("method <> 'dbscan'")
    uses = rows.groupBy("attribute", "method").agg(F.count(F.lit(1)).alias("n_uses"), F.max("ts").alias("last"))
    first = F.row_number().over(Window.partitionBy("attribute").orderBy(F.desc("n_uses"), F.desc("last"), "method"))
    winners = uses.withColumn("r", first).filter("r = 1").select("attribute", "method", "n_uses")
    settings = rows.groupBy("attribute", "method", F.get_json_object("props", "$.k").alias("k")).agg(F.count(F.lit(1)).alias("n"), F.max("ts").alias("last"))
    usual = settings.withColumn("r", F.row_number().over(Window.partitionBy("attribute", "method").orderBy(F.desc("n"), F.desc("last"), "k"))).filter("r = 1")
    return winners.join(usual.select("attribute", "method", "k"), ["attribute", "method"]).select("attribute", "method", "n_uses", F.to_json(F.struct("k")).alias("params"))
