"""Fallback for addresses that the register does not resolve, within a quota."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from certscope.config import Cleaning
from certscope.functions.text import normalise

#: What a service gives back for one address.
ANSWER = "raw_norm string, street string, house_no int, zip string, lat double, lon double"


def plan_requests(unresolved: DataFrame, quota: int = Cleaning.geocoder_quota) -> DataFrame:
    """raw_norm, n_rows, request_rank, granted: one request for every different
    string, most frequent first. Ranks are given to the quota's rows only, so
    no global order is made of the rest, whose rank is null."""
    counts = unresolved.groupBy(normalise("raw").alias("raw_norm")).agg(F.count(F.lit(1)).alias("n_rows"))
    order = [F.desc("n_rows"), F.asc("raw_norm")]
    first = counts.orderBy(*order).limit(quota).withColumn("request_rank", F.row_number().over(Window.orderBy(*order)).cast("long")).select("raw_norm", "request_rank")
    return counts.join(F.broadcast(first), "raw_norm", "left").withColumn("granted", F.col("request_rank").isNotNull())


def resolve(plan: DataFrame, service: Callable[[list[str]], list[dict]]) -> DataFrame:
    """Answers of a service for the granted requests. ``service`` maps a list
    of addresses to a list of dicts with the fields of ``ANSWER``; an address
    it does not know has no dict."""

    def ask(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        columns = [x.split()[0] for x in ANSWER.split(", ")]
        for batch in batches:
            yield pd.DataFrame(service(batch["raw_norm"].tolist()), columns=columns)

    return plan.filter("granted").select("raw_norm").mapInPandas(ask, ANSWER)


def gazetteer_matches(plan: DataFrame, register: DataFrame) -> DataFrame:
    """Offline stand-in for a service: the street that shares most words with a
    granted request, of equals the smallest; at least one word must be shared."""
    words = register.select("street").distinct().select("street", F.explode(F.array_distinct(F.split(normalise("street"), " "))).alias("word"))
    asked = plan.filter("granted").select("raw_norm", F.explode(F.array_distinct(F.split("raw_norm", " "))).alias("word"))
    shared = asked.join(words, "word").groupBy("raw_norm", "street").agg(F.count(F.lit(1)).alias("n"))
    return shared.groupBy("raw_norm").agg(F.min(F.struct((-F.col("n")).alias("less"), "street")).alias("best")).select("raw_norm", F.col("best.street").alias("street"), (-F.col("best.less")).alias("shared_words"))


def apply_answers(repaired: DataFrame, answers: DataFrame) -> DataFrame:
    """Unresolved rows that the service knew become ``geocoded``."""
    known = answers.select("raw_norm", F.col("street").alias("_street"))
    hit = (F.col("status") == "unresolved") & F.col("_street").isNotNull()
    return repaired.join(known, "raw_norm", "left").withColumns({"clean_street": F.when(hit, F.col("_street")).otherwise(F.col("clean_street")), "status": F.when(hit, F.lit("geocoded")).otherwise(F.col("status"))}).drop("_street")
