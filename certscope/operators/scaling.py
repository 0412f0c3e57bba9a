"""Scaling before distances: none, z-score or min-max."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def statistics(df: DataFrame, cols: list[str]) -> dict[str, dict[str, float]]:
    """Mean, sample deviation, least and greatest of each column, in one pass."""
    wanted = [f(c).alias(f"{c}:{n}") for c in cols for n, f in (("mean", F.avg), ("sd", F.stddev_samp), ("min", F.min), ("max", F.max))]
    row = df.agg(*wanted).first()
    return {c: {n: row[f"{c}:{n}"] for n in ("mean", "sd", "min", "max")} for c in cols}


def scale(df: DataFrame, cols: list[str], kind: str = "zscore") -> tuple[DataFrame, dict[str, tuple[float, float]]]:
    """``df`` with its columns as (x - shift) / width, and these numbers; a
    constant column becomes zero."""
    if kind == "none":
        return df, {c: (0.0, 1.0) for c in cols}
    found = statistics(df, cols)
    pairs = {c: (s["mean"], s["sd"]) if kind == "zscore" else (s["min"], s["max"] - s["min"]) for c, s in found.items()}
    pairs = {c: (float(a or 0), float(b or 0) or 1.0) for c, (a, b) in pairs.items()}
    return df.withColumns({c: (F.col(c) - a) / b for c, (a, b) in pairs.items()}), pairs
