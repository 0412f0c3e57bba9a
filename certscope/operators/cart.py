"""Regression trees of one variable as discretisation, and fixed bins."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from certscope.operators.ranks import running
from certscope.session import cut


def leaf(value: str, cuts: list[float]) -> Column:
    """0..len(cuts): how many thresholds lie below the value."""
    return sum((F.when(F.col(value) > c, 1).otherwise(0) for c in cuts), F.lit(0))


def cuts(df: DataFrame, col: str, response: str, max_bins: int, min_leaf: float = 0.05, pre_bin: int | None = None) -> list[float]:
    """Thresholds in the order of discovery; x <= threshold goes left.

    The input is read once into (x, n, sum y) and once sorted, by ranges, into
    running sums. What a cut gains follows from these sums and those at the
    ends of its leaf, so every further step is a filter and a maximum. Of all
    leaves the cut that lowers the squared error most is made next, with both
    sides at least ``min_leaf`` of all rows. ``pre_bin`` first maps a column of very many
    values to so many sketch quantiles (gains stay exact on these cuts)."""
    rows = df.select(F.col(col).cast("double").alias("x"), F.col(response).cast("double").alias("y")).na.drop()
    if pre_bin:
        edges = sorted(set(rows.agg(F.percentile_approx("x", [i / pre_bin for i in range(1, pre_bin + 1)], 4 * pre_bin).alias("e")).first()["e"]))
        rows = rows.withColumn("x", F.get(F.array(*map(F.lit, edges)), F.least(F.width_bucket("x", F.lit(edges[0]), F.lit(edges[-1]), F.lit(len(edges))), F.lit(len(edges) - 1)).cast("int")))
    sums = rows.groupBy("x").agg(F.count("y").cast("double").alias("n"), F.sum("y").alias("s"))
    upto = cut(running(sums, [], "x", ["n", "s"]).select("x", "up_n", "up_s"))
    last = upto.agg(F.max(F.struct("x", "up_n", "up_s")).alias("l")).first()["l"]
    if last is None:
        return []
    least = max(min_leaf * last["up_n"], 1)
    found: list[float] = []
    # Each leaf is (greatest x left of it, sums up to there, sums up to its end).
    leaves = [(None, 0.0, 0.0, last["up_n"], last["up_s"], last["x"])]
    while len(found) < max_bins - 1:
        gain, valid = F.lit(None).cast("double"), F.lit(False)
        for left, n0, s0, n1, s1, end in leaves:
            here = (F.col("x") <= end) & (F.lit(True) if left is None else F.col("x") > left)
            nl, sl, nt, st = F.col("up_n") - n0, F.col("up_s") - s0, n1 - n0, s1 - s0
            good = here & (nl >= least) & (nt - nl >= least)
            gain = F.when(good, sl**2 / nl + (st - sl) ** 2 / (nt - nl) - st**2 / nt).otherwise(gain)
            valid = valid | good
        best = upto.filter(valid).withColumn("gain", gain).orderBy(F.desc("gain"), "x").first()
        if best is None or best["gain"] <= 0:
            break
        above = upto.filter(F.col("x") > best["x"]).agg(F.min("x")).first()[0]
        found.append((best["x"] + above) / 2)
        k = next(i for i, leaf in enumerate(leaves) if best["x"] <= leaf[5] and (leaf[0] is None or best["x"] > leaf[0]))
        left, n0, s0, n1, s1, end = leaves[k]
        leaves[k : k + 1] = [(left, n0, s0, best["up_n"], best["up_s"], best["x"]), (best["x"], best["up_n"], best["up_s"], n1, s1, end)]
    return found


def bins(df: DataFrame, col: str, response: str, max_bins: int, min_leaf: float = 0.05, names: tuple[str, ...] | None = None) -> DataFrame:
    """attribute, bin_index, bin_name, lower, upper, n, mean_response: open
    left, closed right; the outermost sides are null (unbounded)."""
    edges = sorted(cuts(df, col, response, max_bins, min_leaf))
    label = names or tuple(f"bin {i + 1}" for i in range(len(edges) + 1))
    placed = df.select(F.col(col).alias("x"), F.col(response).alias("y")).na.drop().withColumn("bin_index", leaf("x", edges))
    pick = lambda values: F.get(F.array(*[F.lit(v) for v in values]), F.col("bin_index"))
    bound = [None, *edges, None]
    return placed.groupBy("bin_index").agg(F.count(F.lit(1)).alias("n"), F.avg("y").alias("mean_response")).select(
        F.lit(col).alias("attribute"),
        F.col("bin_index").cast("int").alias("bin_index"),
        pick(label).alias("bin_name"),
        pick([F.lit(b).cast("double") if b is None else b for b in bound[:-1]]).cast("double").alias("lower"),
        pick([F.lit(b).cast("double") if b is None else b for b in bound[1:]]).cast("double").alias("upper"),
        "n",
        "mean_response",
    )


def apply_edges(value: Column, edges: tuple[float, ...], names: tuple[str, ...]) -> Column:
    """Class name: the first interval closed at both ends, the others open
    left and closed right; null outside."""
    out = F.when((value >= edges[0]) & (value <= edges[1]), names[0])
    for low, high, name in zip(edges[1:], edges[2:], names[1:], strict=False):
        out = out.when((value > low) & (value <= high), name)
    return out


def mapped(value: Column, low: Column, high: Column, to_low: float, to_high: float) -> Column:
    """Linear map onto [to_low, to_high], as it comes."""
    return to_low + (value - low) / F.nullif(high - low, F.lit(0)) * (to_high - to_low)


def rescale(value: Column, low: Column, high: Column, to_low: float, to_high: float) -> Column:
    """Linear map onto [to_low, to_high], clamped against rounding."""
    return F.greatest(F.least(F.round(mapped(value, low, high, to_low, to_high), 9), F.lit(to_high)), F.lit(to_low))


def rounded_at(place: Column, edges: tuple[float, ...]) -> Column:
    """``place``, a mapped value, rounded and clamped where it is near an edge.
    Rounding a double takes longer than all else of a class, and farther off
    it cannot change the class: it moves a value by less than 1e-9."""
    near = reduce(lambda a, b: a | b, [F.abs(place - e) < 1e-6 for e in edges])
    return F.when(near, F.greatest(F.least(F.round(place, 9), F.lit(edges[-1])), F.lit(edges[0]))).otherwise(place)
