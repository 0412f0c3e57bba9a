"""K-means for one or many K over the different points of one scan.

Equal points are one point with a weight. Up to ``MOST_IN_TASK`` of them each K
comes to rest in a task of its own, in one job; of more, a round is one pass and
an aggregate of at most the sum of all K rows a task. Nothing of the input's
size reaches the driver."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from certscope.operators.scaling import scale
from certscope.session import cut

#: Different points that one task holds (48 MB at five attributes).
MOST_IN_TASK = 1_000_000


@dataclass
class Model:
    cols: list[str]
    centroids: list[list[float]]
    rounds: int = 0
    settled: bool = False


def nearest(cols: list[str], centroids: list[list[float]]) -> Column:
    """struct(d, c): squared distance to and number of the nearest centroid;
    of equally near ones the first."""
    each = [F.struct(reduce(lambda a, b: a + b, [(F.col(x) - F.lit(v)) ** 2 for x, v in zip(cols, c, strict=True)]).alias("d"), F.lit(i).alias("c")) for i, c in enumerate(centroids)]
    return F.least(*each) if len(each) > 1 else each[0]


def seeds(df: DataFrame, cols: list[str], identity: Column, k: int, seed: int) -> list[list[float]]:
    """The first k rows in the order of a seeded digest of their identity."""
    order = F.md5(F.concat(F.lit(f"{seed}:"), identity))
    return [[float(r[c]) for c in cols] for r in df.select(*cols, order.alias("_o")).orderBy("_o").limit(k).collect()]


def fit_many(df: DataFrame, cols: list[str], identity: Column, ks: list[int], seed: int = 42, tol: float = 0.0, max_iter: int = 1000) -> dict[int, Model]:
    """Models for every K, by default run until all rest. Rows with a null coordinate take no part; an empty
    cluster keeps its centroid; a K leaves the rounds when its centroids rest
    (move by no more than tol, or 1e-12 of their size)."""
    rows = df.na.drop(subset=cols)
    first = seeds(rows, cols, identity, max(ks), seed)
    models = {k: Model(cols, [list(c) for c in first[:k]]) for k in ks}
    if not first:
        for model in models.values():
            model.rounds, model.settled = min(1, max_iter), max_iter > 0
        return models
    points = cut(rows.select(*[F.col(c).cast("double").alias(c) for c in cols]).groupBy(*cols).agg(F.count(F.lit(1)).cast("double").alias("_w")))
    if points.count() <= MOST_IN_TASK:
        _rest(points, models, tol, max_iter)
        return models
    for _ in range(max_iter):
        active = {k: m for k, m in models.items() if not m.settled}
        if not active:
            break
        _round(points, active, tol)
    return models


def _kernel():
    """Nearest centroids of points (one row a coordinate), with their squared
    distances, and weights and weighted sums of coordinates by centroid."""

    def near(x: np.ndarray, centroids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        place, least = np.empty(x.shape[1], np.int64), np.empty(x.shape[1])
        for at in range(0, x.shape[1], 8192):
            part = x[:, at : at + 8192]
            d = np.zeros((len(centroids), part.shape[1]))
            for values, c in zip(part, centroids.T, strict=True):
                gap = values[None, :] - c[:, None]
                gap *= gap
                d += gap
            place[at : at + 8192] = d.argmin(axis=0)  # of equally near ones the first
            least[at : at + 8192] = d.min(axis=0)
        return place, least

    def sums(x: np.ndarray, weight: np.ndarray, centroids: np.ndarray) -> np.ndarray:
        place, _ = near(x, centroids)
        return np.stack([np.bincount(place, weights=w, minlength=len(centroids)) for w in (weight, *(values * weight for values in x))], axis=1)

    def moved(total: np.ndarray, centroids: np.ndarray, tol: float) -> tuple[np.ndarray, bool]:
        used = total[:, 0] > 0  # an empty cluster keeps its centroid
        new = centroids.copy()
        new[used] = total[used, 1:] / total[used, :1]
        return new, bool(np.abs(new - centroids).max() <= max(tol, 1e-12 * np.abs(centroids[used]).max()))

    return near, sums, moved


def _rest(points: DataFrame, models: dict[int, Model], tol: float, max_iter: int) -> None:
    """All models, each run until it rests in one task that holds the points."""
    m = len(points.columns) - 1
    schema = "k int, rounds int, settled boolean, centroids array<double>"

    def task(k: int, start: list[list[float]]):
        _, sums, moved = _kernel()

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            parts = [np.stack([c.to_numpy(zero_copy_only=False) for c in b.columns]) for b in batches]
            whole = np.concatenate(parts, axis=1)
            x, weight, at = whole[:m], whole[m], np.array(start)
            rounds, settled = 0, False
            while rounds < max_iter and not settled:
                at, settled = moved(sums(x, weight, at), at, tol)
                rounds += 1
            yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([rounds], pa.int32()), pa.array([settled]), pa.array([at.ravel().tolist()], pa.list_(pa.float64()))], ["k", "rounds", "settled", "centroids"])

        return run

    one = points.coalesce(1)
    each = [one.mapInArrow(task(k, model.centroids), schema) for k, model in sorted(models.items(), reverse=True)]
    for r in reduce(DataFrame.unionByName, each).collect():
        model = models[r["k"]]
        model.centroids = np.array(r["centroids"]).reshape(-1, m).tolist()
        model.rounds, model.settled = r["rounds"], r["settled"]


def _round(points: DataFrame, models: dict[int, Model], tol: float) -> None:
    """One round of all models that still move: each task sends at most one
    row a centroid. The centroids go into numpy, since a plan that spells them
    out (all K of an elbow) takes longer to optimise than to run."""
    m = len(points.columns) - 1
    _, sums, moved = _kernel()
    centroids = {k: np.array(model.centroids) for k, model in models.items()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals = {k: np.zeros((len(c), m + 1)) for k, c in centroids.items()}
        for batch in batches:
            whole = np.stack([c.to_numpy(zero_copy_only=False) for c in batch.columns])
            for k, c in centroids.items():
                totals[k] += sums(whole[:m], whole[m], c)
        for k, total in totals.items():
            used = np.flatnonzero(total[:, 0])
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(used), k, np.int32)), pa.array(used.astype(np.int32)), *(pa.array(total[used, j]) for j in range(m + 1))], ["k", "c", *(f"s{j}" for j in range(m + 1))])

    found = points.mapInArrow(run, "k int, c int, " + ", ".join(f"s{j} double" for j in range(m + 1)))
    totals = {k: np.zeros((len(c), m + 1)) for k, c in centroids.items()}
    for r in found.groupBy("k", "c").agg(*[F.sum(f"s{j}").alias(f"s{j}") for j in range(m + 1)]).collect():
        totals[r["k"]][r["c"]] = [r[f"s{j}"] for j in range(m + 1)]
    for k, model in models.items():
        new, model.settled = moved(totals[k], centroids[k], tol)
        model.centroids = new.tolist()
        model.rounds += 1


def settled(models: dict[int, Model]) -> dict[int, Model]:
    """The models, all of which must have come to rest."""
    moving = [k for k, m in models.items() if not m.settled]
    if moving:
        raise RuntimeError(f"centroids still move for K = {moving}")
    return models


def fit(df: DataFrame, cols: list[str], identity: Column, k: int, seed: int = 42, scaling: str = "none", tol: float = 0.0, max_iter: int = 1000) -> tuple[Model, DataFrame]:
    """(model, scaled input) for one K."""
    scaled, _ = scale(df, cols, scaling)
    return fit_many(scaled, cols, identity, [k], seed, tol, max_iter)[k], scaled


def assign(df: DataFrame, model: Model) -> DataFrame:
    """``df`` with cluster_id and squared distance to its centroid."""
    found = nearest(model.cols, model.centroids)
    return df.withColumn("_n", found).withColumns({"cluster_id": F.col("_n.c"), "squared_distance": F.col("_n.d")}).drop("_n")


def sse(df: DataFrame, models: dict[int, Model]) -> DataFrame:
    """(k, sse): summed squared distance of all rows to the nearest centroid."""
    near, _, _ = _kernel()
    centroids = {k: np.array(m.centroids) for k, m in models.items()}
    cols = next(iter(models.values())).cols

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals = dict.fromkeys(centroids, 0.0)
        rows = 0
        for batch in batches:
            x = np.stack([c.to_numpy(zero_copy_only=False) for c in batch.columns])
            rows += x.shape[1]
            for k, c in centroids.items():
                totals[k] += float(near(x, c)[1].sum())
        if rows:
            yield pa.RecordBatch.from_arrays([pa.array(list(totals), pa.int32()), pa.array(list(totals.values()), pa.float64())], ["k", "d"])

    values = df.na.drop(subset=cols).select(*[F.col(c).cast("double").alias(c) for c in cols])
    return values.mapInArrow(run, "k int, d double").groupBy("k").agg(F.sum("d").alias("sse"))


def profile(assigned: DataFrame, attributes: list[str], response: str) -> DataFrame:
    """Cardinality and means of every cluster; attributes in their own units."""
    means = [F.avg(c).alias(f"mean_{c}") for c in attributes]
    return assigned.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("cardinality"), *means, F.avg(response).alias("mean_response"))


def fit_library(df: DataFrame, cols: list[str], k: int, seed: int = 42, init: str = "k-means||"):
    """The library's K-means, as a cross-check: (model, cost)."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    rows = VectorAssembler(inputCols=cols, outputCol="features").transform(df.na.drop(subset=cols))
    model = KMeans(k=k, seed=seed, initMode=init, maxIter=100, tol=1e-9).fit(rows)
    return model, model.summary.trainingCost
