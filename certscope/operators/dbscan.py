"""Density clustering on a grid, and the curves that choose its parameters."""

from __future__ import annotations

import math
from collections.abc import Iterator
from functools import reduce
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import Window
from pyspark.sql import functions as F

from certscope.config import Outliers
from certscope.operators.components import components
from certscope.operators.ranks import running
from certscope.session import cut

#: Points of a block on the query side of a k-distance curve.
QUERY_BLOCK = 20_000
#: Points that a task compares with such a block.
TASK_POINTS = 4096


def kdist_curves(df: DataFrame, cols: list[str], most_k: int, sample: int | None = None, seed: int = 7) -> DataFrame:
    """(k, rank, distance): the sorted distances to the k-th neighbour for k =
    1..most_k, rank 1 the largest.

    Every point is a query, in blocks that meet all points; each task keeps
    the nearest of each query, and these merge by key. Equal points are one
    with a weight on both sides, so the work grows with the square of the
    different points. ``sample`` asks for that many queries instead (never done
    by itself): the other side stays all points, so k keeps its meaning."""
    rows = cut(df.select("id", *[F.col(c).cast("double").alias(c) for c in cols]).na.drop())
    weighed = lambda some: cut(some.groupBy(*cols).agg(F.count(F.lit(1)).alias("_w")))
    points = weighed(rows)
    queries = points if sample is None else weighed(rows.orderBy(F.xxhash64("id", F.lit(seed))).limit(sample))
    size = points.count()
    if size > TASK_POINTS:
        points = cut(points.repartition(min(200, -(-size // TASK_POINTS))))
    blocks = max(1, -(-(size if sample is None else queries.count()) // QUERY_BLOCK))
    dealt = cut(queries.withColumn("_block", F.pmod(F.xxhash64(*cols, F.lit(seed)), F.lit(blocks))))
    near = None
    for block in range(blocks):
        one = cut(_nearest(points, dealt.filter(F.col("_block") == block).drop("_block"), cols, most_k))
        near = one if near is None else near.unionByName(one)
    each = near.select("n", F.posexplode("near").alias("k", "distance")).withColumn("k", F.col("k") + 1)
    return distance_ranks(each)


def distance_ranks(each: DataFrame) -> DataFrame:
    """(k, rank, distance) from (k, distance, n: how many points have it).
    Equal distances of one k are interchangeable, so ranks come from running
    counts of different ones."""
    counts = each.groupBy("k", (-F.col("distance")).alias("less")).agg(F.sum("n").alias("n"))
    upto = running(counts, ["k"], "less", ["n"])
    return upto.select("k", F.explode(F.sequence(F.col("up_n") - F.col("n") + 1, F.col("up_n"))).alias("rank"), (-F.col("less")).alias("distance"))


def _nearest(points: DataFrame, queries: DataFrame, cols: list[str], most_k: int) -> DataFrame:
    """(n, near): weight and the most_k smallest distances of each different
    query, ascending, without one of the query's own to itself."""
    table = queries.toArrow()
    at, weight = [table[c].to_numpy() for c in cols], table["_w"].to_numpy()
    many, most = len(weight), most_k + 1

    def nearest(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        best, times = np.full((many, most), np.inf), np.zeros((many, most), np.int64)
        for batch in batches:
            other = [batch.column(j).to_numpy(zero_copy_only=False) for j in range(len(cols))]
            copies = np.minimum(batch.column(len(cols)).to_numpy(zero_copy_only=False), most)
            for lo in range(0, len(copies), 512):
                for q in range(0, many, 4096):
                    own = slice(q, q + 4096)
                    d = np.zeros((len(weight[own]), len(copies[lo : lo + 512])))
                    for x, y in zip(at, other, strict=True):
                        d += (x[own, None] - y[None, lo : lo + 512]) ** 2
                    d = np.concatenate([best[own], np.sqrt(d)], axis=1)
                    n = np.concatenate([times[own], np.broadcast_to(copies[lo : lo + 512], (len(d), d.shape[1] - most))], axis=1)
                    first = np.argpartition(d, most - 1, axis=1)[:, :most]
                    best[own], times[own] = np.take_along_axis(d, first, 1), np.take_along_axis(n, first, 1)
        for q in range(0, many, 4096):
            found = [[{"d": d, "n": n} for d, n in zip(a, b, strict=True) if n] for a, b in zip(best[q : q + 4096].tolist(), times[q : q + 4096].tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(q, q + len(found))), pa.array(weight[q : q + 4096]), pa.array(found, pa.list_(pa.struct([("d", pa.float64()), ("n", pa.int64())])))], ["q", "n", "near"])

    found = points.select(*cols, "_w").mapInArrow(nearest, "q long, n long, near array<struct<d: double, n: long>>")
    merged = found.groupBy("q", "n").agg(F.sort_array(F.flatten(F.collect_list("near"))).alias("near"))
    # Copies of the nearest point of all, at distance 0, hold the query itself.
    return merged.select("n", F.slice(F.flatten(F.transform(F.slice("near", 1, most), lambda x: F.array_repeat(x["d"], x["n"].cast("int")))), 2, most_k).alias("near"))


def settle_changes(curves: DataFrame) -> DataFrame:
    """(k, change): mean absolute difference from the curve before, relative to
    that curve's mean."""
    before = curves.select((F.col("k") + 1).alias("k"), "rank", F.col("distance").alias("d0"))
    return curves.join(before, ["k", "rank"]).groupBy("k").agg((F.avg(F.abs(F.col("distance") - F.col("d0"))) / F.avg("d0")).alias("change"))


def pick_min_points(curves: DataFrame, tolerance: float = Outliers.settle_tolerance) -> DataFrame:
    """(min_points, change): the first k whose curve hardly differs from the
    one before; the last one where none settles."""
    changes = settle_changes(curves)
    settled = F.min(F.when(F.col("change") < tolerance, F.struct("k", "change")))
    chosen = changes.agg(F.coalesce(settled, F.max(F.struct("k", "change"))).alias("c"))
    return chosen.select(F.col("c.k").alias("min_points"), F.col("c.change").alias("change"))


def pick_epsilon(curve: DataFrame) -> DataFrame:
    """(rank, epsilon): the point of a curve (rank, distance) farthest from the
    chord between its ends, both axes normalised; ties take the first."""
    ends = curve.agg(F.min("rank").alias("r0"), F.max("rank").alias("r1"), F.max("distance").alias("d0"), F.min("distance").alias("d1"))
    x = (F.col("rank") - F.col("r0")) / F.nullif(F.col("r1") - F.col("r0"), F.lit(0))
    y = (F.col("distance") - F.col("d1")) / F.nullif(F.col("d0") - F.col("d1"), F.lit(0))
    gap = F.coalesce(F.round(F.abs(x + y - 1), 12), F.lit(0.0))
    return curve.join(F.broadcast(ends)).select("rank", "distance", gap.alias("gap")).agg(F.max(F.struct("gap", (-F.col("rank")).alias("r"), "distance")).alias("b")).select((-F.col("b.r")).alias("rank"), F.col("b.distance").alias("epsilon"))


def _distance(cols: list[str], a: str, b: str) -> Column:
    return reduce(lambda x, y: x + y, [(F.col(f"{a}.{c}") - F.col(f"{b}.{c}")) ** 2 for c in cols])


#: Halvings of a pair of dense cells before its last points are compared.
HALVINGS = 5


def _box(cols: list[str], side: float) -> Column:
    return F.array(*[F.floor(F.col(c) / side).cast("long") for c in cols])


def _gridded(df: DataFrame, cols: list[str], eps: float, min_points: int) -> tuple[DataFrame, DataFrame]:
    """(points, near). Points carry their cell and whether it is dense: a cell
    has side eps / sqrt(m), so its points are all neighbours, and one with
    min_points makes them all core. ``near`` (a, b) has every neighbour b of
    every point a of the other cells; such a cell has less than min_points
    points, so near is linear in the input however dense the rest is."""
    side = eps / len(cols) ** 0.5
    base = cut(df.select("id", *[F.col(c).cast("double").alias(c) for c in cols]).na.drop().withColumn("cell", _box(cols, side)))
    dense = base.groupBy("cell").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= min_points).select("cell", F.lit(True).alias("dense"))
    points = cut(base.join(dense, "cell", "left").withColumn("dense", F.coalesce("dense", F.lit(False))))
    reach = math.ceil(len(cols) ** 0.5)
    steps = F.array(*[F.array(*map(F.lit, o)) for o in product(range(-reach, reach + 1), repeat=len(cols)) if sum(max(0, abs(x) - 1) ** 2 for x in o) < len(cols) + 1e-9])
    around = points.filter("NOT dense").select(F.col("id").alias("a"), F.struct(*cols).alias("pa"), F.explode(F.transform(steps, lambda o: F.zip_with("cell", o, lambda x, y: x + y))).alias("cell"))
    others = points.select(F.col("id").alias("b"), F.struct(*cols).alias("pb"), "cell")
    return points, cut(around.join(others, "cell").filter(_distance(cols, "pa", "pb") <= eps * eps).select("a", "b"))


def _core(points: DataFrame, near: DataFrame, min_points: int) -> DataFrame:
    """id, cell of the core points."""
    found = near.groupBy(F.col("a").alias("id")).agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= min_points)
    return points.filter("dense").select("id", "cell").unionByName(points.filter("NOT dense").join(found, "id", "left_semi").select("id", "cell"))


def _dense_links(points: DataFrame, cols: list[str], eps: float) -> DataFrame:
    """(ca, cb): pairs of dense cells with two points at most eps apart.

    Boxes around the points are halved again and again: two boxes that are
    close at their farthest corners decide a pair, two that are far at their
    nearest are left out. Only points of boxes still open after the last
    halving are compared."""
    side, m = eps / len(cols) ** 0.5, len(cols)
    own = points.filter("dense").select(*cols, "cell")
    cells = own.select("cell").distinct()
    reach = math.ceil(m**0.5)
    steps = F.array(*[F.array(*map(F.lit, o)) for o in product(range(-reach, reach + 1), repeat=m) if o > (0,) * m and sum(max(0, abs(x) - 1) ** 2 for x in o) < m + 1e-9])
    pairs = cells.select(F.col("cell").alias("ca"), F.explode(F.transform(steps, lambda o: F.zip_with("cell", o, lambda x, y: x + y))).alias("cb")).join(cells.withColumnRenamed("cell", "cb"), "cb", "left_semi")
    open_ = cut(pairs.select("ca", "cb", F.col("ca").alias("a"), F.col("cb").alias("b")))
    links = open_.limit(0).select("ca", "cb")
    gaps = F.zip_with("a", "b", lambda x, y: F.abs(x - y))

    def squared(extra: int, size: float) -> Column:
        return F.aggregate(gaps, F.lit(0.0), lambda total, g: total + F.pow(F.greatest(g + extra, F.lit(0)) * size, 2))

    for level in range(1, HALVINGS + 1):
        size, before = side / 2**level, side / 2 ** (level - 1)
        boxes = own.select("cell", _box(cols, before).alias("old"), _box(cols, size).alias("new")).distinct()
        left = boxes.select(F.col("cell").alias("ca"), F.col("old").alias("a"), F.col("new").alias("na"))
        right = boxes.select(F.col("cell").alias("cb"), F.col("old").alias("b"), F.col("new").alias("nb"))
        halved = open_.join(left, ["ca", "a"]).join(right, ["cb", "b"]).select("ca", "cb", F.col("na").alias("a"), F.col("nb").alias("b"))
        halved = cut(halved.filter(squared(-1, size) <= eps * eps))
        if halved.isEmpty():
            return links
        decided = halved.filter(squared(1, size) <= eps * eps).select("ca", "cb").distinct()
        links = links.unionByName(decided)
        open_ = halved.join(decided, ["ca", "cb"], "left_anti")
    size = side / 2**HALVINGS
    placed = own.select("cell", _box(cols, size).alias("box"), F.struct(*cols).alias("p"))
    left = placed.select(F.col("cell").alias("ca"), F.col("box").alias("a"), F.col("p").alias("pa"))
    right = placed.select(F.col("cell").alias("cb"), F.col("box").alias("b"), F.col("p").alias("pb"))
    last = open_.join(left, ["ca", "a"]).join(right, ["cb", "b"]).filter(_distance(cols, "pa", "pb") <= eps * eps)
    return links.unionByName(last.select("ca", "cb").distinct())


def fit(df: DataFrame, cols: list[str], eps: float, min_points: int, count_self: bool = True) -> DataFrame:
    """id, kind (core, border, noise), cluster_id (least core id; null for
    noise). A point counts among its own neighbours unless ``count_self`` is
    off; a border point within reach of several clusters joins the one with the
    least id.

    Core points of one cell belong together, so components are found over
    cells; pairs of points are made only around sparse cells."""
    min_points += not count_self
    points, near = _gridded(df, cols, eps, min_points)
    core = cut(_core(points, near, min_points))
    least = cut(core.groupBy("cell").agg(F.min("id").alias("first")))
    homes = cut(core.join(least, "cell").select("id", "first"))
    a, b = homes.select(F.col("id").alias("a"), F.col("first").alias("ha")), homes.select(F.col("id").alias("b"), F.col("first").alias("hb"))
    loose = near.join(a, "a").join(b, "b").select(F.col("ha").alias("a"), F.col("hb").alias("b"))
    named = least.select(F.col("cell").alias("ca"), F.col("first").alias("a")), least.select(F.col("cell").alias("cb"), F.col("first").alias("b"))
    tight = _dense_links(points, cols, eps).join(named[0], "ca").join(named[1], "cb").select("a", "b")
    roots = components(loose.unionByName(tight), least.select(F.col("first").alias("id")))
    labelled = cut(homes.join(roots.select(F.col("id").alias("first"), "root"), "first").select("id", "root"))
    reach = near.join(labelled.select(F.col("id").alias("b"), "root"), "b").groupBy(F.col("a").alias("id")).agg(F.min("root").alias("reached"))
    out = points.select("id").join(labelled, "id", "left").join(reach, "id", "left")
    kind = F.when(F.col("root").isNotNull(), "core").when(F.col("reached").isNotNull(), "border").otherwise("noise")
    return out.select("id", kind.alias("kind"), F.coalesce("root", "reached").alias("cluster_id"))


def noise(df: DataFrame, cols: list[str], eps: float, min_points: int) -> DataFrame:
    """id of the points that are neither core nor next to one; needs no
    components."""
    points, near = _gridded(df, cols, eps, min_points)
    core = _core(points, near, min_points).select(F.col("id").alias("b"))
    covered = near.join(core, "b", "left_semi").select(F.col("a").alias("id")).distinct()
    return points.filter("NOT dense").select("id").join(covered, "id", "left_anti")


def _sums_within(queries: DataFrame, others: DataFrame, eps: float) -> DataFrame:
    """(pid, n): the summed weights of ``others`` (v, w, p) at most eps from
    each query (pid, v, p); p, the distance to one fixed point, differs by no
    more than eps between neighbours. Blocks of queries meet all others."""
    width = queries.select(F.size("v").alias("m")).first()
    if width is None:
        return queries.select("pid", F.lit(0.0).alias("n"))
    m = width["m"]
    block = max(1, min(QUERY_BLOCK, (2 << 20) // max(1, m)))
    blocks = -(-queries.count() // block)
    dealt = cut(queries.withColumn("_block", F.pmod(F.xxhash64("pid"), F.lit(blocks))))
    out = None
    for number in range(blocks):
        one = cut(_block_sums(dealt.filter(F.col("_block") == number), others, eps, m))
        out = one if out is None else out.unionByName(one)
    return out


def _block_sums(queries: DataFrame, others: DataFrame, eps: float, m: int) -> DataFrame:
    table = queries.select("pid", "p", "v").toArrow().sort_by("p").combine_chunks()
    pid, place = table["pid"].to_numpy(), table["p"].to_numpy()
    x = table["v"].combine_chunks().flatten().to_numpy(zero_copy_only=False).reshape(len(pid), m)
    square = (x * x).sum(axis=1)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(len(pid))
        for batch in batches:
            whole = batch.column(0).flatten().to_numpy(zero_copy_only=False).reshape(batch.num_rows, m)
            weights, p = (batch.column(i).to_numpy(zero_copy_only=False).astype(np.float64) for i in (1, 2))
            for at in range(0, len(whole), 512):
                y, w, q = whole[at : at + 512], weights[at : at + 512], p[at : at + 512]
                slack = 1e-9 * (1 + np.abs(q).max())
                low, high = np.searchsorted(place, q.min() - eps - slack), np.searchsorted(place, q.max() + eps + slack, "right")
                for lo in range(low, high, 4096):
                    own = slice(lo, min(lo + 4096, high))
                    sizes = square[own, None] + (y * y).sum(axis=1)[None, :]
                    d = sizes - 2 * (x[own] @ y.T)
                    inside = d <= eps * eps
                    # Where products are too rough to tell, the differences decide.
                    for i, j in zip(*np.nonzero(np.abs(d - eps * eps) <= 1e-9 * (sizes + eps * eps)), strict=True):
                        exact = 0.0
                        for gap in (x[lo + i] - y[j]).tolist():
                            exact += gap * gap
                        inside[i, j] = exact**0.5 <= eps
                    total[own] += inside @ w
        used = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(pid[used]), pa.array(total[used])], ["pid", "n"])

    return others.select("v", "w", "p").mapInArrow(run, "pid long, n double").groupBy("pid").agg(F.sum("n").alias("n"))


def noise_high_dimensional(df: DataFrame, vector: str, eps: float, min_points: int) -> DataFrame:
    """Noise among points with many dimensions (id, vector: array of numbers).

    Equal points are one with a weight, and those with min_points copies are
    core as they are. The others meet all points as blocks of numbers, within
    bands of the distance to one fixed point: quadratic in the different points
    at worst, but no pair becomes a row. A vector with a null or NaN, or none,
    is a neighbour of nothing."""
    rows = cut(df.select("id", F.transform(vector, lambda v: v.cast("double")).alias("v")))
    whole = F.col("v").isNotNull() & F.forall("v", lambda v: v.isNotNull() & ~F.isnan(v))
    out = rows.filter(~F.coalesce(whole, F.lit(False))).select("id")
    points = cut(rows.filter(whole).groupBy("v").agg(F.count(F.lit(1)).alias("w")))
    for m in sorted(r[0] for r in points.select(F.size("v")).distinct().collect()):
        lost = _lost(points.filter(F.size("v") == m), eps, min_points)
        out = out.unionByName(rows.join(lost, "v", "left_semi").select("id"))
    return out


def _lost(points: DataFrame, eps: float, min_points: int) -> DataFrame:
    """v of the different points (v, w) of one length that are noise."""
    fixed = points.orderBy(F.xxhash64("v")).limit(1).select(F.col("v").alias("_fixed"))
    apart = F.sqrt(F.aggregate(F.zip_with("v", "_fixed", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))
    placed = points.join(F.broadcast(fixed)).withColumn("p", apart).drop("_fixed")
    tasks = min(200, -(-points.count() // TASK_POINTS))
    # Cut before the numbers are given, so that they stay.
    placed = cut(cut(placed.repartitionByRange(tasks, "p").sortWithinPartitions("p")).withColumn("pid", F.monotonically_increasing_id()))
    sums = _sums_within(placed.filter(F.col("w") < min_points), placed, eps)
    joined = cut(placed.join(sums, "pid", "left"))
    core = (F.col("w") >= min_points) | (F.coalesce("n", F.lit(0.0)) >= min_points)
    open_ = joined.filter(~core).drop("n")
    reached = _sums_within(open_, joined.filter(core), eps).filter("n > 0")
    return open_.join(reached, "pid", "left_anti").select("v")


#: Dimensions up to which ``noise`` works on a grid of cells.
MOST_GRIDDED = 3


def multivariate_noise(df: DataFrame, cols: list[str], eps: float, min_points: int) -> DataFrame:
    """id of the noise among points of any number of dimensions."""
    if len(cols) <= MOST_GRIDDED:
        return noise(df, cols, eps, min_points)
    whole = df.select("id", *cols).na.drop().select("id", F.array(*[F.col(c).cast("double") for c in cols]).alias("v"))
    return noise_high_dimensional(whole, "v", eps, min_points)
