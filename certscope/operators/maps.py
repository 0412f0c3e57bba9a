"""Choropleth, scatter and cluster-marker maps as tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from certscope.config import LEVELS

#: Points a scatter panel shows at most; the panel says when it is cut.
MOST_POINTS = 5_000


def colour_class(value: Column, edges: list[float]) -> Column:
    """0..len(edges): how many edges lie below the value."""
    return sum((F.when(value > e, 1).otherwise(0) for e in edges), F.lit(0)).cast("int")


def choropleth(df: DataFrame, value: str, level: str, edges: list[float] = ()) -> DataFrame:
    """level, area, n, mean_value, colour_class of every area of one level."""
    out = df.groupBy(F.col(level).alias("area")).agg(F.count(F.lit(1)).alias("n"), F.avg(value).alias("mean_value"))
    return out.select(F.lit(level).alias("level"), "area", "n", "mean_value", colour_class(F.col("mean_value"), list(edges)).alias("colour_class"))


def rollup(df: DataFrame, value: str, levels: tuple[str, ...] = LEVELS[:3]) -> DataFrame:
    """All levels in one pass. Sums and counts come along, so that coarser
    tables can be had from finer ones."""
    out = df.rollup(*levels).agg(F.grouping_id().alias("_g"), F.count(F.lit(1)).alias("n"), F.sum(value).alias("total"))
    depth = len(levels) - F.length(F.replace(F.bin("_g"), F.lit("0"), F.lit("")))
    names = F.get(F.array(F.lit("all"), *map(F.lit, levels)), depth)
    area = F.coalesce(*[F.when(depth == i + 1, F.col(c)) for i, c in enumerate(levels)], F.lit("all"))
    return out.select(names.alias("level"), area.alias("area"), "n", "total", (F.col("total") / F.col("n")).alias("mean_value"))


def scatter(df: DataFrame, values: list[str], level: str, area: str, most: int | None = MOST_POINTS) -> DataFrame:
    """A point for each certificate of an area; ``most`` bounds what a panel
    draws (None: all)."""
    out = df.filter(F.col(level) == area).select("unit", "lon", "lat", *values)
    return out if most is None else out.orderBy("unit").limit(most)


def tile(zoom: int) -> tuple[Column, Column]:
    """Column and row of the map tile that holds a point at a zoom."""
    side = float(1 << zoom)
    return F.floor((F.col("lon") + 180) / 360 * side).cast("long"), F.floor((90 - F.col("lat")) / 180 * side).cast("long")


def cluster_markers(df: DataFrame, value: str, zooms: list[int]) -> DataFrame:
    """zoom, tile, mean place, cardinality and mean value of merged points.

    Only the finest zoom aggregates the input; coarser markers add up finer
    ones, whose tiles nest by halving."""
    finest = max(zooms)
    x, y = tile(finest)
    base = df.groupBy(x.alias("x"), y.alias("y")).agg(F.count(F.lit(1)).alias("n"), F.sum("lon").alias("slon"), F.sum("lat").alias("slat"), F.sum(value).alias("sv"))
    steps = F.explode(F.array(*[F.struct(F.lit(z).alias("zoom"), F.lit(finest - z).alias("up")) for z in zooms]))
    every = base.select("*", steps.alias("z"))
    up = lambda c: F.expr(f"shiftright({c}, z.up)")
    sums = every.groupBy(F.col("z.zoom").alias("zoom"), up("x").alias("tile_x"), up("y").alias("tile_y")).agg(*[F.sum(c).alias(c) for c in ("n", "slon", "slat", "sv")])
    return sums.select("zoom", "tile_x", "tile_y", (F.col("slon") / F.col("n")).alias("lon"), (F.col("slat") / F.col("n")).alias("lat"), F.col("n").alias("cardinality"), (F.col("sv") / F.col("n")).alias("mean_value"))


def analytic_markers(assigned: DataFrame, level: str, attributes: list[str], response: str) -> DataFrame:
    """One marker for each cluster in each area: cardinality, mean response and
    the mean of every clustering attribute."""
    means = [F.avg(c).alias(f"mean_{c}") for c in attributes]
    out = assigned.groupBy(F.col(level).alias("area"), "cluster_id").agg(F.avg("lon").alias("lon"), F.avg("lat").alias("lat"), F.count(F.lit(1)).alias("cardinality"), F.avg(response).alias("mean_response"), *means)
    return out.withColumn("level", F.lit(level))


def popup(df: DataFrame, attributes: list[str]) -> DataFrame:
    """unit and the JSON that a click on its marker shows."""
    return df.select("unit", F.to_json(F.struct(*attributes)).alias("payload"))


def area_polygons(nations: DataFrame) -> DataFrame:
    """district and its square as GeoJSON text."""
    x, y = (F.col("n_nationkey") % 5) * 10, F.floor(F.col("n_nationkey") / 5) * 10
    corner = lambda dx, dy: F.concat(F.lit("["), (x + dx).cast("string"), F.lit(","), (y + dy).cast("string"), F.lit("]"))
    ring = F.concat_ws(",", corner(0, 0), corner(10, 0), corner(10, 10), corner(0, 10), corner(0, 0))
    return nations.select(F.col("n_name").alias("district"), F.concat(F.lit('{"type":"Polygon","coordinates":[['), ring, F.lit("]]}")).alias("polygon"))


def feature(geometry: Column, properties: list[str]) -> Column:
    """A GeoJSON feature: geometry text and columns as its properties."""
    return F.concat(F.lit('{"type":"Feature","geometry":'), geometry, F.lit(',"properties":'), F.to_json(F.struct(*properties)), F.lit("}"))


def point(lon: str = "lon", lat: str = "lat") -> Column:
    return F.concat(F.lit('{"type":"Point","coordinates":['), F.col(lon).cast("string"), F.lit(","), F.col(lat).cast("string"), F.lit("]}"))


def choropleth_features(areas: DataFrame, polygons: DataFrame) -> DataFrame:
    """area and feature of a choropleth's rows; polygons are (district,
    polygon)."""
    joined = areas.join(polygons.withColumnRenamed("district", "area"), "area")
    return joined.select("area", feature(F.col("polygon"), ["area", "n", "colour_class"]).alias("feature"))


def point_features(points: DataFrame, properties: list[str]) -> DataFrame:
    """feature of every row with lon and lat: scatter points or markers."""
    return points.select(feature(point(), properties).alias("feature"))


def write_features(features: DataFrame, path: str) -> None:
    """A feature a line, written by all tasks (newline-delimited GeoJSON)."""
    features.select("feature").write.text(path)
