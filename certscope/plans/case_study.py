"""The whole chain for one city: select, repair, clean, check, cluster, describe,
map."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from certscope.config import ATTRIBUTES, RESPONSE, Clustering, RuleThresholds
from certscope.operators import address, cart, correlation, elbow, kmeans, maps, rules, scaling, selection
from certscope.operators import univariate as uni
from certscope.operators.quantile import quantile_table
from certscope.session import cut
from certscope.sources.views import UNIT


def choose(certs: DataFrame, city: str = "EUROPE", use: str = "STANDARD", since: str = "1996-01-01", until: str = "1999-01-01") -> DataFrame:
    return selection.select(certs, selection.QuerySpec(level="city", area=city, use=use, since=since, until=until))


def prepare(certs: DataFrame) -> DataFrame:
    """The selection without outliers of the response."""
    return uni.drop(uni.mad_flag(choose(certs), RESPONSE), RESPONSE).drop("score")


def checked(rows: DataFrame) -> DataFrame:
    """``rows``, if no two attributes depend on each other linearly."""
    if not correlation.eligible(correlation.matrix(rows, list(ATTRIBUTES))).first()["eligible"]:
        raise ValueError("the attributes are correlated: prune them first")
    return rows


def scaled(rows: DataFrame) -> DataFrame:
    """z-scores of the attributes; raw_<c> keeps their own units."""
    return scaling.scale(rows.withColumns({f"raw_{c}": F.col(c) for c in ATTRIBUTES}), list(ATTRIBUTES), "zscore")[0]


def run(certs: DataFrame, k: int = 4, level: str = "district") -> DataFrame:
    """Markers of the clusters in each area for a K that is given, after the
    attributes have been found not to depend on each other linearly."""
    data = scaled(checked(prepare(certs).withColumn("unit", F.expr(UNIT))))
    model = kmeans.settled(kmeans.fit_many(data, list(ATTRIBUTES), F.col("unit"), [k]))[k]
    return maps.analytic_markers(kmeans.assign(data, model), level, [f"raw_{c}" for c in ATTRIBUTES], RESPONSE)


@dataclass
class Study:
    """What each step of the chain found; tables are small but for units."""

    addresses: DataFrame
    units: DataFrame
    correlation: DataFrame
    curve: DataFrame
    k: int
    profile: DataFrame
    bins: dict[str, list[float]]
    rules: DataFrame
    markers: DataFrame


def located(certs: DataFrame, addresses: DataFrame) -> DataFrame:
    """Certificates at the coordinates of their repaired address (cert_id is
    l_partkey); those that have none leave."""
    places = addresses.select(F.col("cert_id").alias("_cert"), F.col("lat").alias("_lat"), F.col("lon").alias("_lon")).filter("_lat IS NOT NULL AND _lon IS NOT NULL")
    return certs.join(places, certs["l_partkey"] == places["_cert"]).withColumns({"lat": F.col("_lat"), "lon": F.col("_lon")}).drop("_cert", "_lat", "_lon")


def without_outliers(rows: DataFrame) -> DataFrame:
    """Units whose response is no outlier by the median deviation and whose
    attributes all lie within their boxplot's fences."""
    bounds = uni.boxplot_bounds(rows, list(ATTRIBUTES))
    one = bounds.agg(*[F.max(F.when(F.col("attribute") == c, F.col(side))).alias(f"_{side}_{c}") for c in ATTRIBUTES for side in ("lower_fence", "upper_fence")])
    inside = rows.join(F.broadcast(one))
    for c in ATTRIBUTES:
        inside = inside.filter((F.col(c) >= F.col(f"_lower_fence_{c}")) & (F.col(c) <= F.col(f"_upper_fence_{c}")))
    return uni.drop(uni.mad_flag(inside.drop(*one.columns), RESPONSE), RESPONSE).drop("score")


def full(certs: DataFrame, dirty: DataFrame, register: DataFrame, level: str = "district", max_bins: int = 4) -> Study:
    """Selection, address repair, outliers, correlation, K by the elbow of
    models at rest, tree bins, rules with the response's quartiles, markers."""
    addresses = cut(address.reconstruct(address.repair_address(dirty, address.best_match(dirty, register)), register))
    chosen = cut(located(choose(certs), addresses))  # joined once: the fences and deviations read it
    units = cut(without_outliers(chosen).withColumn("unit", F.expr(UNIT)))
    five = list(ATTRIBUTES)
    data = cut(scaled(checked(units)))
    ks = list(range(Clustering.k_range[0], Clustering.k_range[1] + 1))
    models = kmeans.settled(kmeans.fit_many(data, five, F.col("unit"), ks))
    curve = elbow.curve(kmeans.sse(data, models))
    k = elbow.pick_k(curve, Clustering.elbow_rule).first()["k"]
    assigned = kmeans.assign(data, models[k])
    raw = [f"raw_{c}" for c in five]
    bins = {c: sorted(cart.cuts(units, c, RESPONSE, max_bins)) for c in five}
    quarter = quantile_table(units.select(F.col(RESPONSE).alias("value")), [], [0.25, 0.5, 0.75]).first()["q"]
    classes = {f"bin_{c}": F.concat(F.lit("bin "), (cart.leaf(c, bins[c]) + 1).cast("string")) for c in five if bins[c]}
    classes["response"] = F.concat(F.lit("Q"), (cart.leaf(RESPONSE, quarter) + 1).cast("string"))
    sets = rules.itemsets(units.withColumns(classes), sorted(classes), RuleThresholds.min_support)
    return Study(
        addresses, units, correlation.matrix(units, [*five, RESPONSE]), curve, k, kmeans.profile(assigned, raw, RESPONSE), bins,
        rules.with_thresholds(rules.rules(sets)), maps.analytic_markers(assigned, level, raw, RESPONSE),
    )
