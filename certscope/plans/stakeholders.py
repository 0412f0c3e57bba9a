"""Who asks for what: reports that are proposed to each kind of user."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from certscope.config import ATTRIBUTES, RESPONSE
from certscope.operators.quantile import quantile_table
from certscope.operators.ranks import percent_rank
from certscope.operators.selection import area_counts


@dataclass(frozen=True)
class Profile:
    role: str
    attributes: tuple[str, ...]
    levels: tuple[str, ...]
    panels: tuple[str, ...]


PROFILES = {
    "citizen": Profile("citizen", (RESPONSE, "p_size", "l_quantity"), ("neighbourhood", "building"), ("choropleth", "scatter", "quartiles", "best_areas")),
    "public_administration": Profile("public_administration", (*ATTRIBUTES, RESPONSE), ("district", "city"), ("correlation", "cluster_markers", "distribution", "distribution_by_cluster", "rules", "worst_areas")),
    "energy_scientist": Profile("energy_scientist", (*ATTRIBUTES, "o_totalprice", "c_acctbal", RESPONSE), ("city", "district", "neighbourhood", "building"), ("outliers", "k_distance", "sse_curve", "cluster_profile", "bins", "rules")),
}


def propose(spark: SparkSession, role: str, **overrides) -> DataFrame:
    """Reports for a role, one row for each panel and level; the user may
    override attributes, levels or panels."""
    p = replace(PROFILES[role], **{k: tuple(v) for k, v in overrides.items()})
    rows = [(p.role, panel, level, ", ".join(p.attributes)) for panel in p.panels for level in p.levels]
    return spark.createDataFrame(rows, "role string, panel string, level string, attributes string")


def sized(proposals: DataFrame, certs: DataFrame) -> DataFrame:
    """The proposals with how many areas of the collection each would cover."""
    return proposals.join(F.broadcast(area_counts(certs)), "level").select(*proposals.columns, "n_areas")


def citizen_area(df: DataFrame, district: str) -> DataFrame:
    """Energy of the neighbourhoods of a district."""
    return df.filter(F.col("district") == district).groupBy("neighbourhood").agg(F.count(F.lit(1)).alias("n"), F.avg(RESPONSE).alias("mean_response"), F.min(RESPONSE).alias("least"), F.max(RESPONSE).alias("greatest"))


def citizen_geometry_by_use(df: DataFrame) -> DataFrame:
    """Geometric features of the buildings of each intended use."""
    return df.groupBy("p_type").agg(F.count(F.lit(1)).alias("n"), F.avg("p_size").alias("mean_aspect_ratio"), F.avg("l_quantity").alias("mean_surface"))


def renovation_areas(df: DataFrame, level: str, k: int) -> DataFrame:
    """The k areas with the largest share of low performers (the worst quarter
    of the response over all), with their mean response."""
    cut = quantile_table(df.select(F.col(RESPONSE).alias("value")), [], [0.75]).select(F.col("q")[0].alias("_cut"))
    rows = df.join(F.broadcast(cut)).groupBy(F.col(level).alias("area")).agg(F.count(F.lit(1)).alias("n"), F.avg(RESPONSE).alias("mean_response"), F.avg((F.col(RESPONSE) > F.col("_cut")).cast("int")).alias("low_share"))
    return rows.orderBy(F.desc(F.round("low_share", 6)), "area").limit(k)


def benchmark(assigned: DataFrame) -> DataFrame:
    """Each unit's standing within its homogeneous group: the share of the
    group's others with a smaller response."""
    return percent_rank(assigned.select("unit", "cluster_id", RESPONSE), "cluster_id", RESPONSE, "standing").select("unit", "cluster_id", "standing")
