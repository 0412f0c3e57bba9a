"""Maps, distributions and dashboards."""

from __future__ import annotations

from pyspark.sql import functions as F

from certscope.config import ATTRIBUTES, FIXED_BINS, LEVELS, RESPONSE
from certscope.operators import distributions as dist
from certscope.operators import correlation, maps, rules
from certscope.plans import dashboard, stakeholders
from certscope.queries.analytics import ALL_RULES, FIXED_SOURCES, GREY, OUT, SIX, _class_sql, assigned, corr_sql, kmeans_sql, mined, shown
from certscope.queries.selection import AREA_COUNTS, C, r4s
from certscope.registry import query
from certscope.session import cut
from certscope.sources.views import CASE_STUDY, CERT, UNIT, case_study, cert, plain, table

EDGES = [20_000.0, 40_000.0, 60_000.0, 80_000.0]
COLOUR = " + ".join(f"CAST(m > {e} AS INTEGER)" for e in EDGES)


def units(spark, sf_dir):
    return cert(spark, sf_dir).withColumn("unit", F.expr(UNIT))


def _choropleth(level: str) -> None:
    @query(f"map_choropleth_{level}", C + f"SELECT '{level}' AS level, {level} AS area, n, round(m, 4) AS mean_value, CAST({COLOUR} AS INTEGER) AS colour_class FROM (SELECT {level}, count(*) AS n, avg({RESPONSE}) AS m FROM c GROUP BY {level}) z")
    def run(spark, sf_dir):
        return r4s(maps.choropleth(cert(spark, sf_dir), RESPONSE, level, EDGES), "mean_value")


for _level in ("city", "district", "neighbourhood", "building"):
    _choropleth(_level)


@query(
    "map_choropleth_rollup",
    C
    + f"""SELECT CASE grouping(city, district, neighbourhood) WHEN 0 THEN 'neighbourhood' WHEN 1 THEN 'district' WHEN 3 THEN 'city' ELSE 'all' END AS level,
    coalesce(neighbourhood, district, city, 'all') AS area, count(*) AS n, round(sum({RESPONSE}), 2) AS total, round(avg({RESPONSE}), 4) AS mean_value FROM c GROUP BY ROLLUP (city, district, neighbourhood)""",
)
def map_choropleth_rollup(spark, sf_dir):
    return r4s(maps.rollup(cert(spark, sf_dir), RESPONSE), "mean_value").withColumn("total", F.round("total", 2))


@query("map_polygons", """SELECT n_name AS district, '{"type":"Polygon","coordinates":[[[' || x || ',' || y || '],[' || (x + 10) || ',' || y || '],[' || (x + 10) || ',' || (y + 10) || '],[' || x || ',' || (y + 10) || '],[' || x || ',' || y || ']]]}' AS polygon FROM (SELECT n_name, n_nationkey % 5 * 10 AS x, n_nationkey // 5 * 10 AS y FROM nation) z""")
def map_polygons(spark, sf_dir):
    return maps.area_polygons(table(spark, sf_dir, "nation"))


@query("map_scatter", C + f"SELECT {UNIT} AS unit, lon, lat, l_discount, l_tax FROM c WHERE neighbourhood = 'NATION_3/BUILDING'")
def map_scatter(spark, sf_dir):
    return maps.scatter(units(spark, sf_dir), ["l_discount", "l_tax"], "neighbourhood", "NATION_3/BUILDING", None)


def _markers(zoom: int) -> None:
    side = float(1 << zoom)

    @query(f"map_markers_z{zoom}", C + f"SELECT CAST({zoom} AS INTEGER) AS zoom, CAST(floor((lon + 180) / 360 * {side}::DOUBLE) AS BIGINT) AS tile_x, CAST(floor((90 - lat) / 180 * {side}::DOUBLE) AS BIGINT) AS tile_y, round(avg(lon), 4) AS lon, round(avg(lat), 4) AS lat, count(*) AS cardinality, round(avg({RESPONSE}), 4) AS mean_value FROM c GROUP BY 2, 3")
    def run(spark, sf_dir):
        return r4s(maps.cluster_markers(cert(spark, sf_dir), RESPONSE, [zoom]), "lon", "lat", "mean_value")


for _zoom in (2, 4, 6):
    _markers(_zoom)


@query("map_markers_pyramid", C + " UNION ALL ".join(f"SELECT CAST({z} AS INTEGER) AS zoom, CAST(floor((lon + 180) / 360 * {1 << z}::DOUBLE) AS BIGINT) AS tile_x, CAST(floor((90 - lat) / 180 * {1 << z}::DOUBLE) AS BIGINT) AS tile_y, round(avg(lon), 4) AS lon, round(avg(lat), 4) AS lat, count(*) AS cardinality, round(avg({RESPONSE}), 4) AS mean_value FROM c GROUP BY 2, 3" for z in (2, 4, 6)))
def map_markers_pyramid(spark, sf_dir):
    return r4s(maps.cluster_markers(cert(spark, sf_dir), RESPONSE, [2, 4, 6]), "lon", "lat", "mean_value")


@query(
    "map_geojson_choropleth",
    C
    + f""", a AS (SELECT district, count(*) AS n, avg({RESPONSE}) AS m FROM c GROUP BY district), g AS (SELECT n_name, n_nationkey % 5 * 10 AS x, n_nationkey // 5 * 10 AS y FROM nation)
    SELECT district AS area, '{{"type":"Feature","geometry":{{"type":"Polygon","coordinates":[[[' || x || ',' || y || '],[' || (x + 10) || ',' || y || '],[' || (x + 10) || ',' || (y + 10) || '],[' || x || ',' || (y + 10) || '],[' || x || ',' || y || ']]]}},"properties":{{"area":"' || district || '","n":' || n || ',"colour_class":' || CAST({COLOUR} AS INTEGER) || '}}}}' AS feature FROM a JOIN g ON district = n_name""",
)
def map_geojson_choropleth(spark, sf_dir):
    return maps.choropleth_features(maps.choropleth(cert(spark, sf_dir), RESPONSE, "district", EDGES), maps.area_polygons(table(spark, sf_dir, "nation")))


def _analytic(level: str, column: str) -> None:
    @query(f"map_cluster_marker_{level}", kmeans_sql([4]) + f"SELECT '{level}' AS level, {column} AS area, CAST(cid AS INTEGER) AS cluster_id, round(avg(lon), 4) AS lon, round(avg(lat), 4) AS lat, count(*) AS cardinality, round(avg({RESPONSE}), 4) AS mean_response, {', '.join(f'round(avg({c}), 4) AS mean_{c}' for c in ATTRIBUTES)} FROM fin GROUP BY {column}, cid")
    def run(spark, sf_dir):
        found = maps.analytic_markers(assigned(spark, sf_dir), level, [f"raw_{c}" for c in ATTRIBUTES], RESPONSE)
        return r4s(found.withColumnsRenamed({f"mean_raw_{c}": f"mean_{c}" for c in ATTRIBUTES}), "lon", "lat", "mean_response", *[f"mean_{c}" for c in ATTRIBUTES])


_analytic("district", "n_name")
_analytic("city", "r_name")


@query("map_view_for_zoom", C + f", {AREA_COUNTS}, v AS (SELECT CAST(z AS INTEGER) AS zoom, CASE WHEN z < 4 THEN 'city' WHEN z < 7 THEN 'district' WHEN z < 11 THEN 'neighbourhood' ELSE 'unit' END AS level, CASE WHEN z < 7 THEN 'cluster_marker' WHEN z < 11 THEN 'choropleth' ELSE 'scatter' END AS map FROM range(19) t(z)) SELECT v.*, n_areas FROM v JOIN areas USING (level)")
def map_view_for_zoom(spark, sf_dir):
    return dashboard.view_for_zoom(cert(spark, sf_dir))


@query("map_popup", C + f"""SELECT {UNIT} AS unit, '{{"p_size":' || p_size || ',"p_type":"' || p_type || '","district":"' || district || '"}}' AS payload FROM c WHERE city = 'ASIA'""")
def map_popup(spark, sf_dir):
    return maps.popup(units(spark, sf_dir).filter("city = 'ASIA'"), ["p_size", "p_type", "district"])


def _parts_sql(n: int) -> str:
    places = ", ".join(str(i / n) for i in range(n + 1))
    return C + f"SELECT '{RESPONSE}' AS attribute, CAST(unnest(range({n + 1})) AS INTEGER) AS part, round(unnest(quantile_cont({RESPONSE}, [{places}])), 4) AS value FROM c"


for _name, _n in (("quartiles", 4), ("deciles", 10)):

    def _quantiles(name: str, n: int) -> None:
        @query(f"dist_{name}", _parts_sql(n))
        def run(spark, sf_dir):
            return r4s(dist.quantiles(cert(spark, sf_dir), [RESPONSE], n), "value")

    _quantiles(_name, _n)


@query("dist_freq_table", C + "SELECT city, p_type AS value, count(*) AS n FROM c GROUP BY city, p_type")
def dist_freq_table(spark, sf_dir):
    return dist.frequency(cert(spark, sf_dir), "p_type", ["city"])


HISTOGRAM = C + f", e AS (SELECT min({RESPONSE}) AS lo, max({RESPONSE}) AS hi FROM c), h AS (SELECT CAST(least(floor(({RESPONSE} - lo) / (hi - lo) * 20) + 1, 20) AS INTEGER) AS bin, lo, hi, revenue FROM c, e) "
BARS = "round(any_value(lo) + (bin - 1) * (any_value(hi) - any_value(lo)) / 20, 4) AS lower, round(any_value(lo) + bin * (any_value(hi) - any_value(lo)) / 20, 4) AS upper, count(*) AS n"


@query("dist_histogram", HISTOGRAM + f"SELECT bin, {BARS} FROM h GROUP BY bin")
def dist_histogram(spark, sf_dir):
    return r4s(dist.histogram(cert(spark, sf_dir), RESPONSE, 20), "lower", "upper")


@query("dist_histogram_coloured", HISTOGRAM + f"SELECT bin, {BARS}, round(avg(revenue), 4) AS mean_response FROM h GROUP BY bin")
def dist_histogram_coloured(spark, sf_dir):
    return r4s(dist.histogram(cert(spark, sf_dir), RESPONSE, 20, "revenue"), "lower", "upper", "mean_response")


@query("dist_by_cluster", kmeans_sql([4]) + f"SELECT '{RESPONSE}' AS attribute, CAST(cid AS INTEGER) AS cluster_id, CAST(unnest(range(5)) AS INTEGER) AS part, round(unnest(quantile_cont({RESPONSE}, [0, 0.25, 0.5, 0.75, 1])), 4) AS value FROM fin GROUP BY cid")
def dist_by_cluster(spark, sf_dir):
    return r4s(dist.quantiles(assigned(spark, sf_dir), [RESPONSE], 4, ["cluster_id"]), "value")


@query("dist_numeric_stats", C + " UNION ALL ".join(f"SELECT '{c}' AS attribute, count({c}) AS count, round(avg({c}), 4) AS mean, round(stddev_samp({c}), 4) AS stddev, round(quantile_cont(CAST({c} AS DOUBLE), 0.25), 4) AS q1, round(quantile_cont(CAST({c} AS DOUBLE), 0.5), 4) AS median, round(quantile_cont(CAST({c} AS DOUBLE), 0.75), 4) AS q3 FROM c" for c in SIX))
def dist_numeric_stats(spark, sf_dir):
    return r4s(dist.describe_numeric(cert(spark, sf_dir), SIX), "mean", "stddev", "q1", "median", "q3")


CATEGORICAL = ["p_type", "o_orderpriority", "c_mktsegment", "p_brand"]
TOPS = C + ", v AS (" + " UNION ALL ".join(f"SELECT '{c}' AS attribute, {c} AS value FROM c" for c in CATEGORICAL) + "), f AS (SELECT attribute, value, count(*) AS frequency FROM v WHERE value IS NOT NULL GROUP BY ALL), r AS (SELECT *, row_number() OVER (PARTITION BY attribute ORDER BY frequency DESC, value) AS rank, sum(frequency) OVER (PARTITION BY attribute) AS total, first_value(value) OVER (PARTITION BY attribute ORDER BY frequency DESC, value) AS mode, max(frequency) OVER (PARTITION BY attribute) AS mf FROM f) "


@query("dist_categorical_stats", TOPS + "SELECT attribute, CAST(total AS BIGINT) AS count, mode, mf AS mode_frequency FROM r WHERE rank = 1")
def dist_categorical_stats(spark, sf_dir):
    return dist.describe_categorical(cert(spark, sf_dir), CATEGORICAL, 1).select("attribute", "count", "mode", "mode_frequency")


@query("dist_topk_values", TOPS + "SELECT attribute, CAST(rank AS INTEGER) AS rank, value, frequency FROM r WHERE rank <= 5")
def dist_topk_values(spark, sf_dir):
    return dist.describe_categorical(cert(spark, sf_dir), CATEGORICAL, 5).select("attribute", "rank", "value", "frequency")


@query("dash_rules_table", ALL_RULES + f"SELECT {OUT} FROM good WHERE consequent LIKE 'eph=%' AND consequent NOT LIKE '%&%' ORDER BY round(good.lift, 9) DESC, antecedent, consequent LIMIT 20")
def dash_rules_table(spark, sf_dir):
    good = rules.with_template(rules.with_thresholds(mined(spark, sf_dir)), rules.RuleTemplate(consequent=("eph",)))
    return shown(rules.top_k(good, "lift", 20))


@query("dash_corr_pivot", corr_sql(plain(CERT), SIX) + f", g AS (SELECT x, y, {GREY} FROM m) SELECT x, " + ", ".join(f"max(grey) FILTER (y = '{c}') AS {c}" for c in SIX[1:]) + " FROM g GROUP BY x")
def dash_corr_pivot(spark, sf_dir):
    return correlation.matrix(cert(spark, sf_dir), SIX).groupBy("x").pivot("y", SIX[1:]).agg(F.max("grey"))


LEGEND = "SELECT v.*, coalesce(n, 0) AS n FROM (VALUES " + ", ".join(f"('{k}', '{n}', {lo}::DOUBLE, {hi}::DOUBLE)" for k, (e, names) in FIXED_BINS.items() for n, lo, hi in zip(names, e, e[1:], strict=False)) + ") v(attribute, class, lower, upper)"
#: Table of each fixed classification's source column.
LEGEND_TABLES = {"u_windows": "lineitem", "u_opaque": "lineitem", "etah": "part"}
CLASSED = " UNION ALL ".join(f"SELECT '{k}' AS attribute, {k} AS class, count(*) AS n FROM (SELECT {_class_sql(k)} FROM {t}) z GROUP BY {k}" for k, t in LEGEND_TABLES.items())


@query("dash_legend", f"{LEGEND} LEFT JOIN ({CLASSED}) f ON f.attribute = v.attribute AND trim(f.class) = v.class")
def dash_legend(spark, sf_dir):
    return dashboard.class_legend({k: (table(spark, sf_dir, t), FIXED_SOURCES[k]) for k, t in LEGEND_TABLES.items()})


def _dashboard(role: str) -> None:
    @query(f"dash_panels_{role}")
    def run(spark, sf_dir):
        """A stakeholder's dashboard of the case study's city."""
        top = rules.top_k(rules.with_thresholds(mined(spark, sf_dir)), "lift", 20) if "rules" in stakeholders.PROFILES[role].panels else None
        units = cut(case_study(spark, sf_dir).withColumn("unit", F.expr(UNIT)).select("unit", *LEVELS, "lon", "lat", *ATTRIBUTES, RESPONSE))  # joined once: every panel reads it
        return dashboard.build(units, "city", "EUROPE", 4, top, role)


for _role in stakeholders.PROFILES:
    _dashboard(_role)


@query("dash_case_distribution", f"SELECT '{RESPONSE}' AS attribute, count(*) AS count, round(avg({RESPONSE}), 4) AS mean, round(stddev_samp({RESPONSE}), 4) AS stddev, round(quantile_cont({RESPONSE}, 0.25), 4) AS q1, round(quantile_cont({RESPONSE}, 0.5), 4) AS median, round(quantile_cont({RESPONSE}, 0.75), 4) AS q3 FROM ({plain(CASE_STUDY)}) q")
def dash_case_distribution(spark, sf_dir):
    return r4s(dist.describe_numeric(case_study(spark, sf_dir), [RESPONSE]), "mean", "stddev", "q1", "median", "q3")
