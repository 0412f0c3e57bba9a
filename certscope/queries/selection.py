"""The query engine, stakeholders and the workloads built on them."""

from __future__ import annotations

from pyspark.sql import functions as F

from certscope.config import ATTRIBUTES, LEVELS, RESPONSE
from certscope.functions.numbers import r4
from certscope.operators import selection
from certscope.plans import case_study as study
from certscope.plans import stakeholders
from certscope.queries.analytics import CURVE, KS, assigned, kmeans_sql, shown
from certscope.queries.geo import MATCHES, dirty, register
from certscope.registry import query
from certscope.sources.views import CASE_STUDY, CERT, REGISTER, cert, infer_roles, plain

C = f"WITH c AS ({plain(CERT)}) "


def r4s(df, *cols):
    return df.withColumns({c: r4(c) for c in cols})


CASE = selection.QuerySpec(attributes=("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", *ATTRIBUTES, RESPONSE), level="city", area="EUROPE", use="STANDARD", since="1996-01-01", until="1999-01-01")


@query("sel_case_study", f"SELECT l_orderkey, l_linenumber, l_partkey, l_suppkey, {', '.join(ATTRIBUTES)}, {RESPONSE} FROM ({plain(CASE_STUDY)}) q")
def sel_case_study(spark, sf_dir):
    return selection.select(cert(spark, sf_dir), CASE)


@query("sel_ranges", C + "SELECT city, count(*) AS n FROM c WHERE l_quantity >= 10 AND l_quantity <= 20 AND p_size >= 40 GROUP BY city")
def sel_ranges(spark, sf_dir):
    spec = selection.QuerySpec(ranges={"l_quantity": (10, 20), "p_size": (40, None)})
    return selection.select(cert(spark, sf_dir), spec).groupBy("city").agg(F.count(F.lit(1)).alias("n"))


@query("sel_citizen_area", C + f"SELECT neighbourhood, count(*) AS n, round(avg({RESPONSE}), 4) AS mean_response, min({RESPONSE}) AS least, max({RESPONSE}) AS greatest FROM c WHERE district = 'NATION_3' GROUP BY neighbourhood")
def sel_citizen_area(spark, sf_dir):
    return r4s(stakeholders.citizen_area(cert(spark, sf_dir), "NATION_3"), "mean_response")


@query("sel_citizen_geometry_by_use", C + "SELECT p_type, count(*) AS n, round(avg(p_size), 4) AS mean_aspect_ratio, round(avg(l_quantity), 4) AS mean_surface FROM c GROUP BY p_type")
def sel_citizen_geometry_by_use(spark, sf_dir):
    return r4s(stakeholders.citizen_geometry_by_use(cert(spark, sf_dir)), "mean_aspect_ratio", "mean_surface")


@query("sel_citizen_best_areas", C + f"SELECT neighbourhood AS area, count(*) AS n, round(avg({RESPONSE}), 4) AS mean_value FROM c GROUP BY neighbourhood ORDER BY round(avg({RESPONSE}), 6), area LIMIT 10")
def sel_citizen_best_areas(spark, sf_dir):
    return r4s(selection.extreme_areas(cert(spark, sf_dir), "neighbourhood", RESPONSE, 10, worst=False), "mean_value")


@query("sel_pa_worst_areas", C + f", q AS (SELECT quantile_cont({RESPONSE}, 0.75) AS cut FROM c) SELECT district AS area, count(*) AS n, round(avg({RESPONSE}), 4) AS mean_response, round(avg(CAST({RESPONSE} > cut AS INTEGER)), 4) AS low_share FROM c, q GROUP BY district ORDER BY round(avg(CAST({RESPONSE} > cut AS INTEGER)), 6) DESC, area LIMIT 10")
def sel_pa_worst_areas(spark, sf_dir):
    return r4s(stakeholders.renovation_areas(cert(spark, sf_dir), "district", 10), "mean_response", "low_share")


@query("sel_sci_benchmark", kmeans_sql([4]) + f"SELECT unit, CAST(cid AS INTEGER) AS cluster_id, round(percent_rank() OVER (PARTITION BY cid ORDER BY {RESPONSE}), 4) AS standing FROM fin")
def sel_sci_benchmark(spark, sf_dir):
    return r4s(stakeholders.benchmark(assigned(spark, sf_dir)), "standing")


AREA_COUNTS = "areas AS (" + " UNION ALL ".join(f"SELECT '{level}' AS level, count(DISTINCT {level}) AS n_areas FROM c" for level in LEVELS) + " UNION ALL SELECT 'unit', count(*) FROM c)"


def _proposals(role: str) -> str:
    p = stakeholders.PROFILES[role]
    rows = ", ".join(f"('{role}', '{panel}', '{level}', '{', '.join(p.attributes)}')" for panel in p.panels for level in p.levels)
    return f"SELECT * FROM (VALUES {rows}) v(role, panel, level, attributes)"


@query("sel_propose_reports", C + f", {AREA_COUNTS} SELECT p.*, n_areas FROM ({' UNION ALL '.join(map(_proposals, stakeholders.PROFILES))}) p JOIN areas USING (level)")
def sel_propose_reports(spark, sf_dir):
    out = None
    for role in stakeholders.PROFILES:
        one = stakeholders.propose(spark, role)
        out = one if out is None else out.unionByName(one)
    return stakeholders.sized(out, cert(spark, sf_dir))


def _drill(name: str, level: str, below: str, area: str | None) -> None:
    where = "" if area is None else f"WHERE {level} = '{area}'"

    @query(f"sel_drill_{name}", C + f"SELECT '{below}' AS level, {below} AS area, count(*) AS n, round(avg({RESPONSE}), 4) AS mean_value FROM c {where} GROUP BY {below}")
    def run(spark, sf_dir):
        return r4s(selection.drill(cert(spark, sf_dir), level, area, RESPONSE), "mean_value")


for _args in (("city", "city", "city", None), ("district", "city", "district", "EUROPE"), ("neighbourhood", "district", "neighbourhood", "NATION_3"), ("building", "neighbourhood", "building", "NATION_3/BUILDING")):
    _drill(*_args)


_KINDS = "(SELECT count(*) FROM (DESCRIBE " + plain(CERT).strip() + ") d WHERE column_name <> '" + RESPONSE + "' AND "
NUMERIC_KINDS = _KINDS + "(column_type IN ('DOUBLE', 'FLOAT', 'INTEGER', 'BIGINT', 'SMALLINT', 'TINYINT') OR column_type LIKE 'DECIMAL%'))"
TEXT_KINDS = _KINDS + "column_type IN ('VARCHAR', 'BOOLEAN'))"


@query("wl_overview", C + f"SELECT year(o_orderdate) AS year, count(*) AS n, {NUMERIC_KINDS} AS n_numeric, {TEXT_KINDS} AS n_categorical FROM c GROUP BY 1")
def wl_overview(spark, sf_dir):
    """Certificates by year, and how many attributes are of each kind."""
    certs = cert(spark, sf_dir)
    roles = infer_roles(certs, RESPONSE)
    return certs.groupBy(F.year("o_orderdate").cast("long").alias("year")).agg(F.count(F.lit(1)).alias("n")).withColumns({"n_numeric": F.lit(len(roles["numeric"])).cast("long"), "n_categorical": F.lit(len(roles["categorical"])).cast("long")})


def without_outliers_sql(source: str) -> str:
    """Rows whose response is no outlier by the median deviation."""
    return f"SELECT * FROM ({source}) k, (SELECT median({RESPONSE}) AS md, mad({RESPONSE}) AS mm FROM ({source}) j) WHERE NOT coalesce(0.6745 * abs({RESPONSE} - md) / nullif(mm, 0) > 3.5, false)"


CASE_CHAIN = kmeans_sql([4], without_outliers_sql(plain(CASE_STUDY)))
MARKERS = f"round(avg(lon), 4) AS lon, round(avg(lat), 4) AS lat, count(*) AS cardinality, round(avg({RESPONSE}), 4) AS mean_response, {', '.join(f'round(avg({c}), 4) AS mean_{c}' for c in ATTRIBUTES)}"


@query("wl_case_study", CASE_CHAIN + f"SELECT 'district' AS level, n_name AS area, CAST(cid AS INTEGER) AS cluster_id, round(avg(lon), 4) AS lon, round(avg(lat), 4) AS lat, count(*) AS cardinality, round(avg({RESPONSE}), 4) AS mean_response, {', '.join(f'round(avg({c}), 4) AS mean_{c}' for c in ATTRIBUTES)} FROM fin GROUP BY n_name, cid")
def wl_case_study(spark, sf_dir):
    out = study.run(cert(spark, sf_dir), 4).withColumnsRenamed({f"mean_raw_{c}": f"mean_{c}" for c in ATTRIBUTES})
    return r4s(out, "lon", "lat", "mean_response", *[f"mean_{c}" for c in ATTRIBUTES])


_PLACES = f"""(SELECT f.cert_id, coalesce(e.lat, s.lat, f.lat) AS a_lat, coalesce(e.lon, s.lon, f.lon) AS a_lon
    FROM ({MATCHES} SELECT * FROM fixed) f LEFT JOIN ({plain(REGISTER)}) e ON f.status <> 'unresolved' AND f.clean_street = e.street AND f.house_no = e.house_no
    LEFT JOIN (SELECT street, arg_min(lat, house_no) AS lat, arg_min(lon, house_no) AS lon FROM ({plain(REGISTER)}) r GROUP BY street) s ON f.status <> 'unresolved' AND f.clean_street = s.street)"""
_LOCATED = f"SELECT c.* REPLACE (a_lat AS lat, a_lon AS lon) FROM ({plain(CASE_STUDY)}) c JOIN {_PLACES} p ON c.l_partkey = p.cert_id WHERE a_lat IS NOT NULL AND a_lon IS NOT NULL"
_FENCES = ", ".join(f"quantile_cont({c}, 0.25) AS a_{c}, quantile_cont({c}, 0.75) AS b_{c}" for c in ATTRIBUTES)
_INSIDE = " AND ".join(f"{c} BETWEEN a_{c} - 1.5 * (b_{c} - a_{c}) AND b_{c} + 1.5 * (b_{c} - a_{c})" for c in ATTRIBUTES)
_KEPT = f"WITH loc AS MATERIALIZED ({_LOCATED}), box AS MATERIALIZED (SELECT loc.* FROM loc, (SELECT {_FENCES} FROM loc) z WHERE {_INSIDE}) {without_outliers_sql('SELECT * FROM box')}"
FULL_CHAIN = CURVE.replace(kmeans_sql(KS), kmeans_sql(KS, _KEPT)) + """, best AS MATERIALIZED (SELECT k FROM curve ORDER BY round(chord, 9) DESC, k LIMIT 1) """


@query("wl_case_study_full", FULL_CHAIN + f"SELECT CAST(k AS INTEGER) AS k, 'district' AS level, n_name AS area, CAST(cid AS INTEGER) AS cluster_id, {MARKERS} FROM fin WHERE k = (SELECT k FROM best) GROUP BY k, n_name, cid")
def wl_case_study_full(spark, sf_dir):
    """Markers at the end of the whole chain: addresses repaired, outliers out,
    K by the elbow, models at rest."""
    found = study.full(cert(spark, sf_dir), dirty(spark, sf_dir), register(spark, sf_dir))
    out = found.markers.withColumnsRenamed({f"mean_raw_{c}": f"mean_{c}" for c in ATTRIBUTES}).withColumn("k", F.lit(found.k))
    return r4s(out, "lon", "lat", "mean_response", *[f"mean_{c}" for c in ATTRIBUTES])


@query("wl_case_study_rules")
def wl_case_study_rules(spark, sf_dir):
    """Rules of the same chain, over its tree bins and the response's quartiles."""
    found = study.full(cert(spark, sf_dir), dirty(spark, sf_dir), register(spark, sf_dir))
    return shown(found.rules)


# Approaches that are contrasted with: static maps, time series, scenarios.


@query("base_static_choropleth", C + "SELECT district, round(avg(revenue / l_quantity), 4) AS mean_per_area FROM c GROUP BY district")
def base_static_choropleth(spark, sf_dir):
    return cert(spark, sf_dir).groupBy("district").agg(r4(F.avg(F.col("revenue") / F.col("l_quantity"))).alias("mean_per_area"))


@query("base_geo_timeseries", C + f"SELECT district, date_trunc('month', o_orderdate)::TIMESTAMP AS month, count(*) AS n, round(sum({RESPONSE}), 2) AS total FROM c GROUP BY ALL")
def base_geo_timeseries(spark, sf_dir):
    month = F.date_trunc("month", "o_orderdate").cast("timestamp_ntz")
    return cert(spark, sf_dir).groupBy("district", month.alias("month")).agg(F.count(F.lit(1)).alias("n"), F.round(F.sum(RESPONSE), 2).alias("total"))


@query("base_scenario", C + ", m AS (SELECT avg(l_tax) AS mean_tax FROM c) SELECT district, round(avg(revenue), 4) AS today, round(avg(l_extendedprice * (1 - l_discount) * (1 + least(l_tax, mean_tax))), 4) AS scenario FROM c, m GROUP BY district")
def base_scenario(spark, sf_dir):
    """The response if no window were worse than today's mean."""
    certs = cert(spark, sf_dir)
    mean = certs.agg(F.avg("l_tax").alias("mean_tax"))
    capped = F.col("l_extendedprice") * (1 - F.col("l_discount")) * (1 + F.least("l_tax", "mean_tax"))
    return certs.join(F.broadcast(mean)).groupBy("district").agg(r4(F.avg("revenue")).alias("today"), r4(F.avg(capped)).alias("scenario"))


@query(
    "base_flatness",
    kmeans_sql([4])
    + f""", g AS (SELECT avg({RESPONSE}) AS m, var_pop({RESPONSE}) AS v FROM fin), a AS (SELECT count(*) AS n, avg({RESPONSE}) AS am FROM fin GROUP BY n_name), b AS (SELECT count(*) AS n, avg({RESPONSE}) AS am FROM fin GROUP BY n_name, cid)
    SELECT round((SELECT sum(n * (am - m)**2) / sum(n) FROM a, g) / v, 4) AS share_between_areas, round((SELECT sum(n * (am - m)**2) / sum(n) FROM b, g) / v, 4) AS share_between_markers FROM g""",
)
def base_flatness(spark, sf_dir):
    """How much of the response's variance lies between the means shown: of
    areas in a plain map, of area and cluster in a marker map."""
    rows = assigned(spark, sf_dir)
    whole = rows.agg(F.avg(RESPONSE).alias("m"), F.var_pop(RESPONSE).alias("v"))
    out = whole
    for name, keys in (("share_between_areas", ["district"]), ("share_between_markers", ["district", "cluster_id"])):
        means = rows.groupBy(*keys).agg(F.count(F.lit(1)).alias("n"), F.avg(RESPONSE).alias("am"))
        share = means.join(F.broadcast(whole)).agg((F.sum(F.col("n") * (F.col("am") - F.col("m")) ** 2) / F.sum("n") / F.first("v")).alias(name))
        out = out.join(F.broadcast(share))
    return r4s(out.select("share_between_areas", "share_between_markers"), "share_between_areas", "share_between_markers")
