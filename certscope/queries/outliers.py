"""Outlier detection and removal."""

from __future__ import annotations

from pyspark.sql import functions as F

from certscope.config import ATTRIBUTES, Outliers
from certscope.functions.numbers import r4
from certscope.operators import dbscan, expert, gesd, scaling
from certscope.operators import univariate as uni
from certscope.operators.quantile import exact_quantiles
from certscope.registry import query
from certscope.session import cut
from certscope.sources.views import CASE_STUDY, CERT, EXPERT_LOG, POINTS, UNIT, case_study, cert, plain, points, table, view

FIVE = list(expert.COVERED)


def events(spark, sf_dir):
    return table(spark, sf_dir, "events")


def long_sql(source: str, cols: list[str], keep: str = "") -> str:
    return " UNION ALL ".join(f"SELECT {keep}'{c}' AS attribute, CAST({c} AS DOUBLE) AS value FROM {source}" for c in cols)


def boxplot_sql(long: str, by: str = "") -> str:
    g = f"attribute, {by}" if by else "attribute"
    return f"""
    WITH v AS ({long}), q AS (SELECT {g}, count(value) AS n, min(value) AS mn, quantile_cont(value, 0.25) AS q1, quantile_cont(value, 0.5) AS md,
      quantile_cont(value, 0.75) AS q3, max(value) AS mx FROM v GROUP BY {g}),
    o AS (SELECT {g}, count(*) AS c FROM v JOIN q USING ({g}) WHERE value < q1 - 1.5 * (q3 - q1) OR value > q3 + 1.5 * (q3 - q1) GROUP BY {g})
    SELECT {g}, n, round(mn, 4) AS "min", round(q1, 4) AS q1, round(md, 4) AS median, round(q3, 4) AS q3, round(mx, 4) AS "max",
      round(q1 - 1.5 * (q3 - q1), 4) AS lower_fence, round(q3 + 1.5 * (q3 - q1), 4) AS upper_fence, coalesce(c, 0) AS n_outliers FROM q LEFT JOIN o USING ({g})"""


def rounded(df, *cols):
    return df.withColumns({c: r4(c) for c in cols})


BOX = ("min", "q1", "median", "q3", "max", "lower_fence", "upper_fence")


@query("out_boxplot_summary", f"WITH c AS ({plain(CERT)}), e AS ({long_sql('c', FIVE)}) SELECT * FROM ({boxplot_sql('SELECT * FROM e')}) z")
def out_boxplot_summary(spark, sf_dir):
    return rounded(uni.boxplot_summary(cert(spark, sf_dir), FIVE), *BOX)


@query("out_boxplot_summary_by_group", boxplot_sql(long_sql("events", ["value"], "event_type, "), "event_type"))
def out_boxplot_summary_by_group(spark, sf_dir):
    return rounded(uni.boxplot_summary(events(spark, sf_dir), ["value"], by=["event_type"]), *BOX)


@query("out_boxplot_flag", "WITH q AS (SELECT quantile_cont(value, 0.25) AS a, quantile_cont(value, 0.75) AS b FROM events) SELECT event_id, value, value < a - 1.5 * (b - a) OR value > b + 1.5 * (b - a) AS is_outlier FROM events, q")
def out_boxplot_flag(spark, sf_dir):
    return uni.boxplot_flag(events(spark, sf_dir).select("event_id", "value"), "value")


@query("out_exact_refine", "SELECT q, round(v, 4) AS value FROM (SELECT unnest([0.25, 0.5, 0.75, 0.9]::DOUBLE[]) AS q, unnest(quantile_cont(l_extendedprice, [0.25, 0.5, 0.75, 0.9])) AS v FROM lineitem) z")
def out_exact_refine(spark, sf_dir):
    qs = [0.25, 0.5, 0.75, 0.9]
    found = exact_quantiles(table(spark, sf_dir, "lineitem"), "l_extendedprice", qs)
    return spark.createDataFrame(list(zip(qs, found, strict=True)), "q double, value double").withColumn("value", r4("value"))


@query("out_value_filter", "SELECT event_id, value FROM events WHERE value >= 1 AND value <= 40")
def out_value_filter(spark, sf_dir):
    return uni.value_filter(events(spark, sf_dir).select("event_id", "value"), {"value": (1, 40)})


#: Coefficients of a rational approximation of the normal quantile's tail.
_C = (-7.784894002430293e-03, -3.223964580411365e-01, -2.400758277161838, -2.549732539343734, 4.374664141464968, 2.938163982698783)
_D = (7.784695709041462e-03, 3.224671290700398e-01, 2.445134137142996, 3.754408661907416)


def gesd_sql(source: str, col: str, identity: str, k: int, alpha: float) -> str:
    top = "((((({0}*q+{1})*q+{2})*q+{3})*q+{4})*q+{5})".format(*_C)
    low = "(((({0}*q+{1})*q+{2})*q+{3})*q+1)".format(*_D)
    return f"""
    WITH RECURSIVE v AS (SELECT CAST({col} AS DOUBLE) AS x, CAST({identity} AS VARCHAR) AS id FROM {source} WHERE {col} IS NOT NULL),
    m AS (SELECT count(*) AS n, avg(x) AS mean, var_pop(x) * count(*) AS m2 FROM v),
    lo AS (SELECT x, row_number() OVER (ORDER BY x, id) AS i FROM v QUALIFY i <= {k}),
    hi AS (SELECT x, row_number() OVER (ORDER BY x DESC, id) AS i FROM v QUALIFY i <= {k}),
    st(step, a, b, n, mean, m2, x, stat) AS (
      SELECT 0, 1, 1, n, mean, m2, CAST(NULL AS DOUBLE), CAST(NULL AS DOUBLE) FROM m
      UNION ALL
      SELECT step + 1, CASE WHEN up THEN a ELSE a + 1 END, CASE WHEN up THEN b + 1 ELSE b END, n - 1, (n * mean - xx) / (n - 1),
             m2 - (xx - mean) * (xx - (n * mean - xx) / (n - 1)), xx, abs(xx - mean) / sqrt(m2 / (n - 1))
      FROM (SELECT st.step, st.a, st.b, st.n, st.mean, st.m2, hi.x - mean >= mean - lo.x AS up, CASE WHEN hi.x - mean >= mean - lo.x THEN hi.x ELSE lo.x END AS xx
            FROM st JOIN lo ON lo.i = st.a JOIN hi ON hi.i = st.b WHERE step < {k}) s),
    z AS (SELECT step, x, stat, n + 1 AS l, sqrt(-2 * ln({alpha} / (2.0 * (n + 1)))) AS q FROM st WHERE step > 0),
    y AS (SELECT *, -{top} / {low} AS w, l - 2.0 AS d FROM z),
    t AS (SELECT *, w + (w**3 + w) / (4*d) + (5*w**5 + 16*w**3 + 3*w) / (96*d**2) + (3*w**7 + 19*w**5 + 17*w**3 - 15*w) / (384*d**3) AS tt FROM y),
    c AS (SELECT step, x, stat, (l - 1) * tt / sqrt((l - 2 + tt * tt) * l) AS crit FROM t),
    f AS (SELECT coalesce(max(step) FILTER (stat > crit), 0) AS found FROM c)
    """


_STEPS = "SELECT CAST(step AS INTEGER) AS step, round(x, 4) AS removed_value, round(stat, 4) AS statistic, round(crit, 4) AS critical, stat > crit AS exceeds, CAST(found AS INTEGER) AS n_outliers FROM c, f"


def steps_of(df):
    return rounded(df.drop("removed_id"), "removed_value", "statistic", "critical")


@query("out_gesd_steps", gesd_sql("events", "value", "event_id", 10, 0.05) + _STEPS)
def out_gesd_steps(spark, sf_dir):
    return steps_of(gesd.run(events(spark, sf_dir), "value", "event_id", 10))


@query("out_gesd_steps_100", gesd_sql("events", "value", "event_id", 100, 0.05) + _STEPS)
def out_gesd_steps_100(spark, sf_dir):
    return steps_of(gesd.run(events(spark, sf_dir), "value", "event_id", 100))


@query("out_gesd_control", gesd_sql("orders", "o_totalprice", "o_orderkey", 10, 0.05) + _STEPS)
def out_gesd_control(spark, sf_dir):
    return steps_of(gesd.run(table(spark, sf_dir, "orders"), "o_totalprice", "o_orderkey", 10))


@query(
    "out_gesd_flag",
    gesd_sql("events", "value", "event_id", 100, 0.05)
    + """SELECT event_id, value, value >= (SELECT min(x) FROM c, f WHERE step <= found) AS is_outlier FROM events""",
)
def out_gesd_flag(spark, sf_dir):
    return gesd.flag(events(spark, sf_dir).select("event_id", "value"), "value", "event_id", 100)


@query("out_gesd_by_group")
def out_gesd_by_group(spark, sf_dir):
    return steps_of(gesd.run_by(events(spark, sf_dir), "value", "event_id", "event_type", 50))


def mad_sql(long: str, by: str = "") -> str:
    g = f"attribute, {by}" if by else "attribute"
    return f"""
    WITH v AS ({long}), s AS (SELECT {g}, median(value) AS md, mad(value) AS md2 FROM v GROUP BY {g}),
    o AS (SELECT {g}, count(*) AS c FROM v JOIN s USING ({g}) WHERE md2 > 0 AND 0.6745 * abs(value - md) / md2 > 3.5 GROUP BY {g})
    SELECT {g}, round(md, 4) AS median, round(md2, 4) AS mad, coalesce(c, 0) AS n_outliers FROM s LEFT JOIN o USING ({g})"""


@query("out_mad_stats", f"WITH c AS ({plain(CERT)}), e AS ({long_sql('c', FIVE)}) SELECT * FROM ({mad_sql('SELECT * FROM e')}) z")
def out_mad_stats(spark, sf_dir):
    return rounded(uni.mad_stats(cert(spark, sf_dir), FIVE), "median", "mad")


@query("out_mad_by_group", mad_sql(long_sql("events", ["value"], "event_type, "), "event_type"))
def out_mad_by_group(spark, sf_dir):
    return rounded(uni.mad_stats(events(spark, sf_dir), ["value"], by=["event_type"]), "median", "mad")


MAD_FLAGS = "WITH s AS (SELECT median(value) AS md, mad(value) AS m FROM events), f AS (SELECT event_id, event_type, value, 0.6745 * abs(value - md) / nullif(m, 0) AS score FROM events, s) "


@query("out_mad_flag", MAD_FLAGS + "SELECT event_id, value, round(score, 4) AS score, coalesce(score > 3.5, false) AS is_outlier FROM f")
def out_mad_flag(spark, sf_dir):
    return rounded(uni.mad_flag(events(spark, sf_dir).select("event_id", "value"), "value"), "score")


def three_flags(spark, sf_dir):
    """Boxplot, MAD and gESD flags of each event, by identity."""
    e = events(spark, sf_dir).select("event_id", "value")
    out = uni.boxplot_flag(e, "value").withColumnRenamed("is_outlier", "boxplot")
    out = uni.mad_flag(out, "value").withColumnRenamed("is_outlier", "mad").drop("score")
    return gesd.flag(out, "value", "event_id", 100).withColumnRenamed("is_outlier", "gesd")


FLAGS_SQL = (
    gesd_sql("events", "value", "event_id", 100, 0.05)
    + """, qq AS (SELECT quantile_cont(value, 0.25) AS a1, quantile_cont(value, 0.75) AS b1, median(value) AS md, mad(value) AS m3 FROM events),
    g AS (SELECT min(x) AS cut FROM c, f WHERE step <= found),
    flags AS (SELECT event_id, value, value < a1 - 1.5 * (b1 - a1) OR value > b1 + 1.5 * (b1 - a1) AS boxplot,
              coalesce(0.6745 * abs(value - md) / nullif(m3, 0) > 3.5, false) AS mad, value >= cut AS gesd FROM events, qq, g)
    """
)


def _combined(rule: str, test: str) -> None:
    @query(f"out_combine_{rule}", FLAGS_SQL + f"SELECT event_id, boxplot, mad, gesd, {test} AS is_outlier FROM flags")
    def run(spark, sf_dir):
        return uni.combine(three_flags(spark, sf_dir), ["boxplot", "mad", "gesd"], rule).drop("value")


_combined("any", "boxplot OR mad OR gesd")
_combined("all", "boxplot AND mad AND gesd")
_combined("majority", "CAST(boxplot AS INTEGER) + CAST(mad AS INTEGER) + CAST(gesd AS INTEGER) >= 2")


@query(
    "out_report",
    FLAGS_SQL
    + """SELECT m AS method, o AS other, count(*) FILTER (mv AND ov) AS both_flag FROM (
      SELECT unnest(['boxplot', 'mad', 'gesd']) AS m, unnest([boxplot, mad, gesd]) AS mv, boxplot, mad, gesd FROM flags) x,
      LATERAL (SELECT unnest(['boxplot', 'mad', 'gesd']) AS o, unnest([boxplot, mad, gesd]) AS ov) y GROUP BY m, o""",
)
def out_report(spark, sf_dir):
    """How many values each method flags (method = other) and how many two agree on."""
    names = ["boxplot", "mad", "gesd"]
    pairs = F.explode(F.array(*[F.struct(F.lit(a).alias("method"), F.lit(b).alias("other"), (F.col(a) & F.col(b)).alias("hit")) for a in names for b in names]))
    return three_flags(spark, sf_dir).select(pairs.alias("p")).groupBy("p.method", "p.other").agg(F.count_if("p.hit").alias("both_flag"))


SUGGEST = f"""
WITH l AS ({plain(EXPERT_LOG)}), u AS (SELECT attribute, method, count(*) AS n_uses, max(ts) AS last FROM l WHERE method <> 'dbscan' GROUP BY ALL),
w AS (SELECT attribute, method, n_uses FROM u QUALIFY row_number() OVER (PARTITION BY attribute ORDER BY n_uses DESC, last DESC, method) = 1),
s AS (SELECT attribute, method, json_extract_string(props, '$.k') AS k, count(*) AS n, max(ts) AS last FROM l GROUP BY ALL),
b AS (SELECT attribute, method, k FROM s QUALIFY row_number() OVER (PARTITION BY attribute, method ORDER BY n DESC, last DESC, k) = 1)
"""


@query("out_expert_suggest", SUGGEST + """SELECT w.attribute, w.method, w.n_uses, '{"k":"' || b.k || '"}' AS params FROM w JOIN b USING (attribute, method)""")
def out_expert_suggest(spark, sf_dir):
    return expert.suggest(view(spark, sf_dir, EXPERT_LOG))


@query("out_expert_usage", f"SELECT attribute, method, count(*) AS n_uses FROM ({plain(EXPERT_LOG)}) l GROUP BY ALL")
def out_expert_usage(spark, sf_dir):
    return view(spark, sf_dir, EXPERT_LOG).groupBy("attribute", "method").agg(F.count(F.lit(1)).alias("n_uses"))


@query(
    "out_expert_apply",
    SUGGEST
    + f""", c AS ({plain(CERT)}), v AS ({long_sql('c', FIVE)}), q AS (SELECT attribute, quantile_cont(value, 0.25) AS a, quantile_cont(value, 0.75) AS b, median(value) AS md, mad(value) AS m FROM v GROUP BY attribute)
    SELECT w.attribute, w.method, count(*) AS n, count(*) FILTER (CASE w.method WHEN 'boxplot' THEN value < a - 1.5 * (b - a) OR value > b + 1.5 * (b - a)
      WHEN 'mad' THEN m > 0 AND 0.6745 * abs(value - md) / m > 3.5 ELSE false END) AS n_outliers
    FROM w JOIN v USING (attribute) JOIN q USING (attribute) GROUP BY w.attribute, w.method""",
)
def out_expert_apply(spark, sf_dir):
    """What the experts' usual method flags in each attribute they cover. The
    test of extremes takes k from the log; filters without bounds flag none."""
    certs = cert(spark, sf_dir)
    chosen = {r["attribute"]: r for r in expert.suggest(view(spark, sf_dir, EXPERT_LOG)).collect()}
    out = None
    for attribute in sorted(chosen):
        method = chosen[attribute]["method"]
        values = certs.select(attribute)
        if method == "boxplot":
            flagged = uni.boxplot_flag(values, attribute)
        elif method == "mad":
            flagged = uni.mad_flag(values, attribute)
        elif method == "gesd":
            rows = certs.select(attribute, F.concat_ws("-", "l_orderkey", "l_linenumber", "l_partkey", "l_suppkey").alias("unit"))
            flagged = gesd.flag(rows, attribute, "unit", 10)
        else:
            flagged = values.withColumn("is_outlier", F.lit(False))
        one = flagged.agg(F.count(F.lit(1)).alias("n"), F.count_if("is_outlier").alias("n_outliers")).select(F.lit(attribute).alias("attribute"), F.lit(method).alias("method"), "n", "n_outliers")
        out = one if out is None else out.unionByName(one)
    return out


@query("out_drop_rows", MAD_FLAGS + "SELECT event_type, count(*) AS n, round(avg(value), 4) AS mean_value FROM f WHERE NOT coalesce(score > 3.5, false) GROUP BY event_type")
def out_drop_rows(spark, sf_dir):
    kept = uni.drop(uni.mad_flag(events(spark, sf_dir), "value"), "value")
    return kept.groupBy("event_type").agg(F.count(F.lit(1)).alias("n"), r4(F.avg("value")).alias("mean_value"))


@query("out_null_values", MAD_FLAGS + "SELECT event_id, CASE WHEN NOT coalesce(score > 3.5, false) THEN value END AS value FROM f")
def out_null_values(spark, sf_dir):
    return uni.drop(uni.mad_flag(events(spark, sf_dir), "value"), "value", "value").select("event_id", "value")


CURVES = f"""
WITH p AS ({POINTS}), d AS (SELECT a.id, sqrt((a.x - b.x)**2 + (a.y - b.y)**2) AS dist FROM p a JOIN p b ON a.id <> b.id),
k AS (SELECT id, dist, row_number() OVER (PARTITION BY id ORDER BY dist) AS k FROM d QUALIFY k <= 20),
curve AS (SELECT k, row_number() OVER (PARTITION BY k ORDER BY dist DESC, id) AS rank, dist FROM k),
ch AS (SELECT c.k, avg(abs(c.dist - b.dist)) / avg(b.dist) AS change FROM curve c JOIN curve b ON c.k = b.k + 1 AND c.rank = b.rank GROUP BY c.k),
mp AS (SELECT coalesce(min(k) FILTER (change < 0.05), max(k)) AS k FROM ch)
"""


def curves(spark, sf_dir):
    return dbscan.kdist_curves(points(spark, sf_dir), ["x", "y"], 20)


@query("out_kdist_curve", CURVES + "SELECT CAST(k AS INTEGER) AS k, rank, round(dist, 4) AS distance FROM curve")
def out_kdist_curve(spark, sf_dir):
    return rounded(curves(spark, sf_dir), "distance")


@query("out_kdist_changes", CURVES + "SELECT CAST(k AS INTEGER) AS k, round(change, 4) AS change FROM ch")
def out_kdist_changes(spark, sf_dir):
    return rounded(dbscan.settle_changes(curves(spark, sf_dir)), "change")


@query("out_pick_minpoints", CURVES + "SELECT CAST(mp.k AS INTEGER) AS min_points, round(change, 4) AS change FROM mp JOIN ch USING (k)")
def out_pick_minpoints(spark, sf_dir):
    return rounded(dbscan.pick_min_points(curves(spark, sf_dir)), "change")


@query(
    "out_pick_epsilon",
    CURVES
    + """, one AS (SELECT curve.rank, dist FROM curve JOIN mp USING (k)), e AS (SELECT min(rank) AS r0, max(rank) AS r1, max(dist) AS d0, min(dist) AS d1 FROM one)
    SELECT rank, round(dist, 4) AS epsilon FROM one, e ORDER BY round(abs((rank - r0) / CAST(r1 - r0 AS DOUBLE) + (dist - d1) / (d0 - d1) - 1), 12) DESC, rank LIMIT 1""",
)
def out_pick_epsilon(spark, sf_dir):
    all_curves = curves(spark, sf_dir)
    k = dbscan.pick_min_points(all_curves).first()["min_points"]
    return rounded(dbscan.pick_epsilon(all_curves.filter(F.col("k") == k)), "epsilon")


def dbscan_sql(eps: float, least: int) -> str:
    return f"""
    WITH RECURSIVE p AS ({POINTS}), near AS (SELECT a.id AS a, b.id AS b FROM p a JOIN p b ON (a.x - b.x)**2 + (a.y - b.y)**2 <= {eps} * {eps}),
    core AS (SELECT a AS id FROM near GROUP BY a HAVING count(*) >= {least}),
    link AS (SELECT a, b FROM near WHERE a IN (SELECT id FROM core) AND b IN (SELECT id FROM core)),
    reach(id, r) AS (SELECT id, id FROM core UNION SELECT link.b, reach.r FROM reach JOIN link ON link.a = reach.id),
    root AS (SELECT id, min(r) AS root FROM reach GROUP BY id),
    edge AS (SELECT a AS id, min(root) AS root FROM near JOIN root ON near.b = root.id GROUP BY a)
    SELECT p.id, CASE WHEN root.root IS NOT NULL THEN 'core' WHEN edge.root IS NOT NULL THEN 'border' ELSE 'noise' END AS kind,
      coalesce(root.root, edge.root) AS cluster_id FROM p LEFT JOIN root ON p.id = root.id LEFT JOIN edge ON p.id = edge.id"""


@query("out_dbscan_labels", dbscan_sql(0.03, 5))
def out_dbscan_labels(spark, sf_dir):
    return dbscan.fit(points(spark, sf_dir), ["x", "y"], 0.03, 5)


@query("out_dbscan_sweep", " UNION ALL ".join(f"SELECT {e} AS eps, count(DISTINCT cluster_id) AS clusters, count(*) FILTER (kind = 'noise') AS noise FROM ({dbscan_sql(e, 5)}) s" for e in (0.02, 0.04, 0.06)).replace("SELECT 0", "SELECT CAST(0").replace(" AS eps", " AS DOUBLE) AS eps"))
def out_dbscan_sweep(spark, sf_dir):
    out = None
    for e in (0.02, 0.04, 0.06):
        one = dbscan.fit(points(spark, sf_dir), ["x", "y"], e, 5).agg(F.countDistinct("cluster_id").alias("clusters"), F.count_if(F.col("kind") == "noise").alias("noise")).select(F.lit(e).alias("eps"), "clusters", "noise")
        out = one if out is None else out.unionByName(one)
    return out


FIVE_D = "WITH s AS MATERIALIZED (SELECT " + UNIT + " AS unit, " + ", ".join(f"({c} - avg({c}) OVER ()) / stddev_samp({c}) OVER () AS x{i}" for i, c in enumerate(ATTRIBUTES)) + f" FROM ({plain(CASE_STUDY)}) q)"


@query(
    "out_dbscan_noise_5d",
    FIVE_D
    + f""", near AS MATERIALIZED (SELECT a.unit AS a, b.unit AS b FROM s a JOIN s b ON {' + '.join(f'(a.x{i} - b.x{i})**2' for i in range(len(ATTRIBUTES)))} <= 0.8 * 0.8),
    core AS (SELECT a FROM near GROUP BY a HAVING count(*) >= 5) SELECT unit AS id FROM s WHERE unit NOT IN (SELECT near.a FROM near JOIN core ON near.b = core.a)""",
)
def out_dbscan_noise_5d(spark, sf_dir):
    """Multivariate outliers of the case study over its five attributes."""
    rows = cut(case_study(spark, sf_dir).select(F.expr(UNIT).alias("id"), *ATTRIBUTES))
    return dbscan.multivariate_noise(scaling.scale(rows, list(ATTRIBUTES), "zscore")[0], list(ATTRIBUTES), 0.8, 5)


@query("out_dbscan_noise", f"SELECT id FROM ({dbscan_sql(0.03, 5)}) s WHERE kind = 'noise'")
def out_dbscan_noise(spark, sf_dir):
    return dbscan.noise(points(spark, sf_dir), ["x", "y"], 0.03, 5)


@query(
    "out_dbscan_noise_64d",
    """WITH near AS (SELECT a.vec_id AS a, b.vec_id AS b FROM embeddings a JOIN embeddings b ON list_distance(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) <= 1.15),
    core AS (SELECT a FROM near GROUP BY a HAVING count(*) >= 5)
    SELECT vec_id AS id FROM embeddings WHERE vec_id NOT IN (SELECT near.a FROM near JOIN core ON near.b = core.a)""",
)
def out_dbscan_noise_64d(spark, sf_dir):
    e = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), "embedding")
    return dbscan.noise_high_dimensional(e, "embedding", 1.15, 5)


AUTO = (
    CURVES.replace("WITH p", "WITH RECURSIVE p", 1)
    + """, one AS (SELECT curve.rank, dist FROM curve JOIN mp USING (k)), e AS (SELECT min(rank) AS r0, max(rank) AS r1, max(dist) AS d0, min(dist) AS d1 FROM one),
    ep AS MATERIALIZED (SELECT dist AS eps FROM one, e ORDER BY round(abs((rank - r0) / CAST(r1 - r0 AS DOUBLE) + (dist - d1) / (d0 - d1) - 1), 12) DESC, rank LIMIT 1),
    near AS MATERIALIZED (SELECT a.id AS a, b.id AS b FROM p a JOIN p b ON (a.x - b.x)**2 + (a.y - b.y)**2 <= (SELECT eps * eps FROM ep)),
    core AS MATERIALIZED (SELECT a AS id FROM near GROUP BY a HAVING count(*) >= (SELECT k FROM mp)),
    edge AS (SELECT DISTINCT a AS id FROM near JOIN core ON near.b = core.id),
    kinds AS (SELECT CASE WHEN id IN (SELECT id FROM core) THEN 'core' WHEN id IN (SELECT id FROM edge) THEN 'border' ELSE 'noise' END AS kind FROM p)
    SELECT kind, count(*) AS n, (SELECT CAST(k AS INTEGER) FROM mp) AS min_points, (SELECT round(eps, 4) FROM ep) AS epsilon FROM kinds GROUP BY kind"""
)


@query("out_auto_dbscan", AUTO)
def out_auto_dbscan(spark, sf_dir):
    """Parameters from the curves, then the noise with them."""
    all_curves = curves(spark, sf_dir)
    k = dbscan.pick_min_points(all_curves, Outliers.settle_tolerance).first()["min_points"]
    eps = dbscan.pick_epsilon(all_curves.filter(F.col("k") == k)).first()["epsilon"]
    return dbscan.fit(points(spark, sf_dir), ["x", "y"], eps, k).groupBy("kind").agg(F.count(F.lit(1)).alias("n")).withColumns({"min_points": F.lit(k), "epsilon": r4(F.lit(eps))})
