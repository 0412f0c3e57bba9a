"""K-means and elbow, discretisation, association rules, correlation."""

from __future__ import annotations

from itertools import combinations

from pyspark.sql import functions as F

from certscope.config import ATTRIBUTES, FIXED_BINS, RESPONSE, Clustering, RuleThresholds
from certscope.functions.numbers import r4
from certscope.operators import cart, correlation, elbow, kmeans, rules, scaling
from certscope.operators.quantile import quantile_table
from certscope.operators.univariate import long_form
from certscope.registry import query
from certscope.session import cut, stored
from certscope.sources.views import CASE_STUDY, CERT, UNIT, case_study, cert, plain, table

FIVE = list(ATTRIBUTES)
SEED, KS = 42, list(range(Clustering.k_range[0], Clustering.k_range[1] + 1))


def r4s(df, *cols):
    return df.withColumns({c: r4(c) for c in cols})


# K-means: seeds in digest order, rounds until the centroids rest.


def kmeans_sql(ks: list[int], source: str = plain(CASE_STUDY)) -> str:
    xs = [f"x{i}" for i in range(len(FIVE))]
    z = ", ".join(f"({c} - avg({c}) OVER ()) / stddev_samp({c}) OVER () AS x{i}" for i, c in enumerate(FIVE))
    dist = " + ".join(f"(s.{x} - c.{x})**2" for x in xs)
    moved = f"max(greatest({', '.join(f'abs(n_{x} - {x})' for x in xs)})) OVER (PARTITION BY k)"
    size = f"max(greatest({', '.join(f'abs({x})' for x in xs)})) OVER (PARTITION BY k)"
    open_ = "c.moved > 1e-12 * c.size AND c.it < 1000"
    return f"""WITH RECURSIVE cs AS MATERIALIZED (SELECT *, {UNIT} AS unit FROM ({source}) q),
    s AS MATERIALIZED (SELECT unit, r_name, n_name, lon, lat, {', '.join(FIVE)}, {RESPONSE}, {z}, row_number() OVER (ORDER BY md5('{SEED}:' || unit)) - 1 AS r FROM cs),
    ks(k) AS (SELECT unnest({ks})),
    c(it, k, cid, {', '.join(xs)}, moved, size) AS (
      SELECT 0, k, r, {', '.join(xs)}, 1e300::DOUBLE, 0::DOUBLE FROM s JOIN ks ON r < k
      UNION ALL
      SELECT it + 1, k, cid, {', '.join(f'n_{x}' for x in xs)}, {moved}, {size} FROM (
        SELECT c.it, c.k, c.cid, {', '.join(f'c.{x}' for x in xs)}, {', '.join(f'coalesce(m.{x}, c.{x}) AS n_{x}' for x in xs)} FROM c LEFT JOIN (
          SELECT k, cid, {', '.join(f'avg({x}) AS {x}' for x in xs)} FROM (
            SELECT {', '.join(f's.{x}' for x in xs)}, c.k, c.cid, row_number() OVER (PARTITION BY c.k, s.r ORDER BY {dist}, c.cid) AS place FROM s, c WHERE {open_}) w
          WHERE place = 1 GROUP BY k, cid) m ON m.k = c.k AND m.cid = c.cid
        WHERE {open_}) y),
    last AS MATERIALIZED (SELECT * FROM c QUALIFY it = max(it) OVER (PARTITION BY k)),
    fin AS MATERIALIZED (SELECT s.*, c.k, c.cid, {dist} AS d FROM s, last c QUALIFY row_number() OVER (PARTITION BY c.k, s.unit ORDER BY {dist}, c.cid) = 1) """


def scaled_case(spark, sf_dir):
    rows = cut(case_study(spark, sf_dir).withColumn("unit", F.expr(UNIT)))  # joined once: several passes read it
    kept = rows.withColumns({f"raw_{c}": F.col(c) for c in FIVE})
    return scaling.scale(kept, FIVE, "zscore")[0]


def fitted(spark, sf_dir, ks):
    """Scaled units and a model, come to rest, for each K."""
    data = scaled_case(spark, sf_dir)
    return data, kmeans.settled(kmeans.fit_many(data, FIVE, F.col("unit"), ks, SEED))


def assigned(spark, sf_dir, k=4):
    data, models = fitted(spark, sf_dir, [k])
    return kmeans.assign(data, models[k])


@query("km_scaled_stats", f"SELECT attribute, round(avg(v), 4) AS mean, round(stddev_samp(v), 4) AS sd, round(min(v), 4) AS least, round(max(v), 4) AS greatest FROM ({' UNION ALL '.join(f'''SELECT '{c}' AS attribute, CAST({c} AS DOUBLE) AS v FROM ({plain(CASE_STUDY)}) q''' for c in FIVE)}) z GROUP BY attribute")
def km_scaled_stats(spark, sf_dir):
    found = scaling.statistics(case_study(spark, sf_dir), FIVE)
    rows = [(c, float(s["mean"]), float(s["sd"]), float(s["min"]), float(s["max"])) for c, s in found.items()]
    return r4s(spark.createDataFrame(rows, "attribute string, mean double, sd double, least double, greatest double"), "mean", "sd", "least", "greatest")


@query("km_assign", kmeans_sql([4]) + "SELECT unit, CAST(cid AS INTEGER) AS cluster_id, round(d, 4) AS squared_distance FROM fin")
def km_assign(spark, sf_dir):
    return r4s(assigned(spark, sf_dir).select("unit", "cluster_id", "squared_distance"), "squared_distance")


@query("km_centroids", kmeans_sql([4]) + f"SELECT CAST(cid AS INTEGER) AS cluster_id, {', '.join(f'round(x{i}, 4) AS {c}' for i, c in enumerate(FIVE))} FROM last")
def km_centroids(spark, sf_dir):
    _, models = fitted(spark, sf_dir, [4])
    rows = [(i, *map(float, c)) for i, c in enumerate(models[4].centroids)]
    return r4s(spark.createDataFrame(rows, "cluster_id int, " + ", ".join(f"{c} double" for c in FIVE)), *FIVE)


@query("km_sse", kmeans_sql([4]) + "SELECT CAST(4 AS INTEGER) AS k, round(sum(d), 4) AS sse FROM fin")
def km_sse(spark, sf_dir):
    data, models = fitted(spark, sf_dir, [4])
    return r4s(kmeans.sse(data, models), "sse")


CURVE = kmeans_sql(KS) + """, sse AS (SELECT k, sum(d) AS sse FROM fin GROUP BY k), d1 AS (SELECT k, sse, lag(sse) OVER (ORDER BY k) - sse AS drop1 FROM sse),
d2 AS (SELECT *, drop1 - lead(drop1) OVER (ORDER BY k) AS drop2 FROM d1), e AS (SELECT min(k) AS k0, max(k) AS k1, max(sse) AS s0, min(sse) AS s1 FROM sse),
curve AS (SELECT k, sse, drop1, drop2, abs((k - k0) / CAST(k1 - k0 AS DOUBLE) + (sse - s1) / (s0 - s1) - 1) AS chord FROM d2, e) """


def sse_curve(spark, sf_dir):
    data, models = fitted(spark, sf_dir, KS)
    return elbow.curve(kmeans.sse(data, models))


@query("km_sse_curve", CURVE + "SELECT CAST(k AS INTEGER) AS k, round(sse, 4) AS sse, round(drop1, 4) AS marginal_decrease, round(drop2, 4) AS second_difference, round(chord, 4) AS chord_distance FROM curve")
def km_sse_curve(spark, sf_dir):
    return r4s(sse_curve(spark, sf_dir), "sse", "marginal_decrease", "second_difference", "chord_distance")


def _pick(rule: str, column: str) -> None:
    @query(f"km_pick_k_{rule}", CURVE + f"SELECT '{rule}' AS rule, CAST(k AS INTEGER) AS k FROM curve WHERE {column} IS NOT NULL ORDER BY round({column}, 9) DESC, k LIMIT 1")
    def run(spark, sf_dir):
        return elbow.pick_k(sse_curve(spark, sf_dir), rule)


for _rule, _column in (("first_difference", "drop1"), ("second_difference", "drop2"), ("chord", "chord")):
    _pick(_rule, _column)


@query("km_profile", kmeans_sql([4]) + f"SELECT CAST(cid AS INTEGER) AS cluster_id, count(*) AS cardinality, {', '.join(f'round(avg({c}), 4) AS mean_{c}' for c in FIVE)}, round(avg({RESPONSE}), 4) AS mean_response FROM fin GROUP BY cid")
def km_profile(spark, sf_dir):
    found = kmeans.profile(assigned(spark, sf_dir), [f"raw_{c}" for c in FIVE], RESPONSE)
    return r4s(found.withColumnsRenamed({f"mean_raw_{c}": f"mean_{c}" for c in FIVE}), *[f"mean_{c}" for c in FIVE], "mean_response")


@query("km_converged", kmeans_sql(KS) + "SELECT CAST(k AS INTEGER) AS k, round(sum(d), 4) AS sse, (SELECT bool_and(moved <= 1e-12 * size) FROM last l WHERE l.k = fin.k) AS settled FROM fin GROUP BY k")
def km_converged(spark, sf_dir):
    """The error of each K at rest."""
    data, models = fitted(spark, sf_dir, KS)
    rest = F.get(F.array(*[F.lit(models[k].settled) for k in KS]), F.col("k") - KS[0])
    return r4s(kmeans.sse(data, models).withColumn("settled", rest), "sse")


@query("km_library")
def km_library(spark, sf_dir):
    """The library's K-means with both of its initialisations."""
    data = scaled_case(spark, sf_dir)
    rows = [(init, float(kmeans.fit_library(data, FIVE, 4, SEED, init)[1])) for init in ("random", "k-means||")]
    return r4s(spark.createDataFrame(rows, "init string, sse double"), "sse")


# Discretisation.


def cart_sql(source: str, col: str, response: str, max_bins: int, min_leaf: float = 0.05) -> str:
    out = [f"WITH src AS MATERIALIZED (SELECT CAST({col} AS DOUBLE) AS x, CAST({response} AS DOUBLE) AS y FROM ({source}) q)", "g0 AS MATERIALIZED (SELECT x, count(y) AS n, sum(y) AS s FROM src GROUP BY x)", "t0(step, c) AS (SELECT 0, CAST(NULL AS DOUBLE) WHERE false)"]
    for i in range(1, max_bins):
        out.append(f"l{i} AS MATERIALIZED (SELECT g0.x, n, s, count(t.c) AS leaf FROM g0 LEFT JOIN t{i - 1} t ON t.c < g0.x GROUP BY g0.x, n, s)")
        out.append(f"w{i} AS (SELECT x, sum(n) OVER o AS nl, sum(s) OVER o AS sl, sum(n) OVER (PARTITION BY leaf) AS nt, sum(s) OVER (PARTITION BY leaf) AS st, lead(x) OVER o AS nx FROM l{i} WINDOW o AS (PARTITION BY leaf ORDER BY x))")
        out.append(f"b{i} AS MATERIALIZED (SELECT (x + nx) / 2 AS c FROM w{i}, (SELECT {min_leaf} * count(y) AS least FROM src) WHERE nx IS NOT NULL AND nl >= least AND nt - nl >= least ORDER BY sl*sl/nl + (st-sl)*(st-sl)/(nt-nl) - st*st/nt DESC, c LIMIT 1)")
        out.append(f"t{i}(step, c) AS MATERIALIZED (SELECT * FROM t{i - 1} UNION ALL SELECT {i}, c FROM b{i})")
    return ", ".join(out) + " "


def _cuts(spark, sf_dir, col, response, max_bins):
    return cart.cuts(cert(spark, sf_dir), col, response, max_bins)


@query("cart_split_1", cart_sql(plain(CERT), "l_extendedprice", "revenue", 2) + "SELECT 'l_extendedprice' AS attribute, round(c, 4) AS threshold FROM t1")
def cart_split_1(spark, sf_dir):
    found = _cuts(spark, sf_dir, "l_extendedprice", "revenue", 2)
    return r4s(spark.createDataFrame([("l_extendedprice", c) for c in found], "attribute string, threshold double"), "threshold")


def _discovery(col: str, max_bins: int) -> None:
    @query(f"cart_cuts_{col}", cart_sql(plain(CERT), col, "revenue", max_bins) + f"SELECT CAST(step AS INTEGER) AS step, round(c, 4) AS threshold FROM t{max_bins - 1}")
    def run(spark, sf_dir):
        found = _cuts(spark, sf_dir, col, "revenue", max_bins)
        return r4s(spark.createDataFrame([(i + 1, c) for i, c in enumerate(found)], "step int, threshold double"), "threshold")


for _col, _bins in (("l_extendedprice", 4), ("l_discount", 3), ("l_tax", 4)):
    _discovery(_col, _bins)


@query(
    "cart_bins",
    cart_sql(plain(CERT), "l_discount", "revenue", 3)
    + """, p AS (SELECT src.x, src.y, count(t.c) AS bin FROM (SELECT x, y, row_number() OVER () AS u FROM src) src LEFT JOIN t2 t ON t.c < src.x GROUP BY src.u, src.x, src.y)
    SELECT 'l_discount' AS attribute, CAST(bin AS INTEGER) AS bin_index, 'bin ' || (bin + 1) AS bin_name, round((SELECT c FROM t2 ORDER BY c LIMIT 1 OFFSET bin - 1), 4) AS lower, round((SELECT c FROM t2 ORDER BY c LIMIT 1 OFFSET bin), 4) AS upper,
      count(*) AS n, round(avg(y), 4) AS mean_response FROM p GROUP BY bin""".replace("round((SELECT c FROM t2 ORDER BY c LIMIT 1 OFFSET bin - 1), 4)", "round(CASE bin WHEN 1 THEN (SELECT min(c) FROM t2) WHEN 2 THEN (SELECT max(c) FROM t2) END, 4)").replace("round((SELECT c FROM t2 ORDER BY c LIMIT 1 OFFSET bin), 4)", "round(CASE bin WHEN 0 THEN (SELECT min(c) FROM t2) WHEN 1 THEN (SELECT max(c) FROM t2) END, 4)"),
)
def cart_bins(spark, sf_dir):
    return r4s(cart.bins(cert(spark, sf_dir), "l_discount", "revenue", 3), "lower", "upper", "mean_response")


#: Source column of each fixed classification and the range it is mapped onto.
FIXED_SOURCES = {"u_windows": "l_tax", "u_opaque": "l_discount", "etah": "p_retailprice"}


def _class_sql(kind: str) -> str:
    edges, names = FIXED_BINS[kind]
    col = FIXED_SOURCES[kind]
    v = f"greatest(least(round({edges[0]}::DOUBLE + ({col} - min({col}) OVER ()) / (max({col}) OVER () - min({col}) OVER ()) * ({edges[-1] - edges[0]!r}::DOUBLE), 9), {edges[-1]}::DOUBLE), {edges[0]}::DOUBLE)"
    return f"CASE {' '.join(f'''WHEN {v} <= {e} THEN '{n}' ''' for e, n in zip(edges[1:], names, strict=True))} END AS {kind}"


def _quartile_sql(col: str, name: str) -> str:
    return f"CASE WHEN {col} <= (SELECT quantile_cont({col}, 0.25) FROM q0) THEN 'Q1' WHEN {col} <= (SELECT quantile_cont({col}, 0.5) FROM q0) THEN 'Q2' WHEN {col} <= (SELECT quantile_cont({col}, 0.75) FROM q0) THEN 'Q3' ELSE 'Q4' END AS {name}"


BINNED = f"WITH q0 AS MATERIALIZED (SELECT *, {UNIT} AS unit FROM ({plain(CERT)}) q), b0 AS MATERIALIZED (SELECT *, {', '.join(map(_class_sql, FIXED_BINS))}, {_quartile_sql('l_extendedprice', 'price')}, {_quartile_sql('revenue', 'eph')} FROM q0) "
ITEMS = ["eph", "etah", "price", "u_opaque", "u_windows"]


def class_sources(spark, sf_dir, keep=("unit", "city", "district", "neighbourhood")):
    """What classes are made of, as a plan."""
    rows = cert(spark, sf_dir).withColumn("unit", F.expr(UNIT))
    return rows.select(*keep, *FIXED_SOURCES.values(), RESPONSE, "revenue")


def classed_columns(spark, sf_dir, keep=("unit", "city", "district", "neighbourhood")):
    """What classes are made of, joined once: several passes read it."""
    return cut(class_sources(spark, sf_dir, keep))


def quartile_classes(rows, names):
    """``rows`` with Q1..Q4 of each (name, column): exact quartiles, one row."""
    found = quantile_table(long_form(rows, [c for _, c in names]), ["attribute"], [0.25, 0.5, 0.75], few=True)
    one = found.agg(*[F.first(F.when(F.col("attribute") == c, F.col("q")), ignorenulls=True).alias(f"q_{n}") for n, c in names])
    classes = {n: F.when(F.col(c) <= F.col(f"q_{n}")[0], "Q1").when(F.col(c) <= F.col(f"q_{n}")[1], "Q2").when(F.col(c) <= F.col(f"q_{n}")[2], "Q3").otherwise("Q4") for n, c in names}
    return rows.join(F.broadcast(one)).withColumns(classes).drop(*one.columns)


def with_classes(rows):
    """``rows`` with their classes: three fixed ones, two in quartiles. Ranges
    and quartiles are one row, joined back in the plan. A mapped value is a
    column of its own, as its class asks for it several times."""
    bounds = rows.agg(*[f(c).alias(f"{n}_{c}") for c in FIXED_SOURCES.values() for n, f in (("lo", F.min), ("hi", F.max))])
    places, classes = {}, {}
    for kind, (edges, names) in FIXED_BINS.items():
        c = FIXED_SOURCES[kind]
        places[f"at_{kind}"] = cart.mapped(F.col(c), F.col(f"lo_{c}"), F.col(f"hi_{c}"), edges[0], edges[-1])
        classes[kind] = cart.apply_edges(F.col(f"at_{kind}"), edges, names)
    placed = quartile_classes(rows, [("price", RESPONSE), ("eph", "revenue")]).join(F.broadcast(bounds)).withColumns(places)
    placed = placed.withColumns({f"at_{kind}": cart.rounded_at(F.col(f"at_{kind}"), edges) for kind, (edges, _) in FIXED_BINS.items()})
    return placed.withColumns(classes).drop(*bounds.columns, *places)


def binned(spark, sf_dir, keep=("unit", "city", "district", "neighbourhood")):
    """The collection with its classes, and the columns ``keep``."""
    return with_classes(classed_columns(spark, sf_dir, keep))


@query("cart_fixed_bins", BINNED + "SELECT u_windows, u_opaque, etah, count(*) AS n FROM b0 GROUP BY ALL")
def cart_fixed_bins(spark, sf_dir):
    return binned(spark, sf_dir).groupBy("u_windows", "u_opaque", "etah").agg(F.count(F.lit(1)).alias("n"))


# Association rules.


def rules_sql(source: str, by: str | None = None, least: float = 0.05, extra: str = "", items: list[str] = ITEMS) -> str:
    g, gs = (f"{by} AS g, ", "g, ") if by else ("'all' AS g, ", "g, ")
    arr = ", ".join(f"'{a}=' || {a}" for a in items)
    places = range(1, len(items) + 1)
    pairs = " UNION ALL ".join(f"SELECT g, it[{i}] AS a, it[{j}] AS b, n FROM pat" for i, j in combinations(places, 2))
    triples = " UNION ALL ".join(f"SELECT g, it[{i}] AS a, it[{j}] AS b, it[{k}] AS c, n FROM pat" for i, j, k in combinations(places, 3))
    singles = " UNION ALL ".join(f"SELECT g, it[{i}] AS a, n FROM pat" for i in places)
    keep = f"HAVING sum(n) / CAST(any_value(total) AS DOUBLE) >= {least}"
    return f"""{source}{extra}, pat AS MATERIALIZED (SELECT {g} [{arr}] AS it, count(*) AS n FROM b1 GROUP BY ALL), tot AS (SELECT g, sum(n) AS total FROM pat GROUP BY g),
    i1 AS MATERIALIZED (SELECT p.g, [a] AS items, sum(n) AS n, any_value(total) AS total FROM ({singles}) p JOIN tot ON p.g = tot.g GROUP BY p.g, a {keep}),
    i2 AS MATERIALIZED (SELECT p.g, [a, b] AS items, sum(n) AS n, any_value(total) AS total FROM ({pairs}) p JOIN tot ON p.g = tot.g GROUP BY p.g, a, b {keep}),
    i3 AS MATERIALIZED (SELECT p.g, [a, b, c] AS items, sum(n) AS n, any_value(total) AS total FROM ({triples}) p JOIN tot ON p.g = tot.g GROUP BY p.g, a, b, c {keep}),
    sets AS MATERIALIZED (SELECT * FROM i1 UNION ALL SELECT * FROM i2 UNION ALL SELECT * FROM i3),
    cand AS (SELECT {gs} n, total, items, [items[1]] AS ant, [items[2]] AS con FROM i2 UNION ALL SELECT {gs} n, total, items, [items[2]], [items[1]] FROM i2
      UNION ALL SELECT {gs} n, total, items, [items[1]], [items[2], items[3]] FROM i3 UNION ALL SELECT {gs} n, total, items, [items[2]], [items[1], items[3]] FROM i3 UNION ALL SELECT {gs} n, total, items, [items[3]], [items[1], items[2]] FROM i3
      UNION ALL SELECT {gs} n, total, items, [items[2], items[3]], [items[1]] FROM i3 UNION ALL SELECT {gs} n, total, items, [items[1], items[3]], [items[2]] FROM i3 UNION ALL SELECT {gs} n, total, items, [items[1], items[2]], [items[3]] FROM i3),
    r AS MATERIALIZED (SELECT cand.g, array_to_string(ant, ' & ') AS antecedent, array_to_string(con, ' & ') AS consequent, CAST(len(cand.items) AS INTEGER) AS n_items, cand.n / CAST(cand.total AS DOUBLE) AS support,
      cand.n / CAST(x.n AS DOUBLE) AS confidence, cand.n / CAST(x.n AS DOUBLE) / (y.n / CAST(cand.total AS DOUBLE)) AS lift,
      CASE WHEN cand.n <> x.n THEN (1 - y.n / CAST(cand.total AS DOUBLE)) / (1 - cand.n / CAST(x.n AS DOUBLE)) END AS conviction, cand.n = x.n AS exact_implication
      FROM cand JOIN sets x ON x.g = cand.g AND x.items = ant JOIN sets y ON y.g = cand.g AND y.items = con),
    good AS (SELECT * FROM r WHERE support >= 0.05 AND confidence >= 0.3 AND lift >= 1.0 AND (exact_implication OR conviction >= 1.0))
    """


ALL_RULES = rules_sql(BINNED, None, 0.05, ", b1 AS (SELECT * FROM b0)")
OUT = "antecedent, consequent, n_items, round(support, 4) AS support, round(confidence, 4) AS confidence, round(lift, 4) AS lift, round(conviction, 4) AS conviction, exact_implication"
MEASURES = ("support", "confidence", "lift", "conviction")


def mined(spark, sf_dir, by=()):
    with stored(class_sources(spark, sf_dir, by)) as rows:  # the item sets are cut
        sets = rules.itemsets(with_classes(rows), ITEMS, 0.05, 3, list(by))
    return rules.rules(sets, list(by))


def shown(df):
    return r4s(df if "antecedent" in df.columns else rules.as_text(df), *MEASURES)


@query("rules_transactions", BINNED + f"SELECT items, count(*) AS n FROM (SELECT array_to_string([{', '.join(f'''CAST('{a}=' || {a} AS VARCHAR)''' for a in ITEMS)}], ' & ') AS items FROM b0) z GROUP BY items")
def rules_transactions(spark, sf_dir):
    return rules.transactions(binned(spark, sf_dir), ITEMS).groupBy(F.array_join("items", " & ").alias("items")).agg(F.count(F.lit(1)).alias("n"))


@query("rules_itemsets", ALL_RULES + "SELECT array_to_string(items, ' & ') AS items, CAST(n AS BIGINT) AS n, round(n / CAST(total AS DOUBLE), 4) AS support FROM sets")
def rules_itemsets(spark, sf_dir):
    return r4s(rules.itemsets(binned(spark, sf_dir), ITEMS, 0.05).select(F.array_join("items", " & ").alias("items"), "n", "support"), "support")


@query("rules_all", ALL_RULES + f"SELECT {OUT} FROM r")
def rules_all(spark, sf_dir):
    return shown(mined(spark, sf_dir))


@query("rules_support", ALL_RULES + "SELECT antecedent, consequent, round(support, 4) AS support FROM r")
def rules_support(spark, sf_dir):
    return shown(mined(spark, sf_dir)).select("antecedent", "consequent", "support")


@query("rules_thresholds", ALL_RULES + f"SELECT {OUT} FROM good")
def rules_thresholds(spark, sf_dir):
    return shown(rules.with_thresholds(mined(spark, sf_dir), RuleThresholds()))


@query("rules_template_response", ALL_RULES + f"SELECT {OUT} FROM good WHERE consequent LIKE 'eph=%' AND consequent NOT LIKE '%&%'")
def rules_template_response(spark, sf_dir):
    return shown(rules.with_template(rules.with_thresholds(mined(spark, sf_dir)), rules.RuleTemplate(consequent=("eph",))))


def _top(measure: str) -> None:
    @query(f"rules_topk_{measure}", ALL_RULES + f"SELECT {OUT} FROM good ORDER BY round(good.{measure}, 9) DESC NULLS LAST, antecedent, consequent LIMIT 20")
    def run(spark, sf_dir):
        return shown(rules.top_k(rules.with_thresholds(mined(spark, sf_dir)), measure, 20))


for _m in MEASURES:
    _top(_m)


@query("rules_by_city", rules_sql(BINNED, "r_name", 0.05, ", b1 AS (SELECT * FROM b0)") + f"SELECT g AS city, {OUT} FROM good")
def rules_by_city(spark, sf_dir):
    return shown(rules.with_thresholds(mined(spark, sf_dir, ["city"])))


@query("rules_by_neighbourhood", rules_sql(BINNED, "neighbourhood", 0.05, ", b1 AS (SELECT * FROM b0)") + "SELECT g AS neighbourhood, count(*) AS n_rules, round(max(lift), 4) AS best_lift FROM good GROUP BY g")
def rules_by_neighbourhood(spark, sf_dir):
    found = rules.with_thresholds(mined(spark, sf_dir, ["neighbourhood"]))
    return found.groupBy("neighbourhood").agg(F.count(F.lit(1)).alias("n_rules"), r4(F.max("lift")).alias("best_lift"))


CLUSTER_RULES = rules_sql(kmeans_sql([4]), "CAST(cid AS INTEGER)", 0.05, ", " + BINNED[len("WITH ") :].strip() + ", b1 AS (SELECT b0.*, fin.cid FROM b0 JOIN fin ON b0.unit = fin.unit)")


@query("rules_by_cluster", CLUSTER_RULES + f"SELECT g AS cluster_id, {OUT} FROM good")
def rules_by_cluster(spark, sf_dir):
    labels = cut(assigned(spark, sf_dir).select("unit", "cluster_id"))
    rows = binned(spark, sf_dir).join(labels, "unit")
    return shown(rules.with_thresholds(rules.rules(rules.itemsets(rows, ITEMS, 0.05, 3, ["cluster_id"]), ["cluster_id"])))


#: The set of rules whose areas are asked for.
WANTED = [(("price=Q4",), ("eph=Q4",)), (("price=Q1",), ("eph=Q1",))]


@query("rules_areas", rules_sql(BINNED, "district", 0.05, ", b1 AS (SELECT * FROM b0)") + "SELECT g AS district, count(*) AS n_rules, round(min(confidence), 4) AS confidence, round(min(lift), 4) AS lift FROM good WHERE (antecedent = 'price=Q4' AND consequent = 'eph=Q4') OR (antecedent = 'price=Q1' AND consequent = 'eph=Q1') GROUP BY g HAVING count(*) = 2")
def rules_areas(spark, sf_dir):
    """Districts in which all rules of a given set meet all constraints."""
    found = rules.with_thresholds(mined(spark, sf_dir, ["district"]))
    return r4s(rules.areas(found, ["district"], WANTED), "confidence", "lift")


CART_BINS = {"bin_discount": ("l_discount", 3), "bin_price": ("l_extendedprice", 4), "bin_tax": ("l_tax", 4)}
CART_ITEMS = [*CART_BINS, "eph"]
_CART_CTES = ", ".join(f"k_{n} AS MATERIALIZED ({cart_sql(plain(CERT), c, 'revenue', m)} SELECT c FROM t{m - 1})" for n, (c, m) in CART_BINS.items())
_CART_CLASSES = ", ".join(f"'bin ' || (1 + (SELECT count(*) FROM k_{n} WHERE c < q0.{c})) AS {n}" for n, (c, _) in CART_BINS.items())
CART_BINNED = f"WITH q0 AS MATERIALIZED (SELECT *, {UNIT} AS unit FROM ({plain(CERT)}) q), {_CART_CTES}, b1 AS MATERIALIZED (SELECT q0.*, {_CART_CLASSES}, {_quartile_sql('revenue', 'eph')} FROM q0) "


def cart_binned(rows, wanted, response: str, name: str = "eph"):
    """``rows`` with the regression-tree bin of each (name: column, bins) and
    the quartile of the response."""
    classes = {n: F.concat(F.lit("bin "), (cart.leaf(c, cart.cuts(rows, c, response, m)) + 1).cast("string")) for n, (c, m) in wanted.items()}
    return quartile_classes(rows.withColumns(classes), [(name, response)])


@query("rules_on_cart_bins", rules_sql(CART_BINNED, None, 0.05, "", CART_ITEMS) + f"SELECT {OUT} FROM good")
def rules_on_cart_bins(spark, sf_dir):
    """Rules over the bins that regression trees find for each attribute."""
    rows = cart_binned(classed_columns(spark, sf_dir), CART_BINS, "revenue")
    return shown(rules.with_thresholds(rules.rules(rules.itemsets(rows, CART_ITEMS, 0.05))))


BASKETS = "WITH b AS (SELECT DISTINCT l_orderkey AS k, p_type AS i FROM lineitem JOIN part ON l_partkey = p_partkey), t AS (SELECT 0.05 * count(DISTINCT k) AS least FROM b) "


def baskets(spark, sf_dir):
    return table(spark, sf_dir, "lineitem").join(table(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey")).select("l_orderkey", "p_type")


@query("rules_basket_pairs", BASKETS + "SELECT x.i || ' & ' || y.i AS items, count(*) AS n FROM b x JOIN b y ON x.k = y.k AND x.i < y.i GROUP BY 1 HAVING count(*) >= (SELECT least FROM t)")
def rules_basket_pairs(spark, sf_dir):
    return rules.basket_sets(baskets(spark, sf_dir), "l_orderkey", "p_type", 0.05, 2).withColumn("items", F.array_join("items", " & "))


@query("rules_basket_triples", BASKETS + "SELECT x.i || ' & ' || y.i || ' & ' || z.i AS items, count(*) AS n FROM b x JOIN b y ON x.k = y.k AND x.i < y.i JOIN b z ON z.k = y.k AND y.i < z.i GROUP BY 1 HAVING count(*) >= (SELECT least FROM t)")
def rules_basket_triples(spark, sf_dir):
    return rules.basket_sets(baskets(spark, sf_dir), "l_orderkey", "p_type", 0.05, 3).withColumn("items", F.array_join("items", " & "))


@query("rules_fp_growth")
def rules_fp_growth(spark, sf_dir):
    found = rules.fp_growth(baskets(spark, sf_dir), "l_orderkey", "p_type", 0.05, 0.3).associationRules
    return r4s(found.select(F.array_join(F.array_sort("antecedent"), " & ").alias("antecedent"), F.array_join("consequent", " & ").alias("consequent"), "support", "confidence", "lift"), "support", "confidence", "lift")


# Correlation.

SIX = [*FIVE, RESPONSE]


def corr_sql(source: str, cols: list[str]) -> str:
    one = ", ".join(f"corr({x}, {y}) AS r{i}" for i, (x, y) in enumerate(combinations(cols, 2)))
    cells = " UNION ALL ".join(f"SELECT '{x}' AS x, '{y}' AS y, r{i} AS rho FROM one" for i, (x, y) in enumerate(combinations(cols, 2)))
    return f"WITH one AS (SELECT {one} FROM ({source}) q), m AS ({cells}) "


GREY = "coalesce(CAST(round(255 * (1 - abs(rho))) AS INTEGER), 255) AS grey"


@query("corr_matrix", corr_sql(plain(CERT), SIX) + f"SELECT x, y, round(rho, 4) AS rho, {GREY} FROM m")
def corr_matrix(spark, sf_dir):
    return r4s(correlation.matrix(cert(spark, sf_dir), SIX), "rho")


@query("corr_gram", corr_sql(plain(CERT), [*SIX, "revenue"]) + f"SELECT x, y, round(rho, 4) AS rho, {GREY} FROM m")
def corr_gram(spark, sf_dir):
    return r4s(correlation.gram_matrix(cert(spark, sf_dir), [*SIX, "revenue"]), "rho")


@query("corr_case_study", corr_sql(plain(CASE_STUDY), SIX) + f"SELECT x, y, round(rho, 4) AS rho, {GREY} FROM m")
def corr_case_study(spark, sf_dir):
    return r4s(correlation.matrix(case_study(spark, sf_dir), SIX), "rho")


@query(
    "corr_components",
    f"WITH one AS (SELECT {', '.join(f'covar_samp({x}, {y}) AS c{i}' for i, (x, y) in enumerate(combinations(SIX, 2)))}, {', '.join(f'stddev_samp({c}) AS s_{c}' for c in SIX)} FROM ({plain(CERT)}) q) "
    + " UNION ALL ".join(f"SELECT '{x}' AS x, '{y}' AS y, round(c{i}, 4) + 0.0 AS covariance, round(s_{x}, 4) AS sd_x, round(s_{y}, 4) AS sd_y FROM one" for i, (x, y) in enumerate(combinations(SIX, 2))),
)
def corr_components(spark, sf_dir):
    return r4s(correlation.components(cert(spark, sf_dir), SIX), "covariance", "sd_x", "sd_y")


@query("corr_grey", corr_sql(plain(CERT), [*SIX, "revenue"]) + f"SELECT {GREY}, count(*) AS n FROM m GROUP BY 1")
def corr_grey(spark, sf_dir):
    return correlation.matrix(cert(spark, sf_dir), [*SIX, "revenue"]).groupBy("grey").agg(F.count(F.lit(1)).alias("n"))


@query("corr_eligible", corr_sql(plain(CASE_STUDY), SIX) + "SELECT bool_and(abs(coalesce(rho, 0)) <= 0.5) AS eligible, round(max(abs(rho)), 4) AS strongest FROM m")
def corr_eligible(spark, sf_dir):
    return r4s(correlation.eligible(correlation.matrix(case_study(spark, sf_dir), SIX)), "strongest")


@query(
    "corr_prune",
    corr_sql(plain(CERT), [*SIX, "revenue"])
    + """, s AS (SELECT x AS a, y AS b, abs(rho) AS r FROM m UNION ALL SELECT y, x, abs(rho) FROM m), w AS (SELECT a, b FROM s ORDER BY r DESC, a LIMIT 1),
    g AS (SELECT a FROM s WHERE a IN (SELECT a FROM w UNION SELECT b FROM w) AND (SELECT max(r) FROM s) > 0.5 GROUP BY a ORDER BY avg(r) DESC LIMIT 1)
    SELECT DISTINCT a AS attribute, a NOT IN (SELECT a FROM g) AS kept FROM s""",
)
def corr_prune(spark, sf_dir):
    cols = [*SIX, "revenue"]
    return spark.createDataFrame(correlation.prune(correlation.matrix(cert(spark, sf_dir), cols), cols), "attribute string, kept boolean")
