"""The relational surface around the methods, streams' batch twins, functions."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from certscope.functions.numbers import r4
from certscope.functions.udf import grey_hex, register
from certscope.operators import correlation, joins
from certscope.queries.analytics import GREY, SIX, corr_sql
from certscope.registry import query
from certscope.sources.views import CERT, cert, plain, table


def simple(name: str, sql: str, run) -> None:
    """A query over named tables: ``run`` gets a function that loads them."""
    query(name, sql)(lambda spark, sf_dir: run(lambda t: table(spark, sf_dir, t)))


def number():
    return F.count(F.lit(1)).alias("n")


simple("rel_project", "SELECT l_orderkey, l_extendedprice * (1 - l_discount) AS net FROM lineitem", lambda t: t("lineitem").select("l_orderkey", (F.col("l_extendedprice") * (1 - F.col("l_discount"))).alias("net")))
simple("rel_filter_and_or", "SELECT l_orderkey, l_partkey FROM lineitem WHERE (l_quantity > 45 AND l_returnflag = 'A') OR l_discount = 0.1", lambda t: t("lineitem").filter(((F.col("l_quantity") > 45) & (F.col("l_returnflag") == "A")) | (F.col("l_discount") == 0.1)).select("l_orderkey", "l_partkey"))
simple("rel_in_list", "SELECT count(*) AS n FROM part WHERE p_type IN ('STANDARD', 'ECONOMY')", lambda t: t("part").filter(F.col("p_type").isin("STANDARD", "ECONOMY")).agg(number()))
simple("rel_between", "SELECT count(*) AS n FROM orders WHERE o_totalprice BETWEEN 1000 AND 90000", lambda t: t("orders").filter(F.col("o_totalprice").between(1000, 90000)).agg(number()))
simple("rel_like_rlike", "SELECT p_partkey, p_name FROM part WHERE p_name LIKE '%ring%' AND regexp_matches(p_name, '^[a-m]')", lambda t: t("part").filter(F.col("p_name").like("%ring%") & F.col("p_name").rlike("^[a-m]")).select("p_partkey", "p_name"))
simple("rel_null_safe_eq", "SELECT count(*) FILTER (a IS NOT DISTINCT FROM b) AS same FROM (SELECT nullif(p_size % 3, 0) AS a, nullif(p_partkey % 3, 0) AS b FROM part) z", lambda t: t("part").select(F.nullif(F.col("p_size") % 3, F.lit(0)).alias("a"), F.nullif(F.col("p_partkey") % 3, F.lit(0)).alias("b")).agg(F.count_if(F.col("a").eqNullSafe(F.col("b"))).alias("same")))
simple("rel_case_when", "SELECT CASE WHEN l_quantity < 10 THEN 'small' WHEN l_quantity < 30 THEN 'middle' ELSE 'large' END AS size, count(*) AS n FROM lineitem GROUP BY 1", lambda t: t("lineitem").groupBy(F.when(F.col("l_quantity") < 10, "small").when(F.col("l_quantity") < 30, "middle").otherwise("large").alias("size")).agg(number()))

ORDERS = lambda t: t("orders").join(t("customer"), F.col("o_custkey") == F.col("c_custkey"))
simple("join_inner", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1", lambda t: ORDERS(t).groupBy("c_mktsegment").agg(number()))
simple("join_left", "SELECT count(*) AS n, count(o_orderkey) AS with_order FROM customer LEFT JOIN orders ON o_custkey = c_custkey AND o_totalprice > 400000", lambda t: t("customer").join(t("orders"), (F.col("o_custkey") == F.col("c_custkey")) & (F.col("o_totalprice") > 400000), "left").agg(number(), F.count("o_orderkey").alias("with_order")))
simple("join_full", "SELECT count(*) AS n, count(a) AS lefts, count(b) AS rights FROM (SELECT user_id AS a FROM events) x FULL JOIN (SELECT c_custkey AS b FROM customer) y ON a = b", lambda t: t("events").select(F.col("user_id").alias("a")).join(t("customer").select(F.col("c_custkey").alias("b")), F.col("a") == F.col("b"), "full").agg(number(), F.count("a").alias("lefts"), F.count("b").alias("rights")))
simple("join_semi", "SELECT count(*) AS n FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_orderstatus = 'P')", lambda t: t("customer").join(t("orders").filter("o_orderstatus = 'P'"), F.col("o_custkey") == F.col("c_custkey"), "left_semi").agg(number()))
simple("join_anti", "SELECT count(*) AS n FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)", lambda t: t("customer").join(t("orders"), F.col("o_custkey") == F.col("c_custkey"), "left_anti").agg(number()))
simple("join_cross", "SELECT r_name, n_name FROM region, nation WHERE r_regionkey <> n_regionkey", lambda t: t("region").crossJoin(t("nation")).filter("r_regionkey <> n_regionkey").select("r_name", "n_name"))
simple("join_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1", lambda t: t("customer").join(F.broadcast(t("nation")), F.col("c_nationkey") == F.col("n_nationkey")).groupBy("n_name").agg(number()))
for _hint in ("merge", "shuffle_hash"):
    simple(f"join_{_hint}", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1", lambda t, h=_hint: t("lineitem").join(t("orders").hint(h), F.col("l_orderkey") == F.col("o_orderkey")).groupBy("o_orderpriority").agg(number()))
simple("join_theta", "SELECT n_name, count(*) AS n FROM nation JOIN region ON n_regionkey < r_regionkey GROUP BY 1", lambda t: t("nation").join(t("region"), F.col("n_regionkey") < F.col("r_regionkey")).groupBy("n_name").agg(number()))
simple("join_range", "SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate >= o_orderdate AND l_shipdate <= o_orderdate + INTERVAL 30 DAY", lambda t: joins.within(t("lineitem").withColumnRenamed("l_orderkey", "k"), t("orders").withColumnRenamed("o_orderkey", "k"), "k", "l_shipdate", "o_orderdate", 30).agg(number()))
simple("join_asof", "SELECT event_id, lag(value) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS previous_value FROM events", lambda t: joins.asof_previous(t("events"), "user_id", "ts", "event_id", "value").select("event_id", "previous_value"))
simple(
    "join_asof_two_tables",
    "SELECT e.event_id, p.value AS asof_value FROM (SELECT * FROM events WHERE event_type = 'error') e ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'purchase' GROUP BY ALL) p ON e.user_id = p.user_id AND e.ts >= p.ts",
    lambda t: joins.asof(t("events").filter("event_type = 'error'").select("event_id", "user_id", "ts"), t("events").filter("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("value").alias("value")), "user_id", "ts", "value").select("event_id", "asof_value"),
)


@query("join_lateral", "SELECT n_name, c_custkey, c_acctbal FROM nation, LATERAL (SELECT c_custkey, c_acctbal FROM customer WHERE c_nationkey = n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2) t")
def join_lateral(spark, sf_dir):
    return spark.sql("SELECT n_name, c_custkey, c_acctbal FROM {nation} n, LATERAL (SELECT c_custkey, c_acctbal FROM {customer} c WHERE c_nationkey = n.n_nationkey ORDER BY c_acctbal DESC, c_custkey LIMIT 2)", nation=table(spark, sf_dir, "nation"), customer=table(spark, sf_dir, "customer"))


simple("agg_hash", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS q FROM lineitem GROUP BY 1, 2", lambda t: t("lineitem").groupBy("l_returnflag", "l_linestatus").agg(number(), F.round(F.sum("l_quantity"), 2).alias("q")))
simple("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_suppkey) AS n FROM lineitem GROUP BY 1", lambda t: t("lineitem").groupBy("l_returnflag").agg(F.countDistinct("l_suppkey").alias("n")))
simple("agg_filter", "SELECT l_returnflag, count(*) FILTER (l_discount > 0.05) AS n FROM lineitem GROUP BY 1", lambda t: t("lineitem").groupBy("l_returnflag").agg(F.count_if(F.col("l_discount") > 0.05).alias("n")))
simple("agg_having", "SELECT l_suppkey, count(*) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 600", lambda t: t("lineitem").groupBy("l_suppkey").agg(number()).filter("n > 600"))
for _kind in ("cube", "rollup"):
    simple(f"agg_{_kind}", f"SELECT l_returnflag, l_linestatus, CAST(grouping(l_returnflag, l_linestatus) AS BIGINT) AS g, count(*) AS n FROM lineitem GROUP BY {_kind} (l_returnflag, l_linestatus)", lambda t, k=_kind: getattr(t("lineitem"), k)("l_returnflag", "l_linestatus").agg(F.grouping_id().alias("g"), number()))


@query("agg_grouping_sets", "SELECT l_returnflag, l_linestatus, count(*) AS n FROM lineitem GROUP BY GROUPING SETS ((l_returnflag), (l_linestatus))")
def agg_grouping_sets(spark, sf_dir):
    rows = table(spark, sf_dir, "lineitem")
    return rows.groupingSets([["l_returnflag"], ["l_linestatus"]], "l_returnflag", "l_linestatus").agg(number())


simple("agg_pivot", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS F, count(*) FILTER (l_linestatus = 'O') AS O FROM lineitem GROUP BY 1", lambda t: t("lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))))
simple("agg_unpivot", "SELECT s_suppkey, 'nation' AS k, CAST(s_nationkey AS DOUBLE) AS v FROM supplier UNION ALL SELECT s_suppkey, 'balance', s_acctbal FROM supplier", lambda t: t("supplier").select("s_suppkey", F.col("s_nationkey").cast("double").alias("nation"), F.col("s_acctbal").alias("balance")).unpivot("s_suppkey", ["nation", "balance"], "k", "v"))
simple("agg_collect_sorted", "SELECT c_nationkey, array_to_string(list_sort(list(DISTINCT c_mktsegment)), ',') AS segments FROM customer GROUP BY 1", lambda t: t("customer").groupBy("c_nationkey").agg(F.array_join(F.sort_array(F.collect_set("c_mktsegment")), ",").alias("segments")))
query("agg_approx_distinct")(lambda spark, sf_dir: table(spark, sf_dir, "lineitem").agg(F.hll_sketch_estimate(F.hll_sketch_agg("l_orderkey")).alias("orders"), F.approx_count_distinct("l_partkey").alias("parts")))


def by_balance():
    return Window.partitionBy("c_nationkey").orderBy(F.desc("c_acctbal"), "c_custkey")


CUST = "OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey)"
simple("win_rank_dense_rownum", f"SELECT c_custkey, CAST(rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS INTEGER) AS rk, CAST(dense_rank() OVER (PARTITION BY c_nationkey ORDER BY c_mktsegment) AS INTEGER) AS dr, CAST(row_number() {CUST} AS INTEGER) AS rn FROM customer", lambda t: t("customer").select("c_custkey", F.rank().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")).alias("rk"), F.dense_rank().over(Window.partitionBy("c_nationkey").orderBy("c_mktsegment")).alias("dr"), F.row_number().over(by_balance()).alias("rn")))
simple("win_ntile_percent_rank_cume", f"SELECT c_custkey, CAST(ntile(4) {CUST} AS INTEGER) AS nt, round(percent_rank() {CUST}, 4) AS pr, round(cume_dist() {CUST}, 4) AS cd FROM customer", lambda t: t("customer").select("c_custkey", F.ntile(4).over(by_balance()).alias("nt"), r4(F.percent_rank().over(by_balance())).alias("pr"), r4(F.cume_dist().over(by_balance())).alias("cd")))
simple("win_lag_lead", f"SELECT c_custkey, lag(c_acctbal) {CUST} AS before, lead(c_acctbal, 2) {CUST} AS after FROM customer", lambda t: t("customer").select("c_custkey", F.lag("c_acctbal").over(by_balance()).alias("before"), F.lead("c_acctbal", 2).over(by_balance()).alias("after")))


def whole():
    return by_balance().rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)


simple("win_first_last_nth", "SELECT c_custkey, first_value(c_acctbal) OVER w AS f, last_value(c_acctbal) OVER w AS l, nth_value(c_acctbal, 2) OVER w AS n2 FROM customer WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)", lambda t: t("customer").select("c_custkey", F.first("c_acctbal").over(whole()).alias("f"), F.last("c_acctbal").over(whole()).alias("l"), F.nth_value("c_acctbal", 2).over(whole()).alias("n2")))
simple("win_running_rows", f"SELECT c_custkey, round(sum(c_acctbal) OVER (PARTITION BY c_nationkey ORDER BY c_acctbal DESC, c_custkey ROWS UNBOUNDED PRECEDING), 2) AS running FROM customer", lambda t: t("customer").select("c_custkey", F.round(F.sum("c_acctbal").over(by_balance().rowsBetween(Window.unboundedPreceding, Window.currentRow)), 2).alias("running")))
simple("win_groups_moving_avg", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 4) AS moving FROM events", lambda t: t("events").select("event_id", r4(F.avg("value").over(Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0))).alias("moving")))
simple("win_range_interval", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS last_day FROM events", lambda t: t("events").select("event_id", F.count(F.lit(1)).over(Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)).alias("last_day")))

simple("sort_multi_nulls", "SELECT p_partkey, nullif(p_size, 10) AS s FROM part ORDER BY s NULLS LAST, p_partkey DESC", lambda t: t("part").select("p_partkey", F.nullif("p_size", F.lit(10)).alias("s")).orderBy(F.asc_nulls_last("s"), F.desc("p_partkey")))
simple("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 50", lambda t: t("orders").select("o_orderkey", "o_totalprice").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(50))
simple("topk_per_group", f"SELECT c_nationkey, c_custkey FROM customer QUALIFY row_number() {CUST} <= 3", lambda t: t("customer").withColumn("r", F.row_number().over(by_balance())).filter("r <= 3").select("c_nationkey", "c_custkey"))
simple("offset_limit", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 10 OFFSET 20", lambda t: t("orders").select("o_orderkey").orderBy("o_orderkey").offset(20).limit(10))
A, B = "SELECT DISTINCT l_suppkey AS k FROM lineitem WHERE l_discount > 0.09", "SELECT s_suppkey AS k FROM supplier WHERE s_acctbal > 5000"
side_a = lambda t: t("lineitem").filter("l_discount > 0.09").select(F.col("l_suppkey").alias("k")).distinct()
side_b = lambda t: t("supplier").filter("s_acctbal > 5000").select(F.col("s_suppkey").alias("k"))
simple("set_union_all", f"SELECT count(*) AS n FROM ({A} UNION ALL {B}) z", lambda t: side_a(t).unionByName(side_b(t)).agg(number()))
simple("set_union", f"{A} UNION {B}", lambda t: side_a(t).union(side_b(t)).distinct())
simple("set_intersect", f"{A} INTERSECT {B}", lambda t: side_a(t).intersect(side_b(t)))
simple("set_except", f"{A} EXCEPT {B}", lambda t: side_a(t).exceptAll(side_b(t)).distinct())

simple("fn_string", "SELECT p_partkey, upper(p_name) AS u, length(p_name) AS n, substr(p_name, 2, 3) AS s, split_part(p_name, ' ', 2) AS w, regexp_extract(p_brand, '#([0-9]+)', 1) AS b, lpad(p_type, 12, '.') AS l, replace(p_name, ' ', '_') AS r, reverse(p_name) AS v FROM part", lambda t: t("part").select("p_partkey", F.upper("p_name").alias("u"), F.length("p_name").cast("long").alias("n"), F.substring("p_name", 2, 3).alias("s"), F.split_part("p_name", F.lit(" "), F.lit(2)).alias("w"), F.regexp_extract("p_brand", "#([0-9]+)", 1).alias("b"), F.lpad("p_type", 12, ".").alias("l"), F.replace("p_name", F.lit(" "), F.lit("_")).alias("r"), F.reverse("p_name").alias("v")))
simple("fn_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, quarter(o_orderdate) AS q, CAST(last_day(o_orderdate) AS VARCHAR) AS l, date_diff('day', TIMESTAMP '1995-01-01', o_orderdate) AS d FROM orders", lambda t: t("orders").select("o_orderkey", F.year("o_orderdate").cast("long").alias("y"), F.month("o_orderdate").cast("long").alias("m"), F.quarter("o_orderdate").cast("long").alias("q"), F.last_day("o_orderdate").cast("string").alias("l"), F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("long").alias("d")))
simple("fn_math", "SELECT l_orderkey, l_partkey, l_suppkey, floor(l_extendedprice) AS f, ceil(l_tax * 100) AS c, round(sqrt(l_quantity), 4) AS s, round(ln(l_quantity), 4) AS g, greatest(l_tax, l_discount) AS x, sign(l_quantity - 25) AS sg FROM lineitem", lambda t: t("lineitem").select("l_orderkey", "l_partkey", "l_suppkey", F.floor("l_extendedprice").cast("double").alias("f"), F.ceil(F.col("l_tax") * 100).cast("double").alias("c"), r4(F.sqrt("l_quantity")).alias("s"), r4(F.ln("l_quantity")).alias("g"), F.greatest("l_tax", "l_discount").alias("x"), F.signum(F.col("l_quantity") - 25).cast("tinyint").alias("sg")))
simple("fn_array", "SELECT p_partkey, len(string_split(p_name, ' ')) AS n, array_to_string(list_sort(string_split(p_name, ' ')), '|') AS s, list_sum(list_transform(range(1, 1 + p_size % 5), lambda x: x * 2)) AS t FROM part", lambda t: t("part").select("p_partkey", F.size(F.split("p_name", " ")).cast("long").alias("n"), F.array_join(F.array_sort(F.split("p_name", " ")), "|").alias("s"), F.when(F.col("p_size") % 5 > 0, F.aggregate(F.transform(F.sequence(F.lit(1), F.greatest(F.col("p_size") % 5, F.lit(1))), lambda x: x * 2), F.lit(0).cast("int"), lambda a, x: a + x)).cast("long").alias("t")))
simple("fn_json_props", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS INTEGER) AS k FROM events", lambda t: t("events").select("event_id", F.from_json("props", "k int")["k"].alias("k")))
simple("fn_map", "SELECT p_type, count(*) AS n FROM part GROUP BY 1", lambda t: t("part").select(F.explode(F.map_from_arrays(F.array(F.lit("t")), F.array("p_type"))).alias("k", "p_type")).groupBy("p_type").agg(number()))
simple("fn_vec_dist", "SELECT a.vec_id AS a, round(list_distance(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 4) AS d, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 4) AS c FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1", lambda t: t("embeddings").select(F.col("vec_id").alias("a"), F.transform("embedding", lambda x: x.cast("double")).alias("u")).join(t("embeddings").select((F.col("vec_id") - 1).alias("a"), F.transform("embedding", lambda x: x.cast("double")).alias("v")), "a").select("a", r4(F.sqrt(F.aggregate(F.zip_with("u", "v", lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, x: s + x))).alias("d"), r4(F.aggregate(F.zip_with("u", "v", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x) / F.sqrt(F.aggregate("u", F.lit(0.0), lambda s, x: s + x * x) * F.aggregate("v", F.lit(0.0), lambda s, x: s + x * x))).alias("c")))


@query("udf_grey_hex", corr_sql(plain(CERT), SIX) + f", g AS (SELECT x, y, {GREY} FROM m) SELECT x, y, printf('#%02x%02x%02x', grey, grey, grey) AS colour FROM g")
def udf_grey_hex(spark, sf_dir):
    return correlation.matrix(cert(spark, sf_dir), SIX).select("x", "y", grey_hex("grey").alias("colour"))


@query("udf_median_deviation", "SELECT event_type, round(mad(value), 4) AS deviation FROM events GROUP BY event_type")
def udf_median_deviation(spark, sf_dir):
    register(spark)
    return spark.sql("SELECT event_type, round(median_deviation(value), 4) AS deviation FROM {e} GROUP BY event_type", e=table(spark, sf_dir, "events"))


@query("sql_parameters", "SELECT c_mktsegment, count(*) AS n FROM customer WHERE c_acctbal > 1000 AND c_nationkey = 3 GROUP BY 1")
def sql_parameters(spark, sf_dir):
    return spark.sql("SELECT c_mktsegment, count(*) AS n FROM {c} WHERE c_acctbal > :least AND c_nationkey = :nation GROUP BY 1", args={"least": 1000, "nation": 3}, c=table(spark, sf_dir, "customer"))


# Batch twins of the streams.
simple("st_tumble", "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS start, event_type, count(*) AS n, round(sum(value), 2) AS total FROM events GROUP BY 1, 2", lambda t: t("events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 day")["start"].cast("timestamp_ntz").alias("start"), "event_type").agg(number(), F.round(F.sum("value"), 2).alias("total")))
simple("st_slide", "SELECT s AS start, event_type, count(*) AS n FROM (SELECT event_type, CAST(unnest([time_bucket(INTERVAL 6 HOUR, ts), time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 6 HOUR, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 12 HOUR, time_bucket(INTERVAL 6 HOUR, ts) - INTERVAL 18 HOUR]) AS TIMESTAMP) AS s FROM events) z GROUP BY 1, 2", lambda t: t("events").groupBy(F.window(F.col("ts").cast("timestamp"), "1 day", "6 hours")["start"].cast("timestamp_ntz").alias("start"), "event_type").agg(number()))
simple("st_session", "WITH g AS (SELECT user_id, ts, CAST(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) >= INTERVAL 30 MINUTE AS INTEGER) AS new FROM events), s AS (SELECT user_id, ts, sum(coalesce(new, 1)) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS nr FROM g) SELECT user_id, min(ts) AS start, count(*) AS n FROM s GROUP BY user_id, nr", lambda t: t("events").groupBy(F.session_window(F.col("ts").cast("timestamp"), "30 minutes").alias("w"), "user_id").agg(number()).select("user_id", F.col("w.start").cast("timestamp_ntz").alias("start"), "n"))
simple("st_running_user", "SELECT user_id, count(value) AS n, round(avg(value), 4) AS mean, round(stddev_samp(value), 4) AS sd FROM events GROUP BY user_id", lambda t: t("events").groupBy("user_id").agg(F.count("value").alias("n"), r4(F.avg("value")).alias("mean"), r4(F.stddev_samp("value")).alias("sd")))
