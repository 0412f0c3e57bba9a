"""Address cleaning."""

from __future__ import annotations

from pyspark.sql import functions as F

from certscope.functions.numbers import r4
from certscope.functions.text import levenshtein_similarity, normalise
from certscope.operators import address, geocode
from certscope.registry import query
from certscope.sources.register import load_register
from certscope.sources.views import DIRTY_ADDRESS, REGISTER, plain, table, view

NORM = r"trim(regexp_replace(lower(raw), '\s+', ' ', 'g'))"
SQL_VIEWS = f"dirty AS ({plain(DIRTY_ADDRESS)}), reg AS ({plain(REGISTER)})"
SIM = "1 - levenshtein({a}, {b}) / CAST(greatest(length({a}), length({b})) AS DOUBLE)"
MATCHES = f"""
WITH {SQL_VIEWS}, strings AS (SELECT DISTINCT {NORM} AS raw_norm FROM dirty), streets AS (SELECT DISTINCT street FROM reg),
scored AS (SELECT raw_norm, street, {SIM.format(a='raw_norm', b='street')} AS s FROM strings, streets),
best AS (SELECT raw_norm, street AS ref_street, s AS similarity FROM scored
         QUALIFY row_number() OVER (PARTITION BY raw_norm ORDER BY s DESC, street) = 1),
fixed AS (SELECT d.*, {NORM} AS raw_norm, CASE WHEN b.similarity >= 0.8 THEN b.ref_street ELSE d.raw END AS clean_street, b.similarity,
          CASE WHEN b.similarity >= 0.8 AND b.similarity = 1 THEN 'exact' WHEN b.similarity >= 0.8 THEN 'repaired' ELSE 'unresolved' END AS status
          FROM dirty d LEFT JOIN best b ON {NORM} = b.raw_norm)
"""


def dirty(spark, sf_dir):
    return view(spark, sf_dir, DIRTY_ADDRESS)


def register(spark, sf_dir):
    return load_register(spark, view(spark, sf_dir, REGISTER))


def matched(spark, sf_dir):
    return address.best_match(dirty(spark, sf_dir), register(spark, sf_dir))


def repaired(spark, sf_dir, phi=0.8):
    return address.repair_address(dirty(spark, sf_dir), matched(spark, sf_dir), phi)


@query("geo_register", f"SELECT street, house_no, zip, lat, lon FROM ({plain(REGISTER)}) r")
def geo_register(spark, sf_dir):
    return register(spark, sf_dir)


@query("geo_normalise", f"WITH {SQL_VIEWS} SELECT cert_id, {NORM} AS raw_norm FROM dirty")
def geo_normalise(spark, sf_dir):
    return dirty(spark, sf_dir).select("cert_id", normalise("raw").alias("raw_norm"))


@query("geo_levenshtein", f"WITH {SQL_VIEWS} SELECT cert_id, CAST(levenshtein({NORM}, true_street) AS BIGINT) AS distance FROM dirty")
def geo_levenshtein(spark, sf_dir):
    return dirty(spark, sf_dir).select("cert_id", F.levenshtein(normalise("raw"), F.col("true_street")).cast("long").alias("distance"))


@query(
    "geo_similarity",
    f"""WITH {SQL_VIEWS}, n AS (SELECT cert_id, true_street AS t, {NORM} AS r FROM dirty)
    SELECT cert_id, round({SIM.format(a='r', b='t')}, 4) AS by_longer, round(1 - levenshtein(r, t) / CAST(length(r) + length(t) AS DOUBLE), 4) AS by_both FROM n""",
)
def geo_similarity(spark, sf_dir):
    rows = dirty(spark, sf_dir).select("cert_id", "true_street", normalise("raw").alias("r"))
    return rows.select("cert_id", r4(levenshtein_similarity("r", "true_street")).alias("by_longer"), r4(levenshtein_similarity("r", "true_street", "sum_len")).alias("by_both"))


@query("geo_best_match", MATCHES + "SELECT raw_norm, ref_street, round(similarity, 4) AS similarity FROM best")
def geo_best_match(spark, sf_dir):
    return matched(spark, sf_dir).withColumn("similarity", r4("similarity"))


@query("geo_blocked_match", MATCHES + "SELECT raw_norm, ref_street, round(similarity, 4) AS similarity FROM best WHERE similarity >= 0.8")
def geo_blocked_match(spark, sf_dir):
    return address.blocked_match(dirty(spark, sf_dir), register(spark, sf_dir), 0.8).withColumn("similarity", r4("similarity"))


@query("geo_repair_address", MATCHES + "SELECT cert_id, raw, clean_street, round(similarity, 4) AS similarity, status FROM fixed")
def geo_repair_address(spark, sf_dir):
    return repaired(spark, sf_dir).select("cert_id", "raw", "clean_street", r4("similarity").alias("similarity"), "status")


PHIS = (0.6, 0.7, 0.8, 0.9, 1.0)


@query(
    "geo_phi_sweep",
    MATCHES
    + """, phis(phi) AS (VALUES (0.6::DOUBLE), (0.7::DOUBLE), (0.8::DOUBLE), (0.9::DOUBLE), (1.0::DOUBLE)), m AS (SELECT d.true_street, b.* FROM dirty d JOIN best b ON """
    + NORM
    + """ = b.raw_norm)
    SELECT phi, count(*) FILTER (similarity >= phi) AS accepted, count(*) FILTER (similarity >= phi AND ref_street = true_street) AS correct,
           round(count(*) FILTER (similarity >= phi AND ref_street = true_street) / CAST(nullif(count(*) FILTER (similarity >= phi), 0) AS DOUBLE), 4) AS "precision",
           round(count(*) FILTER (similarity >= phi AND ref_street = true_street) / CAST(count(*) AS DOUBLE), 4) AS recall
    FROM m, phis GROUP BY phi""",
)
def geo_phi_sweep(spark, sf_dir):
    m = dirty(spark, sf_dir).withColumn("raw_norm", normalise("raw")).join(matched(spark, sf_dir), "raw_norm")
    ok, right = F.col("similarity") >= F.col("phi"), F.col("ref_street") == F.col("true_street")
    return (
        m.withColumn("phi", F.explode(F.array(*map(F.lit, PHIS))))
        .groupBy("phi")
        .agg(F.count_if(ok).alias("accepted"), F.count_if(ok & right).alias("correct"), F.count(F.lit(1)).alias("n"))
        .select("phi", "accepted", "correct", r4(F.try_divide("correct", "accepted")).alias("precision"), r4(F.col("correct") / F.col("n")).alias("recall"))
    )


@query(
    "geo_reconstruct",
    MATCHES
    + """, st AS (SELECT street, arg_min(zip, house_no) AS zip, min(house_no) AS house_no, arg_min(lat, house_no) AS lat, arg_min(lon, house_no) AS lon FROM reg GROUP BY street)
    SELECT f.cert_id, f.raw, f.clean_street, round(f.similarity, 4) AS similarity, f.status, coalesce(f.house_no, e.house_no, s.house_no) AS house_no,
           coalesce(e.zip, s.zip, f.zip) AS zip, coalesce(e.lat, s.lat, f.lat) AS lat, coalesce(e.lon, s.lon, f.lon) AS lon,
           CASE WHEN f.zip IS NULL AND coalesce(e.zip, s.zip) IS NULL THEN 'missing' WHEN f.zip IS NULL THEN 'filled'
                WHEN coalesce(e.zip, s.zip) IS NULL OR f.zip = coalesce(e.zip, s.zip) THEN 'kept' ELSE 'corrected' END AS zip_status,
           CASE WHEN f.lat IS NULL AND coalesce(e.lat, s.lat) IS NULL THEN 'missing' WHEN f.lat IS NULL THEN 'filled'
                WHEN coalesce(e.lat, s.lat) IS NULL OR f.lat = coalesce(e.lat, s.lat) THEN 'kept' ELSE 'corrected' END AS coord_status
    FROM fixed f LEFT JOIN reg e ON f.status <> 'unresolved' AND f.clean_street = e.street AND f.house_no = e.house_no
    LEFT JOIN st s ON f.status <> 'unresolved' AND f.clean_street = s.street""",
)
def geo_reconstruct(spark, sf_dir):
    return address.reconstruct(repaired(spark, sf_dir), register(spark, sf_dir)).withColumn("similarity", r4("similarity"))


REQUESTS = (
    MATCHES
    + """, asked AS (SELECT raw_norm, count(*) AS n_rows FROM fixed WHERE status = 'unresolved' GROUP BY raw_norm),
    ranked AS (SELECT *, row_number() OVER (ORDER BY n_rows DESC, raw_norm) AS rk FROM asked)
    """
)


@query("geo_request_plan", REQUESTS + "SELECT raw_norm, n_rows, CASE WHEN rk <= 100 THEN rk END AS request_rank, rk <= 100 AS granted FROM ranked")
def geo_request_plan(spark, sf_dir):
    return geocode.plan_requests(repaired(spark, sf_dir).filter("status = 'unresolved'"), 100)


GAZETTEER = (
    REQUESTS
    + """, w AS (SELECT DISTINCT street, unnest(string_split(street, ' ')) AS word FROM reg),
    a AS (SELECT DISTINCT raw_norm, unnest(string_split(raw_norm, ' ')) AS word FROM ranked WHERE rk <= 100),
    sh AS (SELECT raw_norm, street, count(*) AS n FROM a JOIN w USING (word) GROUP BY ALL),
    gz AS (SELECT raw_norm, street, n AS shared_words FROM sh QUALIFY row_number() OVER (PARTITION BY raw_norm ORDER BY n DESC, street) = 1)
    """
)


@query("geo_geocode_fallback", GAZETTEER + "SELECT * FROM gz")
def geo_geocode_fallback(spark, sf_dir):
    plan = geocode.plan_requests(repaired(spark, sf_dir).filter("status = 'unresolved'"), 100)
    return geocode.gazetteer_matches(plan, register(spark, sf_dir))


@query(
    "geo_report",
    GAZETTEER
    + """SELECT count(*) AS n, count(*) FILTER (status = 'exact') AS n_exact, count(*) FILTER (status = 'repaired') AS n_repaired,
    count(*) FILTER (status = 'unresolved' AND gz.street IS NOT NULL) AS n_geocoded, count(*) FILTER (status = 'unresolved' AND gz.street IS NULL) AS n_unresolved,
    round(avg(similarity) FILTER (status IN ('exact', 'repaired')), 4) AS mean_similarity FROM fixed LEFT JOIN gz USING (raw_norm)""",
)
def geo_report(spark, sf_dir):
    fixed = repaired(spark, sf_dir)
    plan = geocode.plan_requests(fixed.filter("status = 'unresolved'"), 100)
    answers = geocode.gazetteer_matches(plan, register(spark, sf_dir))
    return address.report(geocode.apply_answers(fixed, answers)).withColumn("mean_similarity", r4("mean_similarity"))


@query(
    "geo_repair_accuracy",
    MATCHES
    + """SELECT cert_id % 8 AS corruption, count(*) AS n, count(*) FILTER (status <> 'unresolved') AS accepted,
    count(*) FILTER (status <> 'unresolved' AND clean_street = true_street) AS correct FROM fixed GROUP BY 1""",
)
def geo_repair_accuracy(spark, sf_dir):
    fixed, done = repaired(spark, sf_dir), F.col("status") != "unresolved"
    return fixed.groupBy((F.col("cert_id") % 8).alias("corruption")).agg(F.count(F.lit(1)).alias("n"), F.count_if(done).alias("accepted"), F.count_if(done & (F.col("clean_street") == F.col("true_street"))).alias("correct"))


@query("geo_doc_near_copies")
def geo_doc_near_copies(spark, sf_dir):
    """Whole texts of one language at most four edits apart: links from each
    class of equal texts to its members, pairs between different texts."""
    return address.near_texts(table(spark, sf_dir, "documents"), "doc_id", "text", "lang", 4)


PRUNED = f"WITH {SQL_VIEWS}, a AS (SELECT DISTINCT {NORM} AS a FROM dirty), b AS (SELECT DISTINCT street AS b FROM reg) "


def sides(spark, sf_dir):
    return dirty(spark, sf_dir).select(normalise("raw").alias("text")), register(spark, sf_dir).select(normalise("street").alias("text"))


@query("geo_deletion_match", PRUNED + "SELECT a, b, CAST(levenshtein(a, b) AS BIGINT) AS distance FROM a, b WHERE levenshtein(a, b) <= 2")
def geo_deletion_match(spark, sf_dir):
    return address.deletion_pairs(*sides(spark, sf_dir), 2)


@query("geo_length_band", PRUNED + "SELECT a, b FROM a, b WHERE abs(length(a) - length(b)) <= floor((1 - 0.8::DOUBLE) * greatest(length(a), length(b)) + 1e-9)")
def geo_length_band(spark, sf_dir):
    return address.length_band(*sides(spark, sf_dir), 0.8)
