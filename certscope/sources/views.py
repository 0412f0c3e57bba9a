"""The given tables as the collection that the methods work on.

Views that several queries and their SQL share are defined once, as SQL text
with the tables' names in braces; ``plain`` gives the text for an outside
engine, ``view`` the DataFrame.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

CERT = """
SELECT l.l_orderkey, l.l_linenumber, l.l_partkey, l.l_suppkey, l.l_extendedprice, l.l_discount, l.l_tax, l.l_quantity,
       l.l_returnflag, l.l_linestatus, l.l_shipdate, l.l_extendedprice * (1 - l.l_discount) * (1 + l.l_tax) AS revenue,
       p.p_size, p.p_retailprice, p.p_type, p.p_brand, o.o_totalprice, o.o_orderstatus, o.o_orderpriority, o.o_orderdate,
       c.c_custkey, c.c_acctbal, c.c_mktsegment, n.n_nationkey, n.n_name, r.r_name,
       r.r_name AS city, n.n_name AS district, concat(n.n_name, '/', c.c_mktsegment) AS neighbourhood,
       CAST(c.c_custkey AS VARCHAR(20)) AS building,
       (c.c_nationkey % 5) * 10 + (c.c_custkey * 7919 % 1000) / CAST(100 AS DOUBLE) AS lon,
       floor(c.c_nationkey / CAST(5 AS DOUBLE)) * 10 + (c.c_custkey * 104729 % 1000) / CAST(100 AS DOUBLE) AS lat
FROM {lineitem} l
JOIN {part} p ON l.l_partkey = p.p_partkey
JOIN {orders} o ON l.l_orderkey = o.o_orderkey
JOIN {customer} c ON o.o_custkey = c.c_custkey
JOIN {nation} n ON c.c_nationkey = n.n_nationkey
JOIN {region} r ON n.n_regionkey = r.r_regionkey
"""

#: The case study: one city, permanent residences, a window of three years.
CASE_STUDY = f"""
SELECT * FROM ({CERT}) q
WHERE city = 'EUROPE' AND p_type = 'STANDARD' AND o_orderdate >= TIMESTAMP '1996-01-01 00:00:00' AND o_orderdate < TIMESTAMP '1999-01-01 00:00:00'
"""

#: Each row's identity as one string, and the seed order of K-means over it.
UNIT = "concat(l_orderkey, '-', l_linenumber, '-', l_partkey, '-', l_suppkey, '-', CAST(round(l_extendedprice * 100) AS BIGINT))"

REGISTER = """
SELECT p_name AS street, p_size AS house_no, min(p_brand) AS zip,
       (min(p_partkey) % 1000) / CAST(100 AS DOUBLE) AS lat, (min(p_partkey) * 7 % 1000) / CAST(100 AS DOUBLE) AS lon
FROM {part} GROUP BY p_name, p_size
"""

DIRTY_ADDRESS = f"""
SELECT p.p_partkey AS cert_id, p.p_name AS true_street,
       CASE p.p_partkey % 8
         WHEN 0 THEN p.p_name
         WHEN 1 THEN concat(substr(p.p_name, 1, 2), substr(p.p_name, 4))
         WHEN 2 THEN concat(substr(p.p_name, 1, 2), substr(p.p_name, 2))
         WHEN 3 THEN concat(substr(p.p_name, 1, 3), 'x', substr(p.p_name, 5))
         WHEN 4 THEN concat(substr(p.p_name, 1, 1), substr(p.p_name, 3, 1), substr(p.p_name, 2, 1), substr(p.p_name, 4))
         WHEN 5 THEN concat(upper(p.p_name), '  ')
         WHEN 6 THEN substr(p.p_name, 2)
         ELSE concat(reverse(p.p_name), ' zz') END AS raw,
       CASE WHEN p.p_partkey % 11 = 0 THEN NULL ELSE p.p_size END AS house_no,
       CASE WHEN p.p_partkey % 7 = 0 THEN NULL WHEN p.p_partkey % 13 = 0 THEN 'WRONG' ELSE g.zip END AS zip,
       CASE WHEN p.p_partkey % 9 = 0 THEN NULL ELSE g.lat END AS lat,
       CASE WHEN p.p_partkey % 9 = 0 THEN NULL ELSE g.lon END AS lon
FROM {{part}} p JOIN ({REGISTER}) g ON p.p_name = g.street AND p.p_size = g.house_no
"""

#: Experts' past configurations; attribute and method follow user and event.
EXPERT_LOG = """
SELECT user_id, user_id % 5 AS attribute_index, event_type, props, ts, event_id,
       CASE user_id % 5 WHEN 0 THEN 'p_size' WHEN 1 THEN 'l_discount' WHEN 2 THEN 'l_tax' WHEN 3 THEN 'o_totalprice' ELSE 'c_acctbal' END AS attribute,
       CASE event_type WHEN 'click' THEN 'boxplot' WHEN 'view' THEN 'mad' WHEN 'purchase' THEN 'gesd' WHEN 'signup' THEN 'value_filter' ELSE 'dbscan' END AS method
FROM {events}
"""


def tables_in(text: str) -> set[str]:
    return set(re.findall(r"\{(\w+)\}", text))


def plain(text: str) -> str:
    """SQL text with the tables' own names."""
    return re.sub(r"\{(\w+)\}", r"\1", text)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def view(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    return spark.sql(text, **{t: table(spark, sf_dir, t) for t in tables_in(text)})


def cert(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per housing unit; only the columns a plan uses are read."""
    return view(spark, sf_dir, CERT)


def case_study(spark: SparkSession, sf_dir: str) -> DataFrame:
    return view(spark, sf_dir, CASE_STUDY)


def points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(id, x, y): the first two dimensions of the embeddings."""
    e = table(spark, sf_dir, "embeddings")
    return e.select(F.col("vec_id").alias("id"), F.col("embedding")[0].cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"))


POINTS = "SELECT vec_id AS id, CAST(embedding[1] AS DOUBLE) AS x, CAST(embedding[2] AS DOUBLE) AS y FROM embeddings"


def infer_roles(df: DataFrame, response: str | None = None) -> dict[str, list[str]]:
    """Columns by role, from their types: numeric, categorical, date; the
    response stands apart."""
    numeric = {"double", "float", "int", "bigint", "smallint", "tinyint"}
    roles: dict[str, list[str]] = {"numeric": [], "categorical": [], "date": [], "response": []}
    for name, kind in df.dtypes:
        if name == response:
            roles["response"].append(name)
        elif kind in numeric or kind.startswith("decimal"):
            roles["numeric"].append(name)
        elif kind in ("string", "boolean"):
            roles["categorical"].append(name)
        elif kind.startswith(("timestamp", "date")):
            roles["date"].append(name)
    return roles
