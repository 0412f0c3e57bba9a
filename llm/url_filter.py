"""URL filters by a sort-merge range join (DataFrame functions only).

A URL becomes one canonical key for every suffix of its host: the labels of
that suffix reversed, a slash (which no host holds), then the path. A rule is
the interval of keys that begin with its own canonical key; rules are nested or
disjoint, so those open at any place form a stack. Keys and rule starts are
sorted together; a running window carries the stack of the last rule start
forward, and a key takes the innermost entry of that stack whose interval still
holds it.

The slash ends the host, so a rule can only hold keys of its own host: a host
with rules is a zone, and sweeps run zone by zone. Suffixes that are no zone
leave before the sort.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window
from pyspark.sql import functions as F

from llm.common import cut

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Zones with rules up to which their table of sweeps is broadcast.
MOST_BROADCAST = 10_000

#: The rules of the query, as (host, path, verdict).
QUERY_RULES = [
    ("org", "/", "allow"),
    ("example.org", "/es/", "block"),
    ("example.org", "/en/1", "block"),
    ("com", "/fr/", "allow"),
    ("com", "/de/", "block"),
]


def split_url(url: Column) -> tuple[Column, Column]:
    """(host, path): the host follows the first ``://`` and ends at ``/``,
    ``?``, ``#`` or the end, A-Z lower-cased; the path goes on to ``?`` or
    ``#``. Null or no ``://``: both empty."""
    at = F.locate("://", url)
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    before = F.regexp_extract(rest, r"(?s)^([^?#]*)", 1)
    host = F.translate(F.regexp_extract(before, r"(?s)^([^/]*)", 1), UPPER, LOWER)
    path = F.regexp_extract(before, r"(?s)^[^/]*(/.*)?$", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def _reversed(labels: Column) -> Column:
    return F.array_join(F.reverse(labels), ".")


def rule_starts(rules: DataFrame) -> DataFrame:
    """(zone, key, stack): each rule's canonical key with the rules around it
    and itself, outermost first. Ancestors are found by joining every prefix
    of a path, so the work follows the text of the rules. Hosts are lower-cased
    in A-Z as those of URLs are; of several verdicts for one rule the last in
    alphabetical order holds (block before allow)."""
    own = (
        rules.select(F.translate("host", UPPER, LOWER).alias("host"), F.col("path").alias("rule_path"), F.col("verdict").alias("rule_verdict"))
        .groupBy("host", "rule_path")
        .agg(F.max("rule_verdict").alias("rule_verdict"))
        .withColumn("labels", F.split("host", r"\."))
        .withColumn("key", F.concat(_reversed(F.col("labels")), F.lit("/"), F.col("rule_path")))
        .withColumn("rule", F.concat("host", "rule_path"))
    )
    own = own.withColumn("zone", _reversed(F.col("labels")))
    prefixes = own.select("zone", "key", F.explode(F.sequence(F.length("zone") + 1, F.length("key"))).alias("n")).select("zone", "key", F.expr("substring(key, 1, n)").alias("prefix"))
    around = own.select(F.col("key").alias("prefix"), F.struct(F.length("rule").alias("size"), F.col("key").alias("start"), "rule", F.col("rule_verdict").alias("verdict")).alias("entry"))
    return (
        prefixes.join(around, "prefix")
        .groupBy("zone", "key")
        .agg(F.sort_array(F.collect_list("entry")).alias("stack"))
    )


def judge_urls(pages: DataFrame, rules: DataFrame, otherwise: str = "allow", rows_per_sweep: int = 20_000) -> DataFrame:
    """One row per page: page_id, host, path, rule, verdict.

    The longest rule (host and path together) that fits wins; of equally long
    ones the one with the deeper host. ``otherwise`` is the verdict where no
    rule fits. Sweeps run per zone (a host with rules); a zone with many keys
    is dealt to as many sweeps as its size asks for, each with the starts of
    this one host, so a host with a third of all rows makes no long task. A
    null or malformed URL has an empty host and path and meets no rule; a very
    long one is a row like any other; repeated rows stay repeated; columns of
    other names are ignored; an empty table gives no rows."""
    host, path = split_url(F.col("url"))
    urls = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").alias("url")).select("page_id", host.alias("host"), path.alias("path"))
    starts = rule_starts(rules)
    labels = F.reverse(F.split("host", r"\."))
    suffixes = urls.withColumn("uid", F.monotonically_increasing_id()).withColumn("labels", labels).withColumn("depth", F.explode(F.sequence(F.lit(1), F.size("labels"))))
    known = suffixes.withColumn("zone", F.array_join(F.slice("labels", F.lit(1), F.col("depth")), "."))
    zones = cut(starts.groupBy("zone").agg(F.count(F.lit(1)).alias("starts")))
    few = zones.count() <= MOST_BROADCAST
    sizes = known.select("zone").join(F.broadcast(zones) if few else zones, "zone").groupBy("zone").agg(F.count(F.lit(1)).alias("n"))
    counts = cut(sizes.select("zone", F.ceil(F.col("n") / rows_per_sweep).cast("int").alias("sweeps")))
    if few:
        counts = F.broadcast(counts)
    row = "struct<page_id:long,host:string,path:string,uid:long>"
    events = starts.join(counts, "zone").select("zone", F.explode(F.sequence(F.lit(0), F.col("sweeps") - 1)).alias("sweep"), F.encode("key", "utf-8").alias("key"), F.lit(0).alias("turn"), "stack", F.lit(None).cast(row).alias("row"))
    # Suffixes that are no zone meet no rule; the first of each URL carries its
    # row past the sweep.
    placed = known.join(counts, "zone", "left")
    keys = placed.filter(F.col("sweeps").isNotNull()).select(
        "zone",
        F.pmod(F.xxhash64("uid"), F.col("sweeps")).cast("int").alias("sweep"),
        F.encode(F.concat("zone", F.lit("/"), "path"), "utf-8").alias("key"),
        F.lit(1).alias("turn"),
        F.lit(None).cast("array<struct<size:int,start:string,rule:string,verdict:string>>").alias("stack"),
        F.struct("page_id", "host", "path", "uid").alias("row"),
    )
    sweep = Window.partitionBy("zone", "sweep").orderBy("key", "turn").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    swept = events.unionByName(keys).withColumn("open", F.last("stack", ignorenulls=True).over(sweep)).filter("turn = 1")
    inner = F.try_element_at(F.filter("open", lambda e: F.startswith(F.col("key"), F.encode(e["start"], "utf-8"))), F.lit(-1))
    hits = swept.withColumn("hit", inner).select(
        F.col("row.uid").alias("uid"), F.col("row.page_id").alias("page_id"), F.col("row.host").alias("host"), F.col("row.path").alias("path"),
        F.when(F.col("hit").isNotNull(), F.struct(F.col("hit.size").alias("size"), F.length("key").alias("deep"), F.col("hit.rule").alias("rule"), F.col("hit.verdict").alias("verdict"))).alias("hit"),
    )
    past = placed.filter((F.col("depth") == 1) & F.col("sweeps").isNull()).select("uid", "page_id", "host", "path", F.lit(None).cast("struct<size:int,deep:int,rule:string,verdict:string>").alias("hit"))
    best = hits.unionByName(past).groupBy("uid", "page_id", "host", "path").agg(F.max("hit").alias("hit"))
    return best.select("page_id", "host", "path", F.col("hit.rule").alias("rule"), F.coalesce("hit.verdict", F.lit(otherwise)).alias("verdict"))


def query_rules(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(QUERY_RULES, "host string, path string, verdict string")
