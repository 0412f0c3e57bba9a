"""Association rules over attribute=value items and over baskets."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from itertools import combinations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from certscope.config import RuleThresholds
from certscope.session import cut


@dataclass(frozen=True)
class RuleTemplate:
    """Attributes that may stand on either side; None leaves a side open."""

    antecedent: tuple[str, ...] | None = None
    consequent: tuple[str, ...] | None = None


def transactions(df: DataFrame, attrs: list[str], keep: list[str] = ()) -> DataFrame:
    """items: sorted attr=value strings of each row; null values are absent."""
    parts = [F.when(F.col(a).isNotNull(), F.concat(F.lit(f"{a}="), F.col(a).cast("string"))) for a in sorted(attrs)]
    return df.select(*keep, F.array_compact(F.array(*parts)).alias("items"))


def itemsets(df: DataFrame, attrs: list[str], min_support: float, max_len: int = 3, by: list[str] = ()) -> DataFrame:
    """by, items, n, total, support. Equal rows collapse into patterns first,
    which are cut; the input is read once, and what follows does not grow with
    it but with the patterns."""
    patterns = cut(df.groupBy(*by, *attrs).agg(F.count(F.lit(1)).alias("n")))
    totals = patterns.groupBy(*by).agg(F.sum("n").alias("total"))
    named = sorted(attrs)
    subsets = [F.array(*[F.concat(F.lit(f"{a}="), F.col(a).cast("string")) for a in c]) for size in range(1, max_len + 1) for c in combinations(named, size)]
    counted = patterns.select(*by, "n", F.explode(F.array(*subsets)).alias("items")).filter(F.forall("items", lambda i: i.isNotNull())).groupBy(*by, "items").agg(F.sum("n").alias("n"))
    joined = counted.join(totals, list(by)) if by else counted.join(F.broadcast(totals))
    return cut(joined.withColumn("support", F.col("n") / F.col("total")).filter(F.col("support") >= min_support))


def rules(sets: DataFrame, by: list[str] = ()) -> DataFrame:
    """Every rule of two disjoint non-empty parts of a frequent set, with its
    four measures. A rule that always holds has no conviction (null) and is
    marked exact_implication."""
    size = F.size("items")
    larger = sets.filter(size > 1).withColumn("mask", F.explode(F.expr("sequence(1, shiftleft(1, size(items)) - 2)")))

    def side(bit: int):
        return F.filter("items", lambda x, i: F.call_function("getbit", F.col("mask").cast("long"), i) == bit)

    split = larger.select(*by, F.col("support"), F.col("n"), F.col("total"), F.size("items").alias("n_items"), side(1).alias("ant"), side(0).alias("con"))
    ant = sets.select(*by, F.col("items").alias("ant"), F.col("n").alias("n_ant"))
    con = sets.select(*by, F.col("items").alias("con"), F.col("n").alias("n_con"))
    joined = split.join(ant, [*by, "ant"]).join(con, [*by, "con"])
    confidence, base = F.col("n") / F.col("n_ant"), F.col("n_con") / F.col("total")
    exact = F.col("n") == F.col("n_ant")
    return joined.select(*by, "ant", "con", "n_items", "support", confidence.alias("confidence"), (confidence / base).alias("lift"), F.when(~exact, (1 - base) / (1 - confidence)).alias("conviction"), exact.alias("exact_implication"))


def with_thresholds(found: DataFrame, t: RuleThresholds = RuleThresholds()) -> DataFrame:
    """Rules that meet all four constraints; exact implications pass the last."""
    return found.filter((F.col("support") >= t.min_support) & (F.col("confidence") >= t.min_confidence) & (F.col("lift") >= t.min_lift) & (F.col("exact_implication") | (F.col("conviction") >= t.min_conviction)))


def with_template(found: DataFrame, template: RuleTemplate) -> DataFrame:
    """Rules whose sides hold only the attributes that a template allows."""
    out = found
    for column, allowed in (("ant", template.antecedent), ("con", template.consequent)):
        if allowed is not None:
            names = F.transform(column, lambda i: F.split(i, "=")[0])
            out = out.filter(F.size(F.array_except(names, F.array(*map(F.lit, allowed)))) == 0)
    return out


def areas(found: DataFrame, by: list[str], wanted: list[tuple[tuple[str, ...], tuple[str, ...]]]) -> DataFrame:
    """The areas (columns ``by``) in which every rule of a set holds, rules
    being (antecedent, consequent) tuples of items: n_rules and the weakest
    confidence and lift among them. ``found`` has the rules that meet the
    constraints, area by area."""
    one = [(F.col("ant") == F.array(*map(F.lit, sorted(a)))) & (F.col("con") == F.array(*map(F.lit, sorted(c)))) for a, c in wanted]
    hit = reduce(lambda x, y: x | y, one)
    out = found.filter(hit).groupBy(*by).agg(F.count(F.lit(1)).alias("n_rules"), F.min("confidence").alias("confidence"), F.min("lift").alias("lift"))
    return out.filter(F.col("n_rules") == len(set(wanted)))


def as_text(found: DataFrame) -> DataFrame:
    return found.withColumns({"ant": F.array_join("ant", " & "), "con": F.array_join("con", " & ")}).withColumnsRenamed({"ant": "antecedent", "con": "consequent"})


def top_k(found: DataFrame, by: str, k: int) -> DataFrame:
    """The k rules greatest in one measure; ties by the rule's text."""
    return as_text(found).orderBy(F.desc_nulls_last(F.round(by, 9)), "antecedent", "consequent").limit(k)


def basket_sets(baskets: DataFrame, key: str, item: str, min_support: float, size: int) -> DataFrame:
    """Frequent sets of ``size`` (2 or 3) over arbitrary baskets (key, item),
    level by level: only frequent smaller sets are extended."""
    rows = baskets.select(F.col(key).alias("k"), F.col(item).alias("i")).distinct()
    least = min_support * rows.select("k").distinct().count()
    frequent = rows.groupBy("i").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least).select("i")
    kept = rows.join(frequent, "i")
    level = kept.select("k", F.array("i").alias("items"))
    for _ in range(size - 1):
        grown = level.join(kept, "k").filter(F.col("i") > F.element_at("items", -1)).select("k", F.concat("items", F.array("i")).alias("items"))
        good = grown.groupBy("items").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least)
        level = grown.join(good.select("items"), "items", "left_semi")
    return level.groupBy("items").agg(F.count(F.lit(1)).alias("n"))


def fp_growth(baskets: DataFrame, key: str, item: str, min_support: float, min_confidence: float):
    """The library's miner over the same baskets, as a cross-check."""
    from pyspark.ml.fpm import FPGrowth

    grouped = baskets.groupBy(key).agg(F.collect_set(item).alias("items"))
    return FPGrowth(itemsCol="items", minSupport=min_support, minConfidence=min_confidence).fit(grouped)
