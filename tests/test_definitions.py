"""Definitions by hand, invariants, planted truth."""

from __future__ import annotations

import math
import os
import random

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from certscope import registry
from certscope.config import FIXED_BINS
from certscope.functions.numbers import grey, student_cdf, student_quantile
from certscope.functions.text import levenshtein_similarity, normalise
from certscope.operators import address, cart, correlation, dbscan, elbow, gesd, kmeans, maps, quantile, ranks, rules
from certscope.operators import univariate as uni

#: The classic sample of 54 values for the test of extremes.
SAMPLE = [
    -0.25, 0.68, 0.94, 1.15, 1.20, 1.26, 1.26, 1.34, 1.38, 1.43, 1.49, 1.49, 1.55, 1.56, 1.58, 1.65, 1.69, 1.70, 1.76, 1.77, 1.81, 1.91, 1.94, 1.96, 1.99, 2.06, 2.09,
    2.10, 2.14, 2.15, 2.23, 2.24, 2.26, 2.35, 2.37, 2.40, 2.47, 2.54, 2.62, 2.64, 2.90, 2.92, 2.92, 2.93, 3.21, 3.26, 3.30, 3.59, 3.68, 4.30, 4.64, 5.34, 5.42, 6.01,
]


def values(spark, xs):
    return spark.createDataFrame([(i, None if x is None else float(x)) for i, x in enumerate(xs)], "id long, v double")


def test_student_quantile_inverts_its_distribution():
    for freedom in (1, 3, 10, 52, 5000):
        for p in (0.6, 0.95, 0.999, 0.9999975):
            assert student_cdf(student_quantile(p, freedom), freedom) == pytest.approx(p, abs=1e-10)
    assert student_quantile(0.975, 10) == pytest.approx(2.228139, abs=1e-6)


def test_gesd_classic_sample_counts_the_last_exceeding_step(spark):
    rows = gesd.run(values(spark, SAMPLE), "v", "id", 10).orderBy("step").collect()
    assert [round(r["statistic"], 3) for r in rows[:4]] == [3.119, 2.943, 3.179, 2.810]
    assert [round(r["critical"], 3) for r in rows[:4]] == [3.159, 3.151, 3.144, 3.136]
    assert {r["n_outliers"] for r in rows} == {3}
    assert [r["exceeds"] for r in rows[:3]] == [False, False, True]


@pytest.mark.parametrize("xs", [[], [1.0], [2.0, 2.0], [3.0] * 30, [None] * 5])
def test_outliers_of_degenerate_columns(spark, xs):
    df = values(spark, xs)
    assert gesd.flag(df, "v", "id").filter("is_outlier").count() == 0
    assert uni.mad_flag(df, "v").filter("is_outlier").count() == 0
    assert uni.boxplot_flag(df, "v").filter("is_outlier").count() == 0
    assert uni.mad_flag(df, "v").count() == len(xs)


def test_gesd_ties_are_removed_one_by_one(spark):
    steps = gesd.run(values(spark, [0.0, 1.0] * 20 + [50.0, 50.0]), "v", "id", 3).collect()
    assert len({s["removed_id"] for s in steps}) == 3
    assert [s["removed_value"] for s in steps[:2]] == [50.0, 50.0]


def test_gesd_by_group_equals_single_runs(spark):
    df = values(spark, SAMPLE).withColumn("g", F.lit("x")).unionByName(values(spark, [1.0, 2.0, 3.0, 4.0, 99.0]).withColumn("g", F.lit("y")))
    got = gesd.run_by(df, "v", "id", "g", 5)
    for g in ("x", "y"):
        alone = gesd.run(df.filter(F.col("g") == g), "v", "id", 5).collect()
        assert sorted(map(tuple, got.filter(F.col("grp") == g).drop("grp").collect())) == sorted(map(tuple, alone))


def test_mad_by_hand(spark):
    flagged = {r["id"]: r for r in uni.mad_flag(values(spark, [1, 2, 3, 4, 100]), "v").collect()}
    assert flagged[4]["is_outlier"] and flagged[4]["score"] == pytest.approx(0.6745 * 97)
    assert not flagged[0]["is_outlier"]


@pytest.mark.parametrize("rule, n", [("any", 3), ("majority", 2), ("all", 1)])
def test_combining_flags(spark, rule, n):
    df = spark.createDataFrame([(True, True, True), (True, True, False), (False, False, True), (False, False, False)], "a boolean, b boolean, c boolean")
    assert uni.combine(df, ["a", "b", "c"], rule).filter("is_outlier").count() == n


@pytest.mark.parametrize("accuracy", [100, 1000, 100_000])
def test_exact_quantiles_by_brackets(spark, accuracy):
    """Small and large groups, ties, null keys, a group without values."""
    n = F.col("id")
    df = spark.range(20_000).select(F.when(n < 15_000, "a").when(n < 19_000, "b").when(n < 19_003, "c").when(n < 19_500, None).otherwise("e").alias("g"), F.when(n < 19_500, (F.xxhash64("id") % 103 + F.when(n % 3 == 0, n / 7).otherwise(0)).cast("double")).alias("value"))
    qs = [0.0, 0.1, 0.25, 0.5, 0.77, 1.0]
    want = {r["g"]: r["q"] for r in df.filter("value IS NOT NULL").groupBy("g").agg(F.percentile("value", qs).alias("q")).collect()}
    got = {r["g"]: r["q"] for r in quantile.quantile_table(df, ["g"], qs, accuracy=accuracy).collect()}
    assert set(got) == set(want) == {"a", "b", "c", None}
    for g, q in want.items():
        assert got[g] == pytest.approx(q)
    assert quantile.exact_quantiles(df, "value", qs, accuracy) == pytest.approx(df.agg(F.percentile("value", qs).alias("q")).first()["q"])


def test_default_quantiles_gather_no_column(spark):
    plan = uni.boxplot_flag(values(spark, SAMPLE), "v")._jdf.queryExecution().optimizedPlan().toString()
    assert "percentile(" not in plan


@pytest.mark.parametrize("range_rows", [7, 1000])
def test_running_sums_and_ranks_by_ranges(spark, range_rows, monkeypatch):
    monkeypatch.setattr(ranks, "RANGE_ROWS", range_rows)
    df = spark.range(200).select(F.when(F.col("id") % 3 == 0, "a").otherwise(None).alias("g"), (F.col("id") * 37 % 50).alias("v"), F.lit(1).alias("n"))
    got = ranks.running(df, ["g"], "v", ["n"], range_rows).collect()
    from pyspark.sql import Window

    want = df.withColumn("up_n", F.sum("n").over(Window.partitionBy("g").orderBy("v"))).collect()
    assert sorted(map(str, got)) == sorted(map(str, want))
    share = F.percent_rank().over(Window.partitionBy("g").orderBy("v"))
    a = sorted((str(r["g"]), r["v"], round(r["s"], 9)) for r in ranks.percent_rank(df, "g", "v", "s").collect())
    assert a == sorted((str(r["g"]), r["v"], round(r["s"], 9)) for r in df.withColumn("s", share).collect())


def test_best_match_of_a_large_register_is_that_of_all(spark, monkeypatch):
    streets = [f"{a} {b} street {n}" for a in ("old", "new", "upper") for b in ("mill", "church", "rose") for n in range(6)]
    register = spark.createDataFrame([(s, 1, "z", 0.0, 0.0) for s in streets], "street string, house_no int, zip string, lat double, lon double")
    raw = spark.createDataFrame([(i, s) for i, s in enumerate(["old mil street 3", "rose", "zzz", "", "uper church stret 5", "new rose street 0"])], "cert_id long, raw string")
    want = sorted(map(tuple, address.best_match(raw, register).collect()))
    monkeypatch.setattr(address, "STREET_BLOCK", 10)
    for norm in ("max_len", "sum_len"):
        assert sorted(map(tuple, address.best_match(raw, register, norm).collect())) == (want if norm == "max_len" else sorted(map(tuple, address._most_similar(address._strings(raw), address._streets(register), norm).collect())))


def edit_distance(a: str, b: str) -> int:
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


def test_near_texts_lose_no_pair(spark):
    import random

    r = random.Random(5)
    rows = []
    for n in (1, 3, 5, 9, 40, 120):
        base = [r.choice("abcdé ") for _ in range(n)]
        for edits in (0, 0, 1, 2, 3, 4, 5, 6):
            t = base[:]
            for _ in range(edits):
                k = r.randrange(len(t)) if t else 0
                kind = r.randrange(3)
                t[k : k + (kind != 1)] = [] if kind == 0 and len(t) > 1 else [r.choice("xyz")]
            rows.append((len(rows), r.choice(["en", "en", "de"]), "".join(t)))
    rows += [(900, "en", None), (901, "en", ""), (902, None, "abc")]
    for most in (1, 4):
        got = {tuple(x) for x in address.near_texts(spark.createDataFrame(rows, "id long, lang string, t string"), "id", "t", "lang", most).collect()}
        reps, want = {}, set()
        for i, w, t in rows:
            if t and w:
                first = reps.setdefault((w, t), i)
                if first != i:
                    want.add((first, i, 0))
        for (w, t), i in reps.items():
            for (v, u), j in reps.items():
                if w == v and i < j and edit_distance(t, u) <= most:
                    want.add((i, j, edit_distance(t, u)))
        assert got == want


def test_pruning_by_deletions_and_lengths_loses_nothing(spark):
    words = ["", "a", "ab", "abc", "abd", "acb", "abcd", "bcd", "xyz", "abcdefgh", "abcdefhg"]
    side = spark.createDataFrame([(w,) for w in words], "text string")
    for most in (1, 2):
        assert {tuple(x) for x in address.deletion_pairs(side, side, most).collect()} == {(a, b, edit_distance(a, b)) for a in words for b in words if edit_distance(a, b) <= most}
    band = {tuple(x) for x in address.length_band(side, side, 0.75).collect()}
    for a in words:
        for b in words:
            if (a or b) and 1 - edit_distance(a, b) / max(len(a), len(b)) >= 0.75:
                assert (a, b) in band


def test_kdistance_in_blocks_asks_for_every_point(spark, monkeypatch):
    points = [((i * 37) % 101 / 7, (i * 53) % 89 / 5) for i in range(150)]
    df = spark.createDataFrame([(i, x, y) for i, (x, y) in enumerate(points)], "id long, x double, y double")
    want = sorted((k + 1, sorted(math.dist(p, q) for j, q in enumerate(points) if j != i)[k]) for i, p in enumerate(points) for k in range(3))
    monkeypatch.setattr(dbscan, "QUERY_BLOCK", 40)
    got = dbscan.kdist_curves(df, ["x", "y"], 3).collect()
    assert sorted((r["k"], r["rank"]) for r in got) == [(k, n) for k in (1, 2, 3) for n in range(1, 151)]
    assert [k for k, _ in want] == sorted(r["k"] for r in got)
    for (_, d), r in zip(want, sorted(got, key=lambda r: (r["k"], r["distance"])), strict=True):
        assert r["distance"] == pytest.approx(d)
    assert dbscan.kdist_curves(df, ["x", "y"], 3, sample=20).count() == 60


def test_kdistance_meets_equal_points_once(spark, monkeypatch):
    points = [(float(i % 7), float(i % 5)) for i in range(300)] + [(90.0, 90.0)]
    df = spark.createDataFrame([(i, x, y) for i, (x, y) in enumerate(points)], "id long, x double, y double")
    seen = []
    nearest = dbscan._nearest
    monkeypatch.setattr(dbscan, "_nearest", lambda a, b, *rest: (seen.append((a.count(), b.count())), nearest(a, b, *rest))[1])
    got = dbscan.kdist_curves(df, ["x", "y"], 10).collect()
    assert seen == [(36, 36)]
    for k in range(1, 11):
        want = sorted((sorted(math.dist(p, q) for j, q in enumerate(points) if j != i)[k - 1] for i, p in enumerate(points)), reverse=True)
        assert [r["distance"] for r in sorted((r for r in got if r["k"] == k), key=lambda r: r["rank"])] == pytest.approx(want)


def test_noise_in_many_dimensions_with_copies(spark, monkeypatch):
    """Points with copies are never compared as such; the rest by brute force."""
    r = random.Random(3)
    vectors = [[r.gauss(0, 1) for _ in range(6)] for _ in range(300)]
    rows = [v for i, v in enumerate(vectors) for _ in range(1 + 6 * (i % 50 == 0))] + [None, [1.0, None], [0.5], [0.6]]
    near = {i: [j for j, w in enumerate(rows) if v and w and len(v) == len(w) and None not in v and None not in w and math.dist(v, w) <= 1.4] for i, v in enumerate(rows)}
    core = {i for i, n in near.items() if len(n) >= 5}
    asked, sums = [], dbscan._sums_within
    monkeypatch.setattr(dbscan, "_sums_within", lambda queries, *rest: (asked.append(queries.count()), sums(queries, *rest))[1])
    got = dbscan.noise_high_dimensional(spark.createDataFrame(list(enumerate(rows)), "id long, v array<double>"), "v", 1.4, 5).collect()
    assert sorted(x["id"] for x in got) == sorted(i for i in near if not core & set(near[i]))
    assert 294 in asked and max(asked) < 300


def test_areas_of_a_rule_set(spark):
    rows = [("n", "a", "b")] * 6 + [("n", "x", "y")] * 4 + [("s", "a", "b")] * 5 + [("s", "x", "b")] * 5
    found = rules.with_thresholds(rules.rules(rules.itemsets(spark.createDataFrame(rows, "area string, p string, q string"), ["p", "q"], 0.05, 2, ["area"]), ["area"]))
    both = [(("p=a",), ("q=b",)), (("p=x",), ("q=y",))]
    assert [tuple(r) for r in rules.areas(found, ["area"], both).select("area", "n_rules").collect()] == [("n", 2)]
    assert {r["area"] for r in rules.areas(found, ["area"], both[:1]).collect()} == {"n", "s"}


def test_similarity_bounds_and_edges(spark):
    rows = spark.createDataFrame([("", ""), ("abc", "abc"), ("abc", "xyz"), ("abc", ""), ("kitten", "sitting")], "a string, b string")
    got = [r[0] for r in rows.select(levenshtein_similarity("a", "b")).collect()]
    assert got == pytest.approx([1, 1, 0, 0, 1 - 3 / 7])
    assert rows.select(normalise(F.lit("  A \t b  "))).first()[0] == "a b"


@settings(max_examples=8, deadline=None)
@given(st.lists(st.text("abcd ", min_size=1, max_size=12), min_size=1, max_size=15), st.lists(st.text("abcd ", min_size=1, max_size=12), min_size=1, max_size=8), st.sampled_from([0.5, 0.6, 0.75, 0.8, 0.9, 1.0]))
def test_blocked_match_loses_nothing(spark, dirty, streets, phi):
    raw = spark.createDataFrame([(i, s) for i, s in enumerate(dirty)], "cert_id long, raw string")
    register = spark.createDataFrame([(s, 1, "z", 0.0, 0.0) for s in streets], "street string, house_no int, zip string, lat double, lon double")
    full = {tuple(r) for r in address.best_match(raw, register).filter(F.col("similarity") >= phi).collect()}
    assert {tuple(r) for r in address.blocked_match(raw, register, phi).collect()} == full


def test_blocked_match_has_no_cross_product(spark):
    raw = spark.createDataFrame([(1, "old rod")], "cert_id long, raw string")
    register = spark.createDataFrame([("cold rod", 1, "z", 0.0, 0.0)], "street string, house_no int, zip string, lat double, lon double")
    plan = address.blocked_match(raw, register)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan


@pytest.mark.parametrize("value, name", [(1.1, "Low"), (2.05, "Low"), (2.0500001, "Medium"), (2.45, "Medium"), (3.35, "High"), (5.5, "Very high"), (5.6, None), (1.0999, None), (None, None)])
def test_edges_of_the_fixed_classes(spark, value, name):
    row = spark.createDataFrame([(value,)], "v double").select(cart.apply_edges(F.col("v"), *FIXED_BINS["u_windows"])).first()
    assert row[0] == name


def test_cart_finds_planted_steps_and_ties_choose_the_lower(spark):
    df = spark.createDataFrame([(float(i), 10.0 if i < 30 else 50.0 if i < 70 else 20.0) for i in range(100)], "x double, y double")
    assert sorted(cart.cuts(df, "x", "y", 3)) == [29.5, 69.5]
    assert cart.cuts(df, "x", "y", 9, 0.05)[2:] == []
    binned = cart.bins(df, "x", "y", 3).orderBy("bin_index").collect()
    assert [(r["lower"], r["upper"], r["n"], r["mean_response"]) for r in binned] == [(None, 29.5, 30, 10.0), (29.5, 69.5, 40, 50.0), (69.5, None, 30, 20.0)]
    rough = cart.cuts(spark.range(5000).select(F.col("id").cast("double").alias("x"), F.when(F.col("id") < 2500, 0.0).otherwise(1.0).alias("y")), "x", "y", 2, pre_bin=64)
    assert abs(rough[0] - 2500) < 120


def blobs(spark, centres):
    rows = [(100 * k + i, cx + (i * 37) % 11, cy + (i * 53) % 13) for k, (cx, cy) in enumerate(centres) for i in range(100)]
    return spark.createDataFrame([(i, float(x), float(y)) for i, x, y in rows], "id long, x double, y double")


THREE, FOUR = [(0, 0), (100, 0), (50, 90)], [(0, 0), (100, 0), (50, 90), (160, 90)]


def best_sse(spark, df, ks, starts=10):
    best = {}
    for seed in range(starts):
        models = kmeans.fit_many(df, ["x", "y"], F.col("id").cast("string"), ks, seed)
        for r in kmeans.sse(df, models).collect():
            best[r["k"]] = min(best.get(r["k"], math.inf), r["sse"])
    return best


def test_elbow_rules_on_blobs(spark):
    best = best_sse(spark, blobs(spark, THREE), list(range(1, 7)), 4)
    assert best[3] == pytest.approx(7144.5, abs=0.1)
    curve = elbow.curve(spark.createDataFrame(sorted(best.items()), "k int, sse double"))
    assert {r: elbow.pick_k(curve, r).first()["k"] for r in elbow.RULES} == {"first_difference": 2, "second_difference": 3, "chord": 3}


def test_elbow_rules_differ_on_four_blobs(spark):
    best = best_sse(spark, blobs(spark, FOUR), list(range(1, 8)), 4)
    assert best[4] == pytest.approx(9526.0, abs=0.1)
    curve = elbow.curve(spark.createDataFrame(sorted(best.items()), "k int, sse double"))
    assert {r: elbow.pick_k(curve, r).first()["k"] for r in elbow.RULES} == {"first_difference": 2, "second_difference": 2, "chord": 4}


def test_kmeans_invariants(spark):
    df = blobs(spark, THREE)
    last = math.inf
    for rounds in range(1, 6):
        models = kmeans.fit_many(df, ["x", "y"], F.col("id").cast("string"), [3], 1, max_iter=rounds)
        now = kmeans.sse(df, models).first()["sse"]
        assert now <= last + 1e-6
        last = now
    model = kmeans.fit_many(df, ["x", "y"], F.col("id").cast("string"), [3], 1)[3]
    assert model.settled
    means = {r["cluster_id"]: (r["mx"], r["my"]) for r in kmeans.assign(df, model).groupBy("cluster_id").agg(F.avg("x").alias("mx"), F.avg("y").alias("my")).collect()}
    for k, centre in means.items():
        assert model.centroids[k] == pytest.approx(centre)
    assert kmeans.fit_library(df, ["x", "y"], 3)[1] == pytest.approx(7144.5, rel=0.05)


def test_kmeans_rests_in_tasks_and_by_rounds_alike(spark, monkeypatch):
    """Equal points are one; few of them rest without a job a round, as by rounds."""
    twice = blobs(spark, FOUR).select("id", "x", "y", F.explode(F.array(F.lit(0), F.lit(1))).alias("copy"))
    fit = lambda: kmeans.fit_many(twice, ["x", "y"], F.concat_ws("-", "id", "copy"), [1, 3, 6], 2)
    monkeypatch.setattr(kmeans, "MOST_IN_TASK", 0)
    by_rounds = fit()
    monkeypatch.undo()

    def refuse(*_):
        raise AssertionError("a job a round")

    monkeypatch.setattr(kmeans, "_round", refuse)
    for k, model in fit().items():
        assert model.settled and model.rounds == by_rounds[k].rounds
        for a, b in zip(model.centroids, by_rounds[k].centroids, strict=True):
            assert a == pytest.approx(b)


def test_more_clusters_than_rows(spark):
    df = spark.createDataFrame([(1, 0.0, 0.0), (2, 1.0, 1.0)], "id long, x double, y double")
    assert len(kmeans.fit_many(df, ["x", "y"], F.col("id").cast("string"), [5], 1)[5].centroids) == 2


def rule_rows(spark):
    rows = [("a", "b", "c")] * 4 + [("a", "b", "d")] * 1 + [("x", "b", "c")] * 2 + [("x", "y", "d")] * 3
    return spark.createDataFrame(rows, "p string, q string, r string")


def test_rule_measures_by_hand(spark):
    found = {(r["antecedent"], r["consequent"]): r for r in rules.as_text(rules.rules(rules.itemsets(rule_rows(spark), ["p", "q", "r"], 0.0))).collect()}
    exact = found["p=a", "q=b"]
    assert exact["exact_implication"] and exact["conviction"] is None and exact["confidence"] == 1
    assert exact["lift"] == pytest.approx(1 / 0.7) and exact["support"] == 0.5
    other = found["q=b", "p=a"]
    assert other["confidence"] == pytest.approx(5 / 7) and other["lift"] == pytest.approx(exact["lift"])
    assert other["conviction"] == pytest.approx(0.5 / (1 - 5 / 7))
    both = found["p=a", "q=b & r=c"]
    assert (both["support"], both["confidence"], both["n_items"]) == (0.4, 0.8, 3)
    for r in found.values():
        assert r["confidence"] >= r["support"] - 1e-12
        if not r["exact_implication"]:
            assert (r["conviction"] > 1 + 1e-9) == (r["lift"] > 1 + 1e-9)


def test_rule_templates_thresholds_and_nulls(spark):
    found = rules.rules(rules.itemsets(rule_rows(spark), ["p", "q", "r"], 0.05))
    kept = rules.as_text(rules.with_template(found, rules.RuleTemplate(antecedent=("p",), consequent=("q",)))).collect()
    assert kept and all(r["antecedent"].startswith("p=") and r["consequent"].startswith("q=") for r in kept)
    assert rules.with_thresholds(found).count() <= found.count()
    gaps = spark.createDataFrame([("a", None), ("a", "b"), (None, None)], "p string, q string")
    sets = {tuple(r["items"]): r["n"] for r in rules.itemsets(gaps, ["p", "q"], 0.0).collect()}
    assert sets == {("p=a",): 2, ("q=b",): 1, ("p=a", "q=b"): 1}
    assert [r["items"] for r in rules.transactions(gaps, ["p", "q"]).collect()] == [["p=a"], ["p=a", "q=b"], []]


def test_basket_sets_equal_the_library(spark):
    rows = [(k, i) for k in range(200) for i in "abcdef" if (k * (ord(i) - 90)) % 7 < 4]
    baskets = spark.createDataFrame(rows, "k int, i string")
    model = rules.fp_growth(baskets, "k", "i", 0.1, 0.1)
    for size in (2, 3):
        want = {(tuple(sorted(r["items"])), r["freq"]) for r in model.freqItemsets.collect() if len(r["items"]) == size}
        assert {(tuple(r["items"]), r["n"]) for r in rules.basket_sets(baskets, "k", "i", 0.1, size).collect()} == want


def test_correlation_of_linear_and_constant_columns(spark):
    df = spark.createDataFrame([(float(i), 2.0 * i, -float(i), 5.0, float((i * 37) % 11)) for i in range(50)], "x double, y double, z double, c double, w double")
    for build in (correlation.matrix, correlation.gram_matrix):
        cells = {(r["x"], r["y"]): r for r in build(df, ["x", "y", "z", "c", "w"]).collect()}
        assert cells["x", "y"]["rho"] == pytest.approx(1) and cells["x", "z"]["rho"] == pytest.approx(-1)
        assert cells["x", "y"]["grey"] == 0 and cells["x", "c"]["rho"] is None and cells["x", "c"]["grey"] == 255
    cells = correlation.matrix(df, ["x", "y", "w"])
    assert not correlation.eligible(cells).first()["eligible"]
    assert dict(correlation.prune(cells, ["x", "y", "w"]))["w"]
    assert sum(dict(correlation.prune(cells, ["x", "y", "w"])).values()) == 2
    assert spark.range(1).select(grey(F.lit(0.5))).first()[0] == 128


def test_gram_matrix_leaves_nulls_out_pair_by_pair(spark):
    df = spark.createDataFrame([(1.0, 2.0, None), (2.0, 4.5, 1.0), (3.0, None, 5.0), (4.0, 8.0, 2.0), (5.0, 9.0, 7.0)], "a double, b double, c double")
    want = {(r["x"], r["y"]): r["rho"] for r in correlation.matrix(df, ["a", "b", "c"]).collect()}
    for r in correlation.gram_matrix(df, ["a", "b", "c"]).collect():
        assert r["rho"] == pytest.approx(want[r["x"], r["y"]])


def test_dbscan_bridge_border_and_noise(spark):
    square = [(x, y) for x in range(4) for y in range(4)]
    points = [(float(x), float(y)) for x, y in square] + [(x + 10.0, float(y)) for x, y in square] + [(4.9, 1.5), (8.1, 1.5), (50.0, 50.0), (-40.0, 3.0), (3.0, 70.0)]
    df = spark.createDataFrame([(i, x, y) for i, (x, y) in enumerate(points)], "id long, x double, y double")
    got = {r["id"]: (r["kind"], r["cluster_id"]) for r in dbscan.fit(df, ["x", "y"], 2.1, 5).collect()}
    near = {i: [j for j, q in enumerate(points) if math.dist(p, q) <= 2.1] for i, p in enumerate(points)}
    core = {i for i, n in near.items() if len(n) >= 5}
    root = {i: i for i in core}
    for _ in points:
        for i in core:
            root[i] = min(root[j] for j in near[i] if j in core)
    want = {i: ("core", root[i]) if i in core else ("border", min(root[j] for j in near[i] if j in core)) if core & set(near[i]) else ("noise", None) for i in near}
    assert got == want
    assert {r["id"] for r in dbscan.noise(df, ["x", "y"], 2.1, 5).collect()} == {i for i, v in want.items() if v[0] == "noise"}
    many = df.select("id", F.array("x", "y", F.lit(0.0)).alias("v"))
    assert {r["id"] for r in dbscan.noise_high_dimensional(many, "v", 2.1, 5).collect()} == {i for i, v in want.items() if v[0] == "noise"}


def test_markers_add_up_at_every_zoom(spark):
    df = spark.range(3000).select(((F.xxhash64("id") % 18000) / 100).alias("lon"), ((F.xxhash64("id", F.lit(1)) % 9000) / 100).alias("lat"), F.col("id").cast("double").alias("v"))
    zooms = [1, 3, 5]
    found = maps.cluster_markers(df, "v", zooms).collect()
    for z in zooms:
        assert sum(r["cardinality"] for r in found if r["zoom"] == z) == 3000
    alone = {(r["tile_x"], r["tile_y"]): r for r in maps.cluster_markers(df, "v", [3]).collect()}
    for r in (r for r in found if r["zoom"] == 3):
        assert r["mean_value"] == pytest.approx(alone[r["tile_x"], r["tile_y"]]["mean_value"])


@pytest.mark.parametrize("eps, least", [(0.6, 4), (1.5, 6), (3.0, 3)])
def test_dense_cells_give_the_same_clusters(spark, eps, least):
    """Blobs so dense that cells are decided without their points, with gaps
    close to eps between them, against all pairs."""
    import random

    r = random.Random(9)
    points = [(cx + r.random() * 2, cy + r.random() * 2) for cx, cy in ((0, 0), (2 + eps, 0), (0, 2.02 + eps), (9, 9)) for _ in range(90)] + [(r.random() * 14, r.random() * 14) for _ in range(40)]
    df = spark.createDataFrame([(i, x, y) for i, (x, y) in enumerate(points)], "id long, x double, y double")
    near = {i: [j for j, q in enumerate(points) if (p[0] - q[0]) ** 2 + (p[1] - q[1]) ** 2 <= eps * eps] for i, p in enumerate(points)}
    core = {i for i, n in near.items() if len(n) >= least}
    root = {i: i for i in core}
    moved = True
    while moved:
        moved = False
        for i in core:
            low = min(root[j] for j in near[i] if j in core)
            if low < root[i]:
                root[i], moved = low, True
    want = {i: ("core", root[i]) if i in core else ("border", min(root[j] for j in near[i] if j in core)) if core & set(near[i]) else ("noise", None) for i in near}
    assert {r["id"]: (r["kind"], r["cluster_id"]) for r in dbscan.fit(df, ["x", "y"], eps, least).collect()} == want
    assert {r["id"] for r in dbscan.noise(df, ["x", "y"], eps, least).collect()} == {i for i, v in want.items() if v[0] == "noise"}


def test_readings_that_are_switches_differ(spark):
    df = values(spark, [-9.0, *[0.1 * i for i in range(30)], 12.0])
    found = {side: {r["id"] for r in gesd.flag(df, "v", "id", 3, side=side).filter("is_outlier").collect()} for side in ("both", "high", "low")}
    assert found == {"both": {0, 31}, "high": {31}, "low": {0}}
    triple = spark.createDataFrame([(i, float(i), 0.0) for i in range(3)], "id long, x double, y double")
    kinds = {s: {r["kind"] for r in dbscan.fit(triple, ["x", "y"], 1.1, 3, s).collect()} for s in (True, False)}
    assert kinds == {True: {"core", "border"}, False: {"noise"}}
    pair = spark.createDataFrame([("abc", "abd")], "a string, b string")
    assert pair.select(levenshtein_similarity("a", "b")).first()[0] != pair.select(levenshtein_similarity("a", "b", "sum_len")).first()[0]
    assert uni.mad_flag(values(spark, [1, 2, 3, 4, 5, 9]), "v").filter("is_outlier").count() != uni.mad_flag(values(spark, [1, 2, 3, 4, 5, 9]), "v", scale=1.0).filter("is_outlier").count()


@pytest.mark.parametrize(("name", "rows", "total"), [("dash_legend", 10, None), ("map_view_for_zoom", 19, "unit"), ("sel_propose_reports", 44, None)])
def test_legends_and_proposals_count_what_the_tables_hold(spark, name, rows, total):
    folder = "/root/testdata/sf0.001"
    lines = spark.read.parquet(f"{folder}/lineitem.parquet").count()
    frame = registry.queries()[name](spark, folder)
    assert any(path.endswith("lineitem.parquet") for path in frame.inputFiles())
    got = frame.collect()
    assert len(got) == rows
    if name == "dash_legend":
        assert all(sum(r["n"] for r in got if r["attribute"] == kind) == lines for kind in ("u_windows", "u_opaque"))
    if total:
        assert {r["n_areas"] for r in got if r["level"] == total} == {lines}


def test_rules_of_all_keep_no_keys(spark):
    """What is mined as a whole is cut without names of units and areas."""
    from certscope.queries import analytics

    assert set(analytics.binned(spark, "/root/testdata/sf0.001", ()).columns) == {*analytics.ITEMS, *analytics.FIXED_SOURCES.values(), analytics.RESPONSE, "revenue"}


def test_classes_round_a_mapped_value_once_and_keep_their_edges(spark):
    from certscope.queries.analytics import binned

    plan = binned(spark, "/root/testdata/sf0.001")._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("round(") <= 3
    edges, names = FIXED_BINS["u_windows"]
    values = [e + d for e in edges for d in (-1e-3, -2e-9, -4e-10, -1e-12, 0.0, 1e-12, 4e-10, 2e-9, 1e-3)]
    rows = spark.createDataFrame([(v,) for v in values], "v double")
    lo, hi = F.lit(edges[0]), F.lit(edges[-1])
    at = cart.mapped(F.col("v"), lo, hi, edges[0], edges[-1])
    plain = cart.apply_edges(cart.rescale(F.col("v"), lo, hi, edges[0], edges[-1]), edges, names)
    inner = rows.filter((F.col("v") >= lo) & (F.col("v") <= hi)).select(plain.alias("plain"), cart.apply_edges(cart.rounded_at(at, edges), edges, names).alias("once"))
    assert all(r["plain"] == r["once"] is not None for r in inner.collect())


def test_brackets_of_few_groups_travel_to_rows_that_stay_where_they_are(spark):
    data = [("a", float(i * i % 977)) for i in range(3000)] + [("b", 5.0)] * 2000 + [(None, -float(i)) for i in range(9)]
    rows = spark.createDataFrame(data, "attribute string, value double").repartition(5)
    qs = [0.0, 0.25, 0.5, 0.5001, 0.75, 1.0]
    for accuracy in (100, 10_000):
        for keys in ([], ["attribute"]):
            want = {r[0]: r["q"] for r in rows.groupBy(*keys).agg(F.percentile("value", F.array(*map(F.lit, qs))).alias("q")).select(*keys or [F.lit(0)], "q").collect()}
            for few in (False, True):
                got = {r[0]: r["q"] for r in quantile.quantile_table(rows, keys, qs, accuracy=accuracy, few=few).select(*keys or [F.lit(0)], "q").collect()}
                assert got.keys() == want.keys()
                assert all(abs(x - y) < 1e-9 for k in want for x, y in zip(got[k], want[k], strict=True))
    plan = quantile.quantile_table(rows, ["attribute"], qs, few=True)._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin [coalesce(attribute" in plan


def test_a_stored_table_lasts_as_long_as_its_block(spark):
    from certscope.session import stored

    with stored(spark.range(5)) as rows:
        path = rows.inputFiles()[0]
        assert sorted(r["id"] for r in rows.collect()) == list(range(5))
    assert not os.path.exists(path.removeprefix("file://"))
