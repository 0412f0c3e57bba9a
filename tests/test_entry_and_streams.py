"""Entry module, readers and writers, streams against their batch twins, plans."""

from __future__ import annotations

import importlib
import json
import os
import subprocess
import sys
from pathlib import Path

import pytest
from pyspark.sql import functions as F

import __spark_entry__
from certscope import registry
from certscope.config import RESPONSE
from certscope.operators import expert, geocode, maps, selection
from certscope.plans import case_study, dashboard, stakeholders
from certscope.sources.register import acquire_register, load_register
from certscope.sources.views import EXPERT_LOG, UNIT, cert, infer_roles, view
from certscope.sources.views import case_study as case_rows
from certscope.streaming import live

SF = "/root/testdata/sf0.001"
ROOT = Path(__file__).resolve().parents[1]


def test_entry_gives_markers(spark):
    rows = __spark_entry__.entry(spark)
    assert rows.count() > 0 and {"area", "cluster_id", "cardinality"} <= set(rows.columns)


def test_every_sql_has_its_query():
    assert set(registry.oracle_sql()) <= set(registry.queries())
    assert len(registry.oracle_sql()) > 150


def test_entry_works_without_the_optional_package(tmp_path):
    """Everything but the optional package and its pipeline still imports."""
    code = "import sys, json; sys.path.insert(0, sys.argv[1]); import __spark_entry__ as e; print(json.dumps([len(e.queries()), len(e.oracle_sql()), any(q.startswith('op1_') for q in e.queries())]))"
    for name in ("certscope", "__spark_entry__.py"):
        (tmp_path / name).symlink_to(ROOT / name)
    clean = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"}
    out = subprocess.run([sys.executable, "-c", code, str(tmp_path)], capture_output=True, text=True, cwd=tmp_path, check=True, env=clean)
    assert json.loads(out.stdout)[2] is False
    for path in (ROOT / "certscope").rglob("*.py"):
        assert "import llm" not in path.read_text() and "from llm" not in path.read_text()


def test_modules_import_without_a_session():
    code = "import certscope.registry as r; r.queries()"
    subprocess.run([sys.executable, "-c", code], cwd=ROOT, check=True)


def test_selection_is_pushed_down_and_pruned(spark):
    plan = selection.select(cert(spark, SF), selection.QuerySpec(attributes=("l_quantity",), use="STANDARD", ranges={"l_discount": (0.05, None)}))._jdf.queryExecution().executedPlan().toString()
    assert "EqualTo(p_type,STANDARD)" in plan and "GreaterThanOrEqual(l_discount,0.05)" in plan
    assert "o_totalprice" not in plan and "c_acctbal" not in plan


def test_roles_follow_types(spark):
    roles = infer_roles(cert(spark, SF), RESPONSE)
    assert "l_tax" in roles["numeric"] and "p_type" in roles["categorical"] and roles["response"] == [RESPONSE] and "o_orderdate" in roles["date"]


@pytest.mark.parametrize("fmt", ["parquet", "csv", "json"])
def test_register_files(spark, tmp_path, fmt):
    rows = spark.createDataFrame([("main road", 1, "10", 1.5, 2.5, "x"), ("side road", 2, "11", 3.5, 4.5, "y")], "street string, house_no int, zip string, lat double, lon double, city string")
    path = str(tmp_path / "reg")
    writer = rows.write.option("header", True)
    getattr(writer, fmt)(path)
    got = load_register(spark, path, "y", fmt).collect()
    assert [tuple(r) for r in got] == [("side road", 2, "11", 3.5, 4.5)]
    with pytest.raises(ValueError, match="lacks"):
        load_register(spark, rows.drop("zip"))


@pytest.mark.parametrize("fmt", ["orc", "text", "bucketed"])
def test_other_sinks(spark, tmp_path, fmt):
    rows = cert(spark, SF).select("city", "district", RESPONSE).limit(200)
    path = str(tmp_path / "out")
    if fmt == "orc":
        rows.write.partitionBy("city").orc(path)
        assert spark.read.orc(path).count() == 200
    elif fmt == "text":
        rows.select(F.to_json(F.struct("*"))).write.text(path)
        assert spark.read.text(path).count() == 200
    else:
        rows.write.bucketBy(4, "district").sortBy("district").mode("overwrite").saveAsTable("bucketed_certs")
        assert spark.table("bucketed_certs").count() == 200
        spark.sql("DROP TABLE bucketed_certs")


def test_geocoder_adapter_and_quota(spark):
    dirty = spark.createDataFrame([(1, "x"), (2, "x"), (3, "y"), (4, "Z ")], "cert_id long, raw string")
    plan = geocode.plan_requests(dirty, 2)
    assert {(r["raw_norm"], r["n_rows"], r["request_rank"], r["granted"]) for r in plan.collect()} == {("x", 2, 1, True), ("y", 1, 2, True), ("z", 1, None, False)}
    answers = geocode.resolve(plan, lambda texts: [{"raw_norm": t, "street": t.upper(), "house_no": 1, "zip": "0", "lat": 0.0, "lon": 0.0} for t in texts if t == "x"]).collect()
    assert [(r["raw_norm"], r["street"]) for r in answers] == [("x", "X")]


def test_expert_log_round_trip(spark, tmp_path):
    from datetime import datetime

    path = str(tmp_path / "log")
    expert.record(spark, [(1, "expert", "l_tax", "mad", {"k": "3"}, datetime(2024, 1, 1))], path)
    expert.record(spark, [(2, "expert", "l_tax", "mad", {"k": "3"}, datetime(2024, 1, 2)), (2, "expert", "l_tax", "gesd", {"k": "9"}, datetime(2024, 1, 3))], path)
    log = spark.read.parquet(path).select("attribute", "method", F.to_json("params").alias("props"), F.col("used_at").alias("ts"))
    assert [tuple(r) for r in expert.suggest(log).collect()] == [("l_tax", "mad", 2, '{"k":"3"}')]
    assert expert.suggest(view(spark, SF, EXPERT_LOG)).filter("method = 'dbscan'").count() == 0


def test_proposals_can_be_overridden(spark):
    got = stakeholders.propose(spark, "citizen", levels=("city",), panels=("scatter",)).collect()
    assert [(r["panel"], r["level"]) for r in got] == [("scatter", "city")]


def test_dashboard_renders_bounded_panels(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(dashboard, "MOST_ROWS", 7)
    panels = dashboard.build(case_rows(spark, "/root/testdata/sf0.01").withColumn("unit", F.expr(UNIT)), "city", "EUROPE", 3)
    data = {r["panel_id"]: json.loads(r["payload"]) for r in panels.collect()}
    assert data["correlation"]["truncated"] and len(data["correlation"]["rows"]) == 7
    dashboard.render(panels, str(tmp_path / "page.html"))
    page = (tmp_path / "page.html").read_text()
    assert "<table>" in page and "<svg" in page and "<circle" in page


@pytest.mark.parametrize("role", list(stakeholders.PROFILES))
def test_dashboards_follow_the_profile(spark, role, tmp_path):
    rows = case_rows(spark, SF).withColumn("unit", F.expr(UNIT))
    panels = dashboard.build(rows, "city", "EUROPE", 3, role=role).collect()
    assert len(panels) == len([p for p in stakeholders.PROFILES[role].panels if p != "rules"])
    assert all(json.loads(p["payload"])["rows"] for p in panels)
    kinds = {p["kind"] for p in panels}
    assert {"citizen": {"choropleth", "scatter"}, "public_administration": {"matrix", "cluster_marker"}, "energy_scientist": {"curve", "table"}}[role] <= kinds


def test_features_are_valid_geojson(spark, tmp_path):
    polygons = maps.area_polygons(spark.read.parquet(f"{SF}/nation.parquet"))
    areas = maps.choropleth(cert(spark, SF), RESPONSE, "district", [20_000.0])
    maps.write_features(maps.choropleth_features(areas, polygons), str(tmp_path / "areas"))
    points = spark.createDataFrame([(1.5, 2.5, 'a "quoted" name')], "lon double, lat double, name string")
    features = [json.loads(r["value"]) for r in spark.read.text(str(tmp_path / "areas")).collect()] + [json.loads(r["feature"]) for r in maps.point_features(points, ["name"]).collect()]
    assert len(features) == areas.count() + 1 and all(f["type"] == "Feature" for f in features)
    assert features[-1] == {"type": "Feature", "geometry": {"type": "Point", "coordinates": [1.5, 2.5]}, "properties": {"name": 'a "quoted" name'}}
    assert all(len(f["geometry"]["coordinates"][0]) == 5 for f in features[:-1])


def test_register_is_acquired_once(spark, tmp_path):
    asked = []

    def fetch(city):
        asked.append(city)
        return [("main road", 1, "10", 1.5, 2.5)]

    for _ in range(2):
        got = acquire_register(spark, "Some City", str(tmp_path), fetch).collect()
        assert [tuple(r) for r in got] == [("main road", 1, "10", 1.5, 2.5)]
    assert asked == ["Some City"]


def test_sketches_of_distinct_keys_are_close(spark):
    got = registry.queries()["agg_approx_distinct"](spark, "/root/testdata/sf0.01").first()
    rows = spark.read.parquet("/root/testdata/sf0.01/lineitem.parquet")
    assert got["orders"] == pytest.approx(rows.select("l_orderkey").distinct().count(), rel=0.05)
    assert got["parts"] == pytest.approx(rows.select("l_partkey").distinct().count(), rel=0.1)


def test_case_study_refuses_correlated_attributes(spark, monkeypatch):
    monkeypatch.setattr(case_study, "ATTRIBUTES", ("l_extendedprice", "revenue"))
    with pytest.raises(ValueError, match="correlated"):
        case_study.run(cert(spark, "/root/testdata/sf0.01"))


def test_tumbling_stream_equals_closed_batch_windows(spark):
    live.to_memory(live.tumbling(live.event_stream(spark, SF)), "tumbled")
    got = {(r["window"]["start"], r["event_type"]): r["n"] for r in spark.table("tumbled").collect()}
    events = spark.read.parquet(f"{SF}/events.parquet").withColumn("ts", F.col("ts").cast("timestamp"))
    mark = events.agg((F.max("ts") - F.expr("INTERVAL 1 HOUR")).alias("m"))
    batch = events.groupBy(F.window("ts", "1 day"), "event_type").agg(F.count(F.lit(1)).alias("n")).join(mark).filter("window.end <= m")
    assert got == {(r["window"]["start"], r["event_type"]): r["n"] for r in batch.collect()} and got


def test_sliding_session_and_distinct_streams(spark):
    stream = live.event_stream(spark, SF)
    for build, name in ((live.sliding, "slid"), (live.sessions, "sess"), (live.distinct_events, "dist")):
        live.to_memory(build(stream), name)
        assert spark.table(name).count() > 0
    events = spark.read.parquet(f"{SF}/events.parquet")
    assert spark.table("dist").count() == events.select("event_id").distinct().count()


def test_late_events_are_dropped(spark, tmp_path):
    from datetime import datetime

    path = tmp_path / "in"
    schema = spark.read.parquet(f"{SF}/events.parquet").schema

    def add(name, rows):
        spark.createDataFrame([(i, t, 1, "view", 1.0, "{}") for i, t in rows], schema).coalesce(1).write.mode("append").parquet(str(path))

    add("1", [(1, datetime(2024, 1, 1, 1)), (2, datetime(2024, 1, 5))])
    stream = spark.readStream.schema(schema).parquet(str(path)).withColumn("ts", F.col("ts").cast("timestamp"))
    query = live.tumbling(stream).writeStream.format("memory").queryName("late").outputMode("append").start()
    try:
        query.processAllAvailable()
        add("2", [(3, datetime(2024, 1, 1, 2)), (4, datetime(2024, 1, 9))])
        query.processAllAvailable()
        got = {r["window"]["start"].day: r["n"] for r in spark.table("late").collect()}
    finally:
        query.stop()
    assert got[1] == 1  # the second event of that day came after the watermark


def test_stream_static_join_and_state(spark):
    stream = live.event_stream(spark, SF)
    bounds = spark.createDataFrame([("click", 5.0), ("view", 5.0)], "event_type string, upper_fence double")
    live.to_memory(live.above_expert_bounds(stream, bounds), "above")
    events = spark.read.parquet(f"{SF}/events.parquet")
    assert spark.table("above").count() == events.filter("event_type IN ('click', 'view') AND value > 5").count()
    live.to_memory(live.running_by_user(stream), "running", "update")
    got = {r["user_id"]: (r["n"], r["mean"]) for r in spark.table("running").collect()}
    want = {r["user_id"]: (r["n"], r["m"]) for r in events.groupBy("user_id").agg(F.count("value").alias("n"), F.avg("value").alias("m")).collect()}
    assert set(got) == set(want) and all(got[u][0] == want[u][0] and got[u][1] == pytest.approx(want[u][1]) for u in want)


def test_live_table_versions(spark, tmp_path):
    live.live_choropleth(live.event_stream(spark, SF), str(tmp_path / "t"), str(tmp_path / "c"))
    got = {r["event_type"]: r["n"] for r in spark.read.parquet(str(tmp_path / "t" / "version=0")).collect()}
    want = {r["event_type"]: r["count"] for r in spark.read.parquet(f"{SF}/events.parquet").groupBy("event_type").count().collect()}
    assert got == want


def test_drill_function(spark):
    from certscope.functions import udf

    udf.register(spark)
    assert [tuple(r) for r in spark.sql("SELECT * FROM drill_path('c', 'd', 'n')").collect()] == [("city", "c"), ("district", "d"), ("neighbourhood", "n")]
    assert importlib.import_module("certscope.functions.udf") is udf
