"""Dashboards: panels of one user at one level, and their static rendering."""

from __future__ import annotations

import html
import json
import math
from concurrent.futures import ThreadPoolExecutor
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from certscope.config import ATTRIBUTES, FIXED_BINS, RESPONSE, Clustering
from certscope.operators import cart, correlation, dbscan, distributions, elbow, kmeans, maps, scaling, selection, univariate
from certscope.plans.stakeholders import PROFILES

#: Rows of a panel that travel to a browser; a longer panel is marked.
MOST_ROWS = 500
PANEL = "panel_id string, kind string, level string, area string, payload string"

#: Which map answers which zoom: units, neighbourhoods, then markers.
VIEWS = [(0, 3, "city", "cluster_marker"), (4, 6, "district", "cluster_marker"), (7, 10, "neighbourhood", "choropleth"), (11, 18, "unit", "scatter")]


def view_for_zoom(certs: DataFrame) -> DataFrame:
    """The level and map of each zoom, and how many areas (or units) of the
    collection it has to show."""
    rows = [(z, level, kind) for lo, hi, level, kind in VIEWS for z in range(lo, hi + 1)]
    views = certs.sparkSession.createDataFrame(rows, "zoom int, level string, map string")
    return views.join(F.broadcast(selection.area_counts(certs)), "level").select("zoom", "level", "map", "n_areas")


def panel(rows: DataFrame, panel_id: str, kind: str, level: str, area: str, order: list[str]) -> DataFrame:
    """One row: the panel's rows as a JSON array, at most ``MOST_ROWS``."""
    few = rows.orderBy(*order).limit(MOST_ROWS + 1)
    packed = few.agg(F.sort_array(F.collect_list(F.struct(*order, *[c for c in rows.columns if c not in order]))).alias("all"))
    data = F.struct(F.slice("all", 1, MOST_ROWS).alias("rows"), (F.size("all") > MOST_ROWS).alias("truncated"))
    return packed.select(F.lit(panel_id).alias("panel_id"), F.lit(kind).alias("kind"), F.lit(level).alias("level"), F.lit(area).alias("area"), F.to_json(data).alias("payload"))


def build(df: DataFrame, level: str, area: str, k: int | None = None, rule_rows: DataFrame | None = None, role: str = "public_administration") -> DataFrame:
    """The dashboard of one kind of user for one area: the panels that the
    role's profile names. K comes from the elbow where none is given; a rule
    table is shown where its rows are."""
    five = list(ATTRIBUTES)
    scaled, _ = scaling.scale(df.withColumns({f"raw_{c}": F.col(c) for c in five}), five, "zscore")
    panels = PROFILES[role].panels
    curve, assigned = None, None
    if "sse_curve" in panels or k is None:
        ks = list(range(Clustering.k_range[0], Clustering.k_range[1] + 1))
        curve = elbow.curve(kmeans.sse(scaled, kmeans.settled(kmeans.fit_many(scaled, five, F.col("unit"), ks))))
        k = k or elbow.pick_k(curve).first()["k"]
    if {"cluster_markers", "distribution_by_cluster", "cluster_profile"} & set(panels):
        assigned = kmeans.assign(scaled, kmeans.settled(kmeans.fit_many(scaled, five, F.col("unit"), [k]))[k])
    below = "district" if level == "city" else "neighbourhood"
    raw = [f"raw_{c}" for c in five]

    def k_distance() -> DataFrame:
        points = scaled.select(F.xxhash64("unit").alias("id"), *five)
        return dbscan.kdist_curves(points, five, 5)

    def bins() -> DataFrame:
        # Trees are many short jobs each, so those of all attributes run side by side.
        with ThreadPoolExecutor(len(five)) as side:
            return reduce(DataFrame.unionByName, side.map(lambda c: cart.bins(df, c, RESPONSE, 4), five))

    # Name in a profile: (panel, kind, level, rows, order).
    known = {
        "choropleth": ("choropleth", "choropleth", "neighbourhood", lambda: maps.choropleth(df, RESPONSE, "neighbourhood").drop("level"), ["area"]),
        "scatter": ("scatter", "scatter", "unit", lambda: maps.scatter(df, [RESPONSE], level, area), ["unit"]),
        "quartiles": ("quartiles", "distribution", level, lambda: distributions.quantiles(df, [RESPONSE], 4), ["attribute", "part"]),
        "best_areas": ("best_areas", "table", "neighbourhood", lambda: selection.extreme_areas(df, "neighbourhood", RESPONSE, 10, worst=False), ["area"]),
        "correlation": ("correlation", "matrix", level, lambda: correlation.matrix(df, [*five, RESPONSE]), ["x", "y"]),
        "cluster_markers": ("markers", "cluster_marker", below, lambda: maps.analytic_markers(assigned, below, raw, RESPONSE), ["area", "cluster_id"]),
        "distribution": ("quartiles", "distribution", level, lambda: distributions.quantiles(df, [RESPONSE], 4), ["attribute", "part"]),
        "distribution_by_cluster": ("quartiles_by_cluster", "distribution", level, lambda: distributions.quantiles(assigned, [RESPONSE], 4, ["cluster_id"]), ["cluster_id", "part"]),
        "worst_areas": ("worst_areas", "table", below, lambda: selection.extreme_areas(df, below, RESPONSE, 10), ["area"]),
        "outliers": ("outliers", "table", level, lambda: univariate.boxplot_summary(df, [*five, RESPONSE]), ["attribute"]),
        "k_distance": ("k_distance", "curve", level, k_distance, ["k", "rank"]),
        "sse_curve": ("sse_curve", "curve", level, lambda: curve, ["k"]),
        "cluster_profile": ("cluster_profile", "table", level, lambda: kmeans.profile(assigned, raw, RESPONSE), ["cluster_id"]),
        "bins": ("bins", "table", level, bins, ["attribute", "bin_index"]),
        "rules": ("rules", "rule_table", level, lambda: rule_rows, ["antecedent", "consequent"]),
    }
    out = None
    for name in panels:
        if name == "rules" and rule_rows is None:
            continue
        panel_id, kind, at, rows, order = known[name]
        one = panel(rows(), panel_id, kind, at, area, order)
        out = one if out is None else out.unionByName(one)
    return out


def _grey(value: float | None, low: float, high: float) -> str:
    share = 0.0 if value is None or high <= low else (value - low) / (high - low)
    return "#" + f"{int(235 - 190 * share):02x}" * 3


def drawing(kind: str, rows: list[dict]) -> str:
    """An inline SVG of a map panel: circles at their places for scatter and
    cluster markers (area by cardinality), fields for the areas of a
    choropleth. Empty where there is nothing to draw."""
    if kind not in ("choropleth", "scatter", "cluster_marker") or not rows:
        return ""
    value = {"choropleth": "mean_value", "scatter": RESPONSE, "cluster_marker": "mean_response"}[kind]
    values = [r[value] for r in rows if r.get(value) is not None] or [0.0]
    low, high = min(values), max(values)
    shapes = []
    if kind == "choropleth":
        across = max(1, math.ceil(math.sqrt(len(rows))))
        for i, r in enumerate(rows):
            x, y = i % across * 40, i // across * 40
            shapes.append(f'<rect x="{x}" y="{y}" width="38" height="38" fill="{_grey(r.get(value), low, high)}"><title>{html.escape(str(r["area"]))}: {r.get(value)}</title></rect>')
        size = across * 40, (len(rows) + across - 1) // across * 40
    else:
        placed = [r for r in rows if r.get("lon") is not None and r.get("lat") is not None]
        if not placed:
            return ""
        west, east = min(r["lon"] for r in placed), max(r["lon"] for r in placed)
        south, north = min(r["lat"] for r in placed), max(r["lat"] for r in placed)
        most = max(r.get("cardinality", 1) for r in placed)
        for r in placed:
            x, y = 20 + 360 * (r["lon"] - west) / ((east - west) or 1), 380 - 360 * (r["lat"] - south) / ((north - south) or 1)
            radius = 3 if kind == "scatter" else 3 + 15 * math.sqrt(r.get("cardinality", 1) / most)
            shapes.append(f'<circle cx="{x:.1f}" cy="{y:.1f}" r="{radius:.1f}" fill="{_grey(r.get(value), low, high)}" stroke="#000" stroke-width="0.5"><title>{html.escape(str(r.get("area", r.get("unit", ""))))}: {r.get(value)}</title></circle>')
        size = 400, 400
    return f'<svg xmlns="http://www.w3.org/2000/svg" width="{size[0]}" height="{size[1]}">{"".join(shapes)}</svg>'


def render(panels: DataFrame, path: str) -> None:
    """A static page with one table a panel, and a drawing above that of a map.
    Panels are bounded, and so is what is gathered here."""
    body = []
    for r in panels.orderBy("panel_id").collect():
        data = json.loads(r["payload"])
        rows = data.get("rows") or []
        heads = list(rows[0]) if rows else []
        cells = "".join("<tr>" + "".join(f"<td>{html.escape(str(x.get(h, '')))}</td>" for h in heads) + "</tr>" for x in rows)
        note = "<p>More rows than shown.</p>" if data.get("truncated") else ""
        body.append(f"<h2>{html.escape(r['panel_id'])} ({html.escape(r['level'])}: {html.escape(r['area'])})</h2>{note}{drawing(r['kind'], rows)}<table><tr>{''.join(f'<th>{html.escape(h)}</th>' for h in heads)}</tr>{cells}</table>")
    with open(path, "w", encoding="utf-8") as f:
        f.write(f"<!doctype html><meta charset=utf-8><title>Dashboard</title>{''.join(body)}")


def class_legend(sources: dict[str, tuple[DataFrame, str]]) -> DataFrame:
    """The fixed classes with their bounds and how many values of each one's
    source, mapped onto the range of its classes, fall into them."""
    out = None
    for kind, (df, column) in sources.items():
        edges, names = FIXED_BINS[kind]
        ends = df.agg(F.min(column).alias("_lo"), F.max(column).alias("_hi"))
        placed = cart.apply_edges(cart.rescale(F.col(column), F.col("_lo"), F.col("_hi"), edges[0], edges[-1]), edges, names)
        values = df.groupBy(column).agg(F.count(F.lit(1)).alias("_n")).join(F.broadcast(ends))
        found = values.groupBy(placed.alias("class")).agg(F.sum("_n").alias("n"))
        rows = [(kind, name, float(lo), float(hi)) for name, lo, hi in zip(names, edges, edges[1:], strict=False)]
        one = df.sparkSession.createDataFrame(rows, "attribute string, class string, lower double, upper double").join(F.broadcast(found), "class", "left")
        one = one.select("attribute", "class", "lower", "upper", F.coalesce("n", F.lit(0)).alias("n"))
        out = one if out is None else out.unionByName(one)
    return out
