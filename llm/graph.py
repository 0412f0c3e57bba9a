"""Connected components over edges of longs, without hot join keys on one task."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from llm.common import cut


def components(edges: DataFrame, rounds: int | None = None) -> DataFrame:
    """(node, root) for every node of ``edges`` (a, b); root is the smallest
    node of its component.

    Parents only ever shrink. A round hooks each node, and its parent, under
    the smallest parent among its neighbours, then halves the paths, so rounds
    grow with the logarithm of the longest path. The smallest parent is found
    before anything is hooked, so a round hooks two rows a node, however many
    edges it has. The edges and labels that meet were cut before, so Spark may
    split a key that many edges share. An empty edge table gives an empty result.

    After ``rounds`` rounds, where given, it stops: nodes of one root then are
    of one component still, but a component may have several roots. One round
    is enough for stars."""
    both = cut(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).filter("a <> b").distinct())
    labels = cut(both.groupBy(F.col("a").alias("node")).agg(F.least(F.col("node"), F.min("b")).alias("root")))
    total = F.sum(F.col("root").cast("decimal(38,0)")).alias("total")
    before = labels.agg(total).first()["total"] if rounds is None else 0
    while before is not None:  # roots only shrink, so the rounds come to an end
        own = labels.select(F.col("node").alias("a"), F.col("root").alias("own"))
        other = labels.select(F.col("node").alias("b"), F.col("root").alias("near"))
        seen = both.join(own, "a").join(other, "b").groupBy("a", "own").agg(F.min("near").alias("near"))
        hooks = seen.select(F.explode(F.array("a", "own")).alias("node"), F.col("near").alias("root"))
        hooked = cut(hooks.unionByName(labels).groupBy("node").agg(F.min("root").alias("root")))
        up = hooked.select(F.col("node").alias("root"), F.col("root").alias("above"))
        labels = cut(hooked.join(up, "root").select("node", F.col("above").alias("root")))
        if rounds is not None:
            rounds -= 1
            if rounds <= 0:
                return labels
            continue
        after = labels.agg(total).first()["total"]
        if after == before:
            return labels
        before = after
    return labels


def apart(pairs: DataFrame, edges: DataFrame) -> DataFrame:
    """The rows of ``pairs`` (root_a, root_b and what else they have) whose ends
    the edges (a, b) leave in different components, and the roots of these (low,
    high)."""
    roots = components(edges)
    low = roots.select(F.col("node").alias("root_a"), F.col("root").alias("low"))
    high = roots.select(F.col("node").alias("root_b"), F.col("root").alias("high"))
    both = pairs.join(low, "root_a", "left").join(high, "root_b", "left")
    ends = both.withColumns({"low": F.coalesce("low", "root_a"), "high": F.coalesce("high", "root_b")})
    return ends.filter("low <> high").select(*pairs.columns, "low", "high")
