"""Connected components by hooking and halving, each round cut from the last."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from certscope.session import cut


def components(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """(id, root): root is the least id that edges (a, b) connect with id.
    ``nodes`` (id) adds those without any edge. Roots only shrink, so the
    rounds come to an end by themselves."""
    both = cut(edges.select("a", "b").unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))).filter("a <> b").distinct())
    labels = cut(nodes.select("id", F.col("id").alias("root")))
    moved = -1
    while True:
        near = both.join(labels, both["b"] == labels["id"]).select("a", F.col("root").alias("near"))
        own = labels.select(F.col("id").alias("a"), F.col("root").alias("own"))
        hooks = near.join(own, "a").select(F.explode(F.array("a", "own")).alias("id"), F.col("near").alias("root"))
        hooked = cut(hooks.unionByName(labels).groupBy("id").agg(F.min("root").alias("root")))
        up = hooked.select(F.col("id").alias("root"), F.col("root").alias("above"))
        labels = cut(hooked.join(up, "root").select("id", F.col("above").alias("root")))
        total = labels.agg(F.sum(F.col("root").cast("decimal(38,0)"))).first()[0]
        if total == moved:
            return labels
        moved = total
