"""Connected components by alternating star contraction: each round is two aggregates and two equi-joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from trendwatch.llm.common import Workspace


def connected_components(edges: DataFrame, ws: Workspace) -> DataFrame:
    """(node, root) for every node of ``a long, b long`` edges; root is the least node of the component.

    In a large step each node hands its larger neighbours to the least neighbour; in a small step its smaller ones.
    The number of rounds grows with the logarithm of the longest path. No neighbour list is ever gathered, minima are
    pre-aggregated, and the written minima let adaptive execution split a node that has very many neighbours.
    """
    cur = ws.save(edges.filter("a <> b").select(F.greatest("a", "b").alias("v"), F.least("a", "b").alias("m")).distinct(), "edges")
    mark = None
    while True:
        both = cur.select(F.col("v").alias("u"), F.col("m").alias("w")).unionByName(cur.select(F.col("m").alias("u"), F.col("v").alias("w")))
        low = ws.save(both.groupBy("u").agg(F.min("w").alias("w0")).select("u", F.least("u", "w0").alias("m")), "large-min")
        large = ws.save(both.filter("w > u").join(low, "u").select(F.col("w").alias("v"), "m").distinct(), "large")
        low2 = ws.save(large.groupBy("v").agg(F.min("m").alias("mm")), "small-min")
        small = large.join(low2, "v")
        small = small.filter("m > mm").select(F.col("m").alias("v"), F.col("mm").alias("m")).unionByName(small.select("v", F.col("mm").alias("m"))).distinct()
        nxt = ws.save(small, "edges")
        now = nxt.agg(F.count(F.lit(1)), F.sum(F.xxhash64("v", "m").cast("decimal(38,0)"))).first()
        ws.drop(cur, low, large, low2)
        cur = nxt
        if now == mark or not now[0]:
            roots = cur.select("m").distinct()
            return cur.select(F.col("v").alias("node"), F.col("m").alias("root")).unionByName(roots.select(F.col("m").alias("node"), F.col("m").alias("root")))
        mark = now
