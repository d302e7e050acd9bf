"""Connected components of a link table, by alternating stars."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.llm.common import cut


def components(links: DataFrame, name: str = "links") -> DataFrame:
    """node, component (the smallest node reachable) for every node of ``links``
    (columns a, b, long; either order, repeats and loops allowed).

    Each round first ties every node's larger neighbours to its smallest one, then
    ties its smaller neighbours to the smallest of those; both keep the
    components and, in a number of rounds that grows with the logarithm of the
    nodes, leave stars around the smallest node.  Minima are combined before they
    are shuffled and the joins that follow may be split, so a hub is no hot task.
    """
    edges = cut(links.where("a <> b").select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), name)
    mark = None
    while True:
        both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).distinct()
        large = cut(large.where("u <> v"), name)
        low = large.groupBy("u").agg(F.min("v").alias("m"))
        tied = large.join(low, "u")
        small = tied.where("v <> m").select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(low.select("u", F.col("m").alias("v"))).distinct()
        edges = cut(small.where("u <> v"), name)
        now = edges.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).first()
        if mark == (now.n, now.s):
            break
        mark = (now.n, now.s)
    return edges.select(F.col("u").alias("node"), F.col("v").alias("component")).unionByName(edges.select(F.col("v").alias("node"), F.col("v").alias("component")).distinct())
