"""A road lattice on ``part`` and vehicles on it: nodes, segments, positions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from comove.sources.positions import carried, event_days, table


def width(nodes: int) -> int:
    """Columns of the lattice; rows follow from the number of nodes."""
    return 20 if nodes <= 200 else 50 if nodes <= 2000 else 150


def size(spark: SparkSession, sf_dir: str) -> int:
    return table(spark, sf_dir, "part").count()


def _div(a: Column, n: int) -> Column:
    return F.floor(a / n).cast("long")


def road_nodes(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = width(size(spark, sf_dir))
    node = F.col("p_partkey")
    return table(spark, sf_dir, "part").select(node.alias("node"), (node % w * 100).alias("x"), (_div(node, w) * 100).alias("y"))


def road_edges(spark: SparkSession, sf_dir: str, oneway: bool = False) -> DataFrame:
    """edge, src, dst, len, oneway.  With ``oneway`` horizontal segments of odd rows
    lead west and those of even rows east."""
    n = size(spark, sf_dir)
    w = width(n)
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("node"), F.col("p_size").cast("long").alias("s"))
    row, col = _div(F.col("node"), w), F.col("node") % w
    across = part.where((F.col("s") % 3 != 0) & (col < w - 1) & (F.col("node") + 1 < n))
    west = F.lit(oneway) & (row % 2 == 1)
    across = across.select((F.col("node") * 2).alias("edge"), F.when(west, F.col("node") + 1).otherwise(F.col("node")).alias("src"), F.when(west, F.col("node")).otherwise(F.col("node") + 1).alias("dst"), (100 + F.col("s") % 7 * 5).alias("len"), F.lit(oneway).alias("oneway"))
    down = part.where((F.col("s") % 3 != 1) & (F.col("node") + w < n))
    down = down.select((F.col("node") * 2 + 1).alias("edge"), F.col("node").alias("src"), (F.col("node") + w).alias("dst"), (100 + F.col("s") % 5 * 5).alias("len"), F.lit(False).alias("oneway"))
    return across.unionByName(down)


def arcs(edges: DataFrame) -> DataFrame:
    """src, dst, len in every direction that may be driven."""
    back = edges.where("not oneway").select(F.col("dst").alias("src"), F.col("src").alias("dst"), "len")
    return edges.select("src", "dst", "len").unionByName(back)


def fleet(spark: SparkSession, sf_dir: str, team_size: int = 10) -> DataFrame:
    """snap, obj, node, x, y: teams of vehicles along rows of the lattice, and the
    planar point (px, py) beside the road for map matching."""
    n = size(spark, sf_dir)
    w = width(n)
    rows = carried(event_days(spark, sf_dir), ["cents", "kind"])
    team = _div(F.col("obj"), team_size)
    row = team * 5 % (n // w)
    col = (F.col("snap") + team * 7 + F.col("cents") % 2) % w
    return rows.select(
        F.col("snap").cast("int"), "obj", (row * w + col).cast("long").alias("node"), (col * 100).cast("long").alias("x"), (row * 100).cast("long").alias("y"),
        (col * 100 + F.col("cents") % 100).cast("long").alias("px"), (row * 100 + _div(F.col("cents"), 100) % 21).cast("long").alias("py"),
    )
