"""Independent parts of a data set: objects that ever come near each other.

Road buddies, loose candidates and swarms only join objects that are within eps of
one another, or in one cluster, at some snapshot.  Connected components of that
relation over an epoch are therefore processed apart, one task each, with the
same answer; an epoch bounds how far components grow.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from comove.operators.base import components
from comove.operators.density import pairs_grid


def with_epoch(df: DataFrame, epoch: int | None) -> DataFrame:
    return df.withColumn("epoch", F.floor(F.col("snap") / epoch).cast("int") if epoch else F.lit(0))


def _named(objects: DataFrame, links: DataFrame) -> DataFrame:
    found = components(links, ["epoch"]).select("epoch", F.col("node").alias("obj"), F.col("label").alias("family"))
    return objects.join(found, ["epoch", "obj"], "left").select("epoch", "obj", F.coalesce("family", "obj").alias("family"))


def near_families(pos: DataFrame, reach: int, epoch: int | None = None) -> DataFrame:
    """pos with epoch and family: objects chained by distances up to ``reach``."""
    pos = with_epoch(pos, epoch)
    # objects at one place are chained to its smallest, which alone looks for others
    lead = F.min("obj").over(Window.partitionBy("snap", "x", "y"))
    placed = pos.where("x is not null and y is not null").select("snap", "obj", "x", "y", "epoch", lead.alias("lead"))
    same = placed.where("obj <> lead").select("epoch", F.col("obj").alias("a"), F.col("lead").alias("b"))
    near = with_epoch(pairs_grid(placed.where("obj = lead"), reach), epoch).select("epoch", "a", "b")
    links = near.unionByName(same).distinct()
    return pos.join(_named(pos.select("epoch", "obj").distinct(), links), ["epoch", "obj"])


def clustered_families(clu: DataFrame) -> DataFrame:
    """clu with family: objects chained by shared clusters."""
    clu = with_epoch(clu, None)
    head = clu.groupBy("epoch", "snap", "cid").agg(F.min("obj").alias("b"))
    links = clu.join(head, ["epoch", "snap", "cid"]).where("obj <> b").select("epoch", F.col("obj").alias("a"), "b").distinct()
    return clu.join(_named(clu.select("epoch", "obj").distinct(), links), ["epoch", "obj"]).drop("epoch")
