"""Queries of buddies, clustering by them and discovery through their index."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.operators import buddies, density
from comove.operators import candidates as cand
from comove.operators.base import cut
from comove.plans import oracles as sql
from comove.plans.catalogue import query
from comove.plans.planar import CLUSTERS, COMP, EPS, MIN_DUR, MIN_PTS, MIN_SIZE, TEAM_CLU, team_clusters
from comove.sources import positions as views


def tracked(spark, d, view=views.team_walk, **more) -> DataFrame:
    return cut(buddies.track(view(spark, d), EPS, **more), "buddies")


def found(spark, d, **more) -> tuple[DataFrame, DataFrame]:
    """Buddies and the clusters made by them."""
    t = tracked(spark, d, **more)
    return t, cut(buddies.clusters(t, EPS, MIN_PTS), "buddy-clusters")


@query("buddy_clusters", sql.query(*TEAM_CLU, select=CLUSTERS))
def _(spark, d):
    return buddies.clusters(tracked(spark, d), EPS, MIN_PTS)


@query("buddy_clusters_by_epoch", sql.query(*TEAM_CLU, select=CLUSTERS))
def _(spark, d):
    """Many small tasks and the relational form."""
    return buddies.clusters(tracked(spark, d, epoch=7, strict=True, group=4), EPS, MIN_PTS, "paper", "relational")


@query("buddy_clusters_loose", sql.query(*TEAM_CLU, select=CLUSTERS))
def _(spark, d):
    """Buddies that wait for strays give the same clusters."""
    return buddies.clusters(tracked(spark, d, max_away=2), EPS, MIN_PTS)


EVERY = sql.query(*TEAM_CLU, sql.history(MIN_SIZE, True), sql.reported(MIN_DUR), select=COMP)


@query("companions_buddy", EVERY)
def _(spark, d):
    t, clu = found(spark, d)
    return buddies.discover(clu, t, MIN_SIZE, MIN_DUR, "every")


@query("companions_buddy_first", sql.query(*TEAM_CLU, sql.windows(MIN_SIZE, MIN_DUR, True), select=COMP))
def _(spark, d):
    t, clu = found(spark, d)
    return buddies.discover(clu, t, MIN_SIZE, MIN_DUR)


@query("companions_buddy_clusters_only", EVERY)
def _(spark, d):
    """Ablation: clusters by buddies, objects intersected one by one."""
    return cand.discover(found(spark, d)[1], MIN_SIZE, MIN_DUR, "closed", "every")


@query("companions_buddy_index_only", EVERY)
def _(spark, d):
    """Ablation: plain density clusters, intersected through the buddy index."""
    return buddies.discover(cut(team_clusters(spark, d), "clusters"), tracked(spark, d), MIN_SIZE, MIN_DUR, "every")


@query("supplier_companions_buddy", sql.query(sql.supplier_drift(), sql.clusters(EPS, MIN_PTS), sql.windows(MIN_SIZE, MIN_DUR, True), select=COMP))
def _(spark, d):
    t, clu = found(spark, d, view=views.supplier_drift)
    return buddies.discover(clu, t, MIN_SIZE, MIN_DUR)


@query("buddy_stats")
def _(spark, d):
    return buddies.stats(tracked(spark, d))


@query("buddy_invariants", "SELECT '' AS kind, 0 AS snap, CAST(0 AS BIGINT) AS obj WHERE false")
def _(spark, d):
    return buddies.violations(tracked(spark, d), EPS / 2)


@query("buddy_partition", sql.query(sql.team_walk(), select="SELECT snap, obj, 1 AS buddies FROM pos"))
def _(spark, d):
    """Every object is in one buddy at every snapshot."""
    return tracked(spark, d).groupBy("snap", "obj").agg(F.countDistinct("bid").cast("int").alias("buddies"))


@query("buddy_costs")
def _(spark, d):
    return buddies.costs(tracked(spark, d), EPS, MIN_PTS)


@query("far_buddy_pruned", sql.query(sql.team_walk(), sql.pairs(EPS), select="SELECT CAST(snap AS INTEGER) AS snap, CAST(count(*) FILTER (a < b) AS BIGINT) AS close, CAST(0 AS BIGINT) AS lost FROM near GROUP BY snap"))
def _(spark, d):
    """snap, close, lost: object pairs within eps, and those in units that were skipped."""
    unit = cut(buddies.units(tracked(spark, d), EPS, MIN_PTS), "units")
    met = buddies.tested_pairs(unit, buddies.unit_pairs(unit, EPS), EPS).select("snap", "a", "b")
    solid = unit.where("solid").select("snap", "unit", "obj")
    inside = solid.withColumnRenamed("obj", "a").join(solid.withColumnRenamed("obj", "b"), ["snap", "unit"]).where("a < b").select("snap", "a", "b")
    seen = met.unionByName(inside).select("snap", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"), F.lit(1).alias("seen")).distinct()
    pos = views.team_walk(spark, d)
    close = density.pairs_grid(pos, EPS).select("snap", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    lost = close.join(seen, ["snap", "a", "b"], "left").groupBy("snap").agg(F.count(F.lit(1)).alias("close"), F.sum(F.when(F.col("seen").isNull(), 1).otherwise(0)).cast("long").alias("lost"))
    return pos.select("snap").distinct().join(lost, "snap", "left").select("snap", F.coalesce("close", F.lit(0)).alias("close"), F.coalesce("lost", F.lit(0)).alias("lost"))


def token_candidates(spark, d) -> tuple[DataFrame, DataFrame]:
    t, clu = found(spark, d)
    return cut(buddies.intersect(buddies.token_lives(clu, t, MIN_SIZE, cand.closed_starts(clu, MIN_SIZE)), MIN_SIZE), "token-candidates"), t


@query("buddy_token_space")
def _(spark, d):
    return buddies.token_space(*token_candidates(spark, d))


@query("buddy_tokens_expanded", sql.query(*TEAM_CLU, sql.history(MIN_SIZE, True), select="SELECT CAST(start_snap AS INTEGER) AS start_snap, CAST(snap AS INTEGER) AS snap, obj, count(*) AS n FROM hist GROUP BY ALL"))
def _(spark, d):
    rows, t = token_candidates(spark, d)
    return buddies.expand(rows, buddies.index(t)).groupBy("start_snap", "snap", "obj").agg(F.count(F.lit(1)).alias("n"))


@query("supplier_buddy_clusters", sql.query(sql.supplier_drift(), sql.clusters(EPS, MIN_PTS), select=CLUSTERS))
def _(spark, d):
    return buddies.clusters(tracked(spark, d, view=views.supplier_drift, epoch=30), EPS, MIN_PTS)


@query("unchanged_buddies")
def _(spark, d):
    """snap, tok, size: buddies with the same members as a snapshot before."""
    t = tracked(spark, d)
    b = t.groupBy("snap", buddies.token("bid", "since", "epoch").alias("tok")).agg(F.first("size").alias("size"), F.first("since").alias("since"))
    return b.where("since < snap").select("snap", "tok", "size")
