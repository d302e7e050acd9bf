"""Queries of loose companions and of the baselines."""

from __future__ import annotations

from pyspark.sql import functions as F

from comove.operators import baselines
from comove.operators import loose as ops
from comove.operators.base import cut
from comove.plans import oracles as sql
from comove.plans.catalogue import query
from comove.plans.planar import COMP, EPS, MIN_DUR, MIN_PTS, MIN_SIZE, TEAM_CLU, team_clusters
from comove.sources import positions as views

STRICT = sql.query(*TEAM_CLU, sql.windows(MIN_SIZE, MIN_DUR), select=COMP)
SPARSE_CLU = (sql.team_walk(fill="none"), sql.clusters(EPS, MIN_PTS))


def sparse_clusters(spark, d):
    from comove.operators import density

    return cut(density.cluster(views.team_walk(spark, d, fill="none"), EPS, MIN_PTS), "sparse")


AWAY = tuple(range(7))
for _away in AWAY:
    query(f"companions_loose_{_away}", STRICT if _away == 0 else None)(lambda spark, d, a=_away: ops.discover(cut(team_clusters(spark, d), "clusters"), MIN_SIZE, MIN_DUR, a, "basic"))


def loose_clusters(spark, d, view, method: str, away: int):
    """Clusters for a loose method: by density, or by buddies that wait for strays."""
    from comove.operators import buddies, density

    if method != "buddy":
        return cut(density.cluster(view(spark, d), EPS, MIN_PTS), "clusters")
    return cut(buddies.clusters(cut(buddies.track(view(spark, d), EPS, max_away=away), "loose-buddies"), EPS, MIN_PTS), "buddy-clusters")


@query("companions_loose_buddy", "SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS more")
def _(spark, d):
    """How loose companions by loose buddies differ from those by density: not at all."""
    own = cut(ops.discover(loose_clusters(spark, d, views.team_walk, "buddy", 2), MIN_SIZE, MIN_DUR, 2, "closed"), "loose-own")
    plain = cut(ops.discover(loose_clusters(spark, d, views.team_walk, "closed", 2), MIN_SIZE, MIN_DUR, 2, "closed"), "loose-plain")
    missing, more = plain.exceptAll(own).agg(F.count(F.lit(1)).alias("missing")), own.exceptAll(plain).agg(F.count(F.lit(1)).alias("more"))
    return missing.crossJoin(more)  # one row each


@query("companions_loose_closed")
def _(spark, d):
    return ops.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, 1, "closed")


@query("companions_loose_strict_closed", sql.query(*TEAM_CLU, sql.windows(MIN_SIZE, MIN_DUR, True), select=COMP))
def _(spark, d):
    return ops.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, 0, "closed")


@query("companions_loose_together")
def _(spark, d):
    return ops.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, 1, "closed", "together")


@query("companions_loose_majority")
def _(spark, d):
    return ops.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, 2, "closed", anchor="majority")


@query("companions_loose_sparse")
def _(spark, d):
    return ops.discover(sparse_clusters(spark, d), MIN_SIZE, 5, 1, "closed")


@query("loose_check")
def _(spark, d):
    """ok, n: loose companions whose members were never away too long."""
    clu = cut(team_clusters(spark, d), "clusters")
    comp = ops.discover(clu, MIN_SIZE, MIN_DUR, 1, "closed", anchor="majority")
    return ops.is_loose_companion(comp, clu, 1).groupBy("ok").agg(F.count(F.lit(1)).alias("n"))


@query("loose_space")
def _(spark, d):
    """Candidates and objects after each snapshot, by the absences allowed."""
    clu = cut(team_clusters(spark, d), "clusters")
    basic, closed = (ops.space(clu, MIN_SIZE, AWAY, m, "majority").withColumn("method", F.lit(m)) for m in ("basic", "closed"))
    return basic.unionByName(closed)


@query("swarms_closed")
def _(spark, d):
    return baselines.swarms(team_clusters(spark, d), MIN_SIZE, MIN_DUR)


@query("swarm_pairs", sql.query(*TEAM_CLU, select=f"SELECT a.obj AS a, b.obj AS b, count(*) AS n FROM clu a JOIN clu b ON a.snap = b.snap AND a.cid = b.cid AND a.obj < b.obj GROUP BY ALL HAVING count(*) >= {MIN_DUR}"))
def _(spark, d):
    return baselines.pair_support(team_clusters(spark, d), MIN_DUR)


@query("segment_clusters")
def _(spark, d):
    return baselines.segment_clusters(views.team_walk(spark, d), 60.0, 3)


DISCS = sql.pairs(EPS) + f""",
held AS (SELECT a AS hub, b AS obj, snap, lead(snap, 2) OVER (PARTITION BY a, b ORDER BY snap) AS last FROM near),
comp AS (SELECT DISTINCT start_snap, CAST(start_snap + 2 AS INTEGER) AS end_snap, 3 AS duration, size, members FROM (
  SELECT snap AS start_snap, CAST(count(*) AS INTEGER) AS size, {sql.MEMBERS} AS members FROM held WHERE last = snap + 2 GROUP BY hub, snap HAVING count(*) >= {MIN_SIZE}))"""


@query("disc_groups", sql.query(sql.team_walk(), DISCS, select=COMP))
def _(spark, d):
    return baselines.disc_groups(views.team_walk(spark, d), EPS, MIN_SIZE, 3)
