"""Queries of clustering, candidates and their costs in the plane."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from comove.operators import candidates as cand
from comove.operators import density, measures
from comove.operators.base import cut
from comove.plans import oracles as sql
from comove.plans.catalogue import query
from comove.sources import positions as views

#: Planar defaults of the stand-in views.
EPS, MIN_PTS, MIN_SIZE, MIN_DUR = 25, 3, 5, 10

def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Companions of small planted teams, as they first qualify."""
    pos = views.team_walk(spark, sf_dir, team_size=5)
    return cand.discover(density.cluster(pos, EPS, MIN_PTS), min_size=3, min_dur=5)


def team_clusters(spark: SparkSession, sf_dir: str, mode: str = "grouped") -> DataFrame:
    return density.cluster(views.team_walk(spark, sf_dir), EPS, MIN_PTS, mode)


POSITIONS = "SELECT snap, obj, x, y FROM pos"
CLUSTERS = "SELECT CAST(snap AS INTEGER) AS snap, obj, cid FROM clu"
COMP = f"SELECT {sql.COMP_COLUMNS} FROM comp"
TEAM_CLU = (sql.team_walk(), sql.clusters(EPS, MIN_PTS))

for _name, _view, _sql in (
    ("team_walk_positions", views.team_walk, sql.team_walk()), ("raw_plane_positions", views.raw_plane, sql.raw_plane()),
    ("supplier_drift_positions", views.supplier_drift, sql.supplier_drift()), ("part_drift_positions", views.part_drift, sql.part_drift()),
):
    query(_name, sql.query(_sql, select=POSITIONS))(_view)


@query("team_walk_sparse_positions", sql.query(sql.team_walk(fill="none"), select=POSITIONS))
def _(spark, d):
    return views.team_walk(spark, d, fill="none")


@query("snapshot_carry_forward", sql.query(sql.event_days(), sql._carry(["cents", "kind"]), select="SELECT obj, CAST(snap AS INTEGER) AS snap, seen, cents, kind FROM carry WHERE cents IS NOT NULL"))
def _(spark, d):
    return views.carried(views.event_days(spark, d), ["cents", "kind"]).select("obj", F.col("snap").cast("int").alias("snap"), "seen", "cents", "kind")


NEAR = "SELECT snap, a, b, d2 FROM near"


@query("eps_neighbors_bruteforce", sql.query(sql.team_walk(), sql.pairs(EPS), select=NEAR))
def _(spark, d):
    return density.neighbors_bruteforce(views.team_walk(spark, d), EPS)


@query("eps_neighbors_grid", sql.query(sql.team_walk(), sql.pairs(EPS), select=NEAR))
def _(spark, d):
    return density.neighbors_grid(views.team_walk(spark, d), EPS)


@query("core_objects", sql.query(sql.team_walk(), sql.pairs(EPS), select=f"SELECT snap, a AS obj, count(*) AS n FROM near GROUP BY snap, a HAVING count(*) >= {MIN_PTS}"))
def _(spark, d):
    return density.core_objects(density.neighbors_grid(views.team_walk(spark, d), EPS), MIN_PTS)


@query("direct_density_edges", sql.query(*TEAM_CLU, select="SELECT n.snap, n.a, n.b FROM near n SEMI JOIN core c ON c.snap = n.snap AND c.obj = n.a"))
def _(spark, d):
    edges = density.neighbors_grid(views.team_walk(spark, d), EPS)
    return density.direct_edges(edges, density.core_objects(edges, MIN_PTS)).select("snap", "a", "b")


for _name, _mode in (("density_clusters", "relational"), ("density_clusters_grouped", "grouped"), ("density_clusters_bruteforce", "bruteforce")):
    query(_name, sql.query(*TEAM_CLU, select=CLUSTERS))(lambda spark, d, m=_mode: team_clusters(spark, d, m))


@query("noise_objects", sql.query(*TEAM_CLU, select="SELECT snap, obj FROM pos ANTI JOIN clu USING (snap, obj)"))
def _(spark, d):
    pos = views.team_walk(spark, d)
    return density.noise(pos, density.cluster(pos, EPS, MIN_PTS, "grouped"))


@query("raw_plane_clusters", sql.query(sql.raw_plane(), sql.clusters(2000, MIN_PTS), select=CLUSTERS))
def _(spark, d):
    return density.cluster(views.raw_plane(spark, d), 2000, MIN_PTS)


@query("raw_plane_companions", sql.query(sql.raw_plane(), sql.clusters(2000, MIN_PTS), sql.windows(3, 2), select=COMP))
def _(spark, d):
    return cand.discover(density.cluster(views.raw_plane(spark, d), 2000, MIN_PTS), 3, 2)


@query("supplier_drift_clusters", sql.query(sql.supplier_drift(), sql.clusters(EPS, MIN_PTS), select=CLUSTERS))
def _(spark, d):
    return density.cluster(views.supplier_drift(spark, d), EPS, MIN_PTS)


@query("part_drift_core_objects", sql.query(sql.part_drift(), sql.pairs(EPS), select=f"SELECT snap, a AS obj, count(*) AS n FROM near GROUP BY snap, a HAVING count(*) >= {MIN_PTS}"))
def _(spark, d):
    return density.core_counts(views.part_drift(spark, d), EPS, MIN_PTS)


@query("companions_basic", sql.query(*TEAM_CLU, sql.history(MIN_SIZE), sql.reported(MIN_DUR), select=COMP))
def _(spark, d):
    return cand.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, report="every")


@query("companions_basic_first", sql.query(*TEAM_CLU, sql.windows(MIN_SIZE, MIN_DUR), select=COMP))
def _(spark, d):
    return cand.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR)


@query("companions_basic_maximal", sql.query(*TEAM_CLU, sql.history(MIN_SIZE), sql.reported(MIN_DUR), sql.MAXIMAL, select=f"SELECT {sql.COMP_COLUMNS} FROM most"))
def _(spark, d):
    return cand.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, report="maximal")


@query("companions_closed", sql.query(*TEAM_CLU, sql.history(MIN_SIZE, True), sql.reported(MIN_DUR), select=COMP))
def _(spark, d):
    return cand.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, "closed", "every")


@query("companions_closed_first", sql.query(*TEAM_CLU, sql.windows(MIN_SIZE, MIN_DUR, True), select=COMP))
def _(spark, d):
    return cand.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, "closed")


@query("companions_closed_full", sql.query(*TEAM_CLU, sql.history(MIN_SIZE, True), sql.FULL, sql.reported(MIN_DUR, "kept"), select=COMP))
def _(spark, d):
    return cand.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, "closed_full", "every")


SUPPLIER_CLU = (sql.supplier_drift(), sql.clusters(EPS, MIN_PTS))


@query("supplier_companions_basic", sql.query(*SUPPLIER_CLU, sql.windows(MIN_SIZE, MIN_DUR), select=COMP))
def _(spark, d):
    return cand.discover(density.cluster(views.supplier_drift(spark, d), EPS, MIN_PTS), MIN_SIZE, MIN_DUR)


@query("supplier_companions_closed", sql.query(*SUPPLIER_CLU, sql.windows(MIN_SIZE, MIN_DUR, True), select=COMP))
def _(spark, d):
    return cand.discover(density.cluster(views.supplier_drift(spark, d), EPS, MIN_PTS), MIN_SIZE, MIN_DUR, "closed")


@query("closed_starts", sql.query(*TEAM_CLU, sql.sized(MIN_SIZE), sql.STARTS, select="SELECT CAST(snap AS INTEGER) AS snap, cid FROM starts"))
def _(spark, d):
    return cand.closed_starts(team_clusters(spark, d), MIN_SIZE)


SPACE = "SELECT CAST(snap AS INTEGER) AS snap, count(DISTINCT (start_snap, path)) AS candidates, count(*) AS objects FROM hist GROUP BY snap"
CROSSED = """SELECT CAST(c.snap AS INTEGER) AS snap, CAST(c.c * coalesce(r.r, 0) AS BIGINT) AS intersections FROM (SELECT snap, count(DISTINCT cid) AS c FROM clu GROUP BY snap) c
LEFT JOIN (SELECT snap + 1 AS snap, count(DISTINCT (start_snap, path)) AS r FROM hist GROUP BY 1) r USING (snap)"""
VISITS = f"""
r0 AS (SELECT snap + 1 AS snap, start_snap, path, count(*) AS size FROM hist GROUP BY ALL),
c0 AS (SELECT DISTINCT snap, cid FROM clu),
both0 AS (SELECT r0.snap, r0.start_snap, r0.path, r0.size, c0.cid, coalesce(o.n, 0) AS n FROM r0 JOIN c0 USING (snap)
  LEFT JOIN (SELECT h.snap + 1 AS snap, h.start_snap, h.path, u.cid, count(*) AS n FROM hist h JOIN clu u ON u.snap = h.snap + 1 AND u.obj = h.obj GROUP BY ALL) o USING (snap, start_snap, path, cid)),
left0 AS (SELECT *, size - coalesce(sum(n) OVER (PARTITION BY snap, start_snap, path ORDER BY cid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS rest FROM both0),
visits AS (SELECT snap, count(*) AS v FROM left0 WHERE rest >= {MIN_SIZE} GROUP BY snap)"""
VISITED = "SELECT CAST(c.snap AS INTEGER) AS snap, CAST(coalesce(v, 0) AS BIGINT) AS intersections FROM (SELECT DISTINCT snap FROM clu) c LEFT JOIN visits USING (snap)"


def team_history(spark, d, closed: bool) -> tuple[DataFrame, DataFrame]:
    clu = cut(team_clusters(spark, d), "clusters")
    return cut(cand.history(clu, MIN_SIZE, cand.closed_starts(clu, MIN_SIZE) if closed else None), "history"), clu


for _closed, _suffix in ((False, "basic"), (True, "closed")):
    _h = sql.history(MIN_SIZE, _closed)
    query(f"candidate_space_{_suffix}", sql.query(*TEAM_CLU, _h, select=SPACE))(lambda spark, d, c=_closed: cand.candidate_space(team_history(spark, d, c)[0]))
    query(f"intersections_{_suffix}", sql.query(*TEAM_CLU, _h, select=CROSSED))(lambda spark, d, c=_closed: cand.intersections(*team_history(spark, d, c)))
    query("intersections_smart" + ("_closed" if _closed else ""), sql.query(*TEAM_CLU, _h, VISITS, select=VISITED))(lambda spark, d, c=_closed: cand.smart_intersections(*team_history(spark, d, c), MIN_SIZE))


@query("peak_space", sql.query(*TEAM_CLU, sql.history(MIN_SIZE), select=f"SELECT max(objects) AS peak_objects, max(candidates) AS peak_candidates FROM ({SPACE})"))
def _(spark, d):
    return measures.peak_space(cand.candidate_space(team_history(spark, d, False)[0]))
