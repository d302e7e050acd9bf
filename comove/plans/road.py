"""Queries on roads."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.operators import buddies, density
from comove.operators import candidates as cand
from comove.operators import roads as ops
from comove.operators.base import cut
from comove.plans import oracles as sql
from comove.plans.catalogue import query
from comove.plans.planar import COMP
from comove.sources import roads as src

EPS, MIN_SIZE, MIN_DUR = 350, 5, 5

NODES = """
w AS (SELECT CASE WHEN count(*) <= 200 THEN 20 WHEN count(*) <= 2000 THEN 50 ELSE 150 END AS w, count(*) AS n FROM part),
node AS (SELECT p_partkey AS node, p_partkey % w * 100 AS x, p_partkey // w * 100 AS y FROM part, w)"""
EDGES = """
edge AS (SELECT p_partkey * 2 AS edge, p_partkey AS src, p_partkey + 1 AS dst, CAST(100 + p_size % 7 * 5 AS BIGINT) AS len, false AS oneway FROM part, w WHERE p_size % 3 <> 0 AND p_partkey % w < w - 1 AND p_partkey + 1 < n
  UNION ALL SELECT p_partkey * 2 + 1, p_partkey, p_partkey + w, CAST(100 + p_size % 5 * 5 AS BIGINT), false FROM part, w WHERE p_size % 3 <> 1 AND p_partkey + w < n),
arc AS (SELECT src, dst, len FROM edge UNION ALL SELECT dst, src, len FROM edge)"""
FLEET = sql.event_days() + "," + sql._carry(["cents", "kind"]) + """,
pos AS (SELECT CAST(snap AS INTEGER) AS snap, obj, (obj // 10 * 5 % (n // w)) * w + (snap + obj // 10 * 7 + cents % 2) % w AS node, (snap + obj // 10 * 7 + cents % 2) % w * 100 AS x, (obj // 10 * 5 % (n // w)) * 100 AS y,
  (snap + obj // 10 * 7 + cents % 2) % w * 100 + cents % 100 AS px, (obj // 10 * 5 % (n // w)) * 100 + cents // 100 % 21 AS py FROM carry, w WHERE cents IS NOT NULL)"""


def distances(cutoff: int) -> str:
    return f"""
hop AS (SELECT DISTINCT node AS a, node AS b, CAST(0 AS BIGINT) AS d FROM pos UNION SELECT h.a, c.dst, h.d + c.len FROM hop h JOIN arc c ON c.src = h.b WHERE h.d + c.len <= {cutoff}),
dist AS (SELECT a, b, min(d) AS d FROM hop GROUP BY a, b)"""


def clusters(min_size: int) -> str:
    return """
link AS (SELECT p.snap, p.obj AS a, q.obj AS b FROM pos p JOIN dist ON dist.a = p.node JOIN pos q ON q.snap = p.snap AND q.node = dist.b WHERE p.obj <> q.obj),""" + sql.propagate("link", "pos") + f""",
clu AS (SELECT snap, obj, label AS cid FROM (SELECT *, count(*) OVER (PARTITION BY snap, label) AS n FROM lab) WHERE n >= {min_size})"""


ROAD = (NODES, EDGES, FLEET)
ROAD_CLU = (*ROAD, distances(EPS), clusters(MIN_SIZE))
CLU = "SELECT CAST(snap AS INTEGER) AS snap, obj, cid FROM clu"


@query("road_nodes", sql.query(NODES, select="SELECT * FROM node"))
def _(spark, d):
    return src.road_nodes(spark, d)


@query("road_edges", sql.query(NODES, EDGES, select="SELECT * FROM edge"))
def _(spark, d):
    return src.road_edges(spark, d)


@query("fleet_positions", sql.query(*ROAD, select="SELECT * FROM pos"))
def _(spark, d):
    return src.fleet(spark, d)


def pairs_table(spark, d):
    pos = src.fleet(spark, d)
    return pos, ops.bounded_distances(pos.select("node"), src.arcs(src.road_edges(spark, d)), EPS)


@query("road_distance_bounded", sql.query(*ROAD, distances(EPS), select="SELECT a, b, d FROM dist"))
def _(spark, d):
    return pairs_table(spark, d)[1]


MATCHED = """
seg AS (SELECT e.*, a.x AS x1, a.y AS y1, b.x AS x2, b.y AS y2 FROM edge e JOIN node a ON a.node = e.src JOIN node b ON b.node = e.dst),
tried AS (SELECT p.snap, p.obj, s.edge, s.len, s.x1, s.y1, s.x2, s.y2, p.px, p.py,
  greatest(0.0, least(1.0, CAST((p.px - s.x1) * (s.x2 - s.x1) + (p.py - s.y1) * (s.y2 - s.y1) AS DOUBLE) / ((s.x2 - s.x1) * (s.x2 - s.x1) + (s.y2 - s.y1) * (s.y2 - s.y1)))) AS t
  FROM pos p JOIN seg s ON p.px BETWEEN least(s.x1, s.x2) - 100 AND greatest(s.x1, s.x2) + 100 AND p.py BETWEEN least(s.y1, s.y2) - 100 AND greatest(s.y1, s.y2) + 100),
scored AS (SELECT snap, obj, edge, CAST(round(t * len) AS BIGINT) AS off, round((px - (x1 + t * (x2 - x1))) ^ 2 + (py - (y1 + t * (y2 - y1))) ^ 2, 6) AS d2 FROM tried),
matched AS (SELECT snap, obj, edge, off, d2 FROM (SELECT *, row_number() OVER (PARTITION BY snap, obj ORDER BY d2, edge, off) AS r FROM scored WHERE d2 <= 10000) WHERE r = 1)"""

@query("map_match_nearest", sql.query(*ROAD, MATCHED, select="SELECT * FROM matched"))
def _(spark, d):
    return ops.nearest_segment(src.fleet(spark, d), src.road_nodes(spark, d), src.road_edges(spark, d), 100)


for _name, _pre in (("road_clusters_exhaustive", False), ("road_clusters_filtered", True)):
    query(_name, sql.query(*ROAD_CLU, select=CLU))(lambda spark, d, p=_pre: ops.cluster(*pairs_table(spark, d), EPS, MIN_SIZE, p))


def searched(spark, d, method: str, min_size: int = MIN_SIZE):
    """Clusters by search over the graph: exhaustive, filtered or buddy."""
    g = (ops.graph if method == "exhaustive" else ops.network)(*road_tables(spark, d))
    pos = cut(src.fleet(spark, d), "fleet")
    found = ops.cluster_buddies(pos, g, EPS, min_size) if method == "buddy" else ops.cluster_searching(pos, g, EPS, min_size, method == "filtered")
    return cut(found, f"road-{method}")


@query("road_clusters_search", sql.query(*ROAD_CLU, select=CLU))
def _(spark, d):
    return searched(spark, d, "filtered").where("cid is not null").select("snap", "obj", "cid")


@query("road_buddy_clusters", sql.query(*ROAD_CLU, select=CLU))
def _(spark, d):
    return searched(spark, d, "buddy").where("cid is not null").select("snap", "obj", "cid")


def road_tables(spark, d) -> tuple[DataFrame, DataFrame]:
    return src.road_nodes(spark, d), src.arcs(src.road_edges(spark, d))


def road_clusters(spark, d, method: str, min_size: int = MIN_SIZE, tables: tuple[DataFrame, DataFrame] | None = None) -> tuple[DataFrame, DataFrame | None]:
    """Clusters as a method makes them, and road buddies where it has them: basic and
    closed look up every pair, filtered those that are near in the plane; buddy
    searches by road buddies, where every worker can hold the graph.  ``tables``: what
    ``pairs_table`` gives, if it is there already."""
    if method == "buddy" and ops.fits(*road_tables(spark, d)):
        t = searched(spark, d, "buddy", min_size)
        return t.where("cid is not null").select("snap", "obj", "cid"), t
    pos, table = tables or pairs_table(spark, d)
    clu = ops.cluster(pos, table, EPS, min_size, prefilter=method in ("filtered", "buddy"))
    # the index works with any buddies: those of the plane, if the roads are too many
    return clu, buddies.track(pos.select("snap", "obj", "x", "y"), EPS) if method == "buddy" else None


def road_companions(clu: DataFrame, t: DataFrame | None, method: str, min_size: int, min_dur: int) -> DataFrame:
    if method == "buddy":
        return buddies.discover(clu, t, min_size, min_dur)
    return cand.discover(clu, min_size, min_dur, "basic" if method == "basic" else "closed")


METHODS = ("basic", "closed", "filtered", "buddy")
for _method in METHODS:

    def _companions(spark, d, method=_method):
        clu, t = road_clusters(spark, d, method)
        return road_companions(cut(clu, "road-clusters"), t, method, MIN_SIZE, MIN_DUR)

    query(f"companions_road_{_method}", sql.query(*ROAD_CLU, sql.windows(MIN_SIZE, MIN_DUR, _method != "basic"), select=COMP))(_companions)


@query("road_filtered_share", sql.query(*ROAD, distances(EPS), f"""
pairsn AS (SELECT snap, count(*) * (count(*) - 1) // 2 AS pairs FROM pos GROUP BY snap),
planar AS (SELECT p.snap, p.obj AS a, q.obj AS b, p.node AS na, q.node AS nb FROM pos p JOIN pos q ON p.snap = q.snap AND p.obj < q.obj AND (p.x - q.x) ** 2 + (p.y - q.y) ** 2 <= {EPS * EPS}),
counted AS (SELECT planar.snap, count(*) AS tested, count(d) AS connected FROM planar LEFT JOIN dist ON dist.a = na AND dist.b = nb GROUP BY planar.snap)""",
    select="SELECT CAST(snap AS INTEGER) AS snap, pairs, coalesce(tested, 0) AS tested, coalesce(connected, 0) AS connected, CASE WHEN pairs > 0 THEN round(1 - coalesce(tested, 0) / pairs, 6) END AS pruned FROM pairsn LEFT JOIN counted USING (snap)"))
def _(spark, d):
    return ops.filtered_share(*pairs_table(spark, d), EPS)


LANES = """
lane AS (SELECT p_partkey * 2 AS edge, CASE WHEN p_partkey // w % 2 = 1 THEN p_partkey + 1 ELSE p_partkey END AS src, CASE WHEN p_partkey // w % 2 = 1 THEN p_partkey ELSE p_partkey + 1 END AS dst, CAST(100 + p_size % 7 * 5 AS BIGINT) AS len, true AS oneway FROM part, w WHERE p_size % 3 <> 0 AND p_partkey % w < w - 1 AND p_partkey + 1 < n
  UNION ALL SELECT p_partkey * 2 + 1, p_partkey, p_partkey + w, CAST(100 + p_size % 5 * 5 AS BIGINT), false FROM part, w WHERE p_size % 3 <> 1 AND p_partkey + w < n),
arc AS (SELECT src, dst, len FROM lane UNION ALL SELECT dst, src, len FROM lane WHERE NOT oneway)"""
LANE_EPS = 800
LANE_CLU = (NODES, LANES, FLEET, distances(LANE_EPS), f"""
link AS (SELECT p.snap, p.obj AS a, q.obj AS b FROM pos p JOIN dist f ON f.a = p.node JOIN pos q ON q.snap = p.snap AND q.node = f.b JOIN dist r ON r.a = q.node AND r.b = p.node WHERE p.obj <> q.obj),""" + sql.propagate("link", "pos") + f"""
,
clu AS (SELECT snap, obj, label AS cid FROM (SELECT *, count(*) OVER (PARTITION BY snap, label) AS n FROM lab) WHERE n >= {MIN_SIZE})""")


def lane_clusters(spark, d) -> DataFrame:
    pos = src.fleet(spark, d)
    table = ops.bounded_distances(pos.select("node"), src.arcs(src.road_edges(spark, d, oneway=True)), LANE_EPS)
    return ops.cluster(pos, table, LANE_EPS, MIN_SIZE, directed=True)


@query("road_oneway_clusters", sql.query(*LANE_CLU, select=CLU))
def _(spark, d):
    """Direction-aware clusters: both ways between two vehicles must be short."""
    return lane_clusters(spark, d)


@query("companions_road_oneway", sql.query(*LANE_CLU, sql.windows(MIN_SIZE, MIN_DUR, True), select=COMP))
def _(spark, d):
    return cand.discover(cut(lane_clusters(spark, d), "lanes"), MIN_SIZE, MIN_DUR, "closed")


OFFSETS = f"""
placed AS (SELECT m.snap, m.obj, m.off, e.src, e.dst, e.len FROM matched m JOIN edge e USING (edge)),
near AS (SELECT a.snap, a.obj AS a, b.obj AS b, a.src AS a_src, a.dst AS a_dst, a.off AS a_off, a.len AS a_len, b.src AS b_src, b.dst AS b_dst, b.off AS b_off, b.len AS b_len
  FROM placed a JOIN placed b ON a.snap = b.snap AND a.obj < b.obj JOIN pos p ON p.snap = a.snap AND p.obj = a.obj JOIN pos q ON q.snap = b.snap AND q.obj = b.obj AND (p.px - q.px) ** 2 + (p.py - q.py) ** 2 <= {EPS * EPS}),
hops AS (SELECT DISTINCT n AS a, n AS b, CAST(0 AS BIGINT) AS d FROM (SELECT src AS n FROM placed UNION SELECT dst FROM placed) UNION SELECT h.a, c.dst, h.d + c.len FROM hops h JOIN arc c ON c.src = h.b WHERE h.d + c.len <= {EPS}),
reach AS (SELECT a, b, min(d) AS d FROM hops GROUP BY a, b),
ways AS (SELECT snap, near.a, near.b, d + a_off + b_off AS d FROM near JOIN reach ON reach.a = a_src AND reach.b = b_src
  UNION ALL SELECT snap, near.a, near.b, d + a_off + b_len - b_off FROM near JOIN reach ON reach.a = a_src AND reach.b = b_dst
  UNION ALL SELECT snap, near.a, near.b, d + a_len - a_off + b_off FROM near JOIN reach ON reach.a = a_dst AND reach.b = b_src
  UNION ALL SELECT snap, near.a, near.b, d + a_len - a_off + b_len - b_off FROM near JOIN reach ON reach.a = a_dst AND reach.b = b_dst
  UNION ALL SELECT snap, a, b, abs(a_off - b_off) FROM near WHERE a_src = b_src AND a_dst = b_dst)"""


@query("road_distance_offsets", sql.query(*ROAD, MATCHED, OFFSETS, select=f"SELECT CAST(snap AS INTEGER) AS snap, a, b, min(d) AS d FROM ways GROUP BY snap, a, b HAVING min(d) <= {EPS}"))
def _(spark, d):
    """Network distance between matched places on segments, of pairs near in the plane."""
    pos, edges = src.fleet(spark, d), src.road_edges(spark, d)
    at = cut(ops.nearest_segment(pos, src.road_nodes(spark, d), edges, 100).join(edges.select("edge", "src", "dst", "len"), "edge").select("snap", "obj", "src", "dst", "len", "off"), "matched")
    side = lambda p: at.select("snap", F.col("obj").alias(p), *[F.col(c).alias(f"{p}_{c}") for c in ("src", "dst", "len", "off")])
    near = density.pairs_grid(pos.select("snap", "obj", F.col("px").alias("x"), F.col("py").alias("y")), EPS).select("snap", F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b"))
    pairs = near.join(side("a"), ["snap", "a"]).join(side("b"), ["snap", "b"])
    ends = at.select(F.explode(F.array("src", "dst")).alias("node"))
    table = ops.bounded_distances(ends, src.arcs(edges), EPS)
    return ops.netd(pairs, table).where(F.col("d") <= EPS).select("snap", "a", "b", "d")


@query("road_nodes_accessed")
def _(spark, d):
    """method, snap, nodes settled by searches.  The exhaustive one looks for every object
    of a snapshot and is meant for small graphs."""
    out = None
    for method in ("exhaustive", "filtered", "buddy"):
        per = ops.nodes_accessed(searched(spark, d, method)).select(F.lit(method).alias("method"), "snap", "nodes")
        out = per if out is None else out.unionByName(per)
    return out


@query("road_oneway_edges", sql.query(NODES, LANES, select="SELECT edge, src, dst, len FROM lane WHERE oneway"))
def _(spark, d):
    return src.road_edges(spark, d, oneway=True).where("oneway").select("edge", "src", "dst", "len")
