"""Experiment sweeps: how results and costs move with each parameter."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from comove.operators import baselines, buddies, density, measures
from comove.operators import candidates as cand
from comove.operators import loose as loose_ops
from comove.operators import roads as road_ops
from comove.operators.base import cut
from comove.plans import oracles as sql
from comove.plans import road
from comove.plans.catalogue import query
from comove.plans.buddy import found
from comove.plans.loose import loose_clusters
from comove.plans.planar import EPS, MIN_DUR, MIN_PTS, MIN_SIZE, SUPPLIER_CLU, TEAM_CLU, team_clusters
from comove.sources import positions as views
from comove.sources import roads as road_src

SIZES, DURATIONS, AWAY = (5, 8, 10, 15, 20, 25, 30, 40), (3, 5, 8, 10, 12, 15), tuple(range(7))
TEAM_SIZES, ROAD_SIZES, ROAD_DURATIONS = (4, 5, 8, 10, 12, 15), (5, 8, 10, 15, 20), (3, 5, 8, 11, 15)


def stacked(rows: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, rows)


def _counted(comp: DataFrame, **labels) -> DataFrame:
    return comp.agg(F.count(F.lit(1)).alias("companions"), F.coalesce(F.sum("size"), F.lit(0)).cast("long").alias("objects")).select(*[F.lit(v).alias(k) for k, v in labels.items()], "companions", "objects")


def _sweep_sql(name: str, values, ctes: tuple[str, ...], methods: tuple[str, ...], make) -> str:
    """One WITH query a value and method, stacked; all methods but basic have closed starts."""
    parts = []
    for v in values:
        for method in methods:
            own = sql.query(*ctes, sql.windows(*make(v), method != "basic"), select="SELECT size FROM comp")
            parts.append(f"SELECT {v} AS {name}, '{method}' AS method, count(*) AS companions, CAST(coalesce(sum(size), 0) AS BIGINT) AS objects FROM ({own})")
    return " UNION ALL ".join(parts)


def supplier_clusters(spark, d) -> DataFrame:
    return cut(density.cluster(views.supplier_drift(spark, d), EPS, MIN_PTS), "supplier-clusters")


PLANAR = ("basic", "closed", "buddy")


def planar(clu: DataFrame, t: DataFrame, method: str, min_size: int, min_dur: int) -> DataFrame:
    if method == "buddy":
        return buddies.discover(clu, t, min_size, min_dur)
    return cand.discover(clu, min_size, min_dur, method)


def supplier_sweep(spark, d, values, make, name: str) -> DataFrame:
    t, clu = found(spark, d, view=views.supplier_drift)
    return stacked([_counted(planar(clu, t, m, *make(v)), **{name: v, "method": m}) for v in values for m in PLANAR])


@query("sweep_min_size", _sweep_sql("min_size", SIZES, SUPPLIER_CLU, PLANAR, lambda v: (v, MIN_DUR)))
def _(spark, d):
    return supplier_sweep(spark, d, SIZES, lambda v: (v, MIN_DUR), "min_size")


@query("sweep_min_dur", _sweep_sql("min_dur", DURATIONS, SUPPLIER_CLU, PLANAR, lambda v: (MIN_SIZE, v)))
def _(spark, d):
    return supplier_sweep(spark, d, DURATIONS, lambda v: (MIN_SIZE, v), "min_dur")


@query("sweep_max_away")
def _(spark, d):
    """Loose companions of suppliers by the absences allowed; buddies wait for the longest."""
    every = spark.createDataFrame([(v, m) for v in AWAY for m in PLANAR], "max_away int, method string")
    found = loose_by_method(spark, d, views.supplier_drift, MIN_DUR).groupBy("max_away", "method").agg(F.count(F.lit(1)).alias("companions"), F.sum("size").cast("long").alias("objects"))
    return every.join(found, ["max_away", "method"], "left").na.fill(0)


def loose_by_method(spark, d, view, min_dur: int) -> DataFrame:
    """max_away, method and Comp of the three loose methods."""
    out = []
    for m in PLANAR:
        clu = loose_clusters(spark, d, view, m, max(AWAY))
        out.append(loose_ops.sweep(clu, MIN_SIZE, min_dur, AWAY, "basic" if m == "basic" else "closed", anchor="majority").withColumn("method", F.lit(m)))
    return cut(stacked(out), "loose-sweep")


@query("sweep_buddy_radius")
def _(spark, d):
    """Buddies, their size, how many stay unchanged and what is pruned, by radius cap."""
    pos, out = cut(views.team_walk(spark, d), "positions"), []
    for part in (10, 5, 4, 3, 2):
        t = cut(buddies.track(pos, EPS, cap=EPS / part), "buddies")
        s = buddies.stats(t).agg(F.sum("buddies").alias("buddies"), F.round(F.avg("mean_size"), 6).alias("mean_size"), F.sum("unchanged").alias("unchanged"))
        c = buddies.costs(t, EPS, MIN_PTS).agg(F.sum("tested").alias("tested"), F.round(F.avg("pruned"), 6).alias("pruned"))
        out.append(s.crossJoin(c).select(F.lit(part).alias("cap_divisor"), "*"))  # one row each
    return stacked(out)


ACCURACY = """
truth AS (SELECT obj // 10 AS team, obj FROM (SELECT DISTINCT user_id AS obj FROM events WHERE user_id IS NOT NULL)),
tsize AS (SELECT team, count(*) AS team_size FROM truth GROUP BY team),
sets AS (SELECT DISTINCT members, len(string_split(members, ',')) AS size FROM comp),
rowsm AS (SELECT members, size, CAST(unnest(string_split(members, ',')) AS BIGINT) AS obj FROM sets),
met AS (SELECT members, size, team, team_size, count(*) AS common FROM rowsm JOIN truth USING (obj) JOIN tsize USING (team) GROUP BY ALL),
hits AS (SELECT
  count(DISTINCT CASE WHEN common = size AND common = team_size THEN members END) AS correct_exact, count(DISTINCT CASE WHEN common = size AND common = team_size THEN team END) AS teams_exact,
  count(DISTINCT CASE WHEN 2 * common >= size + team_size - common THEN members END) AS correct_jaccard, count(DISTINCT CASE WHEN 2 * common >= size + team_size - common THEN team END) AS teams_jaccard,
  count(DISTINCT CASE WHEN common = size THEN members END) AS correct_contain, count(DISTINCT CASE WHEN common = size THEN team END) AS teams_contain FROM met)"""
ACCURATE = """SELECT retrieved, teams, correct_exact, teams_exact, correct_jaccard, teams_jaccard, correct_contain, teams_contain,
round(correct_exact / nullif(retrieved, 0), 6) AS precision_exact, round(correct_jaccard / nullif(retrieved, 0), 6) AS precision_jaccard, round(correct_contain / nullif(retrieved, 0), 6) AS precision_contain,
round(teams_exact / teams, 6) AS recall_exact, round(teams_jaccard / teams, 6) AS recall_jaccard, round(teams_contain / teams, 6) AS recall_contain
FROM hits, (SELECT count(*) AS retrieved FROM sets), (SELECT count(*) AS teams FROM tsize)"""


def scored(spark, d, comp: DataFrame, **labels) -> DataFrame:
    return measures.accuracy(comp, views.teams(spark, d)).select(*[F.lit(v).alias(k) for k, v in labels.items()], "*")


for _method, _closed in (("basic", False), ("closed", True)):
    query(f"precision_recall_{_method}", sql.query(*TEAM_CLU, sql.windows(MIN_SIZE, MIN_DUR, _closed), ACCURACY, select=ACCURATE))(
        lambda spark, d, m=_method: scored(spark, d, cand.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, m)))


@query("precision_recall_buddy", sql.query(*TEAM_CLU, sql.windows(MIN_SIZE, MIN_DUR, True), ACCURACY, select=ACCURATE))
def _(spark, d):
    t, clu = found(spark, d)
    return scored(spark, d, buddies.discover(clu, t, MIN_SIZE, MIN_DUR))


def segment_members(spark, d) -> DataFrame:
    seg = baselines.segment_clusters(views.team_walk(spark, d), 60.0, 3)
    return cut(seg.groupBy("cluster").agg(F.array_join(F.transform(F.array_sort(F.collect_set("obj")), lambda o: o.cast("string")), ",").alias("members")), "segments")


@query("precision_recall_swarm")
def _(spark, d):
    return scored(spark, d, baselines.swarms(team_clusters(spark, d), MIN_SIZE, MIN_DUR))


@query("precision_recall_segments")
def _(spark, d):
    return scored(spark, d, segment_members(spark, d))


def _accuracy_sql(name: str, values, make) -> str:
    parts = [f"SELECT {v} AS {name}, '{m}' AS method, * FROM ({sql.query(*TEAM_CLU, sql.windows(*make(v), m != 'basic'), ACCURACY, select=ACCURATE)})" for v in values for m in PLANAR]
    return " UNION ALL ".join(parts)


def accuracy_sweep(spark, d, values, make, name: str) -> DataFrame:
    t, clu = found(spark, d)
    return stacked([scored(spark, d, planar(clu, t, m, *make(v)), **{name: v, "method": m}) for v in values for m in PLANAR])


def baseline_accuracy(spark, d, values, make, name: str) -> DataFrame:
    """The two baselines; sub-trajectory clusters have no thresholds of size or time."""
    clu, seg = cut(team_clusters(spark, d), "clusters"), segment_members(spark, d)
    out = [scored(spark, d, baselines.swarms(clu, *make(v)), **{name: v, "method": "swarm"}) for v in values]
    return stacked(out + [scored(spark, d, seg, **{name: v, "method": "segments"}) for v in values])


by_size, by_dur = (lambda v: (v, MIN_DUR)), (lambda v: (MIN_SIZE, v))
query("accuracy_by_min_size", _accuracy_sql("min_size", TEAM_SIZES, by_size))(lambda spark, d: accuracy_sweep(spark, d, TEAM_SIZES, by_size, "min_size"))
query("accuracy_by_min_dur", _accuracy_sql("min_dur", DURATIONS, by_dur))(lambda spark, d: accuracy_sweep(spark, d, DURATIONS, by_dur, "min_dur"))
query("baseline_accuracy_by_min_size")(lambda spark, d: baseline_accuracy(spark, d, TEAM_SIZES, by_size, "min_size"))
query("baseline_accuracy_by_min_dur")(lambda spark, d: baseline_accuracy(spark, d, DURATIONS, by_dur, "min_dur"))


@query("accuracy_by_max_away")
def _(spark, d):
    """Precision and recall of the three methods on days with absences."""
    comp = loose_by_method(spark, d, lambda s, p: views.team_walk(s, p, fill="none"), 5)
    return stacked([scored(spark, d, comp.where((F.col("max_away") == v) & (F.col("method") == m)), max_away=v, method=m) for v in AWAY for m in PLANAR])


VIEWS = {"fleet": lambda spark, d: road_src.fleet(spark, d).select("snap", "obj", "x", "y"), "team": views.team_walk, "supplier": views.supplier_drift, "part": views.part_drift}
REACH = {"fleet": 150}


def measured(spark, d, name: str) -> tuple[DataFrame, int]:
    return cut(VIEWS[name](spark, d), f"view-{name}"), REACH.get(name, EPS)


def stepped(spark, pos: DataFrame, eps: int) -> tuple[list[tuple[str, str, float, int]], DataFrame, DataFrame]:
    """method, step, seconds, rows: every step is written, so that the next one reads it.
    And the clusters and buddies that the steps made."""
    out = []

    def step(method: str, name: str, make) -> DataFrame:
        held = []

        def run() -> DataFrame:
            held.append(cut(make(), f"step-{name}"))
            return held[-1]

        seconds, rows = measures.timed(run)
        out.append((method, name, seconds, rows))
        return held[-1]

    clu = step("closed", "clustering", lambda: density.cluster(pos, eps, MIN_PTS))
    step("closed", "intersection", lambda: cand.discover(clu, MIN_SIZE, MIN_DUR, "closed"))
    step("basic", "intersection", lambda: cand.discover(clu, MIN_SIZE, MIN_DUR))
    t = step("buddy", "maintenance", lambda: buddies.track(pos, eps))
    own = step("buddy", "clustering", lambda: buddies.clusters(t, eps, MIN_PTS))
    step("buddy", "intersection", lambda: buddies.discover(own, t, MIN_SIZE, MIN_DUR))
    return out, clu, t


@query("step_times")
def _(spark, d):
    """view, method, step, seconds, share of the method's time, rows.  The basic method
    has the clusters of the closed one."""
    rows = [(v, *r) for v in VIEWS for r in stepped(spark, *measured(spark, d, v))[0]]
    out = spark.createDataFrame(rows, "view string, method string, step string, seconds double, rows long")  # six rows a view
    every = F.sum("seconds").over(Window.partitionBy("view", "method"))
    return out.withColumn("share", F.round(F.col("seconds") / every, 4))


@query("compare_methods")
def _(spark, d):
    """view, method, seconds, companions, peak_space: the three methods on all views, the
    baselines on the team view.  Space is the largest candidate set in objects; for
    buddies tokens and the one copy of members; for swarms the sets that the searches of
    all families hold; none for sub-trajectories, which have no candidates."""
    out = []
    for v in VIEWS:
        pos, eps = measured(spark, d, v)
        steps, clu, t = stepped(spark, pos, eps)
        seconds = {m: sum(s for method, name, s, _ in steps if method == m or (m == "basic" and (method, name) == ("closed", "clustering"))) for m in PLANAR}
        results = {m: next(r for method, name, _, r in steps if (method, name) == (m, "intersection")) for m in PLANAR}
        starts = cut(cand.closed_starts(clu, MIN_SIZE), "starts")
        for m in PLANAR:
            if m == "buddy":
                rows = buddies.intersect(buddies.token_lives(clu, t, MIN_SIZE, starts), MIN_SIZE)
                peak = buddies.token_space(rows, t).agg(F.max(F.col("tokens") + F.col("index_members"))).first()[0]
            else:
                peak = measures.peak_space(cand.candidate_space(cand.history(clu, MIN_SIZE, starts if m == "closed" else None))).first()[0]
            out.append((v, m, seconds[m], results[m], peak or 0))
        if v == "team":
            held = []
            s, _ = measures.timed(lambda clu=clu, held=held: held.append(cut(baselines.swarm_search(clu, MIN_SIZE, MIN_DUR), "swarms")) or held[-1])
            n, peak = held[-1].agg(F.count("members"), F.sum("objects")).first()
            out.append((v, "swarm", steps[0][2] + s, n, peak or 0))
            s, n = measures.timed(lambda: segment_members(spark, d))
            out.append((v, "segments", s, n, None))
    return spark.createDataFrame(out, "view string, method string, seconds double, companions long, peak_space long")


def road_sweep(spark, d, values, make, name: str) -> DataFrame:
    pos, table = road.pairs_table(spark, d)
    tables, held, out = (cut(pos, "fleet"), table), {}, []
    for m in road.METHODS:
        way = "closed" if m == "basic" else m  # basic and closed have the same clusters
        if way not in held:
            clu, t = road.road_clusters(spark, d, way, 1, tables)
            held[way] = cut(clu, "road-clusters"), t
        clu, t = held[way]
        out += [_counted(road.road_companions(clu, t, m, *make(v)), **{name: v, "method": m}) for v in values]
    return stacked(out)


@query("sweep_road_min_size", _sweep_sql("min_size", ROAD_SIZES, (*road.ROAD, road.distances(road.EPS), road.clusters(1)), road.METHODS, lambda v: (v, 5)))
def _(spark, d):
    return road_sweep(spark, d, ROAD_SIZES, lambda v: (v, 5), "min_size")


@query("sweep_road_min_dur", _sweep_sql("min_dur", ROAD_DURATIONS, (*road.ROAD, road.distances(road.EPS), road.clusters(1)), road.METHODS, lambda v: (5, v)))
def _(spark, d):
    return road_sweep(spark, d, ROAD_DURATIONS, lambda v: (5, v), "min_dur")


@query("road_method_costs")
def _(spark, d):
    """method, seconds, companions, nodes: the road methods as searches over the graph.
    Basic and closed share the exhaustive search; only their intersection differs."""
    out, clusters = [], {}
    for m in road.METHODS:
        way = {"basic": "exhaustive", "closed": "exhaustive"}.get(m, m)
        if way not in clusters:
            held = []

            def search(way=way, held=held) -> DataFrame:
                held.append(road.searched(spark, d, way))
                return held[-1]

            seconds, _ = measures.timed(search)
            clusters[way] = (held[-1], seconds, road_ops.nodes_accessed(held[-1]).agg(F.sum("nodes")).first()[0])
        t, seconds, nodes = clusters[way]
        clu = t.where("cid is not null").select("snap", "obj", "cid")
        more, n = measures.timed(lambda clu=clu, t=t, m=m: road.road_companions(clu, t, m, road.MIN_SIZE, road.MIN_DUR))
        out.append((m, seconds + more, n, nodes))
    return spark.createDataFrame(out, "method string, seconds double, companions long, nodes long")
