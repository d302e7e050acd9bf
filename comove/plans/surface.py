"""Queries of the operators around the methods: joins, windows, roll-ups, streams."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from comove.functions import geometry, udfs
from comove.operators import candidates as cand
from comove.operators import density, measures, snapshots
from comove.operators.base import cut
from comove.plans import oracles as sql
from comove.plans.catalogue import query
from comove.plans.planar import COMP, EPS, MIN_DUR, MIN_PTS, MIN_SIZE, SUPPLIER_CLU, TEAM_CLU, team_clusters
from comove.plans.workloads import supplier_clusters
from comove.sources import logs
from comove.sources import positions as views
from comove.streaming import incremental

BASIC, CLOSED = sql.windows(MIN_SIZE, MIN_DUR), sql.windows(MIN_SIZE, MIN_DUR, True)


def companions(spark, d, method="basic"):
    return cand.discover(team_clusters(spark, d), MIN_SIZE, MIN_DUR, method)


@query("top_companions", sql.query(*TEAM_CLU, BASIC, select=COMP + " ORDER BY size * duration DESC, start_snap, members LIMIT 20"))
def _(spark, d):
    return companions(spark, d).orderBy(F.desc(F.col("size") * F.col("duration")), "start_snap", "members").limit(20)


@query("top_companion_per_snapshot", sql.query(*TEAM_CLU, BASIC, select="SELECT start_snap, size, members, k FROM (SELECT *, CAST(row_number() OVER (PARTITION BY start_snap ORDER BY size DESC, members) AS INTEGER) AS k FROM comp) WHERE k <= 3"))
def _(spark, d):
    w = Window.partitionBy("start_snap").orderBy(F.desc("size"), "members")
    return companions(spark, d).withColumn("k", F.row_number().over(w)).where("k <= 3").select("start_snap", "size", "members", "k")


@query("basic_minus_closed", sql.query(*TEAM_CLU, BASIC, select=f"{COMP} EXCEPT ALL SELECT {sql.COMP_COLUMNS} FROM ({sql.query(*TEAM_CLU, CLOSED, select=COMP)})"))
def _(spark, d):
    clu = cut(team_clusters(spark, d), "clusters")
    return cand.discover(clu, MIN_SIZE, MIN_DUR).exceptAll(cand.discover(clu, MIN_SIZE, MIN_DUR, "closed"))


@query("closed_intersect_buddy", sql.query(*TEAM_CLU, CLOSED, select=COMP))
def _(spark, d):
    from comove.operators import buddies

    t = cut(buddies.track(views.team_walk(spark, d), EPS), "buddies")
    own = cut(buddies.clusters(t, EPS, MIN_PTS), "buddy-clusters")
    return companions(spark, d, "closed").intersectAll(buddies.discover(own, t, MIN_SIZE, MIN_DUR))


@query("companion_check", sql.query(*TEAM_CLU, BASIC, select="SELECT true AS ok, count(*) AS n FROM comp"))
def _(spark, d):
    clu = cut(team_clusters(spark, d), "clusters")
    return measures.is_companion(cand.discover(clu, MIN_SIZE, MIN_DUR), clu, MIN_SIZE, MIN_DUR).groupBy("ok").agg(F.count(F.lit(1)).alias("n"))


@query("redundancy_basic", sql.query(*TEAM_CLU, BASIC, """
rowsm AS (SELECT start_snap, end_snap, size, members, unnest(string_split(members, ',')) AS obj FROM comp),
wide AS (SELECT a.start_snap, a.members, a.size, b.start_snap AS s2, b.members AS m2, count(*) AS common FROM rowsm a JOIN rowsm b ON a.obj = b.obj AND b.start_snap <= a.start_snap AND b.end_snap >= a.end_snap AND (b.start_snap < a.start_snap OR b.end_snap > a.end_snap OR b.members <> a.members) GROUP BY ALL),
heldm AS (SELECT DISTINCT start_snap, members FROM wide WHERE common = size)""", select="SELECT (SELECT count(*) FROM comp) AS companions, (SELECT count(*) FROM heldm) AS redundant, round((SELECT count(*) FROM heldm) / nullif((SELECT count(*) FROM comp), 0), 6) AS share"))
def _(spark, d):
    return measures.redundancy(cut(companions(spark, d), "companions"))


@query("cost_trace", sql.query(*TEAM_CLU, sql.history(MIN_SIZE), select="""SELECT CAST(c.snap AS INTEGER) AS snap, clusters, clustered, coalesce(candidates, 0) AS candidates, coalesce(objects, 0) AS objects
FROM (SELECT snap, count(DISTINCT cid) AS clusters, count(*) AS clustered FROM clu GROUP BY snap) c LEFT JOIN (SELECT snap, count(DISTINCT (start_snap, path)) AS candidates, count(*) AS objects FROM hist GROUP BY snap) h USING (snap)"""))
def _(spark, d):
    clu = cut(team_clusters(spark, d), "clusters")
    return measures.trace(cand.history(clu, MIN_SIZE), clu)


@query("grid_pruned_fraction", sql.query(sql.team_walk(), f"""
square AS (SELECT snap, obj, x // {EPS} AS cx, y // {EPS} AS cy FROM pos),
met AS (SELECT a.snap, count(*) AS t FROM square a JOIN square b ON a.snap = b.snap AND a.obj < b.obj AND abs(a.cx - b.cx) <= 1 AND abs(a.cy - b.cy) <= 1 GROUP BY a.snap)""", select="""SELECT p.snap, n * (n - 1) // 2 AS pairs, CAST(coalesce(t, 0) AS BIGINT) AS tested,
CASE WHEN n > 1 THEN round(1 - coalesce(t, 0) / (n * (n - 1) // 2), 6) END AS pruned
FROM (SELECT snap, count(*) AS n FROM pos GROUP BY snap) p LEFT JOIN met USING (snap)"""))
def _(spark, d):
    """Pairs whose distance is computed, before the test of it."""
    pos = views.team_walk(spark, d)
    near = density.pairs_grid(pos, EPS, test=False).groupBy("snap").agg(F.count(F.lit(1)).alias("tested"))
    return measures.pruned_fraction(near, pos)


REGION = """
sup AS (SELECT s_suppkey, n_name, r_name FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
memb AS (SELECT start_snap, size, r_name, n_name FROM (SELECT start_snap, size, CAST(unnest(string_split(members, ',')) AS BIGINT) AS obj FROM comp) JOIN sup ON s_suppkey = obj)"""


def located(spark, d):
    comp = measures.long_members(cand.discover(supplier_clusters(spark, d), MIN_SIZE, MIN_DUR))
    place = views.table(spark, d, "supplier").join(views.table(spark, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(views.table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return comp.join(place.select("s_suppkey", "n_name", "r_name"), F.col("obj") == F.col("s_suppkey")).select("start_snap", "size", "r_name", "n_name")


@query("companions_by_region_rollup", sql.query(*SUPPLIER_CLU, BASIC, REGION, select="SELECT r_name, n_name, count(*) AS member_rows, CAST(max(size) AS INTEGER) AS largest FROM memb GROUP BY ROLLUP (r_name, n_name)"))
def _(spark, d):
    return located(spark, d).rollup("r_name", "n_name").agg(F.count(F.lit(1)).alias("member_rows"), F.max("size").alias("largest"))


@query("companions_cube", sql.query(*SUPPLIER_CLU, BASIC, REGION, select="SELECT r_name, start_snap // 52 AS year_no, count(*) AS member_rows FROM memb GROUP BY CUBE (r_name, start_snap // 52)"))
def _(spark, d):
    return located(spark, d).withColumn("year_no", F.floor(F.col("start_snap") / 52).cast("int")).cube("r_name", "year_no").agg(F.count(F.lit(1)).alias("member_rows"))


@query("companions_pivot", sql.query(*SUPPLIER_CLU, BASIC, select="SELECT start_snap // 52 AS year_no, count(CASE WHEN size < 8 THEN 1 END) AS small, count(CASE WHEN size >= 8 THEN 1 END) AS large FROM comp GROUP BY 1"))
def _(spark, d):
    comp = cand.discover(supplier_clusters(spark, d), MIN_SIZE, MIN_DUR)
    kind = F.when(F.col("size") < 8, "small").otherwise("large")
    return comp.withColumn("kind", kind).groupBy(F.floor(F.col("start_snap") / 52).cast("int").alias("year_no")).pivot("kind", ["small", "large"]).count().na.fill(0)


@query("companion_overlap_interval_join", sql.query(*TEAM_CLU, CLOSED, select="SELECT a.start_snap AS start_a, b.start_snap AS start_b, a.members AS a, b.members AS b, least(a.end_snap, b.end_snap) - greatest(a.start_snap, b.start_snap) + 1 AS shared FROM comp a JOIN comp b ON a.start_snap <= b.end_snap AND b.start_snap <= a.end_snap AND a.members < b.members AND len(list_intersect(string_split(a.members, ','), string_split(b.members, ','))) > 0"))
def _(spark, d):
    """Companions that share a member and time.  Members are the join's key; periods of one
    length overlap only in the same or neighbouring windows of it, which joins the key,
    and the bounds are a filter."""
    comp = measures.long_members(cut(companions(spark, d, "closed"), "companions"))
    own = F.floor(F.col("start_snap") / MIN_DUR)
    a = comp.select("obj", F.explode(F.array(own - 1, own, own + 1)).alias("w"), F.col("start_snap").alias("start_a"), F.col("end_snap").alias("end_a"), F.col("members").alias("a"))
    b = comp.select("obj", own.alias("w"), F.col("start_snap").alias("start_b"), F.col("end_snap").alias("end_b"), F.col("members").alias("b"))
    met = a.join(b, ["obj", "w"]).where("start_a <= end_b and start_b <= end_a and a < b")
    return met.select("start_a", "start_b", "a", "b", (F.least("end_a", "end_b") - F.greatest("start_a", "start_b") + 1).alias("shared")).distinct()


@query("asof_positions", sql.query(sql.team_walk(fill="none"), select="""SELECT o.event_id, o.user_id AS obj, p.snap AS seen_snap, p.x, p.y FROM (SELECT event_id, user_id, CAST(datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INTEGER) AS snap FROM events WHERE event_type = 'error') o
ASOF LEFT JOIN pos p ON o.user_id = p.obj AND o.snap - 1 >= p.snap"""))
def _(spark, d):
    ask = views.table(spark, d, "events").where("event_type = 'error'").select("event_id", F.col("user_id").alias("obj"), (F.datediff("ts", F.lit("2024-01-01")) - 1).alias("snap"))
    pos = views.team_walk(spark, d, fill="none").withColumn("seen_snap", F.col("snap"))
    return snapshots.asof(ask, pos, "obj", "snap", ["seen_snap", "x", "y"]).select("event_id", "obj", "seen_snap", "x", "y")


@query("interpolated_positions", sql.query(sql.team_walk(fill="none"), """
nextp AS (SELECT *, lead(snap) OVER w AS s2, lead(x) OVER w AS x2, lead(y) OVER w AS y2 FROM pos WINDOW w AS (PARTITION BY obj ORDER BY snap)),
filled AS (SELECT *, unnest(range(snap, coalesce(s2, snap + 1))) AS s FROM nextp)""", select="""SELECT CAST(s AS INTEGER) AS snap, obj,
CAST(x + floor((coalesce(x2, x) - x) * (s - snap) / coalesce(s2 - snap, 1)) AS BIGINT) AS x, CAST(y + floor((coalesce(y2, y) - y) * (s - snap) / coalesce(s2 - snap, 1)) AS BIGINT) AS y FROM filled"""))
def _(spark, d):
    return snapshots.interpolated(views.team_walk(spark, d, fill="none"))


@query("stray_events_semi", sql.query(*TEAM_CLU, select="SELECT e.event_id, e.user_id FROM events e SEMI JOIN (SELECT snap, obj FROM pos ANTI JOIN clu USING (snap, obj)) n ON n.obj = e.user_id AND n.snap = datediff('day', DATE '2024-01-01', CAST(e.ts AS DATE))"))
def _(spark, d):
    pos = views.team_walk(spark, d)
    lone = density.noise(pos, density.cluster(pos, EPS, MIN_PTS, "grouped"))
    events = views.table(spark, d, "events").select("event_id", "user_id", F.datediff("ts", F.lit("2024-01-01")).alias("snap"))
    return events.join(lone.withColumnRenamed("obj", "user_id"), ["user_id", "snap"], "left_semi").select("event_id", "user_id")


@query("heading_and_speed", sql.query(sql.team_walk(), "\nmove AS (SELECT *, lead(x) OVER w - x AS dx, lead(y) OVER w - y AS dy FROM pos WINDOW w AS (PARTITION BY obj ORDER BY snap))", select="SELECT snap, obj, round(fmod(degrees(atan2(dy, dx)) + 360, 360), 6) AS heading, round(sqrt(dx * dx + dy * dy), 6) AS speed FROM move WHERE dx IS NOT NULL"))
def _(spark, d):
    w = Window.partitionBy("obj").orderBy("snap")
    move = views.team_walk(spark, d).withColumns({"dx": F.lead("x").over(w) - F.col("x"), "dy": F.lead("y").over(w) - F.col("y")}).where("dx is not null")
    return move.select("snap", "obj", F.round(geometry.heading(F.col("dx"), F.col("dy")), 6).alias("heading"), F.round(geometry.speed(F.col("dx"), F.col("dy"), F.lit(1)), 6).alias("speed"))


@query("window_functions", sql.query(*TEAM_CLU, BASIC, select="""SELECT start_snap, members, CAST(rank() OVER w AS INTEGER) AS r, CAST(dense_rank() OVER w AS INTEGER) AS dr, CAST(ntile(4) OVER v AS INTEGER) AS quarter, round(percent_rank() OVER w, 6) AS pr,
CAST(sum(size) OVER (PARTITION BY start_snap ORDER BY members ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running, nth_value(size, 2) OVER (v ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM comp WINDOW w AS (PARTITION BY start_snap ORDER BY size), v AS (PARTITION BY start_snap ORDER BY size, members)"""))
def _(spark, d):
    w, v = Window.partitionBy("start_snap").orderBy("size"), Window.partitionBy("start_snap").orderBy("size", "members")
    whole, running = v.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing), Window.partitionBy("start_snap").orderBy("members").rowsBetween(Window.unboundedPreceding, 0)
    return companions(spark, d).select("start_snap", "members", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("dr"), F.ntile(4).over(v).alias("quarter"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.sum("size").over(running).alias("running"), F.nth_value("size", 2).over(whole).alias("second"))


@query("udf_jaccard", sql.query(*TEAM_CLU, CLOSED, select="""SELECT a.start_snap, a.members AS a, b.members AS b, round(len(list_intersect(string_split(a.members, ','), string_split(b.members, ','))) / len(list_distinct(list_concat(string_split(a.members, ','), string_split(b.members, ',')))), 6) AS likeness
FROM comp a JOIN comp b ON b.start_snap = a.start_snap + 1 AND len(list_intersect(string_split(a.members, ','), string_split(b.members, ','))) > 0"""))
def _(spark, d):
    """Companions and those that share a member with them and start a snapshot later."""
    comp = measures.long_members(cut(companions(spark, d, "closed"), "companions"))
    after = comp.select((F.col("start_snap") - 1).alias("start_snap"), "obj", F.col("members").alias("b"))
    met = comp.select("start_snap", "obj", F.col("members").alias("a")).join(after, ["start_snap", "obj"]).select("start_snap", "a", "b").distinct()
    return met.select("start_snap", "a", "b", F.round(udfs.jaccard("a", "b"), 6).alias("likeness"))


@query("udaf_enclosing_radius", sql.query(*TEAM_CLU, select="SELECT snap, cid, round(max(sqrt((x - mx) ^ 2 + (y - my) ^ 2)), 6) AS radius FROM (SELECT snap, cid, x, y, avg(x) OVER (PARTITION BY snap, cid) AS mx, avg(y) OVER (PARTITION BY snap, cid) AS my FROM clu JOIN pos USING (snap, obj)) GROUP BY ALL"))
def _(spark, d):
    rows = team_clusters(spark, d).join(views.team_walk(spark, d), ["snap", "obj"])
    return rows.groupBy("snap", "cid").agg(F.round(udfs.enclosing_radius("x", "y"), 6).alias("radius"))


@query("udtf_members", sql.query(*TEAM_CLU, BASIC, select="SELECT start_snap, CAST(m AS BIGINT) AS member, CAST(i - 1 AS INTEGER) AS position FROM (SELECT start_snap, unnest(string_split(members, ',')) AS m, generate_subscripts(string_split(members, ','), 1) AS i FROM comp)"))
def _(spark, d):
    udfs.register(spark)
    companions(spark, d).createOrReplaceTempView("team_companions")
    return spark.sql("SELECT start_snap, m.member, m.position FROM team_companions, LATERAL members_of(members) m")


@query("sql_temp_function", sql.query(sql.team_walk(), sql.pairs(EPS), select="SELECT snap, a, b, d2 FROM near WHERE a < b"))
def _(spark, d):
    udfs.register(spark)
    pos = views.team_walk(spark, d)
    pos.createOrReplaceTempView("team_positions")
    density.neighbors_grid(pos, EPS).where("a < b").select("snap", "a", "b").createOrReplaceTempView("team_pairs")
    return spark.sql("SELECT p.snap, p.a, p.b, sq_dist(l.x, l.y, r.x, r.y) AS d2 FROM team_pairs p JOIN team_positions l ON l.snap = p.snap AND l.obj = p.a JOIN team_positions r ON r.snap = p.snap AND r.obj = p.b")


@query("replayed_positions", sql.query(sql.event_days(), select="""SELECT CAST(snap AS INTEGER) AS snap, obj, CAST(1000 + snap * 50 + obj % 5 * 5 + cents % 41 - 20 AS BIGINT) AS x, CAST(1000 + obj // 5 * 300 + (cents // 41) % 41 - 20 AS BIGINT) AS y
FROM lastrow WHERE cents IS NOT NULL AND snap >= 0 AND obj >= 0"""))
def _(spark, d):
    """The users of ``events`` replayed in teams of five, a partition a day: where the
    source puts them, and as far from there as the day's last value says."""
    spark.dataSource.register(logs.ReplaySource)
    seen = cut(views.event_days(spark, d).where("cents is not null"), "event-days")
    last = seen.agg(F.max("snap").alias("snap"), F.max("obj").alias("obj")).first()
    count = lambda n: str(0 if n is None else max(0, n + 1))
    line = spark.read.format("positions").option("objects", count(last.obj)).option("snapshots", count(last.snap)).load()
    off = seen.select("snap", "obj", (F.col("cents") % 41 - 20).alias("dx"), (F.floor(F.col("cents") / 41).cast("long") % 41 - 20).alias("dy"))
    return line.join(off, ["snap", "obj"]).select("snap", "obj", (F.col("x") + F.col("dx")).alias("x"), (F.col("y") + F.col("dy")).alias("y"))


@query("embedding_density_clusters")
def _(spark, d):
    return density.cluster_vectors(views.table(spark, d, "embeddings").select("vec_id", "embedding"), 1.5, 4)


@query("stream_snapshot_counts", "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS window_start, count(*) AS events FROM events WHERE ts < (SELECT date_trunc('day', max(ts)) FROM events) GROUP BY 1")
def _(spark, d):
    """Daily counts of the event stream; the last day stays open behind the watermark."""
    import uuid

    from comove.operators.base import shared_dir

    schema = views.table(spark, d, "events").schema
    stream = spark.readStream.schema(schema).parquet(f"{d}/events*.parquet")
    out = f"{shared_dir(spark)}/counts-{uuid.uuid4().hex}"
    q = incremental.snapshot_counts(stream, "0 seconds").writeStream.format("parquet").option("path", out).option("checkpointLocation", out + "-progress").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema("window_start timestamp, events long, objects long").parquet(out).select("window_start", "events")


@query("stream_companions", sql.query(*TEAM_CLU, CLOSED, select=COMP))
def _(spark, d):
    """The team view as a stream of five micro-batches; equals the batch result."""
    import uuid

    from comove.operators.base import shared_dir

    root = f"{shared_dir(spark)}/arriving-{uuid.uuid4().hex}"
    pos = cut(views.team_walk(spark, d), "positions")
    for i in range(5):
        pos.where((F.col("snap") >= 6 * i) & (F.col("snap") < 6 * i + 6)).coalesce(1).write.parquet(f"{root}/part={i}")
    target = incremental.Discovery(spark, EPS, MIN_PTS, MIN_SIZE, MIN_DUR)
    stream = spark.readStream.schema(views.POS).option("maxFilesPerTrigger", 1).option("latestFirst", False).parquet(f"{root}/part=*")
    incremental.run_available(stream, target, "companions")
    return target.reports()


@query("positions_within", sql.query(sql.team_walk(), select="SELECT snap, obj, x, y FROM pos WHERE x BETWEEN 1000 AND 2500 AND y BETWEEN 0 AND 4000 AND obj IN (0, 1, 2, 3, 21, 22) AND snap BETWEEN 3 AND 20"))
def _(spark, d):
    return logs.within(views.team_walk(spark, d), (1000, 0, 2500, 4000), [0, 1, 2, 3, 21, 22], (3, 20))


@query("positions_without_noise", sql.query(*TEAM_CLU, select="SELECT snap, obj, x, y FROM pos SEMI JOIN clu USING (snap, obj)"))
def _(spark, d):
    return logs.without_noise(views.team_walk(spark, d), team_clusters(spark, d))


@query("cluster_bounds", sql.query(*TEAM_CLU, select="SELECT CAST(snap AS INTEGER) AS snap, cid, min(x) AS x1, min(y) AS y1, max(x) AS x2, max(y) AS y2, count(*) AS objects FROM clu JOIN pos USING (snap, obj) GROUP BY ALL"))
def _(spark, d):
    return logs.bounds(views.team_walk(spark, d), team_clusters(spark, d))


@query("binned_events", "SELECT event_id, CAST(datediff('day', DATE '2024-01-01', CAST(ts AS DATE)) AS INTEGER) AS snap FROM events WHERE ts IS NOT NULL")
def _(spark, d):
    return snapshots.binned(views.table(spark, d, "events").where("ts is not null"), "ts", "2024-01-01").select("event_id", "snap")


@query("companion_time_spans", sql.query(*TEAM_CLU, CLOSED, select="SELECT members, CAST(sum(duration) AS BIGINT) AS days, CAST(CAST(min(DATE '2024-01-01' + CAST(start_snap AS INTEGER)) AS DATE) AS VARCHAR) AS first_day, CAST(CAST(max(DATE '2024-01-01' + CAST(end_snap AS INTEGER)) AS DATE) AS VARCHAR) AS last_day FROM comp GROUP BY members"))
def _(spark, d):
    """Days together and the first and last day, by interval sums over the snapshots."""
    day = lambda c: F.date_add(F.lit("2024-01-01").cast("date"), F.col(c))
    long = F.extract(F.lit("DAY"), F.sum(F.make_dt_interval(F.col("duration")))).cast("long")
    return companions(spark, d, "closed").groupBy("members").agg(long.alias("days"), F.min(day("start_snap")).cast("string").alias("first_day"), F.max(day("end_snap")).cast("string").alias("last_day"))
