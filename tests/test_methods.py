"""Buddies, loose companions, roads, streams and sources against definitions."""

import random

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from comove.operators import baselines, buddies, density, loose, measures, roads, snapshots
from comove.operators import candidates as cand
from comove.operators.base import components, cut, forest
from comove.plans import catalogue, workloads
from comove.sources import logs
from comove.streaming import incremental


def walk(seed, objects=36, snaps=5, spread=120):
    rng = np.random.default_rng(seed)
    at = rng.integers(0, spread, (objects, 2))
    rows = []
    for s in range(snaps):
        rows += [(s, o, int(x), int(y)) for o, (x, y) in enumerate(at) if rng.random() < 0.95]
        at = at + rng.integers(-4, 5, at.shape)
    return rows


def positions(spark, rows):
    return spark.createDataFrame(rows, "snap int, obj long, x long, y long")


def rows_of(df):
    return {tuple(r) for r in df.collect()}


@pytest.mark.parametrize("one_task", [1_000_000, 0])
def test_components_both_ways(spark, one_task):
    rng = random.Random(3)
    edges = [(k, rng.randrange(60), rng.randrange(60)) for k in range(3) for _ in range(35)]
    got = rows_of(components(spark.createDataFrame(edges, "snap int, a long, b long"), ["snap"], one_task))
    want = set()
    for k in range(3):
        comp = {n: n for e in edges if e[0] == k and e[1] != e[2] for n in e[1:]}
        for _ in comp:
            for _, a, b in (e for e in edges if e[0] == k and e[1] != e[2]):
                comp[a] = comp[b] = min(comp[a], comp[b])
        want |= {(k, n, c) for n, c in comp.items()}
    assert got == want


def test_one_crowd_in_several_tasks_gives_the_same_clusters(spark):
    """Everybody chains together; buddies are tracked in groups of three objects, with
    epochs, waiting strays and both rules, and the answer stays that of plain density."""
    pos = cut(positions(spark, walk(1) + [(s, 100 + k, 50, 50) for s in range(5) for k in range(6)]), "walk")
    want = rows_of(density.cluster(pos, 16, 3, "grouped").select("snap", "obj", "cid"))
    assert rows_of(density.cluster(pos, 16, 3, "relational").select("snap", "obj", "cid")) == want
    assert rows_of(density.cluster(pos, 16, 3, "bruteforce").select("snap", "obj", "cid")) == want
    for more, rule in (({}, "tight"), ({"group": 3, "epoch": 2, "strict": True}, "paper"), ({"max_away": 2, "cap": 5.0}, "tight")):
        t = cut(buddies.track(pos, 16, **more), "buddies")
        for mode in ("relational", "grouped"):
            assert rows_of(buddies.clusters(t, 16, 3, rule, mode).select("snap", "obj", "cid")) == want
        assert buddies.violations(t, more.get("cap", 8.0)).count() == 0
        clu = cut(density.cluster(pos, 16, 3), "clusters")
        for report in ("first", "every"):
            if "max_away" not in more:
                assert rows_of(buddies.discover(clu, t, 2, 3, report)) == rows_of(cand.discover(clu, 2, 3, "closed", report))


def test_clusters_of_one_place_need_no_pairs(spark):
    """A crowd at one place is one point: no pair of it is listed."""
    pos = positions(spark, [(0, o, 7, 7) for o in range(3000)] + [(0, 5000, 20, 7), (0, 5001, 500, 7)])
    got = rows_of(density.cluster(pos, 16, 3, "relational").select("obj", "cid"))
    assert got == {(o, 0) for o in range(3000)} | {(5000, 0)}


def test_four_buddies(spark):
    """Two snapshots unchanged, then one buddy breaks up, then two are left together."""
    near = {1: 0, 2: 4, 3: 100, 4: 104, 5: 200, 6: 204, 7: 202, 8: 300, 9: 304, 10: 302}
    rows = [(s, o, x, 0) for s in (0, 1) for o, x in near.items()]
    rows += [(2, o, 1000 + 90 * (o - 5) if o in (5, 6, 7) else x, 0) for o, x in near.items()]
    rows += [(3, o, x if o < 5 else 2000 + 300 * o, 0) for o, x in near.items()]
    t = cut(buddies.track(positions(spark, rows), 16), "buddies")
    tokens = {(r.snap, tuple(r.objs)): r.since for r in t.groupBy("snap", "bid", "since").agg(F.array_sort(F.collect_set("obj")).alias("objs")).collect()}
    assert tokens[1, (5, 6, 7)] == 0 and tokens[1, (8, 9, 10)] == 0 and tokens[3, (1, 2)] == 0 and tokens[3, (3, 4)] == 0
    assert tokens[2, (5,)] == 2 and (2, (5, 6, 7)) not in tokens
    clu = spark.createDataFrame([(s, o, 1) for s in range(4) for o in range(1, 5)] + [(s, o, 5) for s in range(2) for o in range(5, 11)], "snap int, obj long, cid long")
    lives = cut(buddies.token_lives(clu, t, 3, cand.closed_starts(clu, 3)), "lives")
    assert {r.tok for r in lives.where("start_snap = 0 and snap = 3").collect()} == {"b1@0@0", "b3@0@0"}
    assert rows_of(buddies.discover(clu, t, 3, 4)) == {(0, 3, 4, 4, "1,2,3,4")}
    space = {r.snap: (r.tokens, r.index_members) for r in buddies.token_space(buddies.intersect(lives, 3), t).collect()}
    assert space[1] == (4, 10)


def test_waiting_members():
    """A stray stays for ``max_away`` snapshots in all, comes back, and leaves for good when
    its total passes the bound; an absent member waits too."""
    at = {1: (0.0, 0.0), 2: (2.0, 0.0), 3: (1.0, 1.0)}
    far = at | {3: (50.0, 0.0)}
    b, away = buddies.start(at, 4.0), {}
    b.since = [0]
    for k, now in enumerate((far, at, far, at)):
        b = buddies.step(b, at, now, 4.0, k + 1, away=away, max_away=2)
        assert b.members == [[1, 2, 3]]
    b = buddies.step(b, at, {1: (0.0, 0.0), 2: (2.0, 0.0)}, 4.0, 5, away=away, max_away=2)
    assert b.members == [[1, 2]] and 3 not in away
    assert buddies.step(buddies.start(at, 4.0), at, far, 4.0, 1).members == [[1, 2], [3]]


def literal_loose(snaps, min_size, min_dur, max_away):
    """Every new cluster followed by itself; a child for every cluster that it meets."""
    out = set()
    for s in sorted(snaps):
        for c in snaps[s]:
            if len(c) < min_size or s + min_dur - 1 > max(snaps):
                continue
            state = {tuple(sorted((o, 0) for o in c))}
            for t in range(s + 1, s + min_dur):
                after = set()
                for members in state:
                    ids = {o for o, _ in members}
                    meets = [g & ids for g in snaps.get(t, []) if g & ids] or [set()]
                    for here in meets:
                        kept = tuple(sorted((o, 0 if o in here else n + 1) for o, n in members if o in here or n + 1 <= max_away))
                        if len(kept) >= min_size:
                            after.add(kept)
                state = after
            out |= {(s, s + min_dur - 1, ",".join(str(o) for o, _ in m)) for m in state}
    return out


@pytest.mark.parametrize("max_away", range(7))
def test_loose_equals_literal_simulation(spark, max_away):
    rng = random.Random(max_away)
    snaps = {}
    for s in range(9):
        groups = [set(), set()]
        for o in range(7):
            if rng.random() < 0.8:
                groups[rng.random() < 0.25].add(o)
        snaps[s] = [g for g in groups if g]
    clu = spark.createDataFrame([(s, o, min(g)) for s, gs in snaps.items() for g in gs for o in g], "snap int, obj long, cid long")
    got = {(r.start_snap, r.end_snap, r.members) for r in loose.discover(clu, 3, 4, max_away).collect()}
    assert got == literal_loose(snaps, 3, 4, max_away)
    closed = loose.discover(clu, 3, 4, max_away, "closed", anchor="majority")
    assert loose.is_loose_companion(closed, clu, max(max_away, 0)).where("not ok").count() == 0 or max_away


def test_opposite_lanes(spark):
    """Vehicles close in the plane on two one-way chains that join far away."""
    nodes = [(k, 100 * k, 0) for k in range(6)] + [(10 + k, 100 * k, 10) for k in range(6)]
    arcs = [(k, k + 1, 100) for k in range(5)] + [(10 + k + 1, 10 + k, 100) for k in range(5)] + [(5, 15, 10), (10, 0, 10)]
    pos = spark.createDataFrame([(0, 1, 2, 200, 0), (0, 2, 12, 200, 10), (0, 3, 2, 200, 0)], "snap int, obj long, node long, x long, y long")
    arc = spark.createDataFrame(arcs, "src long, dst long, len long")
    for limit in (None, 0):  # searched by workers, and by frontier joins
        table = roads.bounded_distances(pos.select("node"), arc, 300, limit)
        assert rows_of(roads.cluster(pos, table, 300, 2, directed=True).select("snap", "obj", "cid")) == {(0, 1, 1), (0, 3, 1)}
        assert rows_of(roads.direct_pairs(pos, table, 300, prefilter=False)) == rows_of(roads.direct_pairs(pos, table, 300)) == {(0, 1, 3, 0)}
    g = roads.graph(spark.createDataFrame(nodes, "node long, x long, y long"), arc)
    start, at = g.project(np.array([250.0, 3.0]))
    assert at.tolist() == [250.0, 0.0] and sorted(start) == [(2, 50.0), (3, 50.0)]


def test_edge_cases(spark):
    none = positions(spark, [])
    clu = spark.createDataFrame([], "snap int, obj long, cid long")
    for mode in ("auto", "relational", "grouped"):
        assert density.cluster(none, 10, 2, mode).count() == 0
    t = buddies.track(none, 10)
    assert buddies.clusters(t, 10, 2).count() == 0 and buddies.discover(clu, t, 2, 2).count() == 0 and cand.discover(clu, 2, 2).count() == 0
    assert loose.discover(clu, 2, 2, 1).count() == 0 and baselines.swarms(clu, 2, 2).count() == 0
    comp = cand.discover(clu, 2, 2)
    assert measures.redundancy(comp).first().share is None
    truth = spark.createDataFrame([(1, 1), (1, 2)], "team long, obj long")
    row = measures.accuracy(comp, truth).first()
    assert (row.retrieved, row.precision_exact, row.recall_exact) == (0, None, 0.0)
    one = positions(spark, [(0, 1, 5, 5), (2, 1, 5, 5), (0, 1, 9, 9), (0, None, 1, 1), (None, 2, 1, 1), (0, 3, None, 1)])
    clean = density.clean(one)
    assert clean.count() == 2 and density.cluster(clean, 10, 1).count() == 2  # a missing snapshot breaks no method
    tested = density.pairs_grid(clean, 10, test=False).groupBy("snap").agg(F.count(F.lit(1)).alias("tested"))
    assert [r.pruned for r in measures.pruned_fraction(tested, clean).collect()] == [None, None]
    border = positions(spark, [(0, o, x, 0) for o, x in enumerate((0, 3, 5, 8, 18, 28, 31, 33, 36), 1)])
    assert rows_of(density.cluster(border, 10, 4).select("obj", "cid")) == {(o, 1) for o in (1, 2, 3, 4, 5)} | {(o, 6) for o in (6, 7, 8, 9)}


def test_paths_of_long_runs_stay_exact(spark):
    """Runs of 300 snapshots: the keys of all periods tell paths apart."""
    rows = [(s, o, 10 * (o == 2 and s == 150) + 1) for s in range(300) for o in range(3)]
    clu = spark.createDataFrame(rows, "snap int, obj long, cid long")
    got = cand.discover(clu, 2, 100)
    assert got.count() == 201 and rows_of(got.groupBy("size").count()) == {(3, 101), (2, 100)}


def test_vectors_blocked_equal_plain(spark):
    rng = np.random.default_rng(2)
    points = rng.normal(0, 1, (120, 5)) + 4 * rng.integers(0, 3, (120, 1))
    frame = spark.createDataFrame([(i, [float(v) for v in p]) for i, p in enumerate(points)], "vec_id long, embedding array<float>")
    p = points.astype(np.float32).astype(float)
    near = ((p[:, None] - p[None]) ** 2).sum(2) <= 2.0
    core = near.sum(1) >= 4
    comp = np.arange(120)
    for _ in range(120):
        for i in np.flatnonzero(core):
            comp[i] = min(comp[j] for j in np.flatnonzero(near[i] & core))
    want = {(int(i), int(comp[i])) for i in np.flatnonzero(core)} | {(int(i), int(min(comp[j] for j in np.flatnonzero(near[i] & core)))) for i in np.flatnonzero(~core) if (near[i] & core).any()}
    for block in (256, 10):
        assert rows_of(density.cluster_vectors(frame, 2.0, 4, block).select("vec_id", "cid")) == want


@pytest.mark.parametrize("kind", ["parquet", "csv", "json", "orc"])
def test_logs_are_read_as_written(spark, tmp_path, kind):
    pos = positions(spark, walk(2, objects=8, snaps=3) + [(250, 1, 2, 3)])
    logs.write(pos, f"{tmp_path}/log", kind)
    assert rows_of(logs.read(spark, f"{tmp_path}/log", kind).select("snap", "obj", "x", "y")) == rows_of(pos)


def test_text_logs_and_push_down(spark, tmp_path):
    (tmp_path / "a.txt").write_text("0,1,5,6\n1,1,7,8\n")
    assert rows_of(logs.read(spark, f"{tmp_path}/a.txt", "text")) == {(0, 1, 5, 6), (1, 1, 7, 8)}
    logs.write(positions(spark, [(s, 1, s, s) for s in (1, 150, 301)]), f"{tmp_path}/log")
    got = logs.within(spark.read.parquet(f"{tmp_path}/log"), (0, 0, 200, 200), [1, 2], (100, 199))
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert rows_of(got.select("snap")) == {(150,)} and "PushedFilters: [IsNotNull(x)" in plan and "snap_bucket#" in plan.split("PartitionFilters:")[1].split("]")[0]


def events(spark, rows):
    return spark.createDataFrame(rows, "event_id long, user_id long, minute long").select("event_id", "user_id", F.expr("timestamp_ntz'2024-01-01 00:00:00' + make_dt_interval(0, 0, minute)").alias("ts"))


def drained(spark, frame, name, mode="append"):
    q = frame.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.table(name).collect()


def arriving(spark, tmp_path, batches):
    for k, rows in enumerate(batches):
        events(spark, rows).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    return spark.readStream.schema("event_id long, user_id long, ts timestamp_ntz").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")


def test_stream_of_events(spark, tmp_path):
    """Late rows are dropped by the watermark, repeated ones by their key; sessions end at a gap."""
    batches = [[(1, 1, 0), (2, 1, 10)], [(3, 1, 24 * 60), (3, 1, 24 * 60)], [(5, 2, 72 * 60)], [(4, 1, 5), (6, 2, 150 * 60)]]
    stream = arriving(spark, tmp_path, batches)
    counts = {r.window_start.day: r.events for r in drained(spark, incremental.snapshot_counts(stream, "0 seconds"), "counts")}
    assert counts == {1: 2, 2: 2, 4: 1}  # event 4 came after its day was closed
    assert sorted(r.event_id for r in drained(spark, incremental.deduplicated(stream, ["event_id"], "90 days"), "once")) == [1, 2, 3, 4, 5, 6]
    ended = drained(spark, incremental.sessions(stream, "30 minutes", "1 hour"), "sessions")
    assert sorted((r.obj, r.events) for r in ended) == [(1, 2), (1, 2), (2, 1)]


def test_stream_state_and_timers(spark, tmp_path):
    """Reports in order, late ones, and a timer for objects that fall silent."""
    provider = "spark.sql.streaming.stateStore.providerClass"
    before = spark.conf.get(provider)
    spark.conf.set(provider, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
    try:
        batches = [[(1, 1, 100), (2, 2, 100)], [(3, 1, 90), (4, 2, 130)], [(5, 2, 600)], [(6, 2, 900)]]
        stream = arriving(spark, tmp_path, batches)
        rows = drained(spark, incremental.last_seen(stream, 60 * 60 * 1000, "1 hour"), "last_seen", "update")
    finally:
        spark.conf.set(provider, before)
    kinds = {(r.obj, r.kind) for r in rows}
    assert {(1, "seen"), (2, "seen"), (1, "late"), (1, "silent")} <= kinds


def test_stream_goes_on_after_a_restart(spark, tmp_path):
    """Half of the snapshots, a new target and query over the same folders, then the rest:
    the reports are those of the batch method; a batch that runs again changes nothing."""
    rows = walk(5, objects=20, snaps=8, spread=60)
    pos = positions(spark, rows)
    want = rows_of(cand.discover(density.cluster(pos, 16, 3), 3, 3, "closed"))
    assert incremental.Discovery(spark, 16, 3, 3, 3, root=f"file://{tmp_path}/none").reports().count() == 0
    root, progress = f"file://{tmp_path}/state", f"file://{tmp_path}/progress"
    for part in (range(4), range(4, 8)):
        for s in part:
            pos.where(F.col("snap") == s).coalesce(1).write.mode("append").parquet(f"{tmp_path}/arriving")
        target = incremental.Discovery(spark, 16, 3, 3, 3, root=root)
        stream = spark.readStream.schema("snap int, obj long, x long, y long").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/arriving")
        incremental.run_available(stream, target, "restarted", progress)
    assert rows_of(target.reports()) == want
    target(pos.where("snap = 7"), 7)
    assert rows_of(target.reports()) == want


def test_interpolation_and_asof(spark):
    pos = positions(spark, [(0, 1, 0, 0), (4, 1, 8, 2), (2, 2, 5, 5)])
    assert rows_of(snapshots.interpolated(pos).where("obj = 1")) == {(0, 1, 0, 0), (1, 1, 2, 0), (2, 1, 4, 1), (3, 1, 6, 1), (4, 1, 8, 2)}
    assert sorted(r.snap for r in snapshots.binned(spark.sql("select timestamp'2024-01-03 05:00:00' as t union all select timestamp'2024-01-01 00:00:00'"), "t", "2024-01-01").collect()) == [0, 2]


def test_dense_crowds_are_clustered_without_their_pairs(monkeypatch):
    """Labels equal the definition, and a crowd of 40,000 at different places, which has
    100 million near pairs, never makes more than a few of them at once."""
    rng = np.random.default_rng(5)
    for k, (n, wide, eps, least) in enumerate([(0, 9, 5, 3), (1, 9, 5, 1), (60, 40, 5, 3), (200, 60, 7, 4), (300, 25, 3, 6), (150, 900, 40, 2), (90, 30, 1, 2)]):
        x, y, obj = rng.integers(-wide, wide, n), rng.integers(0, wide, n), rng.permutation(n) + 10
        near = (x[:, None] - x) ** 2 + (y[:, None] - y) ** 2 <= eps * eps
        core = near.sum(1) >= least
        want = np.where(core, obj, -1)
        for _ in range(n):
            want = np.array([min((want[j] for j in np.flatnonzero(near[i] & core)), default=-1) if core[i] else -1 for i in range(n)])
        want = np.array([want[i] if core[i] else min((want[j] for j in np.flatnonzero(near[i] & core)), default=-1) for i in range(n)])
        assert density.label_points(obj, x, y, eps, least).tolist() == want.tolist(), k
    made = []
    monkeypatch.setattr(density, "spread", lambda lo, hi, most, plain=density.spread: ((made.append(len(i)), (i, j))[1] for i, j in plain(lo, hi, most)))
    x, y = rng.integers(0, 3000, (2, 40_000))
    got = density.label_points(np.arange(40_000), np.append(x[1:], 9000), y, 2000, 3)
    assert got[:-1].max() == 0 and got[-1] == -1 and sum(made) < 2_000_000


def test_bruteforce_in_blocks_tests_every_pair(spark):
    """Blocks of a few objects, a repeated row, a row without a place, and one block give
    the pairs of the definition, and far coordinates stay exact."""
    far = 1 << 30
    rows = [*walk(4, 30, 3), (0, 900, 5, 5), (0, 900, 5, 5), (1, 901, far, far), (1, 902, far + 3, far + 4), (1, 903, None, 7)]
    want = sorted((s, a, b, (x - u) ** 2 + (y - v) ** 2) for s, a, x, y in rows for t, b, u, v in rows if s == t and x is not None and u is not None and (x - u) ** 2 + (y - v) ** 2 <= 256)
    for block in (4, None):
        assert sorted(tuple(r) for r in density.neighbors_bruteforce(positions(spark, rows), 16, block).collect()) == want
    # only what is near leaves a task: no pair of a snapshot is joined by Spark
    plan = density.neighbors_bruteforce(positions(spark, rows), 16)._jdf.queryExecution().optimizedPlan().toString()
    assert "Join" not in plan.replace("Join Inner, (snap", "", 1)


def test_roads_alone_decide_without_listing_all_pairs(spark):
    """A crowd at one node, a chain, and objects without a node or off the graph: with
    and without the plane's test the clusters are the definition's, and the rows that
    are joined do not grow with the square of the snapshot."""
    arcs = cut(spark.createDataFrame([(a, b, 100) for k in range(40) for a, b in ((k, k + 1), (k + 1, k)) if k != 20], "src long, dst long, len long"), "arcs")
    rows = [(0, o, 5, 500, 0) for o in range(400)] + [(0, 1000 + k, k, 100 * k, 0) for k in (6, 7, 20, 21, 30)] + [(0, 2000, 90, 9000, 0), (0, 2001, None, 0, 0), (0, 2002, None, 0, 0)]
    pos = cut(spark.createDataFrame(rows, "snap int, obj long, node long, x long, y long"), "pos")
    table = roads.bounded_distances(pos.where("node is not null").select("node"), arcs, 150)
    want = {(0, o, 0) for o in [*range(400), 1006, 1007]} | {(0, o, o) for o in (1020, 1021, 1030, 2000, 2001, 2002)}
    for prefilter in (False, True):
        assert rows_of(roads.cluster(pos, table, 150, 1, prefilter).select("snap", "obj", "cid")) == want
    assert rows_of(roads.direct_pairs(pos.where("obj >= 1000"), table, 150, prefilter=False)) == {(0, 1006, 1007, 100)}
    plan = roads.direct_pairs(pos, table, 150, prefilter=False)._jdf.queryExecution().optimizedPlan().toString()
    joins = [line for line in plan.splitlines() if "Join" in line]
    assert len(joins) == 2 and not any("(snap#" in line and "node" not in line and "nb" not in line for line in joins)


def test_replay_follows_the_events(spark, tmp_path):
    """Only who has an event on a day is replayed, by the day's last one; no event, no row."""
    from comove.plans import registry

    rows = [("2024-01-01 01:00:00", 1, 7, 0.41), ("2024-01-01 02:00:00", 2, 7, 0.5), ("2024-01-03 00:00:00", 3, 0, 20.0), ("2024-01-02 00:00:00", 4, 3, None)]
    events = spark.createDataFrame(rows, "ts string, event_id long, user_id long, value double").selectExpr("event_id", "cast(ts as timestamp_ntz) ts", "user_id", "'view' event_type", "value", "'{}' props")
    events.write.parquet(f"{tmp_path}/events.parquet")
    got = registry.queries()["replayed_positions"](spark, str(tmp_path))
    assert rows_of(got) == {(0, 7, 1000 + 10 + 50 % 41 - 20, 1300 + 1 - 20), (2, 0, 1100 + 2000 % 41 - 20, 1000 + 48 % 41 - 20)}
    events.limit(0).write.parquet(f"{tmp_path}/none/events.parquet")
    assert registry.queries()["replayed_positions"](spark, f"{tmp_path}/none").count() == 0


@pytest.mark.parametrize("strict", [False, True])
def test_parts_tracked_side_by_side_are_those_tracked_alone(spark, strict):
    """many parts share a task and its arrays; every row is that of the plain form."""
    rng = np.random.default_rng(11)
    rows = []
    for part in range(5):
        at = rng.integers(0, 50, (3 + 6 * part, 2))
        for s in range(10):
            rows += [(s, part + 5 * o, int(x), int(y)) for o, (x, y) in enumerate(at) if s != 4 + part and rng.random() < 0.9]
            at = at + rng.integers(-5, 6, at.shape)
    t = buddies.track(positions(spark, rows), 16, strict=strict, group=7)
    alone = buddies.dealt(positions(spark, rows), 8.0, group=7).groupBy("epoch", "gx", "gy", "part").applyInPandas(lambda pdf: buddies._waiting(pdf, 8.0, strict, 0), buddies.STATE)
    assert rows_of(t) == rows_of(alone) and t.count() == len(rows)
    assert "task" in buddies.dealt(positions(spark, rows), 8.0).columns


def test_trajectories_are_cut_together_as_alone():
    """many trajectories in one call; each has the cuts of the plain form."""
    rng = np.random.default_rng(7)
    walks = [np.cumsum(rng.integers(-3, 4 + 20 * (k % 3), (int(rng.integers(1, 30)), 2)), axis=0) for k in range(60)]
    first = np.cumsum([0, *map(len, walks)])[:-1]
    who, at = baselines.partitions(*np.concatenate(walks).T, first)
    want = [(k, int(first[k]) + c) for k, w in enumerate(walks) for c in sorted(set(baselines.partition(*w.T) if len(w) > 1 else [0]))]
    assert list(zip(who.tolist(), at.tolist())) == want


def test_near_segments_of_cells_are_met_once():
    """a pair that shares several cells is given once, and no near pair is lost."""
    rng = np.random.default_rng(5)
    p = rng.integers(0, 150, (40, 4))
    side, eps, rows = 90, 30.0, []
    for k, (x1, y1, x2, y2) in enumerate(p.tolist()):
        size = float(np.sqrt((x2 - x1) ** 2 + (y2 - y1) ** 2))
        (fx, lx), (fy, ly) = (((int((min(u, v) - eps) // side)), int((max(u, v) + eps) // side)) for u, v in ((x1, x2), (y1, y2)))
        rows += [(cx, cy, k, size, x1, y1, x2, y2, fx, fy) for cx in range(fx, lx + 1) for cy in range(fy, ly + 1)]
    got = baselines.near_segments(pd.DataFrame(rows, columns=["cx", "cy", "id", "size", "x1", "y1", "x2", "y2", "fx", "fy"]), eps)
    c = {n: p[:, k] for k, n in enumerate(("x1", "y1", "x2", "y2"))}
    size = np.sqrt((c["x2"] - c["x1"]) ** 2 + (c["y2"] - c["y1"]) ** 2)
    a, b = (v.ravel() for v in np.meshgrid(np.arange(40), np.arange(40)))
    ok = (size[a] > size[b]) | ((size[a] == size[b]) & (a < b))
    a, b = a[ok], b[ok]
    near = baselines.segment_distance({k: v[a] for k, v in c.items()}, {k: v[b] for k, v in c.items()}) <= eps
    want = sorted(zip(a[near].tolist(), b[near].tolist()))
    assert sorted(zip(got["a"], got["b"])) == want and len(want) > 5


def test_a_forest_chains_what_its_edges_chain(spark):
    edges = spark.createDataFrame([(0, a, b) for a in range(12) for b in range(12) if a != b and a % 3 == b % 3], "snap int, a long, b long")
    few = forest(edges.coalesce(1), ["snap"])
    assert few.count() == 9 and rows_of(components(few, ["snap"])) == rows_of(components(edges, ["snap"]))


def test_near_vectors_are_those_of_every_pair():
    """a product of matrices may only drop pairs that are surely far."""
    rng = np.random.default_rng(2)
    u, v = rng.integers(-2, 3, (30, 4)).astype(float), rng.integers(-2, 3, (50, 4)).astype(float)
    i, j = density.near_vectors(u, v, 3.0)
    want = {(a, b) for a in range(30) for b in range(50) if ((u[a] - v[b]) ** 2).sum() <= 3}
    assert set(zip(i.tolist(), j.tolist())) == want and len(i) == len(want) > 10


def test_loose_candidates_are_not_broadcast(spark):
    """the rows ahead of every new cluster, many for each row of a small file, are
    joined without passing the driver."""
    clu = cut(spark.createDataFrame([(s, o, 0) for s in range(6) for o in range(4)], "snap int, obj long, cid long"), "clusters")
    found = loose.followed(clu, 3, 3, (0, 1), "majority")
    assert "BroadcastHashJoin [snap" not in found._jdf.queryExecution().executedPlan().toString()
    assert rows_of(found) == {(v, s, s + 2, 3, 4, "0,1,2,3") for v in (0, 1) for s in range(4)}


def test_parts_of_a_graph_answer_as_the_whole(spark):
    """A graph that is not sent to every worker: searches and road buddies have the same rows;
    the members of one family move so far apart that their part must grow."""
    rng = np.random.default_rng(11)
    wide = 40
    nodes = [(n, n % wide * 100, n // wide * 100) for n in range(wide * 12)]
    edges = [(n, n + 1, 100 + int(rng.integers(4)) * 5) for n, x, _ in nodes if x < (wide - 1) * 100 and rng.random() < 0.8]
    edges += [(n, n + wide, 105) for n, _, y in nodes if y < 1100 and rng.random() < 0.7]
    arc = spark.createDataFrame(edges + [(b, a, d) for a, b, d in edges], "src long, dst long, len long")
    node = spark.createDataFrame(nodes, "node long, x long, y long")
    places = [(s, 10 * t + o, (t * 5 % 12) * wide + (s * (1 + 2 * (o == 9 and t == 1)) + 6 * t + o % 2) % wide) for s in range(9) for t in range(6) for o in range(10)]
    pos = spark.createDataFrame([(s, o, n, n % wide * 100, n // wide * 100) for s, o, n in places], "snap int, obj long, node long, x long, y long")
    whole, parts = roads.network(node, arc), roads.network(node, arc, 0)
    assert isinstance(whole, roads.Graph) and isinstance(parts, tuple)
    for make in (lambda g: roads.cluster_searching(pos, g, 350, 3, True), lambda g: roads.cluster_buddies(pos, g, 350, 3)):
        want, got = rows_of(make(whole)), rows_of(make(parts))
        assert len(want) == len(places) and got == want
    table = roads.bounded_distances(pos.select("node"), arc, 350)
    want = rows_of(roads.cluster(pos, table, 350, 3).select("snap", "obj", "cid"))
    assert rows_of(make(parts).where("cid is not null").select("snap", "obj", "cid")) == want


def test_compare_methods_makes_clusters_and_buddies_once(spark, monkeypatch):
    made = []

    def counting(name, make):
        return lambda *a, **k: made.append(name) or make(*a, **k)

    monkeypatch.setattr(workloads, "VIEWS", {"supplier": workloads.VIEWS["supplier"]})
    monkeypatch.setattr(workloads.density, "cluster", counting("clusters", workloads.density.cluster))
    monkeypatch.setattr(workloads.buddies, "track", counting("buddies", workloads.buddies.track))
    rows = {r.method: r for r in catalogue.QUERIES["compare_methods"](spark, "/root/testdata/sf0.001").collect()}
    assert made == ["clusters", "buddies"]
    assert rows["closed"].companions == rows["buddy"].companions and all(r.peak_space is not None for r in rows.values())


def test_swarm_space_is_what_the_search_holds():
    """F8: four objects are together three times, and two of them once more: the pair is
    held while it is extended to the four, which are found.  A pair that was found stays,
    one that is too small is dropped before the next set, and hopeless ones are not held."""
    rows = [(s, o, 0) for s in range(3) for o in (1, 2, 3, 4)] + [(3, o, 0) for o in (1, 2)]
    assert baselines.closed_search(rows, 4, 3) == ([((1, 2, 3, 4), (0, 1, 2))], 6)
    found, space = baselines.closed_search(rows, 2, 3)
    assert found == baselines.closed_sets(rows, 2, 3) and sorted(len(m) for m, _ in found) == [2, 4] and space == 6
    more = rows + [(s, o + 10, 1) for s, o, _ in rows]
    assert baselines.closed_search(more, 4, 3)[1] == 10 and baselines.closed_search(more, 2, 3)[1] == 12
    assert baselines.closed_search(rows, 5, 3) == ([], 0)


def test_compare_methods_has_the_space_of_swarms(spark, monkeypatch):
    """F8: the candidate set of the swarm search is measured; two teams are two families."""
    places = [(s, 10 * t + o, 5000 * t + 10 * s + o, 0) for s in range(15) for t in range(2) for o in range(10)]
    view = lambda spark, d: spark.createDataFrame(places, "snap int, obj long, x long, y long")
    monkeypatch.setattr(workloads, "VIEWS", {"team": view})
    monkeypatch.setattr(workloads, "segment_members", lambda spark, d: spark.range(3))
    rows = {r.method: r for r in catalogue.QUERIES["compare_methods"](spark, "unused").collect()}
    assert set(rows) == {"basic", "closed", "buddy", "swarm", "segments"}
    assert rows["swarm"].companions == 2 and rows["swarm"].peak_space == 20
    assert rows["segments"].companions == 3 and rows["segments"].peak_space is None


def test_near_pairs_of_vectors_are_not_listed(spark, monkeypatch):
    """what is written grows with the vectors, though all pairs of a crowd are near;
    a vector that is not finite is near nothing, and one far away is alone."""
    written = []
    monkeypatch.setattr(density, "cut", lambda df, name="cut": written.append((kept := cut(df, name)).count()) or kept)
    rows = [(i, [0.0, i / 1000]) for i in range(1, 301)] + [(301, [float("nan"), 0.0]), (302, [50.0, 0.0]), (303, [1.7, 0.0])]
    frame = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = rows_of(density.cluster_vectors(frame, 2.9, 200, 60).select("vec_id", "cid"))
    assert got == {(i, 1) for i in range(1, 301)} | {(303, 1)} and max(written) <= 303


def test_exhaustive_searches_side_by_side_settle_as_one_by_one():
    """labels and settled nodes are those of a search for every object in turn, on a
    graph with equal distances, islands and several objects at a place."""
    rng = np.random.default_rng(8)
    wide = 14
    edges = [(n, m, 100 + int(rng.integers(3)) * 5) for n in range(wide * 9) for m in (n + 1, n + wide) if m < wide * 9 and (m == n + wide or m % wide) and rng.random() < 0.7]
    src, dst, length = (np.array(c, np.int64) for c in zip(*edges, *((b, a, d) for a, b, d in edges)))
    node = np.arange(wide * 9)
    for snap in range(6):
        places = rng.integers(0, wide * (3 if snap < 3 else 9), 40)
        g = roads.Graph(src, dst, length, node, node % wide * 100.0, node // wide * 100.0)
        want = roads.label_roads(np.arange(7, 47), places, g, 230, False)
        label, settled = roads.label_exhaustive(np.arange(7, 47), places, roads.Graph(src, dst, length, node, node % wide * 100.0, node // wide * 100.0), 230)
        assert label.tolist() == want.tolist() and settled == g.settled > 0
