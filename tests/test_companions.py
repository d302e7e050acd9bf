"""Worked examples, literal simulation against path grouping, lemmas."""

import random

import numpy as np
import pytest

from comove.operators import baselines, buddies, density, loose
from comove.operators import candidates as cand

TEN = {0: [{1, 2, 3, 4}, {5, 6, 7, 8, 9}], 1: [set(range(1, 11))], 2: [{1, 2, 3, 4}, {5, 6, 7}, {8, 9, 10}], 3: [{1, 2, 3, 4, 5}, {6, 7, 8, 9, 10}]}


def frame(spark, snaps):
    rows = [(s, o, min(g)) for s, gs in snaps.items() for g in gs for o in g]
    return spark.createDataFrame(rows, "snap int, obj long, cid long")


def literal(snaps, min_size, min_dur, closed):
    """Candidate sets as defined: every candidate meets every cluster."""
    state, out, space = [], set(), []
    for s in sorted(snaps):
        now = []
        for start, objs in state:
            for c in snaps[s]:
                if len(objs & c) >= min_size:
                    now.append((start, frozenset(objs & c)))
                    if s - start + 1 >= min_dur:
                        out.add((start, s, ",".join(map(str, sorted(objs & c)))))
        old = list(now)
        for c in snaps[s]:
            if len(c) >= min_size and not (closed and any(c <= o for _, o in old)):
                now.append((s, frozenset(c)))
        state = now
        space.append(sum(len(o) for _, o in state))
    return out, space


def literal_visits(snaps, min_size, closed, smart):
    """Candidate and cluster pairs looked at, one by one."""
    state, visits = [], 0
    for s in sorted(snaps):
        now = []
        for start, objs in state:
            rest = set(objs)
            for c in sorted(snaps[s], key=min):
                if smart and len(rest) < min_size:
                    break
                visits += 1
                if len(objs & c) >= min_size:
                    now.append((start, frozenset(objs & c)))
                rest -= c
        state = now + [(s, frozenset(c)) for c in snaps[s] if len(c) >= min_size and not (closed and any(c <= o for _, o in now))]
    return visits


@pytest.mark.parametrize("closed", [False, True])
def test_ten_objects(spark, closed):
    """A hand-made example of ten objects.  The numbers that the published one states (29
    and 12 intersections, at most 23 and 19 objects) belong to a drawing that is not
    in the text, so they cannot be run; what is held here is the definition."""
    clu = frame(spark, TEN)
    hist = cand.history(clu, 3, cand.closed_starts(clu, 3) if closed else None)
    space = [r.objects for r in cand.candidate_space(hist).orderBy("snap").collect()]
    assert space == literal(TEN, 3, 4, closed)[1]
    counted = cand.smart_intersections(hist, clu, 3) if closed else cand.intersections(hist, clu)
    assert sum(r.intersections for r in counted.collect()) == literal_visits(TEN, 3, closed, closed)
    assert literal_visits(TEN, 3, True, True) < literal_visits(TEN, 3, False, False)
    found = cand.discover(clu, 3, 4, "closed" if closed else "basic", "every").collect()
    assert [(r.members, r.duration) for r in found] == [("1,2,3,4", 4)]


@pytest.mark.parametrize("seed", range(3))
def test_paths_equal_literal_simulation(spark, seed):
    rng = random.Random(seed)
    snaps = {}
    for s in range(6):
        groups = [set() for _ in range(3)]
        for o in range(12):
            if rng.random() < 0.9:
                rng.choice(groups[:1] * 3 + groups).add(o)
        snaps[s] = [g for g in groups if g]
    clu = frame(spark, snaps)
    for closed in (False, True):
        want, _ = literal(snaps, 2, 2, closed)
        got = {(r.start_snap, r.end_snap, r.members) for r in cand.discover(clu, 2, 2, "closed" if closed else "basic", "every").collect()}
        assert got == want


def test_loose_without_absence_is_strict(spark):
    clu = frame(spark, TEN)
    a = {tuple(r) for r in loose.discover(clu, 3, 3, 0).collect()}
    assert a == {tuple(r) for r in cand.discover(clu, 3, 3).collect()}


def test_scout_returns():
    all7, places = set(range(1, 8)), {}
    for s, gs in enumerate(([all7], [all7 - {1}], [all7], [{1, 2, 3}, {4, 5, 6, 7}], [all7])):
        places[s] = {o: min(g) for g in gs for o in g}
    found, _ = loose.simulate(sorted(places), places, 6, 5, 1)
    assert (0, 4, 5, tuple(range(1, 8))) in found
    assert not loose.simulate(sorted(places), places, 6, 5, 0)[0]


def test_closed_sets_by_enumeration():
    rng = random.Random(4)
    rows = [(s, o, rng.randrange(2)) for s in range(6) for o in range(6) if rng.random() < 0.8]
    got = set(baselines.closed_sets(rows, 2, 2))
    clusters = {}
    for s, o, c in rows:
        clusters.setdefault((s, c), set()).add(o)
    want = set()
    for mask in range(1, 64):
        objs = {o for o in range(6) if mask >> o & 1}
        held = [k for k, g in clusters.items() if objs <= g]
        if len(objs) >= 2 and len(held) >= 2 and set.intersection(*(clusters[k] for k in held)) == objs:
            want.add((tuple(sorted(objs)), tuple(sorted(s for s, _ in held))))
    assert got == want


def test_grid_plan_has_no_cross_product(spark):
    pos = spark.createDataFrame([(0, 1, 5, 5), (0, 2, 9, 9)], "snap int, obj long, x long, y long")
    plan = density.neighbors_grid(pos, 10)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "NestedLoop" not in plan
    assert density.cluster(density.clean(pos.unionByName(pos)), 10, 2, "relational").count() == 2


def test_entry_and_catalogue(spark):
    import __spark_entry__ as e

    assert e.entry(spark).count() == 42
    assert set(e.oracle_sql()) <= set(e.queries())
