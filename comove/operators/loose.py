"""Loose companions: members may be away for a few snapshots.

A candidate follows the clusters that its present members are in.  Whoever is not
there waits with an away counter, which a return resets, and leaves beyond
``max_away``.  With no absence allowed the result is the strict one.  Paths do
not decide loose candidates, so they are kept as explicit state.

Plain candidates (``basic``) do not know of each other: every new cluster is followed
on its own, over the snapshots until it qualifies, in a group of its members'
rows.  With closure (``closed``) a new cluster is compared with all that live, and a
candidate gives way to one of the same start that covers it; that state is kept
apart for each family of objects that ever share a cluster.
"""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Sequence
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.operators.base import cut
from comove.operators.candidates import sized
from comove.operators.families import clustered_families

COLUMNS = ["max_away", "start_snap", "end_snap", "duration", "size", "members"]
SWEEP = "max_away int, start_snap int, end_snap int, duration int, size int, members string"


@dataclass(frozen=True)
class Candidate:
    start: int
    away: tuple[tuple[int, int], ...]  # (object, snapshots away), by object
    together: int

    def objects(self) -> frozenset[int]:
        return frozenset(o for o, _ in self.away)


def refine(c: Candidate, place: dict[int, int], min_size: int, max_away: int, anchor: str) -> list[Candidate]:
    """The candidate at the next snapshot, where ``place`` gives clusters by object."""
    by = defaultdict(set)
    for o, _ in c.away:
        if o in place:
            by[place[o]].add(o)
    if anchor == "majority" and by:
        best = min(by, key=lambda k: (-len(by[k]), k))
        by = {best: by[best]}
    out = []
    for here in by.values() or [set()]:
        away = tuple((o, 0 if o in here else n + 1) for o, n in c.away if o in here or n < max_away)
        if len(away) >= min_size:
            out.append(Candidate(c.start, away, c.together + all(n == 0 for _, n in away)))
    return out


def undominated(candidates: list[Candidate]) -> list[Candidate]:
    """Without candidates that another one of the same start covers: all their members,
    none of them away for longer, and no less time together."""
    keep: dict[int, list[tuple[Candidate, dict[int, int]]]] = defaultdict(list)
    for c in sorted(set(candidates), key=lambda c: (c.start, -len(c.away), -c.together, c.away)):
        if not any(k.together >= c.together and all(m.get(o, n + 1) <= n for o, n in c.away) for k, m in keep[c.start]):
            keep[c.start].append((c, dict(c.away)))
    return [c for own in keep.values() for c, _ in own]


def simulate(snaps: list[int], places: dict[int, dict[int, int]], min_size: int, min_dur: int, max_away: int, method: str = "basic", clock: str = "elapsed", anchor: str = "all"):
    """Reports (start, end, duration, objects) when a candidate first qualifies, and the
    state's size (snap, candidates, objects) after each snapshot."""
    state: list[Candidate] = []
    reports, sizes = [], []
    for snap in range(min(snaps), max(snaps) + 1) if snaps else []:
        place = places.get(snap, {})
        groups = defaultdict(set)
        for o, c in place.items():
            groups[c].add(o)
        children = [n for c in state for n in refine(c, place, min_size, max_away, anchor)]
        now = undominated(children) if method == "closed" else list(dict.fromkeys(children))
        old = [c.objects() for c in now]
        for g in groups.values():
            if len(g) >= min_size and (method == "basic" or not any(g <= o for o in old)):
                now.append(Candidate(snap, tuple((o, 0) for o in sorted(g)), 1))
        for c in now:
            lasted = snap - c.start + 1 if clock == "elapsed" else c.together
            before = lasted - 1 if clock == "elapsed" or all(n == 0 for _, n in c.away) else lasted
            if lasted >= min_dur > before:
                reports.append((c.start, snap, lasted, tuple(sorted(c.objects()))))
        state = now
        sizes.append((snap, len(state), sum(len(c.away) for c in state)))
    return reports, sizes


def follow(start: int, members: set[int], places: dict[int, dict[int, int]], min_size: int, min_dur: int, max_away: int, anchor: str) -> set[tuple[int, ...]]:
    """Member sets of what one new cluster has become when it is ``min_dur`` snapshots old."""
    state = [Candidate(start, tuple((o, 0) for o in sorted(members)), 1)]
    for snap in range(start + 1, start + min_dur):
        place = places.get(snap, {})
        state = list(dict.fromkeys(n for c in state for n in refine(c, place, min_size, max_away, anchor)))
    return {tuple(sorted(c.objects())) for c in state}


def followed(clu: DataFrame, min_size: int, min_dur: int, aways: Sequence[int], anchor: str) -> DataFrame:
    """max_away and Comp of plain candidates: a group for every new cluster, of its
    members' rows."""
    begin = cut(sized(clu, min_size), "new-clusters")
    ahead = begin.select(F.col("snap").alias("start"), F.col("cid").alias("head"), "obj", F.explode(F.sequence(F.col("snap"), F.col("snap") + (min_dur - 1))).alias("snap"))
    # told by its file, ``ahead`` looks small enough to broadcast, but has min_dur rows for each of the file's
    rows = ahead.join(clu.hint("merge"), ["snap", "obj"])

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        s = int(pdf["start"].iloc[0])
        places = {int(t): dict(zip(g["obj"].tolist(), g["cid"].tolist())) for t, g in pdf.groupby("snap")}
        found = [(v, m) for v in aways for m in sorted(follow(s, set(places[s]), places, min_size, min_dur, v, anchor))]
        return pd.DataFrame([(v, s, s + min_dur - 1, min_dur, len(m), ",".join(map(str, m))) for v, m in found], columns=COLUMNS)

    last = clu.agg(F.max("snap")).first()[0]
    live = rows.where(F.col("start") + (min_dur - 1) <= (last if last is not None else -1))
    return live.groupBy("start", "head").applyInPandas(run, SWEEP).distinct()


def discover(clu: DataFrame, min_size: int, min_dur: int, max_away: int, method: str = "basic", clock: str = "elapsed", anchor: str = "all") -> DataFrame:
    """Comp of loose companions as they first qualify."""
    return sweep(clu, min_size, min_dur, (max_away,), method, clock, anchor).drop("max_away")


def sweep(clu: DataFrame, min_size: int, min_dur: int, aways: Sequence[int], method: str = "basic", clock: str = "elapsed", anchor: str = "all") -> DataFrame:
    """max_away and Comp for several bounds of absence, in one pass over the clusters."""
    if method == "basic" and clock == "elapsed":
        return followed(clu, min_size, min_dur, aways, anchor)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        places = {int(s): dict(zip(g["obj"].tolist(), g["cid"].tolist())) for s, g in pdf.groupby("snap")}
        rows = set()
        for v in aways:
            found, _ = simulate(sorted(places), places, min_size, min_dur, v, method, clock, anchor)
            rows |= {(v, s, e, d, len(m), ",".join(map(str, m))) for s, e, d, m in found}
        return pd.DataFrame(sorted(rows), columns=COLUMNS)

    return clustered_families(clu).groupBy("family").applyInPandas(run, SWEEP)


def space(clu: DataFrame, min_size: int, aways: Sequence[int], method: str = "basic", anchor: str = "all") -> DataFrame:
    """max_away, snap, candidates, objects of the loose candidate set."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        places = {int(s): dict(zip(g["obj"].tolist(), g["cid"].tolist())) for s, g in pdf.groupby("snap")}
        rows = [(v, *row) for v in aways for row in simulate(sorted(places), places, min_size, 1 << 30, v, method, "elapsed", anchor)[1]]
        return pd.DataFrame(rows, columns=["max_away", "snap", "candidates", "objects"])

    rows = clustered_families(clu).groupBy("family").applyInPandas(run, "max_away int, snap int, candidates long, objects long")
    return rows.groupBy("max_away", "snap").agg(F.sum("candidates").alias("candidates"), F.sum("objects").alias("objects"))


def is_loose_companion(comp: DataFrame, clu: DataFrame, max_away: int) -> DataFrame:
    """Comp with ``ok``: no member is away from the group's largest cluster for more
    than ``max_away`` snapshots in a row."""
    from comove.operators.measures import long_members, longest_absence

    key = ["start_snap", "end_snap", "members"]
    rows = long_members(comp).select(*key, "obj", F.explode(F.sequence("start_snap", "end_snap")).alias("snap")).join(clu, ["snap", "obj"], "left")
    sizes = rows.where("cid is not null").groupBy(*key, "snap", "cid").agg(F.count(F.lit(1)).alias("n"))
    main = sizes.groupBy(*key, "snap").agg(F.max_by("cid", F.struct("n", -F.col("cid"))).alias("main"))
    there = rows.join(main, [*key, "snap"], "left").withColumn("present", F.coalesce(F.col("cid") == F.col("main"), F.lit(False)))
    worst = longest_absence(there).groupBy(*key).agg(F.max("away").alias("away"))
    return comp.join(worst, key, "left").withColumn("ok", F.coalesce("away", F.lit(0)) <= max_away).drop("away")
