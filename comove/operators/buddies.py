"""Micro-groups ("buddies"): tight sets that are kept from snapshot to snapshot, and
clustering and discovery by them.

A buddy has members, their centroid and a radius.  At a new snapshot its centroid
moves by the members' mean shift, members beyond the cap leave, farthest first,
and buddies whose centre distance plus radii is at most twice the cap unite, the
nearest first, from sizes, centres and radii alone.  Buddies decide only what
clustering and intersection cost, never their result, so any partition of objects
will do: an epoch's objects are dealt by where they first stand, in cells and
parts of bounded size, and each part is tracked in a task of its own.

Clustering by buddies: a buddy with enough members within half of eps is one core
unit, buddies farther apart than eps plus radii are skipped whole, and one near
pair of objects unites two such units; snapshots that fit are clustered in a task
each, larger ones by joins.

Discovery by buddies runs on tokens: while a buddy stays unchanged and its members
share their cluster, they are one token with a size; objects stand for themselves
where their buddy changes.  Paths of tokens and of objects have the same keys, so
an intersection adds sizes, and members are looked up in the one copy of the
index when a companion is reported.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from comove.operators import candidates as cand
from comove.operators import tracking
from comove.operators.base import components, cut, joined
from comove.operators.density import CLU, fits_one_task, grid_pairs, pairs_grid

#: Snapshots of an epoch, and most objects that are tracked in one task.
EPOCH, GROUP = 64, 4096


@dataclass
class Buddies:
    """A partition of objects.  ``members``: object ids of each buddy, ascending."""

    members: list[list[int]]
    center: np.ndarray
    radius: np.ndarray
    since: list[int] = field(default_factory=list)

    def ids(self) -> list[int]:
        return [m[0] for m in self.members]


def _describe(groups: list[list[int]], at: dict[int, tuple[float, float]]) -> Buddies:
    groups = sorted(sorted(g) for g in groups)
    center, radius = np.zeros((len(groups), 2)), np.zeros(len(groups))
    for i, g in enumerate(groups):
        p = np.array([at[o] for o in g], float)
        center[i] = p.mean(0)
        radius[i] = np.sqrt(((p - center[i]) ** 2).sum(1).max())
    return Buddies(groups, center, radius)


def start(at: dict[int, tuple[float, float]], cap: float) -> Buddies:
    """Every object alone, then mutual nearest neighbours unite while the union's radius fits."""
    b = _describe([[o] for o in sorted(at)], at)
    while len(b.members) > 1:
        i, j = grid_pairs(b.center[:, 0], b.center[:, 1], 2 * cap)
        d = np.sqrt(((b.center[i] - b.center[j]) ** 2).sum(1))
        best: dict[int, tuple[float, int]] = {}
        for p, q, dist in zip(i.tolist(), j.tolist(), d.tolist()):
            for s, o in ((p, q), (q, p)):
                if s not in best or (dist, o) < best[s]:
                    best[s] = (dist, o)
        gone, groups = set(), []
        for p, (_, q) in sorted(best.items()):
            if p < q and best.get(q, (0, -1))[1] == p:
                union = b.members[p] + b.members[q]
                pts = np.array([at[o] for o in union], float)
                if np.sqrt(((pts - pts.mean(0)) ** 2).sum(1).max()) <= cap:
                    groups.append(union)
                    gone |= {p, q}
        if not groups:
            break
        b = _describe(groups + [m for k, m in enumerate(b.members) if k not in gone], at)
    return b


def update_centers(b: Buddies, before: dict, at: dict) -> np.ndarray:
    """Centres moved by the mean shift of the members seen in both snapshots."""
    moved = b.center.copy()
    for i, g in enumerate(b.members):
        both = [o for o in g if o in before and o in at]
        if both:
            moved[i] += np.mean([np.subtract(at[o], before[o]) for o in both], axis=0)
    return moved


def split(group: list[int], center: np.ndarray, at: dict, cap: float) -> list[list[int]]:
    """Members beyond the cap leave one by one, farthest first; the centre follows."""
    rest, out = list(group), []
    while len(rest) > 1:
        p = np.array([at[o] for o in rest], float)
        d = np.sqrt(((p - center) ** 2).sum(1))
        k = int(np.lexsort((rest, -d))[0])
        if d[k] <= cap:
            break
        center = center + (center - p[k]) / (len(rest) - 1)
        out.append([rest.pop(k)])
    return [rest, *out]


def merge(b: Buddies, cap: float, strict: bool = False) -> list[list[int]]:
    """Groups after uniting; only sizes, centres and radii are read.  ``strict``
    refuses unions whose radius bound passes the cap."""
    groups = {i: list(m) for i, m in enumerate(b.members)}
    center, radius = {i: b.center[i] for i in groups}, {i: float(b.radius[i]) for i in groups}
    while True:
        keys = sorted(groups)
        c = np.array([center[k] for k in keys])
        i, j = grid_pairs(c[:, 0], c[:, 1], 2 * cap) if len(keys) > 1 else (np.zeros(0, int), np.zeros(0, int))
        d = np.sqrt(((c[i] - c[j]) ** 2).sum(1)) if len(i) else np.zeros(0)
        done, order = set(), np.lexsort((j, i, d)) if len(i) else []
        for k in order:
            p, q, dist = keys[i[k]], keys[j[k]], float(d[k])
            if p in done or q in done or dist + radius[p] + radius[q] > 2 * cap:
                continue
            n, m = len(groups[p]), len(groups[q])
            bound = max(dist * m / (n + m) + radius[p], dist * n / (n + m) + radius[q])
            if strict and bound > cap:
                continue
            center[p], radius[p] = (n * center[p] + m * center[q]) / (n + m), bound
            groups[p] += groups.pop(q)
            done |= {p, q}
        if not done:
            return list(groups.values())


def step(b: Buddies, before: dict, at: dict, cap: float, snap: int, strict: bool = False, away: dict[int, int] | None = None, max_away: int = 0) -> Buddies:
    """Buddies of the next snapshot.

    With ``max_away``, a member that is beyond the cap or absent stays in its buddy
    until it has been away for more than that many snapshots in all since it joined;
    ``away`` holds these totals.  Centre and radius are those of the members that
    are present and near.
    """
    moved = update_centers(b, before, at)
    groups: list[list[int]] = []
    waiting: dict[int, list[int]] = {}  # absent or far members by the first near one
    for i, g in enumerate(b.members):
        here = [o for o in g if o in at]
        if not here:
            continue
        parts = split(here, moved[i] if len(here) == len(g) else np.mean([at[o] for o in here], axis=0), at, cap)
        out = [p[0] for p in parts[1:]] + [o for o in g if o not in at]
        groups.append(parts[0])
        if not max_away or away is None:
            groups += parts[1:]
            continue
        for o in out:
            away[o] = away.get(o, 0) + 1
            if away[o] <= max_away:
                waiting.setdefault(parts[0][0], []).append(o)
            else:
                away.pop(o)
                if o in at:
                    groups.append([o])
    held = {o for w in waiting.values() for o in w}
    known = {o for g in groups for o in g} | held
    groups += [[o] for o in at if o not in known]
    if not waiting:
        out = _describe(merge(_describe(groups, at), cap, strict), at)
    else:
        # buddies that wait for someone are kept as they are; the others may unite
        kept = [g for g in groups if g[0] in waiting]
        free = merge(_describe([g for g in groups if g[0] not in waiting], at), cap, strict) if len(kept) < len(groups) else []
        out = _describe(free + kept, at)
        first = {g[0]: k for k, g in enumerate(out.members)}
        for g in kept:
            k = first[min(g)]
            out.members[k] = sorted(out.members[k] + waiting[g[0]])
    old = {tuple(g): s for g, s in zip(b.members, b.since)}
    out.since = [old.get(tuple(g), snap) for g in out.members]
    return out


STATE = "snap int, obj long, x long, y long, bid long, size int, near boolean, radius double, cx double, cy double, since int, epoch int"


def dealt(pos: DataFrame, cap: float, epoch: int = EPOCH, group: int = GROUP) -> DataFrame:
    """pos with epoch, gx, gy, part: who is tracked together in an epoch; and task, which
    holds about GROUP objects of many parts."""
    side = 16 * max(1.0, cap)
    pos = cut(pos.select("snap", "obj", "x", "y", F.floor(F.col("snap") / epoch).cast("int").alias("epoch")), "positions")
    first = pos.groupBy("epoch", "obj").agg(F.min_by(F.struct("x", "y"), "snap").alias("p"))
    first = cut(first.select("epoch", "obj", F.floor(F.col("p.x") / side).alias("gx"), F.floor(F.col("p.y") / side).alias("gy")), "first-places")
    many = first.groupBy("epoch", "gx", "gy").agg(F.ceil(F.count(F.lit(1)) / group).alias("parts"))
    tasks = F.broadcast(first.groupBy("epoch").agg(F.ceil(F.count(F.lit(1)) / GROUP).alias("tasks")))  # one row an epoch
    first = first.join(many, ["epoch", "gx", "gy"]).withColumn("part", F.pmod(F.xxhash64("obj"), F.col("parts"))).drop("parts")
    first = first.join(tasks, "epoch").withColumn("task", F.pmod(F.xxhash64("gx", "gy", "part"), "tasks")).drop("tasks")
    return pos.join(first, ["epoch", "obj"])


def track(pos: DataFrame, eps: int, cap: float | None = None, epoch: int = EPOCH, strict: bool = False, max_away: int = 0, group: int = GROUP) -> DataFrame:
    """One row for each object and snapshot: its buddy (the smallest member that is
    present), the buddy's state, and whether the object is near its centre."""
    cap = eps / 2 if cap is None else cap
    if cap > eps / 2:
        raise ValueError("the cap must not pass eps / 2")

    if max_away:
        return dealt(pos, cap, epoch, group).groupBy("epoch", "gx", "gy", "part").applyInPandas(lambda pdf: _waiting(pdf, cap, strict, max_away), STATE)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["snap", "obj"])
        part = pdf.groupby(["gx", "gy", "part"]).ngroup().to_numpy()
        held = tracking.tracked(pdf["snap"].to_numpy(np.int64), pdf["obj"].to_numpy(np.int64), part, pdf[["x", "y"]].to_numpy(float), cap, strict)
        return pdf[["snap", "obj", "x", "y"]].assign(**dict(zip(("bid", "size", "near", "radius", "cx", "cy", "since"), held)), epoch=pdf["epoch"])

    return dealt(pos, cap, epoch, group).groupBy("epoch", "task").applyInPandas(run, STATE)


def _waiting(pdf: pd.DataFrame, cap: float, strict: bool, max_away: int) -> pd.DataFrame:
    """One part with buddies that wait for strays."""
    out, b, before, away = [], None, {}, {}
    pdf = pdf.sort_values(["snap", "obj"])
    for snap, rows in pdf.groupby("snap"):
        at = {int(o): (float(x), float(y)) for o, x, y in zip(rows["obj"], rows["x"], rows["y"])}
        if b is None:
            b = start(at, cap)
            b.since = [int(snap)] * len(b.members)
        else:
            b = step(b, before, at, cap, int(snap), strict, away, max_away)
        for k, g in enumerate(b.members):
            here = [o for o in g if o in at]
            for o in here:
                x, y = at[o]
                near = (x - b.center[k, 0]) ** 2 + (y - b.center[k, 1]) ** 2 <= b.radius[k] ** 2 + 1e-9
                out.append((snap, o, int(x), int(y), here[0], len(here), near, b.radius[k], b.center[k, 0], b.center[k, 1], b.since[k], pdf["epoch"].iloc[0]))
        before = at
    return pd.DataFrame(out, columns=[c.split()[0] for c in STATE.split(", ")])


def units(tracked: DataFrame, eps: int, min_pts: int, rule: str = "tight") -> DataFrame:
    """tracked with unit and solid.  A unit is a buddy's near members, or an object on
    its own; it is solid if all its members are core and connected: radius at most
    eps / 2 and at least ``min_pts`` members (``paper``: more than one above that)."""
    own = tracked.withColumn("unit", F.when(F.col("near"), F.col("bid")).otherwise(F.col("obj")))
    w = Window.partitionBy("snap", "bid")
    near = F.sum(F.col("near").cast("int")).over(w)
    enough = near >= min_pts if rule == "tight" else near > min_pts + 1
    solid = F.col("near") & (F.col("radius") <= eps / 2) & enough
    # units are named by their smallest member, which is the buddy's unless that one is a stray
    least = F.min(F.when(F.col("near"), F.col("obj"))).over(w)
    return own.withColumns({"solid": solid, "unit": F.when(F.col("near"), least).otherwise(F.col("obj"))})


def unit_pairs(unit: DataFrame, eps: int) -> DataFrame:
    """snap, p, q: pairs of units that may hold a pair within eps, and p = q for units
    that are not solid; by cells of side eps + 2 * the largest radius."""
    one = cut(unit.groupBy("snap", "unit").agg(
        F.first(F.when(F.col("near"), F.col("cx")).otherwise(F.col("x"))).alias("cx"), F.first(F.when(F.col("near"), F.col("cy")).otherwise(F.col("y"))).alias("cy"),
        F.first(F.when(F.col("near"), F.col("radius")).otherwise(F.lit(0.0))).alias("r"), F.first("solid").alias("solid"), F.count(F.lit(1)).alias("n")), "units")
    side = int(eps + 2 * (one.agg(F.max("r")).first()[0] or 0.0)) + 1
    met = pairs_grid(one.select("snap", F.col("unit").alias("obj"), F.col("cx").alias("x"), F.col("cy").alias("y")), side, test=False)
    r = one.select("snap", "unit", "r")
    met = met.join(r.withColumnsRenamed({"unit": "a", "r": "ra"}), ["snap", "a"]).join(r.withColumnsRenamed({"unit": "b", "r": "rb"}), ["snap", "b"])
    met = met.where(F.sqrt("d2") - F.col("ra") - F.col("rb") <= eps + 1e-9).select("snap", F.col("a").alias("p"), F.col("b").alias("q"))
    return met.unionByName(one.where("not solid and n > 1").select("snap", F.col("unit").alias("p"), F.col("unit").alias("q")))


def tested_pairs(unit: DataFrame, near: DataFrame, eps: int, test: bool = True) -> DataFrame:
    """snap, p, q, a, b: object pairs of units that may be near, within eps (or all)."""
    side = lambda u, o, x, y, k: unit.select("snap", F.col("unit").alias(u), F.col("obj").alias(o), F.col("x").alias(x), F.col("y").alias(y), F.col("solid").alias(k))
    met = near.join(side("p", "a", "ax", "ay", "sp"), ["snap", "p"]).join(side("q", "b", "bx", "by", "sq"), ["snap", "q"]).where("p <> q or a < b")
    dx, dy = F.col("ax") - F.col("bx"), F.col("ay") - F.col("by")
    return (met.where(dx * dx + dy * dy <= eps * eps) if test else met).select("snap", "p", "q", "a", "b", "sp", "sq")


def label_units(obj: np.ndarray, xy: np.ndarray, unit: np.ndarray, solid: np.ndarray, center: np.ndarray, radius: np.ndarray, eps: float, min_pts: int) -> np.ndarray:
    """Cluster label of each object of one snapshot, -1 for noise.  Objects come sorted by
    unit; object pairs are made only for units that may be near."""
    n = len(obj)
    begin = np.flatnonzero(np.diff(unit, prepend=unit[0] - 1)) if n else np.zeros(0, np.int64)
    size = np.diff(np.append(begin, n))
    c, r, whole = center[begin], radius[begin], solid[begin]
    i, j = grid_pairs(c[:, 0], c[:, 1], eps + 2 * float(r.max(initial=0)) + 1e-9)
    near = np.sqrt(((c[i] - c[j]) ** 2).sum(1)) - r[i] - r[j] <= eps + 1e-9
    own = np.flatnonzero(~whole & (size > 1))
    i, j = np.concatenate([i[near], own]), np.concatenate([j[near], own])
    many = size[i] * size[j]
    k = np.arange(many.sum()) - np.repeat(np.cumsum(many) - many, many)
    wide = np.repeat(size[j], many)
    a, b = np.repeat(begin[i], many) + k // wide, np.repeat(begin[j], many) + k % wide
    close = (((xy[a] - xy[b]) ** 2).sum(1) <= eps * eps) & ((np.repeat(i != j, many)) | (a < b))
    a, b = a[close], b[close]
    core = solid | (np.bincount(a, minlength=n) + np.bincount(b, minlength=n) + 1 >= min_pts)
    node = np.where(solid, np.repeat(begin, size), np.arange(n))
    linked = core[a] & core[b]
    root = joined(n, node[a[linked]], node[b[linked]])[node]
    none = np.iinfo(np.int64).max
    low = np.full(n, none)
    np.minimum.at(low, root[core], obj[core])
    label = np.where(core, low[root], none)
    for p, q in ((a, b), (b, a)):
        edge = core[p] & ~core[q]
        np.minimum.at(label, q[edge], low[root[p[edge]]])
    return np.where(label == none, -1, label)


def cluster_grouped(unit: DataFrame, eps: int, min_pts: int) -> DataFrame:
    """The same, one task for each snapshot."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["unit", "obj"])
        pair = lambda x, y: pdf[[x, y]].to_numpy(float)
        label = label_units(pdf["obj"].to_numpy(np.int64), pair("x", "y"), pdf["unit"].to_numpy(np.int64), pdf["solid"].to_numpy(bool), pair("cx", "cy"), pdf["radius"].to_numpy(float), eps, min_pts)
        keep = label >= 0
        return pd.DataFrame({"snap": pdf["snap"].to_numpy(np.int32)[keep], "obj": pdf["obj"].to_numpy(np.int64)[keep], "cid": label[keep]})

    at = lambda c, alone: F.when(F.col("near"), F.col(c)).otherwise(alone).alias(c)
    rows = unit.select("snap", "obj", "x", "y", "unit", "solid", at("cx", F.col("x")), at("cy", F.col("y")), at("radius", F.lit(0.0)))
    return rows.groupBy("snap").applyInPandas(run, CLU)


def cluster(unit: DataFrame, eps: int, min_pts: int, mode: str = "auto") -> DataFrame:
    """Clu, equal to the plain density clustering.  Modes: grouped, relational, or auto,
    which takes grouped while snapshots are small enough for one task."""
    if mode == "grouped" or (mode == "auto" and fits_one_task(unit, eps)):
        return cluster_grouped(unit, eps, min_pts)
    close = cut(tested_pairs(unit, unit_pairs(unit, eps), eps), "close")
    counts = close.where("not (sp and sq)").select("snap", F.explode(F.array("a", "b")).alias("obj")).groupBy("snap", "obj").agg((F.count(F.lit(1)) + 1).alias("n"))
    loose = unit.where("not solid").select("snap", "obj", F.col("obj").alias("node")).join(counts, ["snap", "obj"], "left").where(F.coalesce("n", F.lit(1)) >= min_pts).drop("n")
    core = cut(unit.where("solid").select("snap", "obj", F.col("unit").alias("node")).unionByName(loose), "core")
    a, b = core.select("snap", F.col("obj").alias("a"), F.col("node").alias("na")), core.select("snap", F.col("obj").alias("b"), F.col("node").alias("nb"))
    known = close.join(a, ["snap", "a"], "left").join(b, ["snap", "b"], "left")
    links = known.where("na <> nb").select("snap", F.col("na").alias("a"), F.col("nb").alias("b"))
    found = components(links, ["snap"])
    labels = core.join(found, ["snap", "node"], "left").select("snap", "obj", F.coalesce("label", "node").alias("cid"))
    edge = known.where("na is null and nb is not null").select("snap", F.col("a").alias("obj"), F.col("b").alias("by")).unionByName(known.where("nb is null and na is not null").select("snap", F.col("b").alias("obj"), F.col("a").alias("by")))
    border = edge.join(labels.select("snap", F.col("obj").alias("by"), "cid"), ["snap", "by"]).groupBy("snap", "obj").agg(F.min("cid").alias("cid"))
    return labels.unionByName(border)


def clusters(tracked: DataFrame, eps: int, min_pts: int, rule: str = "tight", mode: str = "auto") -> DataFrame:
    return cluster(cut(units(tracked, eps, min_pts, rule), "units"), eps, min_pts, mode)


def stats(tracked: DataFrame) -> DataFrame:
    """snap, buddies, mean_size, unchanged (since an earlier snapshot)."""
    b = tracked.groupBy("snap", "bid").agg(F.first("size").alias("size"), F.first("since").alias("since"))
    return b.groupBy("snap").agg(F.count(F.lit(1)).alias("buddies"), F.round(F.avg("size"), 6).alias("mean_size"), F.sum((F.col("since") < F.col("snap")).cast("long")).alias("unchanged"))


def costs(tracked: DataFrame, eps: int, min_pts: int) -> DataFrame:
    """snap, objects, object_pairs, tested (object pairs of units that are not skipped),
    pruned share (null without pairs), unit_pairs, near_unit_pairs."""
    unit = cut(units(tracked, eps, min_pts), "units")
    near = cut(unit_pairs(unit, eps), "near-units")
    sizes = unit.groupBy("snap", "unit").agg(F.count(F.lit(1)).alias("n"))
    met = near.join(sizes.withColumnsRenamed({"unit": "p", "n": "m"}), ["snap", "p"]).join(sizes.withColumnsRenamed({"unit": "q", "n": "k"}), ["snap", "q"])
    tested = met.groupBy("snap").agg(F.sum(F.when(F.col("p") == F.col("q"), F.col("m") * (F.col("m") - 1) / 2).otherwise(F.col("m") * F.col("k"))).cast("long").alias("tested"), F.sum((F.col("p") != F.col("q")).cast("long")).alias("near_unit_pairs"))
    every = sizes.groupBy("snap").agg(F.sum("n").alias("objects"), F.count(F.lit(1)).alias("units"))
    pairs = lambda c: (F.col(c) * (F.col(c) - 1) / 2).cast("long")
    out = every.join(tested, "snap", "left").withColumns({"object_pairs": pairs("objects"), "unit_pairs": pairs("units"), "tested": F.coalesce("tested", F.lit(0)), "near_unit_pairs": F.coalesce("near_unit_pairs", F.lit(0))})
    return out.select("snap", "objects", "object_pairs", "tested", F.round(1 - F.try_divide("tested", "object_pairs"), 6).alias("pruned"), "unit_pairs", "near_unit_pairs")


def violations(tracked: DataFrame, cap: float, slack: float = 1e-6) -> DataFrame:
    """Broken invariants, by kind: an object in several buddies, a centre that is not the
    near members' mean, a radius that is not the farthest near member's distance, a
    radius above twice the cap."""
    twice = tracked.groupBy("snap", "obj").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(F.lit("partition").alias("kind"), "snap", "obj")
    dx, dy = F.col("x") - F.col("cx"), F.col("y") - F.col("cy")
    b = tracked.where("near").groupBy("snap", "bid").agg(F.avg("x").alias("mx"), F.avg("y").alias("my"), F.first("cx").alias("cx"), F.first("cy").alias("cy"), F.max(F.sqrt(dx * dx + dy * dy)).alias("far"), F.first("radius").alias("radius"))
    wrong = {"centre": (F.abs(F.col("mx") - F.col("cx")) > slack) | (F.abs(F.col("my") - F.col("cy")) > slack), "radius": F.abs(F.col("far") - F.col("radius")) > slack, "cap": F.col("radius") > 2 * cap + slack}
    for kind, broken in wrong.items():
        twice = twice.unionByName(b.where(broken).select(F.lit(kind).alias("kind"), "snap", F.col("bid").alias("obj")))
    return twice


def index(tracked: DataFrame, used: DataFrame | None = None) -> DataFrame:
    """tok, objs: one copy of the members of every buddy while it is unchanged; with
    ``used`` (tok) of these buddies only."""
    rows = tracked.select(token("bid", "since", "epoch").alias("tok"), "snap", "obj")
    if used is not None:
        rows = rows.join(used.select("tok").where(F.col("tok").startswith("b")).distinct(), "tok", "left_semi")
    return rows.groupBy("tok", "snap").agg(F.array_sort(F.collect_set("obj")).alias("objs")).groupBy("tok").agg(F.max_by("objs", "snap").alias("objs"))


def token(bid: str, since: str, epoch: str) -> Column:
    return F.concat(F.lit("b"), F.col(bid).cast("string"), F.lit("@"), F.col(since).cast("string"), F.lit("@"), F.col(epoch).cast("string"))


def token_rows(clu: DataFrame, tracked: DataFrame, min_size: int) -> tuple[DataFrame, DataFrame]:
    """Two tables of what stands in clusters of enough size.

    Tokens (snap, cid, tok, n): buddies of several members, all of them in one cluster.
    Objects (snap, cid, obj, tok): every object, with its token at that snapshot or,
    where its buddy is broken, itself.
    """
    big = cand.sized(clu, min_size)
    rows = big.join(tracked.select("snap", "obj", "size", token("bid", "since", "epoch").alias("tok")), ["snap", "obj"], "left")
    whole = rows.groupBy("snap", "tok").agg(F.count(F.lit(1)).alias("n"), F.first("size").alias("size"), F.min("cid").alias("cid"), F.max("cid").alias("hi")).where("tok is not null and n = size and n > 1 and cid = hi").select("snap", "cid", "tok", "n")
    whole = cut(whole, "tokens")
    known = rows.join(whole.select("snap", "tok", F.lit(True).alias("whole")), ["snap", "tok"], "left")
    return whole, known.select("snap", "cid", "obj", F.when(F.col("whole"), F.col("tok")).otherwise(F.concat(F.lit("o"), F.col("obj").cast("string"))).alias("tok"))


def changing(objects: DataFrame) -> DataFrame:
    """snap, cid, obj, change: the objects' rows in runs where their token changes, with
    the number of changes so far; tokens stand for the runs without one."""
    w = Window.partitionBy("obj").orderBy("snap")
    run = objects.withColumn("island", F.col("snap") - F.row_number().over(w))
    inside = Window.partitionBy("obj", "island").orderBy("snap")
    # a token that was broken and is whole again is another run of tokens
    run = run.withColumn("new", F.coalesce((F.lag("tok").over(inside) != F.col("tok")).cast("int"), F.lit(0)))
    run = run.withColumns({"change": F.sum("new").over(inside.rowsBetween(Window.unboundedPreceding, 0)), "changes": F.sum("new").over(Window.partitionBy("obj", "island"))})
    # an object on its own is its only token
    return run.where((F.col("changes") > 0) | F.col("tok").startswith("o")).withColumn("change", F.when(F.col("tok").startswith("o"), -F.col("snap") - 1).otherwise(F.col("change").cast("int"))).select("snap", "cid", "obj", "change")


def token_lives(clu: DataFrame, tracked: DataFrame, min_size: int, starts: DataFrame | None = None, min_dur: int | None = None) -> DataFrame:
    """start_snap, snap, path, tok, n: candidates by tokens.  With ``min_dur`` only those
    that are exactly as old.  A token is one entry as long as it lasts; an object
    stands for itself from where its token changes."""
    whole, objects = token_rows(clu, tracked, min_size)
    moved = changing(objects)
    if min_dur is None:
        moved = cut(moved, "changing")
        by_token = cand.lives(whole, starts, who="tok", keep=("n",))
        ends = cand.lives(moved, starts, keep=("change",)).join(moved.select("snap", "obj", F.col("change").alias("change_end")), ["snap", "obj"])
    else:
        last = (F.col("start_snap") + min_dur - 1).cast("int").alias("snap")
        by_token = cand.spans(whole, min_dur, starts, "tok", ("n",)).select("start_snap", last, "path", "tok", "n")
        ends = cand.spans(moved, min_dur, starts, keep=("change",), ends=("change",)).select("start_snap", last, "path", "obj", "change", "change_end")
    crossing = ends.where("change <> change_end or change < 0")
    alone = crossing.select("start_snap", "snap", "path", F.concat(F.lit("o"), F.col("obj").cast("string")).alias("tok"), F.lit(1).cast("long").alias("n"))
    return by_token.select("start_snap", "snap", "path", "tok", "n").unionByName(alone)


def intersect(rows: DataFrame, min_size: int) -> DataFrame:
    """The rows of the candidates that hold enough objects, by the sizes of their tokens."""
    keep = rows.groupBy("start_snap", "snap", "path").agg(F.sum("n").alias("held")).where(F.col("held") >= min_size).drop("held")
    return rows.join(keep, ["start_snap", "snap", "path"], "left_semi")


def expand(rows: DataFrame, ix: DataFrame) -> DataFrame:
    """start_snap, snap, path, obj: tokens of buddies replaced by their members."""
    objs = F.coalesce("objs", F.array(F.regexp_extract("tok", r"^o(-?\d+)$", 1).try_cast("long")))
    return rows.join(ix, "tok", "left").select("start_snap", "snap", "path", F.explode(objs).alias("obj"))


def discover(clu: DataFrame, tracked: DataFrame, min_size: int, min_dur: int, report: str = "first") -> DataFrame:
    """Companions with closed insertion, intersected token by token."""
    starts = cut(cand.closed_starts(clu, min_size), "starts")
    rows = cut(token_lives(clu, tracked, min_size, starts, min_dur if report == "first" else None), "token-lives")
    rows = intersect(rows, min_size)
    if report != "first":
        rows = rows.where(F.col("snap") - F.col("start_snap") + 1 >= min_dur)
    rows = cut(rows, "token-candidates")
    return cand.reported(expand(rows, index(tracked, rows)), min_dur, "every" if report == "first" else report)


def token_space(rows: DataFrame, tracked: DataFrame) -> DataFrame:
    """snap, tokens in the candidates (``intersect``), members in the one copy of the index."""
    t = rows.groupBy("snap").agg(F.count(F.lit(1)).alias("tokens"))
    m = tracked.groupBy("snap").agg(F.count(F.lit(1)).alias("index_members"))
    return m.join(t, "snap", "left").select("snap", F.coalesce("tokens", F.lit(0)).alias("tokens"), "index_members")
