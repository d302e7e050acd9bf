"""Baselines: co-clustered sets in any snapshots, sub-trajectory clusters, discs."""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.operators.base import components, cut, forest
from comove.operators.density import spread
from comove.operators.families import clustered_families

#: Rows (a segment in a cell) whose pairs are tested in one task.
SEGMENT_ROWS = 50_000


def closed_sets(rows: list[tuple[int, int, int]], min_size: int, min_dur: int) -> list[tuple[tuple[int, ...], tuple[int, ...]]]:
    """Closed sets of objects, at least ``min_size``, that share a cluster in at least
    ``min_dur`` snapshots in any places, with those snapshots; from (snap, obj, cid)."""
    return closed_search(rows, min_size, min_dur)[0]


def closed_search(rows: list[tuple[int, int, int]], min_size: int, min_dur: int) -> tuple[list[tuple[tuple[int, ...], tuple[int, ...]]], int]:
    """``closed_sets``, and the most objects that the search's candidates held at once: sets
    that are still to be extended, and those found, which wait for the end.

    Every cluster is a transaction; a set's support is a bit mask.  The search
    extends a closed set by objects in order, closes it again, and goes on only if
    closing added nothing smaller than the extension, so each set is met once.  A
    branch ends when what can still be added would not reach ``min_size``.
    """
    number: dict[tuple[int, int], int] = {}
    mask: dict[int, int] = defaultdict(int)
    for snap, obj, cid in rows:
        mask[obj] |= 1 << number.setdefault((snap, cid), len(number))
    snap_of = [s for s, _ in number]
    objects = sorted(o for o in mask if mask[o].bit_count() >= min_dur)
    out = []
    space = peak = 0
    stack: list[tuple[int, int, frozenset[int]]] = [((1 << len(number)) - 1, -1, frozenset())]
    while stack:
        tids, last, own = stack.pop()
        for k in range(last + 1, len(objects)):
            o = objects[k]
            if o in own:
                continue
            t = tids & mask[o]
            if t.bit_count() < min_dur:
                continue
            closed = frozenset(p for p in objects if mask[p] & t == t)
            if any(p < o and p not in own for p in closed):
                continue
            if len(closed) + sum(p > o and p not in closed and (mask[p] & t).bit_count() >= min_dur for p in objects) < min_size:
                continue
            if len(closed) >= min_size:
                out.append((tuple(sorted(closed)), tuple(sorted(snap_of[i] for i in range(len(number)) if t >> i & 1))))
            stack.append((t, k, closed))
            space += len(closed)
            peak = max(peak, space)
        if len(own) < min_size:
            space -= len(own)
    return out, peak


SWARM = ["members", "size", "support", "first_snap", "last_snap"]


def swarms(clu: DataFrame, min_size: int, min_dur: int) -> DataFrame:
    """members, size, support, first_snap, last_snap of the closed sets."""
    return swarm_search(clu, min_size, min_dur).where("members is not null").select(*SWARM)


def swarm_search(clu: DataFrame, min_size: int, min_dur: int) -> DataFrame:
    """The rows of ``swarms``, and one row for each family, without members, with the
    ``objects`` of the search's candidate set when it was largest; families of objects
    that share clusters are searched apart."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        found, space = closed_search(list(zip(pdf["snap"].tolist(), pdf["obj"].tolist(), pdf["cid"].tolist())), min_size, min_dur)
        rows = [(",".join(map(str, m)), len(m), len(s), s[0], s[-1], None) for m, s in found]
        return pd.DataFrame([*rows, (*[None] * len(SWARM), space)], columns=[*SWARM, "objects"])

    return clustered_families(clu).groupBy("family").applyInPandas(run, "members string, size int, support int, first_snap int, last_snap int, objects long")


def pair_support(clu: DataFrame, min_dur: int) -> DataFrame:
    """a, b, n: object pairs in one cluster in at least ``min_dur`` snapshots."""
    a, b = clu.withColumnRenamed("obj", "a"), clu.withColumnRenamed("obj", "b")
    return a.join(b, ["snap", "cid"]).where("a < b").groupBy("a", "b").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_dur)


def partition(x: np.ndarray, y: np.ndarray) -> list[int]:
    """Indices where a trajectory is cut: a stretch goes on while describing it by one
    segment costs no more bits than by its own steps."""
    bits = lambda v: np.log2(np.maximum(v, 1.0))
    cuts, start, length = [0], 0, 1
    n = len(x)
    while start + length < n:
        end = start + length
        p, q = np.array([x[start], y[start]], float), np.array([x[end], y[end]], float)
        steps = np.stack([x[start : end + 1], y[start : end + 1]], 1).astype(float)
        d = q - p
        size = float(np.hypot(*d))
        each = np.diff(steps, axis=0)
        lengths = np.hypot(each[:, 0], each[:, 1])
        if size:
            off = np.abs((steps - p) @ np.array([-d[1], d[0]])) / size
            angle = np.abs(each[:, 0] * d[1] - each[:, 1] * d[0]) / size
        else:
            off, angle = np.hypot(*(steps - p).T), lengths
        whole = bits(size) + bits(off.max()) + bits(angle.max())
        if whole > bits(lengths.sum()) + 1 and length > 1:
            cuts.append(end - 1)
            start, length = end - 1, 1
        else:
            length += 1
    if cuts[-1] != n - 1:
        cuts.append(n - 1)
    return cuts


def partitions(x: np.ndarray, y: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """``partition`` of many trajectories at once, which stand one after the other from the
    places ``first``: trajectory and place of every cut, in order.  Stretches of one
    length are tested together."""
    bits = lambda v: np.log2(np.maximum(v, 1.0))
    x, y = x.astype(float), y.astype(float)
    last = np.append(first[1:], len(x)) - 1
    start, length = first.copy(), np.ones(len(first), np.int64)
    who, at = [np.arange(len(first))], [first]
    while (going := np.flatnonzero(start + length <= last)).size:
        now = length[going]
        for n in np.unique(now).tolist():
            k = going[now == n]
            for k in np.array_split(k, 1 + len(k) * n // (1 << 20)):
                row = start[k][:, None] + np.arange(n + 1)
                u, v = x[row], y[row]
                dx, dy = (u[:, -1] - u[:, 0])[:, None], (v[:, -1] - v[:, 0])[:, None]
                size, eu, ev = np.hypot(dx, dy), np.diff(u), np.diff(v)
                lengths, pu, pv = np.hypot(eu, ev), u - u[:, :1], v - v[:, :1]
                one = np.where(size == 0, 1.0, size)
                off = np.where(size == 0, np.hypot(pu, pv), np.abs(pv * dx - pu * dy) / one)
                angle = np.where(size == 0, lengths, np.abs(eu * dy - ev * dx) / one)
                whole = bits(size[:, 0]) + bits(off.max(1)) + bits(angle.max(1))
                ends = (whole > bits(lengths.sum(1)) + 1) & (n > 1)
                c = k[ends]
                start[c] += n - 1
                who.append(c)
                at.append(start[c])
                length[k] += 1
                length[c] = 1
    who.append(np.arange(len(first)))
    at.append(last)
    pair = np.unique(np.stack([np.concatenate(who), np.concatenate(at)], 1), axis=0)
    return pair[:, 0], pair[:, 1]


def sub_trajectories(pos: DataFrame) -> DataFrame:
    """obj, seg, x1, y1, x2, y2.  Objects share tasks, about a thousand in each."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["obj", "snap"])
        obj, x, y = (pdf[c].to_numpy(np.int64) for c in ("obj", "x", "y"))
        first = np.flatnonzero(np.diff(obj, prepend=obj[0] - 1))
        who, at = partitions(x, y, first)
        a, b = (np.flatnonzero(who[:-1] == who[1:]) + i for i in (0, 1))
        begin = np.searchsorted(who, np.arange(len(first)))
        return pd.DataFrame({"obj": obj[at[a]], "seg": a - begin[who[a]], "x1": x[at[a]], "y1": y[at[a]], "x2": x[at[b]], "y2": y[at[b]]})

    tasks = max(1, pos.select("obj").distinct().count() // 1024)
    rows = pos.select("snap", "obj", "x", "y").withColumn("task", F.pmod(F.xxhash64("obj"), F.lit(tasks)))
    return rows.groupBy("task").applyInPandas(run, "obj long, seg int, x1 long, y1 long, x2 long, y2 long")


def segment_distance(a: dict[str, np.ndarray], b: dict[str, np.ndarray]) -> np.ndarray:
    """Perpendicular + parallel + angular distance of two segments each, the shorter one
    (``b``) measured against the longer one (``a``)."""
    lx, ly, sx, sy = a["x2"] - a["x1"], a["y2"] - a["y1"], b["x2"] - b["x1"], b["y2"] - b["y1"]
    size, short = np.sqrt(lx * lx + ly * ly), np.sqrt(sx * sx + sy * sy)
    along = [((b[f"x{i}"] - a["x1"]) * lx + (b[f"y{i}"] - a["y1"]) * ly) / size for i in (1, 2)]
    off = [np.abs((b[f"x{i}"] - a["x1"]) * ly - (b[f"y{i}"] - a["y1"]) * lx) / size for i in (1, 2)]
    both = off[0] + off[1]
    across = np.where(both == 0, 0.0, (off[0] * off[0] + off[1] * off[1]) / np.where(both == 0, 1.0, both))
    gap = np.minimum(np.minimum(np.abs(along[0]), np.abs(size - along[0])), np.minimum(np.abs(along[1]), np.abs(size - along[1])))
    turn = np.where(lx * sx + ly * sy > 0, np.abs(lx * sy - ly * sx) / size, short)
    return across + gap + turn


def near_segments(pdf: pd.DataFrame, eps: float) -> pd.DataFrame:
    """cx, cy, a, b: segments within ``eps``, from their rows (a cell each).  A pair is
    tested in one cell only, the first that both boxes meet."""
    pdf = pdf.sort_values(["cx", "cy"])
    c = {name: pdf[name].to_numpy() for name in ("cx", "cy", "id", "size", "x1", "y1", "x2", "y2", "fx", "fy")}
    n = len(pdf)
    begin = np.flatnonzero((np.diff(c["cx"], prepend=c["cx"][0] - 1) != 0) | (np.diff(c["cy"], prepend=c["cy"][0] - 1) != 0))
    end = np.repeat(np.append(begin[1:], n), np.diff(np.append(begin, n)))
    box = [(np.minimum(c[f"{k}1"], c[f"{k}2"]), np.maximum(c[f"{k}1"], c[f"{k}2"])) for k in "xy"]
    out = []
    for i, j in spread(np.arange(1, n + 1), end, 1 << 20):
        keep = (np.maximum(c["fx"][i], c["fx"][j]) == c["cx"][i]) & (np.maximum(c["fy"][i], c["fy"][j]) == c["cy"][i])
        for lo, hi in box:
            keep &= (lo[i] - hi[j] <= eps) & (lo[j] - hi[i] <= eps)
        i, j = i[keep], j[keep]
        longer = (c["size"][i] > c["size"][j]) | ((c["size"][i] == c["size"][j]) & (c["id"][i] < c["id"][j]))
        a, b = np.where(longer, i, j), np.where(longer, j, i)
        ok = segment_distance(*({k: c[k][p] for k in ("x1", "y1", "x2", "y2")} for p in (a, b))) <= eps
        out.append((c["cx"][a[ok]], c["cy"][a[ok]], c["id"][a[ok]], c["id"][b[ok]]))
    return pd.DataFrame(dict(zip(("cx", "cy", "a", "b"), (np.concatenate(v) for v in zip(*out)))) if out else {k: np.zeros(0, np.int64) for k in ("cx", "cy", "a", "b")})


def segment_clusters(pos: DataFrame, eps: float, min_lines: int) -> DataFrame:
    """cid, obj, segments: density clusters of sub-trajectories, by flow; when objects
    were there plays no part.  Clusters of fewer than ``min_lines`` objects go."""
    pos = cut(pos.select("snap", "obj", "x", "y"), "positions")
    seg = cut(sub_trajectories(pos), "sub-trajectories").where("x1 <> x2 or y1 <> y2").withColumn("id", F.xxhash64("obj", "seg")).withColumn("size", F.sqrt((F.col("x2") - F.col("x1")) * (F.col("x2") - F.col("x1")) + (F.col("y2") - F.col("y1")) * (F.col("y2") - F.col("y1"))))
    # every distance is at least the gap of the boxes, so near segments share a cell of their widened
    # boxes; a few long segments stand in many cells rather than short ones in a crowd
    side = max(1.0, float(seg.agg(F.percentile_approx("size", 0.5)).first()[0] or 1.0) + 2 * eps)
    first = lambda lo, hi: F.floor((F.least(lo, hi) - eps) / side)
    last = lambda lo, hi: F.floor((F.greatest(lo, hi) + eps) / side)
    seg = cut(seg.withColumns({"fx": first("x1", "x2"), "fy": first("y1", "y2")}), "segments")
    boxed = seg.withColumn("cx", F.explode(F.sequence("fx", last("x1", "x2")))).withColumn("cy", F.explode(F.sequence("fy", last("y1", "y2"))))
    boxed = cut(boxed.select("cx", "cy", "id", "size", "x1", "y1", "x2", "y2", "fx", "fy"), "segment-cells")
    tasks = max(1, boxed.count() // SEGMENT_ROWS)
    near = boxed.withColumn("task", F.pmod(F.xxhash64("cx", "cy"), F.lit(tasks))).groupBy("task").applyInPandas(lambda pdf: near_segments(pdf, eps), "cx long, cy long, a long, b long")
    near = cut(near, "near-segments")
    met = near.select(F.explode(F.array("a", "b")).alias("id")).groupBy("id").agg((F.count(F.lit(1)) + 1).alias("n"))
    core = cut(met.where(F.col("n") >= min_lines).select("id"), "core-segments")
    flag = lambda c: core.select(F.col("id").alias(c), F.lit(True).alias(f"{c}_core"))
    known = near.join(flag("a"), "a", "left").join(flag("b"), "b", "left")
    # pairs of a cell chain the same few segments: a forest of them says as much
    known = cut(known.select("cx", "cy", "a", "b", F.coalesce("a_core", F.lit(False)).alias("a_core"), F.coalesce("b_core", F.lit(False)).alias("b_core")), "known-segments")
    inner = known.where("a_core and b_core").repartition("cx", "cy").select(F.lit(0).alias("snap"), "a", "b")
    found = components(forest(inner, ["snap"]), ["snap"]).select(F.col("node").alias("id"), F.col("label").alias("cid"))
    labels = cut(core.join(found, "id", "left").select("id", F.coalesce("cid", "id").alias("cid")), "segment-labels")
    edge = known.where("a_core <> b_core").select(F.when(F.col("a_core"), F.col("b")).otherwise(F.col("a")).alias("id"), F.when(F.col("a_core"), F.col("a")).otherwise(F.col("b")).alias("by"))
    border = edge.join(labels.withColumnRenamed("id", "by"), "by").groupBy("id").agg(F.min("cid").alias("cid"))
    rows = labels.unionByName(border).join(seg.select("id", "obj"), "id").groupBy("cid", "obj").agg(F.count(F.lit(1)).alias("segments"))
    many = rows.groupBy("cid").agg(F.count(F.lit(1)).alias("objects")).where(F.col("objects") >= min_lines)
    head = rows.join(many, "cid").groupBy("cid").agg(F.min("obj").alias("cluster"))
    return rows.join(head, "cid").select(F.col("cid").alias("cluster"), "obj", "segments")


def disc_groups(pos: DataFrame, radius: int, min_size: int, min_dur: int) -> DataFrame:
    """Comp of objects that stay within ``radius`` of one of them for ``min_dur``
    snapshots: fixed discs, each around a member."""
    from comove.operators.base import members
    from comove.operators.density import neighbors_grid
    from pyspark.sql.window import Window

    near = neighbors_grid(pos, radius).select("snap", F.col("a").alias("hub"), F.col("b").alias("obj"))
    w = Window.partitionBy("hub", "obj").orderBy("snap")
    runs = near.withColumn("last", F.lead("snap", min_dur - 1).over(w)).where(F.col("last") == F.col("snap") + min_dur - 1)
    comp = runs.groupBy("hub", F.col("snap").alias("start_snap")).agg(F.count(F.lit(1)).cast("int").alias("size"), members().alias("members")).where(F.col("size") >= min_size)
    return comp.select("start_snap", (F.col("start_snap") + min_dur - 1).cast("int").alias("end_snap"), F.lit(min_dur).alias("duration"), "size", "members").distinct()
