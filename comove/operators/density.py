"""Density clustering of every snapshot.

An object is core when at least ``min_pts`` objects, itself included, lie within
``eps``.  Core objects within eps are connected; a border object joins the
smallest label among the core objects near it; all others are noise.  A
cluster's label is its smallest core object.
"""

from __future__ import annotations

from collections.abc import Iterator
from math import isqrt

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from comove.operators.base import components, cut, joined

CLU = "snap int, obj long, cid long"
#: Snapshots up to this many objects are clustered in one task each; where pairs are
#: listed, up to so many pairs.
SNAPSHOT_ROWS, SNAPSHOT_PAIRS = 1_000_000, 20_000_000
#: Objects of a block whose pairs are tested in one task, and pairs tested at once.
BLOCK_ROWS, PAIRS_AT_ONCE = 32_768, 1 << 16


def clean(pos: DataFrame) -> DataFrame:
    """Whole rows only, one per (snap, obj): the smallest position of repeats."""
    rows = pos.where("snap is not null and obj is not null and x is not null and y is not null")
    return rows.groupBy("snap", "obj").agg(F.min(F.struct("x", "y")).alias("p")).select("snap", "obj", "p.x", "p.y")


def close_pairs(x: np.ndarray, y: np.ndarray, u: np.ndarray, v: np.ndarray, eps: int) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """i, j, d2 of all places (x, y)[i] and (u, v)[j] within eps; every pair is tested,
    PAIRS_AT_ONCE of them at a time."""
    if not len(x) or not len(u):
        return
    x, u, y, v = x - u.min(), u - u.min(), y - v.min(), v - v.min()
    # below this, squares and their sums are whole numbers that floats hold, so a product of matrices is exact
    whole = max(int(np.abs(c).max()) for c in (x, y, u, v)) < 1 << 24
    if whole:
        x, y, u, v = (c.astype(np.float64) for c in (x, y, u, v))
        left = np.stack([x, y, x * x + y * y, np.ones(len(x))], 1)
        right = np.stack([-2 * u, -2 * v, np.ones(len(u)), u * u + v * v])
    wide = min(len(u), 1 << 12)
    high = max(1, PAIRS_AT_ONCE // wide)
    for p in range(0, len(x), high):
        for q in range(0, len(u), wide):
            if whole:
                d2 = left[p : p + high] @ right[:, q : q + wide]
            else:
                dx, dy = x[p : p + high, None] - u[None, q : q + wide], y[p : p + high, None] - v[None, q : q + wide]
                d2 = dx * dx + dy * dy
            near = (d2 <= eps * eps).ravel()
            if near.any():
                at = np.flatnonzero(near)
                yield at // d2.shape[1] + p, at % d2.shape[1] + q, d2.ravel()[at].astype(np.int64)


def neighbors_bruteforce(pos: DataFrame, eps: int, block: int | None = None) -> DataFrame:
    """snap, a, b, d2 of all ordered pairs within eps, self included; every pair is tested.
    A snapshot's objects are dealt into blocks of about ``block``, and every two blocks
    meet in a task, so that only pairs within eps are written."""
    rows = pos.where("snap is not null and obj is not null and x is not null and y is not null").select("snap", "obj", "x", "y")
    many = rows.groupBy("snap").agg(F.ceil(F.count(F.lit(1)) / F.lit(BLOCK_ROWS if block is None else block)).cast("int").alias("blocks"))
    own = rows.join(F.broadcast(many), "snap").withColumn("own", F.pmod(F.xxhash64("obj"), F.col("blocks")).cast("int"))
    met = own.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
    met = met.select("snap", F.least("own", "other").alias("p"), F.greatest("own", "other").alias("q"), (F.col("own") <= F.col("other")).alias("left"), "obj", "x", "y")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        same, left = pdf["p"].iloc[0] == pdf["q"].iloc[0], pdf["left"].to_numpy(bool)
        a, b = (tuple(part[c].to_numpy(np.int64) for c in ("obj", "x", "y")) for part in (pdf[left], pdf if same else pdf[~left]))
        snap = pdf["snap"].iloc[0]
        found = list(close_pairs(a[1], a[2], b[1], b[2], eps))
        i, j, d2 = (np.concatenate(c) for c in zip(*found)) if found else (np.zeros(0, np.int64),) * 3
        i, j = a[0][i], b[0][j]
        if not same:
            i, j, d2 = np.concatenate([i, j]), np.concatenate([j, i]), np.concatenate([d2, d2])
        return pd.DataFrame({"snap": np.full(len(i), snap), "a": i, "b": j, "d2": d2})

    return met.groupBy("snap", "p", "q").applyInPandas(run, "snap int, a long, b long, d2 long")


#: A cell and half of the cells around it, so that each pair of cells meets once.
FORWARD = ((0, 0), (0, 1), (1, -1), (1, 0), (1, 1))


def pairs_grid(pos: DataFrame, eps: int, test: bool = True) -> DataFrame:
    """snap, a, b, d2 of all pairs a <> b within eps, each once.  Cells have side eps;
    one side stands in its own cell, the other in its own and four more, and only
    cells that meet are joined, by hash.  ``test=False``: what is met, untested."""
    side = F.lit(int(eps))
    cell = lambda c: F.floor(F.col(c) / side).cast("long")
    a = pos.select("snap", cell("x").alias("cx"), cell("y").alias("cy"), F.col("obj").alias("a"), F.col("x").alias("ax"), F.col("y").alias("ay"))
    around = F.array(*[F.struct(F.lit(i).alias("i"), F.lit(j).alias("j")) for i, j in FORWARD])
    b = pos.select("snap", F.col("obj").alias("b"), F.col("x").alias("bx"), F.col("y").alias("by"), F.inline(around))
    b = b.select("snap", (F.floor(F.col("bx") / side) + F.col("i")).cast("long").alias("cx"), (F.floor(F.col("by") / side) + F.col("j")).cast("long").alias("cy"), "b", "bx", "by", ((F.col("i") == 0) & (F.col("j") == 0)).alias("own"))
    dx, dy = F.col("ax") - F.col("bx"), F.col("ay") - F.col("by")
    met = a.join(b, ["snap", "cx", "cy"]).where(~F.col("own") | (F.col("a") < F.col("b"))).select("snap", "a", "b", (dx * dx + dy * dy).alias("d2"))
    return met.where(F.col("d2") <= eps * eps) if test else met


def neighbors_grid(pos: DataFrame, eps: int) -> DataFrame:
    """snap, a, b, d2 of all ordered pairs within eps, self included."""
    both = F.array(F.struct(F.col("a"), F.col("b")), F.struct(F.col("b").alias("a"), F.col("a").alias("b")))
    own = pos.select("snap", F.col("obj").alias("a"), F.col("obj").alias("b"), F.lit(0).cast("long").alias("d2"))
    return pairs_grid(pos, eps).select("snap", "d2", F.inline(both)).select("snap", "a", "b", "d2").unionByName(own)


def core_counts(pos: DataFrame, eps: int, min_pts: int) -> DataFrame:
    """snap, obj, n of the objects with enough neighbours, from pairs met once."""
    met = pairs_grid(pos, eps).select("snap", F.explode(F.array("a", "b")).alias("obj")).groupBy("snap", "obj").agg((F.count(F.lit(1)) + 1).alias("n"))
    if min_pts <= 1:
        met = pos.select("snap", "obj").join(met, ["snap", "obj"], "left").select("snap", "obj", F.coalesce("n", F.lit(1)).alias("n"))
    return met.where(F.col("n") >= min_pts)


def core_objects(edges: DataFrame, min_pts: int) -> DataFrame:
    """snap, obj, n of the objects with enough neighbours."""
    return edges.groupBy("snap", F.col("a").alias("obj")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_pts)


def direct_edges(edges: DataFrame, core: DataFrame) -> DataFrame:
    """snap, a, b: b is directly connected from core object a."""
    return edges.join(core.select("snap", F.col("obj").alias("a")), ["snap", "a"], "left_semi")


def attach_border(direct: DataFrame, labels: DataFrame, core: DataFrame) -> DataFrame:
    """Clu from core labels (snap, node, label): cores keep theirs, others take the
    smallest label of a core object near them."""
    named = core.select("snap", F.col("obj").alias("node")).join(labels, ["snap", "node"], "left").select("snap", "node", F.coalesce("label", "node").alias("cid"))
    border = direct.join(core.select("snap", F.col("obj").alias("b")), ["snap", "b"], "left_anti")
    border = border.join(named.withColumnRenamed("node", "a"), ["snap", "a"]).groupBy("snap", F.col("b").alias("obj")).agg(F.min("cid").alias("cid"))
    return named.withColumnRenamed("node", "obj").unionByName(border)


def noise(pos: DataFrame, clu: DataFrame) -> DataFrame:
    return pos.select("snap", "obj").join(clu, ["snap", "obj"], "left_anti")


def cluster_relational(pos: DataFrame, eps: int, min_pts: int, edges: DataFrame | None = None) -> DataFrame:
    """Clusters by joins and components only; a snapshot may be of any size.

    Objects at one place are one point with a weight, so a crowd at a place costs
    no more than one object.  Core points of one small cell (diagonal at most eps)
    are connected anyway, so cells stand for them: links run between points and the
    smallest core point of the other's cell, which shortens chains.  ``edges``: the
    object pairs to use instead (the brute-force variant).
    """
    if edges is not None:
        points, at = pos.select("snap", "obj", "x", "y", F.lit(1).cast("long").alias("w")), None
    else:
        at = cut(pos.select("snap", "obj", "x", "y", F.min("obj").over(Window.partitionBy("snap", "x", "y")).alias("point")), "places")
        points = at.groupBy("snap", F.col("point").alias("obj")).agg(F.first("x").alias("x"), F.first("y").alias("y"), F.count(F.lit(1)).alias("w"))
        edges = neighbors_grid(points, eps)
    weight = points.select("snap", F.col("obj").alias("b"), "w")
    core = edges.join(weight, ["snap", "b"]).groupBy("snap", F.col("a").alias("obj")).agg(F.sum("w").alias("n")).where(F.col("n") >= min_pts).select("snap", "obj")
    direct = direct_edges(edges, core)
    side = max(1, isqrt(eps * eps // 2))
    unit = points.join(core, ["snap", "obj"], "left_semi").select("snap", "obj", F.floor(F.col("x") / side).alias("ux"), F.floor(F.col("y") / side).alias("uy"))
    head = unit.groupBy("snap", "ux", "uy").agg(F.min("obj").alias("head"))
    own = unit.join(head, ["snap", "ux", "uy"]).select("snap", "obj", "head")
    a, b = own.select("snap", F.col("obj").alias("a"), F.col("head").alias("ha")), own.select("snap", F.col("obj").alias("b"), F.col("head").alias("hb"))
    links = direct.where("a < b").join(a, ["snap", "a"]).join(b, ["snap", "b"]).where("ha <> hb").select("snap", F.col("ha").alias("a"), F.col("hb").alias("b")).distinct()
    found = components(links, ["snap"])
    labels = own.join(found.select("snap", F.col("node").alias("head"), "label"), ["snap", "head"], "left").select("snap", F.col("obj").alias("node"), F.coalesce("label", "head").alias("label"))
    clu = attach_border(direct, labels, core)
    if at is None:
        return clu
    return at.select("snap", "obj", F.col("point")).join(clu.withColumnRenamed("obj", "point"), ["snap", "point"]).select("snap", "obj", "cid")


def grid_pairs(x: np.ndarray, y: np.ndarray, reach: float) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs i < j in the same or neighbouring cells of side ``reach``."""
    if len(x) < 2:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    return cell_pairs(np.floor(x / reach).astype(np.int64), np.floor(y / reach).astype(np.int64))


def cell_pairs(cx: np.ndarray, cy: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs i < j in the same or neighbouring cells."""
    cx, cy = cx - cx.min() + 1, cy - cy.min() + 1
    wide = cy.max() + 2
    cell = cx * wide + cy
    order = np.argsort(cell, kind="stable")
    held = cell[order]
    left, right = [], []
    for off in (0, 1, wide - 1, wide, wide + 1):  # half of the neighbourhood, each pair once
        lo, hi = np.searchsorted(held, cell + off, "left"), np.searchsorted(held, cell + off, "right")
        n = hi - lo
        i = np.repeat(np.arange(len(cx)), n)
        j = order[np.repeat(lo - np.cumsum(n) + n, n) + np.arange(n.sum())]
        if off == 0:
            keep = i < j
            i, j = i[keep], j[keep]
        left.append(i)
        right.append(j)
    i, j = np.concatenate(left), np.concatenate(right)
    return np.minimum(i, j), np.maximum(i, j)


def spread(lo: np.ndarray, hi: np.ndarray, most: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """Row k and each place lo[k] <= place < hi[k], about ``most`` places at a time."""
    n = hi - lo
    ends = np.cumsum(n)
    k = 0
    while k < len(n):
        to = max(k + 1, int(np.searchsorted(ends, (ends[k - 1] if k else 0) + most, "right")))
        some = n[k:to]
        if some.sum():
            yield np.repeat(np.arange(k, to), some), np.repeat(lo[k:to] - np.cumsum(some) + some, some) + np.arange(some.sum())
        k = to


def any_close(p: np.ndarray, q: np.ndarray, eps2: int) -> bool:
    """Whether a place of ``p`` is within eps of one of ``q``.  Boxes are halved: two boxes
    that are wholly near decide, two that are wholly far are dropped."""
    todo = [(p, q)]
    while todo:
        p, q = todo.pop()
        (lo, hi), (low, high) = (p.min(0), p.max(0)), (q.min(0), q.max(0))
        gap = np.maximum(0, np.maximum(low - hi, lo - high))
        if (gap * gap).sum() > eps2:
            continue
        reach = np.maximum(high - lo, hi - low)
        if (reach * reach).sum() <= eps2:
            return True
        if len(p) * len(q) <= 4096:
            d = p[:, None] - q[None]
            if ((d * d).sum(-1) <= eps2).any():
                return True
            continue
        if (len(p) == 1 or (high - low).max() > (hi - lo).max()) and len(q) > 1:
            p, q, lo, hi = q, p, low, high
        axis = int((hi - lo).argmax())
        first = p[:, axis] <= (lo[axis] + hi[axis]) // 2
        if first.all():  # one place, many times
            todo.append((p[:1], q))
        else:
            todo += [(p[first], q), (p[~first], q)]
    return False


def label_points(obj: np.ndarray, x: np.ndarray, y: np.ndarray, eps: int, min_pts: int) -> np.ndarray:
    """Cluster label of each point of one snapshot, -1 for noise.

    Points stand in cells whose diagonal is at most eps, so those of a cell are near
    each other, and a cell with ``min_pts`` points has only cores.  Points of emptier
    cells are tested against the cells around, and two cells unite if any of their
    cores are near.  A crowd costs no more than its number of points.
    """
    n, none, eps2 = len(obj), np.iinfo(np.int64).max, int(eps) * int(eps)
    if not n:
        return np.zeros(0, np.int64)
    side = max(1, isqrt(eps2 // 2))
    span = (int(eps) + side - 1) // side
    cx, cy = (x - x.min()) // side + span, (y - y.min()) // side + span
    wide = int(cy.max()) + span + 1
    cell = cx * wide + cy
    order = np.argsort(cell, kind="stable")
    held, xy = cell[order], np.stack([x, y], 1).astype(np.int64)[order]
    names, begin, of, size = np.unique(held, return_index=True, return_inverse=True, return_counts=True)
    around = [i * wide + j for i in range(-span, span + 1) for j in range(-span, span + 1)]

    def near(rows: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        """Pairs (row, place) within eps, for some rows."""
        for off in around:
            lo, hi = np.searchsorted(held, held[rows] + off, "left"), np.searchsorted(held, held[rows] + off, "right")
            for k, j in spread(lo, hi, 1 << 21):
                i = rows[k]
                d = xy[i] - xy[j]
                ok = (d * d).sum(1) <= eps2
                yield i[ok], j[ok]

    core = (size >= min_pts)[of]
    sparse = np.flatnonzero(~core)
    count = np.zeros(n, np.int64)
    for i, _ in near(sparse):
        count += np.bincount(i, minlength=n)
    core[sparse] = count[sparse] >= min_pts
    # cells of cores: small ones are compared by arrays, large ones by halves, unless they are united already
    inner = np.flatnonzero(core)
    kept, first, members = np.unique(of[inner], return_index=True, return_counts=True)
    at = names[kept]
    left, right, tried_p, tried_q = [], [], [], []
    for off in around:
        if off <= 0:
            continue
        k = np.searchsorted(at, at + off)
        hit = np.flatnonzero(k < len(at))
        hit = hit[at[k[hit]] == at[hit] + off]
        p, q = hit, k[hit]
        small = members[p] * members[q] <= 256
        tried_p.append(p[~small])
        tried_q.append(q[~small])
        p, q = p[small], q[small]
        for r, m in spread(np.zeros(len(p), np.int64), members[p] * members[q], 1 << 21):
            a, b = inner[first[p[r]] + m // members[q[r]]], inner[first[q[r]] + m % members[q[r]]]
            d = xy[a] - xy[b]
            ok = (d * d).sum(1) <= eps2
            met = np.unique(r[ok])
            left.append(p[met])
            right.append(q[met])
    cat = lambda parts: np.concatenate(parts) if parts else np.zeros(0, np.int64)
    low = joined(len(at), cat(left), cat(right)).tolist()

    def find(i: int) -> int:
        while low[i] != i:
            low[i] = low[low[i]]
            i = low[i]
        return i

    for p, q in zip(cat(tried_p).tolist(), cat(tried_q).tolist()):
        i, j = find(p), find(q)
        if i != j and any_close(xy[inner[first[p] : first[p] + members[p]]], xy[inner[first[q] : first[q] + members[q]]], eps2):
            low[max(i, j)] = min(i, j)
    root = np.array([find(i) for i in range(len(at))], np.int64)
    here, ids = root[np.searchsorted(kept, of[inner])], obj[order]
    least = np.full(len(at), none)
    np.minimum.at(least, here, ids[inner])
    label = np.full(n, none)
    label[inner] = least[here]
    for i, j in near(np.flatnonzero(~core)):
        by = core[j]
        np.minimum.at(label, i[by], label[j[by]])
    out = np.empty(n, np.int64)
    out[order] = np.where(label == none, -1, label)
    return out


def cluster_grouped(pos: DataFrame, eps: int, min_pts: int) -> DataFrame:
    """One task for each snapshot: cells and union-find over arrays."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        label = label_points(*(pdf[c].to_numpy(np.int64) for c in ("obj", "x", "y")), eps, min_pts)
        keep = label >= 0
        return pd.DataFrame({"snap": pdf["snap"].to_numpy(np.int32)[keep], "obj": pdf["obj"].to_numpy()[keep], "cid": label[keep]})

    return pos.groupBy("snap").applyInPandas(run, CLU)


def cluster_edges(edges: DataFrame, min_pts: int) -> DataFrame:
    """Clusters from all near pairs, self included; one task for each snapshot."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        obj, i = np.unique(pdf["a"].to_numpy(np.int64), return_inverse=True)
        j = np.searchsorted(obj, pdf["b"].to_numpy(np.int64))
        core = np.bincount(i, minlength=len(obj)) >= min_pts
        linked = core[i] & core[j] & (i < j)
        low = obj[joined(len(obj), i[linked], j[linked])]
        label = np.where(core, low, np.iinfo(np.int64).max)
        edge = core[i] & ~core[j]
        np.minimum.at(label, j[edge], low[i[edge]])
        keep = label < np.iinfo(np.int64).max
        return pd.DataFrame({"snap": np.full(keep.sum(), pdf["snap"].iloc[0]), "obj": obj[keep], "cid": label[keep]})

    return edges.groupBy("snap").applyInPandas(run, CLU)


def rows_fit(pos: DataFrame) -> bool:
    """Whether the largest snapshot has few enough objects for one task."""
    return (pos.groupBy("snap").agg(F.count(F.lit(1)).alias("rows")).agg(F.max("rows")).first()[0] or 0) <= SNAPSHOT_ROWS


def fits_one_task(pos: DataFrame, eps: int) -> bool:
    cells = pos.groupBy("snap", F.floor(F.col("x") / eps).alias("cx"), F.floor(F.col("y") / eps).alias("cy")).agg(F.count(F.lit(1)).cast("double").alias("n"))
    most = cells.groupBy("snap").agg(F.sum("n").alias("rows"), F.sum(F.col("n") * F.col("n")).alias("pairs")).agg(F.max("rows").alias("rows"), F.max("pairs").alias("pairs")).first()
    return (most.rows or 0) <= SNAPSHOT_ROWS and (most.pairs or 0) * 5 <= SNAPSHOT_PAIRS


def cluster(pos: DataFrame, eps: int, min_pts: int, mode: str = "auto") -> DataFrame:
    """Clu(snap, obj, cid).  Modes: relational, grouped, bruteforce, or auto, which
    takes grouped while the largest snapshot has few enough objects for one task; the
    answer is the same."""
    if mode == "auto":
        mode = "grouped" if rows_fit(pos) else "relational"
    if mode == "relational":
        return cluster_relational(pos, eps, min_pts)
    if mode == "bruteforce":
        edges = cut(neighbors_bruteforce(pos, eps), "pairs")
        most = edges.groupBy("snap").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
        return cluster_edges(edges, min_pts) if most <= SNAPSHOT_PAIRS else cluster_relational(pos, eps, min_pts, edges)
    return cluster_grouped(pos, eps, min_pts)


def stacked(vectors: pd.Series) -> np.ndarray:
    return np.stack([np.asarray(v, np.float64) for v in vectors]) if len(vectors) else np.zeros((0, 0))


def squares(u: np.ndarray, v: np.ndarray) -> np.ndarray:
    """Squared distances along the last axis, summed in its order."""
    out = 0.0
    for k in range(u.shape[-1]):
        d = u[..., k] - v[..., k]
        out = out + d * d
    return out


def near_stripes(u: np.ndarray, v: np.ndarray, eps2: float) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """i, j of all rows u[i] and v[j] within eps, a part of ``v`` at a time: a product of
    matrices decides all pairs but those too close to eps for its rounding, which are
    tested exactly."""
    if not len(u) or not len(v):
        return
    uu, vv = (u * u).sum(1), (v * v).sum(1)
    slack = 1e-9 * (1 + eps2 + float(uu.max()) + float(vv.max()))
    high = max(1, (1 << 20) // len(u))
    for at in range(0, len(v), high):
        some = v[at : at + high]
        d = uu[:, None] + vv[None, at : at + high] - 2 * (u @ some.T)
        i, j = np.nonzero(d <= eps2 + slack)
        near = d[i, j] <= eps2 - slack
        unsure = np.flatnonzero(~near)
        for k in np.array_split(unsure, 1 + len(unsure) // (1 << 14)):
            near[k] = squares(u[i[k]], some[j[k]]) <= eps2
        yield i[near], j[near] + at


def near_vectors(u: np.ndarray, v: np.ndarray, eps2: float) -> tuple[np.ndarray, np.ndarray]:
    """i, j of all rows u[i] and v[j] within eps."""
    found = list(near_stripes(u, v, eps2))
    return tuple(np.concatenate(c) for c in zip(*found)) if found else (np.zeros(0, np.int64),) * 2


#: Vectors of a block.
BLOCK = 8192


def cluster_vectors(rows: DataFrame, eps2: float, min_pts: int, block: int = BLOCK) -> DataFrame:
    """vec_id, cid: the same clustering of d-dimensional vectors (vec_id, embedding),
    by squared distance.

    About one vector in ``block`` is a pivot.  Every vector belongs to its nearest pivot,
    and a pivot's vectors are dealt into blocks of about ``block``.  Two blocks whose
    pivots are farther apart than eps and both reaches hold no near pair; all others meet
    in a task each, once to count neighbours, once to chain cores, and once to give
    objects that are not core their label.  Pairs are never listed, so what is written
    grows with the vectors and the blocks that they meet.
    """
    eps2 = float(eps2)
    rows = rows.where("embedding is not null").select(F.col("vec_id").cast("long"), "embedding")
    n = rows.count()
    share = max(2, n // max(1, n // block))
    pivots = rows.where(F.pmod(F.xxhash64("vec_id"), F.lit(share)) == 0).toPandas()  # about one in ``block``
    if not len(pivots):
        pivots = rows.orderBy("vec_id").limit(1).toPandas()
    spark = rows.sparkSession
    p = stacked(pivots["embedding"])
    p = p[np.isfinite(p).all(1)] if np.isfinite(p).all(1).any() else np.zeros((1, p.shape[1]))
    held, kind = spark.sparkContext.broadcast(p), "<f4" if dict(rows.dtypes)["embedding"] == "array<float>" else "<f8"

    def place(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        p = held.value
        high = max(1, (1 << 20) // len(p))
        for pdf in batches:
            for at in range(0, len(pdf), high):
                some = pdf.iloc[at : at + high]
                v = stacked(some["embedding"])
                whole = np.isfinite(v).all(1)  # others are near nothing
                v, ids = v[whole], some["vec_id"].to_numpy()[whole]
                d = squares(v[:, None], p[None]) if len(v) else np.zeros((0, len(p)))
                yield pd.DataFrame({"vec_id": ids, "cell": d.argmin(1).astype(np.int32), "far": np.sqrt(d.min(1)), "v": [r.tobytes() for r in v.astype(kind)]})

    placed = cut(rows.mapInPandas(place, "vec_id long, cell int, far double, v binary"), "placed-vectors")
    cells = placed.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / F.lit(block)).cast("int").alias("blocks"), F.max("far").alias("reach")).orderBy("cell").collect()  # a row a pivot
    many = np.array([c.blocks for c in cells], np.int64)
    first = (np.cumsum(many) - many).tolist()
    own = np.repeat([c.cell for c in cells], many).astype(np.int64)
    reach = np.repeat([c.reach for c in cells], many).astype(float)
    apart = np.sqrt(squares(p[own][:, None], p[own][None])) - reach[:, None] - reach
    meets = apart <= eps2**0.5 + 1e-6 * (1 + eps2 + reach.max(initial=0))
    dealing = spark.createDataFrame([(c.cell, at, c.blocks) for c, at in zip(cells, first)], "cell int, first int, blocks int")
    others = spark.createDataFrame([(b, np.flatnonzero(m).tolist()) for b, m in enumerate(meets)], "block int, others array<int>")
    dealt = placed.join(F.broadcast(dealing), "cell").select("vec_id", "v", (F.col("first") + F.pmod(F.xxhash64("vec_id"), F.col("blocks"))).cast("int").alias("block"))
    tasks = max(1, min(1024, int(np.triu(meets).sum())))

    def met(run, vectors: DataFrame, schema: str) -> DataFrame:
        """``run`` of each two blocks that meet: its rows, and those of either block."""

        def task(pdf: pd.DataFrame) -> pd.DataFrame:
            v = np.frombuffer(b"".join(pdf["v"]), kind).reshape(len(pdf), -1).astype(float)
            left = (pdf["block"] == pdf["p"]).to_numpy()
            return run(pdf.drop(columns="v"), v, np.flatnonzero(left), np.flatnonzero(left if pdf["p"].iloc[0] == pdf["q"].iloc[0] else ~left))

        sent = vectors.join(F.broadcast(others), "block").withColumn("other", F.explode("others")).drop("others")
        sent = sent.withColumns({"p": F.least("block", "other"), "q": F.greatest("block", "other")}).drop("other")
        return sent.repartition(tasks, "p", "q").groupBy("p", "q").applyInPandas(task, schema)

    def count(pdf: pd.DataFrame, v: np.ndarray, a: np.ndarray, b: np.ndarray) -> pd.DataFrame:
        n, same = np.zeros(len(v), np.int64), pdf["p"].iloc[0] == pdf["q"].iloc[0]
        for i, j in near_stripes(v[a], v[b], eps2):
            n[a] += np.bincount(i, minlength=len(a))
            if not same:
                n[b] += np.bincount(j, minlength=len(b))
        return pd.DataFrame({"vec_id": pdf["vec_id"], "n": n})

    def chain(pdf: pd.DataFrame, v: np.ndarray, a: np.ndarray, b: np.ndarray) -> pd.DataFrame:
        every = np.arange(len(v))
        low = every
        for i, j in near_stripes(v[a], v[b], eps2):
            i, j = a[i], b[j]
            new = low[i] != low[j]
            if new.any():
                low = joined(len(v), np.concatenate([every, i[new]]), np.concatenate([low, j[new]]))
        ids = pdf["vec_id"].to_numpy()
        return pd.DataFrame({"snap": np.zeros(len(v), np.int32), "a": ids, "b": ids[low]})[low != every]

    def border(pdf: pd.DataFrame, v: np.ndarray, a: np.ndarray, b: np.ndarray) -> pd.DataFrame:
        none = np.iinfo(np.int64).max
        core, cid = pdf["core"].to_numpy(bool), pdf["cid"].to_numpy(np.int64)
        label = np.full(len(v), none)
        for edge, inner in ((a, b), (b, a)):
            edge, inner = edge[~core[edge]], inner[core[inner]]
            for i, j in near_stripes(v[edge], v[inner], eps2):
                np.minimum.at(label, edge[i], cid[inner[j]])
        return pd.DataFrame({"vec_id": pdf["vec_id"], "cid": label})[label < none]

    counts = met(count, dealt, "vec_id long, n long").groupBy("vec_id").agg((F.sum("n") >= min_pts).alias("core"))
    counts = cut(counts, "core-vectors")
    core = counts.where("core").select("vec_id")
    found = components(met(chain, dealt.join(core, "vec_id", "left_semi"), "snap int, a long, b long"), ["snap"])
    named = cut(core.join(found.select(F.col("node").alias("vec_id"), "label"), "vec_id", "left").select("vec_id", F.coalesce("label", "vec_id").alias("cid")), "core-labels")
    known = dealt.join(counts, "vec_id").join(named, "vec_id", "left").select("vec_id", "v", "block", "core", F.coalesce("cid", F.lit(-1)).alias("cid"))
    return named.unionByName(met(border, known, "vec_id long, cid long").groupBy("vec_id").agg(F.min("cid").alias("cid")))
