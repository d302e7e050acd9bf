"""Companions from clusters by grouping cluster paths.

Clusters of a snapshot are disjoint, so candidates with one start are disjoint at
every later snapshot: the candidate that starts at s and lives at t is exactly a
set of objects with the same clusters at s, s+1, .., t.  Intersecting candidates
with clusters is therefore a grouping by path: no candidate meets a cluster that
it does not overlap, and all starts run side by side.

Comp: start_snap, end_snap, duration, size, members.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import ArrayType, IntegerType, LongType, StructField, StructType
from pyspark.sql.window import Window

from comove.operators.base import cut, members

COMP = ["start_snap", "end_snap", "duration", "size", "members"]


def schema() -> StructType:
    """A candidate in its wide form."""
    return StructType([StructField("start_snap", IntegerType()), StructField("snap", IntegerType()), StructField("objs", ArrayType(LongType())), StructField("duration", IntegerType())])


def sized(clu: DataFrame, min_size: int) -> DataFrame:
    """Clusters with at least ``min_size`` objects; smaller ones can hold no companion."""
    big = clu.groupBy("snap", "cid").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_size).select("snap", "cid")
    return clu.join(big, ["snap", "cid"], "left_semi")


def closed_starts(clu: DataFrame, min_size: int) -> DataFrame:
    """snap, cid of the clusters that closed insertion admits.

    A cluster is held by an older candidate exactly when all its members shared one
    cluster in the snapshot before, so one step of looking back decides.
    """
    big = sized(clu, min_size)
    before = clu.select((F.col("snap") + 1).alias("snap"), "obj", F.col("cid").alias("was"))
    seen = big.join(before, ["snap", "obj"], "left").groupBy("snap", "cid").agg(F.count(F.lit(1)).alias("n"), F.count("was").alias("known"), F.min("was").alias("lo"), F.max("was").alias("hi"))
    return seen.where("known < n or lo <> hi").select("snap", "cid")


def places(clu: DataFrame, who: str = "obj") -> DataFrame:
    """Adds ``island`` (a run of snapshots without a gap) and running sums ``p1``, ``p2``
    of two hashes of (snap, cid), with the row's own ``h1``, ``h2``.

    A path from s to t is told by the sums at t less those before s: 128 bits that
    are equal for equal clusters at equal snapshots, whoever went there, at a cost
    that does not grow with the path.  Sums are decimals, which hold 10**19 terms.
    """
    w = Window.partitionBy(who).orderBy("snap")
    h = clu.withColumns({"h1": F.xxhash64("snap", "cid").cast("decimal(38,0)"), "h2": F.xxhash64(F.lit("path"), "cid", "snap").cast("decimal(38,0)"), "island": F.col("snap") - F.row_number().over(w)})
    so_far = Window.partitionBy(who, "island").orderBy("snap").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    return h.withColumns({"p1": F.sum("h1").over(so_far), "p2": F.sum("h2").over(so_far)})


def path_key(p1, p2):
    return F.concat(p1.cast("string"), F.lit(","), p2.cast("string"))


def windows(clu: DataFrame, min_size: int, min_dur: int, starts: DataFrame | None = None) -> DataFrame:
    """Companions as they first qualify: every run of exactly ``min_dur`` snapshots."""
    runs = spans(sized(clu, min_size), min_dur, starts)
    return runs.groupBy("start_snap", "path").agg(F.count(F.lit(1)).cast("int").alias("size"), members().alias("members")).where(F.col("size") >= min_size).select(
        "start_snap", (F.col("start_snap") + min_dur - 1).cast("int").alias("end_snap"), F.lit(min_dur).alias("duration"), "size", "members")


def spans(big: DataFrame, min_dur: int, starts: DataFrame | None = None, who: str = "obj", keep: tuple[str, ...] = (), ends: tuple[str, ...] = ()) -> DataFrame:
    """start_snap, path, ``who`` (and ``keep``) of every run of exactly ``min_dur`` snapshots;
    ``ends`` are columns as of the run's last snapshot, as c_end."""
    w = Window.partitionBy(who, "island").orderBy("snap")
    last = lambda c: F.lead(c, min_dur - 1).over(w)
    runs = places(big, who).withColumns({"t1": last("p1"), "t2": last("p2"), **{f"{c}_end": last(c) for c in ends}}).where("t1 is not null")
    if starts is not None:
        runs = runs.join(starts, ["snap", "cid"], "left_semi")
    return runs.select(F.col("snap").alias("start_snap"), path_key(F.col("t1") - F.col("p1") + F.col("h1"), F.col("t2") - F.col("p2") + F.col("h2")).alias("path"), who, *keep, *[f"{c}_end" for c in ends])


def lives(big: DataFrame, starts: DataFrame | None = None, longest: int | None = None, who: str = "obj", keep: tuple[str, ...] = ()) -> DataFrame:
    """start_snap, snap, path, ``who`` (and ``keep``, as of the start) of every run.
    Rows grow with the square of run lengths, as the candidate set itself does;
    ``longest`` bounds a candidate's life."""
    ahead = Window.partitionBy(who, "island").orderBy("snap").rowsBetween(Window.currentRow, Window.unboundedFollowing if longest is None else longest - 1)
    runs = places(big, who).withColumn("ends", F.collect_list(F.struct(F.col("snap").alias("t"), F.col("p1").alias("t1"), F.col("p2").alias("t2"))).over(ahead))
    if starts is not None:
        runs = runs.join(starts, ["snap", "cid"], "left_semi")
    rows = runs.select(F.col("snap").alias("start_snap"), who, *keep, "p1", "p2", "h1", "h2", F.inline("ends"))
    return rows.select("start_snap", F.col("t").cast("int").alias("snap"), path_key(F.col("t1") - F.col("p1") + F.col("h1"), F.col("t2") - F.col("p2") + F.col("h2")).alias("path"), who, *keep)


def history(clu: DataFrame, min_size: int, starts: DataFrame | None = None, longest: int | None = None) -> DataFrame:
    """start_snap, snap, path, obj: every candidate at every snapshot, new clusters
    included."""
    rows = lives(sized(clu, min_size), starts, longest)
    keep = rows.groupBy("start_snap", "snap", "path").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_size).drop("n")
    return rows.join(keep, ["start_snap", "snap", "path"], "left_semi")


def reported(hist: DataFrame, min_dur: int, report: str = "every") -> DataFrame:
    """Comp of candidates that have lasted ``min_dur``: at ``every`` snapshot, or the
    ``maximal`` ones, whose members do not stay together a snapshot longer."""
    rows = hist.where(F.col("snap") - F.col("start_snap") + 1 >= min_dur)
    comp = rows.groupBy("start_snap", F.col("snap").alias("end_snap"), "path").agg(F.count(F.lit(1)).cast("int").alias("size"), members().alias("members"))
    comp = comp.select("start_snap", "end_snap", (F.col("end_snap") - F.col("start_snap") + 1).alias("duration"), "size", "members")
    if report == "every":
        return comp
    later = comp.select("start_snap", (F.col("end_snap") - 1).alias("end_snap"), "members")
    older = comp.select((F.col("start_snap") + 1).alias("start_snap"), "end_snap", "members")
    return comp.join(later, ["start_snap", "end_snap", "members"], "left_anti").join(older, ["start_snap", "end_snap", "members"], "left_anti")


def discover(clu: DataFrame, min_size: int, min_dur: int, method: str = "basic", report: str = "first", longest: int | None = None) -> DataFrame:
    """Companions by the plain method (``basic``) or with closed insertion (``closed``;
    ``closed_full`` also drops what an older candidate holds).  ``report``: first,
    every or maximal."""
    starts = None if method == "basic" else closed_starts(clu, min_size)
    if report == "first" and method != "closed_full":
        return windows(clu, min_size, min_dur, starts)
    hist = history(clu, min_size, starts, longest)
    if method == "closed_full":
        hist = close_full(hist)
    if report == "first":
        return reported(hist.where(F.col("snap") - F.col("start_snap") + 1 == min_dur), min_dur)
    return reported(hist, min_dur, report)


def close_full(hist: DataFrame) -> DataFrame:
    """Drop every candidate whose objects an older candidate of the snapshot holds.

    Candidates of one start are disjoint, so an older one holds all objects exactly
    when it holds as many as there are: a count over shared objects decides.
    """
    hist = cut(hist, "history")
    own = hist.select("snap", "obj", "start_snap", "path")
    other = hist.select("snap", "obj", F.col("start_snap").alias("older"), F.col("path").alias("older_path"))
    sizes = hist.groupBy("snap", "start_snap", "path").agg(F.count(F.lit(1)).alias("n"))
    shared = own.join(other, ["snap", "obj"]).where("older < start_snap").groupBy("snap", "start_snap", "path", "older", "older_path").agg(F.count(F.lit(1)).alias("common"))
    held = shared.join(sizes, ["snap", "start_snap", "path"]).where("common = n").select("snap", "start_snap", "path").distinct()
    return hist.join(held, ["snap", "start_snap", "path"], "left_anti")


def candidate_space(hist: DataFrame) -> DataFrame:
    """snap, candidates, objects held by the candidate set after each snapshot."""
    return hist.groupBy("snap").agg(F.countDistinct("start_snap", "path").alias("candidates"), F.count(F.lit(1)).alias("objects"))


def intersections(hist: DataFrame, clu: DataFrame) -> DataFrame:
    """snap, intersections: every candidate of the snapshot before with every cluster."""
    r = hist.groupBy((F.col("snap") + 1).alias("snap")).agg(F.countDistinct("start_snap", "path").alias("r"))
    c = clu.groupBy("snap").agg(F.countDistinct("cid").alias("c"))
    return c.join(r, "snap", "left").select("snap", (F.col("c") * F.coalesce("r", F.lit(0))).alias("intersections"))


def smart_intersections(hist: DataFrame, clu: DataFrame, min_size: int) -> DataFrame:
    """snap, intersections when a candidate gives up what it found and stops below
    ``min_size``; clusters are visited in label order.  Clusters without overlap
    need no row: a candidate stops at the rank where its running sum says so."""
    labels = clu.select("snap", "cid").distinct()
    ranked = labels.withColumn("rank", F.row_number().over(Window.partitionBy("snap").orderBy("cid")))
    many = ranked.groupBy("snap").agg(F.max("rank").alias("c"))
    cand = hist.select((F.col("snap") + 1).alias("snap"), "start_snap", "path", "obj")
    size = cand.groupBy("snap", "start_snap", "path").agg(F.count(F.lit(1)).alias("size"))
    met = cand.join(clu, ["snap", "obj"]).groupBy("snap", "start_snap", "path", "cid").agg(F.count(F.lit(1)).alias("n")).join(ranked, ["snap", "cid"])
    w = Window.partitionBy("snap", "start_snap", "path").orderBy("rank").rowsBetween(Window.unboundedPreceding, 0)
    stop = met.withColumn("found", F.sum("n").over(w)).join(size, ["snap", "start_snap", "path"]).where(F.col("size") - F.col("found") < min_size).groupBy("snap", "start_snap", "path").agg(F.min("rank").alias("rank"))
    visits = size.join(stop, ["snap", "start_snap", "path"], "left").join(many, "snap").groupBy("snap").agg(F.sum(F.coalesce("rank", "c")).alias("v"))
    return many.join(visits, "snap", "left").select("snap", F.coalesce("v", F.lit(0)).alias("intersections"))
