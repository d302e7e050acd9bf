"""Cost and accuracy measures, and checks of results against their definition."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def timed(make: Callable[[], DataFrame]) -> tuple[float, int]:
    """Seconds and rows of a whole evaluation."""
    t = time.time()
    rows = make().count()
    return time.time() - t, rows


def peak_space(space: DataFrame) -> DataFrame:
    return space.agg(F.max("objects").alias("peak_objects"), F.max("candidates").alias("peak_candidates"))


def trace(hist: DataFrame, clu: DataFrame) -> DataFrame:
    """snap, clusters, clustered, candidates, objects."""
    c = clu.groupBy("snap").agg(F.countDistinct("cid").alias("clusters"), F.count(F.lit(1)).alias("clustered"))
    r = hist.groupBy("snap").agg(F.countDistinct("start_snap", "path").alias("candidates"), F.count(F.lit(1)).alias("objects"))
    return c.join(r, "snap", "left").na.fill(0, ["candidates", "objects"])


def long_members(comp: DataFrame) -> DataFrame:
    """comp columns with one row for each member (obj)."""
    return comp.withColumn("obj", F.explode(F.split("members", ",").cast("array<bigint>")))


def is_companion(comp: DataFrame, clu: DataFrame, min_size: int, min_dur: int) -> DataFrame:
    """Comp with ``ok``: in one cluster at every snapshot of its period, and long and large enough."""
    key = ["start_snap", "end_snap", "members"]
    rows = long_members(comp).select(*key, "size", "duration", "obj", F.explode(F.sequence("start_snap", "end_snap")).alias("snap"))
    held = rows.join(clu, ["snap", "obj"], "left").groupBy(*key, "size", "duration", "snap").agg(F.countDistinct("cid").alias("kinds"), F.count("cid").alias("n"))
    good = held.groupBy(*key, "size", "duration").agg(F.min(((F.col("kinds") == 1) & (F.col("n") == F.col("size"))).cast("int")).alias("together"))
    return good.withColumn("ok", (F.col("together") == 1) & (F.col("size") >= min_size) & (F.col("duration") >= min_dur)).drop("together")


def redundancy(comp: DataFrame) -> DataFrame:
    """companions, redundant, share: results that a result with the same members' superset covers
    for at least the same period; the share of no results is null."""
    rows = long_members(comp).select("start_snap", "end_snap", "size", "members", "obj")
    other = rows.select(F.col("start_snap").alias("s2"), F.col("end_snap").alias("e2"), F.col("members").alias("m2"), "obj")
    wider = rows.join(other, "obj").where("s2 <= start_snap and e2 >= end_snap and (s2 < start_snap or e2 > end_snap or members <> m2)")
    held = wider.groupBy("start_snap", "end_snap", "members", "size", "s2", "e2", "m2").agg(F.count(F.lit(1)).alias("common")).where("common = size").select("start_snap", "end_snap", "members").distinct().withColumn("held", F.lit(1))
    return comp.join(held, ["start_snap", "end_snap", "members"], "left").agg(
        F.count(F.lit(1)).alias("companions"), F.count("held").alias("redundant"), F.round(F.try_divide(F.count("held"), F.count(F.lit(1))), 6).alias("share"))


def accuracy(found: DataFrame, truth: DataFrame, min_size: int = 1) -> DataFrame:
    """retrieved, correct_* and found_* by three match rules, with precision and recall.

    ``found``: members strings, counted once each; ``truth``: (team, obj).  Rules:
    exact (equal sets), jaccard (at least one half), contain (all members in one team).
    The precision of no results, and the recall of no teams, is null.
    """
    sets = found.select("members").distinct().withColumn("size", F.size(F.split("members", ","))).where(F.col("size") >= min_size)
    rows = long_members(sets)
    sizes = truth.groupBy("team").agg(F.count(F.lit(1)).alias("team_size"))
    met = rows.join(truth, "obj").groupBy("members", "size", "team").agg(F.count(F.lit(1)).alias("common")).join(sizes, "team")
    rules = {
        "exact": (F.col("common") == F.col("size")) & (F.col("common") == F.col("team_size")),
        "jaccard": 2 * F.col("common") >= F.col("size") + F.col("team_size") - F.col("common"),
        "contain": F.col("common") == F.col("size"),
    }
    hits = met.agg(*[F.countDistinct(F.when(rule, F.col("members"))).alias(f"correct_{name}") for name, rule in rules.items()], *[F.countDistinct(F.when(rule, F.col("team"))).alias(f"teams_{name}") for name, rule in rules.items()])
    totals = sets.agg(F.count(F.lit(1)).alias("retrieved")).crossJoin(sizes.agg(F.count(F.lit(1)).alias("teams"))).crossJoin(hits)  # one row each
    return totals.select(
        "retrieved", "teams", *[c for name in rules for c in (f"correct_{name}", f"teams_{name}")],
        *[F.round(F.try_divide(F.col(f"correct_{name}"), F.col("retrieved")), 6).alias(f"precision_{name}") for name in rules],
        *[F.round(F.try_divide(F.col(f"teams_{name}"), F.col("teams")), 6).alias(f"recall_{name}") for name in rules],
    )


def pruned_fraction(tested: DataFrame, pos: DataFrame) -> DataFrame:
    """snap, pairs, tested, share pruned of all object pairs of a snapshot."""
    every = pos.groupBy("snap").agg((F.count(F.lit(1)) * (F.count(F.lit(1)) - 1) / 2).cast("long").alias("pairs"))
    done = tested.groupBy("snap").agg(F.sum("tested").alias("tested"))
    return every.join(done, "snap", "left").select("snap", "pairs", F.coalesce("tested", F.lit(0)).alias("tested"), F.round(1 - F.try_divide(F.coalesce("tested", F.lit(0)), F.col("pairs")), 6).alias("pruned"))


def longest_absence(presence: DataFrame) -> DataFrame:
    """start_snap, end_snap, members, obj, away: longest run of snapshots a member is
    away from its group, from rows (.., snap, present)."""
    key = ["start_snap", "end_snap", "members", "obj"]
    w = Window.partitionBy(*key).orderBy("snap")
    gone = presence.where("not present").withColumn("island", F.col("snap") - F.row_number().over(w))
    runs = gone.groupBy(*key, "island").agg(F.count(F.lit(1)).alias("n"))
    return runs.groupBy(*key).agg(F.max("n").alias("away"))
