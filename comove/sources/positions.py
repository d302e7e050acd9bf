"""Position views on the given tables: Pos(snap INT, obj BIGINT, x BIGINT, y BIGINT).

Coordinates are integers, so that distance tests are exact in every engine.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import IntegerType, LongType, StructField, StructType
from pyspark.sql.window import Window

POS = StructType([StructField("snap", IntegerType()), StructField("obj", LongType()), StructField("x", LongType()), StructField("y", LongType())])


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def last_per_bin(rows: DataFrame, key: list[str], order: list[str], value: list[str]) -> DataFrame:
    """The last row of each key by ``order``, as a partial aggregate (no sort)."""
    return rows.groupBy(*key).agg(F.max_by(F.struct(*value), F.struct(*order)).alias("v")).select(*key, "v.*")


def carried(rows: DataFrame, value: list[str], fill: str = "carry") -> DataFrame:
    """Fill every object's absent snapshots, up to the last one of all objects, from its
    latest row before (``carry``); ``none`` leaves absences, which break or loosen
    runs.  Adds ``seen``."""
    seen = rows.withColumn("seen", F.lit(True))
    if fill == "none":
        return seen
    last = F.broadcast(rows.agg(F.max("snap").alias("last")))  # one row
    spine = rows.groupBy("obj").agg(F.min("snap").alias("first")).crossJoin(last).select("obj", F.explode(F.sequence("first", "last")).alias("snap"))
    w = Window.partitionBy("obj").orderBy("snap").rowsBetween(Window.unboundedPreceding, 0)
    full = spine.join(seen, ["obj", "snap"], "left")
    return full.select("obj", "snap", F.coalesce("seen", F.lit(False)).alias("seen"), *[F.last(c, True).over(w).alias(c) for c in value]).where(f"{value[0]} is not null")


def _div(a: Column, n: int) -> Column:
    return F.floor(a / n).cast("long")


def event_days(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Last event of every (obj, day): cents, kind, k."""
    events = table(spark, sf_dir, "events").where("user_id is not null and ts is not null")
    rows = events.select(
        F.datediff("ts", F.lit("2024-01-01")).alias("snap"), F.col("user_id").alias("obj"), "ts", "event_id",
        F.round(F.col("value") * 100).cast("long").alias("cents"), F.col("event_type").alias("kind"), F.get_json_object("props", "$.k").cast("long").alias("k"),
    )
    return last_per_bin(rows, ["obj", "snap"], ["ts", "event_id"], ["cents", "kind", "k"])


def team_walk(spark: SparkSession, sf_dir: str, team_size: int = 10, fill: str = "carry") -> DataFrame:
    """Planted teams on two routes that drift, meet in pairs weekly, and lose strays."""
    rows = carried(event_days(spark, sf_dir), ["cents", "kind"], fill)
    team = _div(F.col("obj"), team_size)
    tm = F.when((team % 2 == 1) & (F.col("snap") % 7 == 3), team - 1).otherwise(team)
    stray = F.when(F.col("seen") & (F.col("kind") == "error") & (F.col("cents") % 5 == 0), 400).otherwise(0)
    x = F.lit(1000) + (tm % 2) * 5000 + F.col("snap") * 50 + F.col("cents") % 41 - 20 + stray
    y = F.lit(1000) + tm * 300 + _div(F.col("cents"), 41) % 41 - 20
    return rows.select(F.col("snap").cast("int"), "obj", x.cast("long").alias("x"), y.cast("long").alias("y"))


def teams(spark: SparkSession, sf_dir: str, team_size: int = 10) -> DataFrame:
    """The planted truth: team, obj."""
    return table(spark, sf_dir, "events").select(F.col("user_id").alias("obj")).where("obj is not null").distinct().select(_div(F.col("obj"), team_size).alias("team"), "obj")


def raw_plane(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Unplanted positions from values and a JSON property; nothing is carried."""
    return event_days(spark, sf_dir).select("snap", "obj", F.col("cents").alias("x"), (F.col("k") * 500).alias("y")).where("x is not null and y is not null")


@dataclass(frozen=True)
class Drift:
    """How a drift view reads ``lineitem``."""

    key: str
    weekly: bool


SUPPLIERS, PARTS = Drift("l_suppkey", True), Drift("l_partkey", False)


def drift(spark: SparkSession, sf_dir: str, kind: Drift) -> DataFrame:
    """Teams of ten objects that drift along a lane; some pairs meet every 13 snapshots."""
    day = F.to_date("l_shipdate")
    snap = _div(F.datediff(day, F.lit("1995-01-02")), 7) if kind.weekly else (F.year(day) - 1995) * 12 + F.month(day) - 1
    obj = F.col(kind.key)
    rows = table(spark, sf_dir, "lineitem").select(
        snap.cast("int").alias("snap"), obj.alias("obj"), "l_shipdate", "l_orderkey", "l_linenumber",
        (F.col("l_orderkey") * 7 + F.col("l_linenumber") * 13 + obj).alias("h"), F.col("l_returnflag").alias("flag"),
    ).where("snap is not null and obj is not null")
    rows = carried(last_per_bin(rows, ["obj", "snap"], ["l_shipdate", "l_orderkey", "l_linenumber"], ["h", "flag"]), ["h", "flag"])
    team = _div(F.col("obj"), 10)
    tm = F.when((team % 4).isin(2, 3) & (F.col("snap") % 13 == 5), team - 2).otherwise(team)
    stray = F.when(F.col("seen") & (F.col("flag") == "R") & (F.col("h") % 11 == 0), 400).otherwise(0)
    x = F.lit(1000) + (tm % 2) * 100000 + F.col("snap") * 50 + F.col("h") % 41 - 20 + stray
    y = F.lit(1000) + tm * 300 + _div(F.col("h"), 41) % 41 - 20
    return rows.select("snap", "obj", x.cast("long").alias("x"), y.cast("long").alias("y"))


def supplier_drift(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drift(spark, sf_dir, SUPPLIERS)


def part_drift(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drift(spark, sf_dir, PARTS)
