"""Building snapshots: bins, interpolation and as-of alignment."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window


def binned(rows: DataFrame, time: str, origin: str, every: str = "1 day") -> DataFrame:
    """Adds snap: whole bins of ``every`` since ``origin``."""
    unit = F.expr(f"unix_micros(timestamp'1970-01-01' + interval {every})")
    return rows.withColumn("snap", F.floor((F.unix_micros(F.col(time).cast("timestamp")) - F.unix_micros(F.lit(origin).cast("timestamp"))) / unit).cast("int"))


def interpolated(pos: DataFrame) -> DataFrame:
    """Every missing snapshot between two reports of an object, on the line between
    them (whole numbers, rounded down)."""
    w = Window.partitionBy("obj").orderBy("snap")
    ahead = pos.select("*", F.lead("snap").over(w).alias("s2"), F.lead("x").over(w).alias("x2"), F.lead("y").over(w).alias("y2"))
    steps = ahead.withColumn("at", F.explode(F.sequence(F.col("snap"), F.coalesce(F.col("s2") - 1, F.col("snap")))))
    span, gone = F.coalesce(F.col("s2") - F.col("snap"), F.lit(1)), F.col("at") - F.col("snap")
    along = lambda a, b: (F.col(a) + F.floor((F.coalesce(F.col(b), F.col(a)) - F.col(a)) * gone / span)).cast("long")
    return steps.select(F.col("at").cast("int").alias("snap"), "obj", along("x", "x2").alias("x"), along("y", "y2").alias("y"))


def asof(left: DataFrame, right: DataFrame, key: str, at: str, value: list[str]) -> DataFrame:
    """Each left row with the latest right row of its key not after it: one sort of the
    union by key and time, with a running last value."""
    a = left.select(F.col(key), F.col(at), *[F.lit(None).alias(v) for v in value], *[F.col(c).alias(f"l_{c}") for c in left.columns], F.lit(1).alias("side"))
    b = right.select(F.col(key), F.col(at), *value, *[F.lit(None).alias(f"l_{c}") for c in left.columns], F.lit(0).alias("side"))
    w = Window.partitionBy(key).orderBy(at, "side").rowsBetween(Window.unboundedPreceding, 0)
    both = b.unionByName(a).withColumns({f"v_{v}": F.last(v, True).over(w) for v in value})
    return both.where("side = 1").select(*[F.col(f"l_{c}").alias(c) for c in left.columns], *[F.col(f"v_{v}").alias(v) for v in value])
