"""Companions as snapshots arrive.

Each micro-batch holds whole snapshots.  They are clustered and joined with the
live candidates, a table in the shared folder that is versioned by batch, so that
a batch that runs again starts from the same version.
"""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle

from comove.operators import density
from comove.operators.base import members, shared_dir

STATE = "start_snap int, snap int, path string, obj long"
COMP = "start_snap int, end_snap int, duration int, size int, members string"


class Discovery:
    """``foreachBatch`` target.  Keeps candidates and reports every companion once it
    qualifies; closed insertion as in the batch method.

    ``root`` names the folder of the state.  A new instance with the same root goes on
    from its last whole version, as a restarted stream does.
    """

    def __init__(self, spark: SparkSession, eps: int, min_pts: int, min_size: int, min_dur: int, closed: bool = True, root: str | None = None):
        self.spark, self.eps, self.min_pts, self.min_size, self.min_dur, self.closed = spark, eps, min_pts, min_size, min_dur, closed
        self.root = root or f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
        versions = self._versions("clusters")  # written last
        self.version = max(versions, default=-1)
        if not versions:
            self._put(spark.createDataFrame([], STATE), "state", -1)
            self._put(spark.createDataFrame([], "snap int, obj long, cid long"), "clusters", -1)

    def _versions(self, kind: str) -> list[int]:
        """Versions of a kind that were written whole, by Spark's own file system."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.root}/{kind}")
        fs = path.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not fs.exists(path):
            return []
        done = self.spark._jvm.org.apache.hadoop.fs.Path
        return sorted(int(f.getPath().getName()[2:]) for f in fs.listStatus(path) if fs.exists(done(f.getPath(), "_SUCCESS")))

    def _put(self, df: DataFrame, kind: str, version: int) -> None:
        df.write.mode("overwrite").parquet(f"{self.root}/{kind}/v={version}")

    def _get(self, kind: str, schema: str, version: int) -> DataFrame:
        return self.spark.read.schema(schema).parquet(f"{self.root}/{kind}/v={version}")

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        """Apply the snapshots of one micro-batch, in order."""
        # the last version before this batch: batches may be empty, and a batch may run again
        base = max(v for v in self._versions("clusters") if v < batch_id)
        state, last = self._get("state", STATE, base), self._get("clusters", "snap int, obj long, cid long", base)
        clu = density.cluster(density.clean(batch.select("snap", "obj", "x", "y")), self.eps, self.min_pts)
        clu_path = f"{self.root}/work/{batch_id}-{uuid.uuid4().hex}"
        clu.write.parquet(clu_path)
        clu = self.spark.read.schema("snap int, obj long, cid long").parquet(clu_path)
        reports = None
        for row in clu.select("snap").distinct().orderBy("snap").collect():  # a few snapshots a batch
            now = clu.where(F.col("snap") == row.snap)
            step = self._step(state, last, now, row.snap)
            path = f"{self.root}/work/{batch_id}-{row.snap}-{uuid.uuid4().hex}"
            step.write.parquet(path)
            state, last = self.spark.read.schema(STATE).parquet(path), now
            done = state.where(F.col("snap") - F.col("start_snap") + 1 == self.min_dur).groupBy("start_snap", F.col("snap").alias("end_snap"), "path").agg(F.count(F.lit(1)).cast("int").alias("size"), members().alias("members"))
            done = done.select("start_snap", "end_snap", F.lit(self.min_dur).alias("duration"), "size", "members")
            reports = done if reports is None else reports.unionByName(done)
        if reports is not None:
            self._put(reports, "reports", batch_id)
        self._put(state, "state", batch_id)
        self._put(last, "clusters", batch_id)
        self.version = batch_id

    def _step(self, state: DataFrame, last: DataFrame, now: DataFrame, snap: int) -> DataFrame:
        alive = state.where(F.col("snap") == snap - 1).join(now.select("obj", "cid"), "obj").select("start_snap", F.lit(snap).alias("snap"), F.md5(F.concat_ws(",", "path", "cid")).alias("path"), "obj")
        sizes = now.groupBy("cid").agg(F.count(F.lit(1)).alias("n"))
        fresh = now.join(sizes.where(F.col("n") >= self.min_size), "cid")
        if self.closed:
            was = last.where(F.col("snap") == snap - 1).select("obj", F.col("cid").alias("was"))
            kept = fresh.join(was, "obj", "left").groupBy("cid", "n").agg(F.count("was").alias("known"), F.min("was").alias("lo"), F.max("was").alias("hi")).where("known < n or lo <> hi")
            fresh = fresh.join(kept.select("cid"), "cid", "left_semi")
        fresh = fresh.select(F.lit(snap).alias("start_snap"), F.lit(snap).alias("snap"), F.md5(F.col("cid").cast("string")).alias("path"), "obj")
        both = alive.unionByName(fresh)
        keep = both.groupBy("start_snap", "path").agg(F.count(F.lit(1)).alias("m")).where(F.col("m") >= self.min_size).drop("m")
        return both.join(keep, ["start_snap", "path"], "left_semi").select(F.col("start_snap").cast("int"), F.col("snap").cast("int"), "path", "obj")

    def reports(self) -> DataFrame:
        made = [f"{self.root}/reports/v={v}" for v in self._versions("reports")]
        return self.spark.read.schema(COMP).parquet(*made) if made else self.spark.createDataFrame([], COMP)


def timed(stream: DataFrame, lateness: str) -> DataFrame:
    """The stream with a watermark; event times without a zone are read in the session's."""
    return stream.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", lateness)


def snapshot_counts(stream: DataFrame, lateness: str = "1 day", every: str = "1 day") -> DataFrame:
    """window_start, events, objects of a stream (ts, user_id); rows later than the
    watermark are dropped."""
    return timed(stream, lateness).groupBy(F.window("ts", every)).agg(F.count(F.lit(1)).alias("events"), F.approx_count_distinct("user_id").alias("objects")).select(F.col("window.start").alias("window_start"), "events", "objects")


def sessions(stream: DataFrame, gap: str, lateness: str = "1 day") -> DataFrame:
    """obj, session_start, session_end, events: an object's reports without a longer gap."""
    groups = timed(stream, lateness).groupBy(F.session_window("ts", gap), "user_id")
    return groups.agg(F.count(F.lit(1)).alias("events")).select(F.col("user_id").alias("obj"), F.col("session_window.start").alias("session_start"), F.col("session_window.end").alias("session_end"), "events")


def deduplicated(stream: DataFrame, key: list[str], lateness: str = "1 day") -> DataFrame:
    """Each key once within the watermark, however often it is delivered."""
    return timed(stream, lateness).dropDuplicatesWithinWatermark(key)


class LastSeen(StatefulProcessor):
    """For each object: reports that come in order, those that come late, and a timer that
    tells when it has been silent for ``silent_ms`` of event time."""

    SCHEMA = "obj long, kind string, ts timestamp, n long"

    def __init__(self, silent_ms: int):
        self.silent_ms = silent_ms

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.handle = handle
        self.state = handle.getValueState("last", "ts timestamp, n long, late long")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        last, n, late = self.state.get() if self.state.exists() else (None, 0, 0)
        for pdf in rows:
            for ts in pdf["ts"].sort_values():
                if last is not None and ts < last:
                    late += 1
                else:
                    last = ts.to_pydatetime()
                n += 1
        self.state.update((last, n, late))
        for t in list(self.handle.listTimers()):
            self.handle.deleteTimer(t)
        self.handle.registerTimer(int(last.timestamp() * 1000) + self.silent_ms)
        yield pd.DataFrame({"obj": [key[0]], "kind": ["late" if late else "seen"], "ts": [last], "n": [late or n]})

    def handleExpiredTimer(self, key, timerValues, expiredTimerInfo) -> Iterator[pd.DataFrame]:
        last, n, _ = self.state.get()
        self.state.clear()
        yield pd.DataFrame({"obj": [key[0]], "kind": ["silent"], "ts": [last], "n": [n]})

    def close(self) -> None:
        pass


def last_seen(stream: DataFrame, silent_ms: int, lateness: str = "1 day") -> DataFrame:
    """obj, kind, ts, n: objects as they report, report late, or fall silent."""
    rows = timed(stream, lateness).select(F.col("user_id").alias("obj"), "ts")
    return rows.groupBy("obj").transformWithStateInPandas(LastSeen(silent_ms), LastSeen.SCHEMA, "update", "eventTime")


def run_available(frame: DataFrame, target, name: str, progress: str | None = None) -> None:
    """Drain what a streaming frame has into ``target`` (foreachBatch) and stop.  With a
    folder for its ``progress`` a later call goes on where this one stopped."""
    spark = frame.sparkSession
    query = frame.writeStream.foreachBatch(target).option("checkpointLocation", progress or f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}").trigger(availableNow=True).start()
    query.awaitTermination()
