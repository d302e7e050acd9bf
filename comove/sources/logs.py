"""Position logs in other formats, a replaying data source, and sinks."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition, SimpleDataSourceStreamReader

from comove.sources.positions import POS


def read(spark: SparkSession, path: str, kind: str = "parquet") -> DataFrame:
    """A log of positions (parquet, csv, json, orc, or text lines "snap,obj,x,y")."""
    if kind == "text":
        parts = F.split("value", ",")
        return spark.read.text(path).select(*[parts[i].cast(f.dataType).alias(f.name) for i, f in enumerate(POS.fields)])
    reader = spark.read.schema(POS)
    return reader.csv(path, header=True) if kind == "csv" else reader.format(kind).load(path)


def write(pos: DataFrame, path: str, kind: str = "parquet", bucket: int = 100) -> None:
    """Partitioned by ranges of snapshots, so that periods are pruned to folders."""
    out = pos.withColumn("snap_bucket", F.floor(F.col("snap") / bucket).cast("int")).repartition("snap_bucket").write.mode("overwrite")
    out = out.partitionBy("snap_bucket")
    out.csv(path, header=True) if kind == "csv" else out.format(kind).save(path)


def within(pos: DataFrame, box: tuple[int, int, int, int] | None = None, ids: list[int] | None = None, snaps: tuple[int, int] | None = None, bucket: int = 100) -> DataFrame:
    """Positions in a box (x1, y1, x2, y2), of some objects, in a period.  Plain
    comparisons, which reach the Parquet scan; a table that ``write`` has partitioned
    also drops the folders of other periods."""
    if box is not None:
        pos = pos.where(F.col("x").between(box[0], box[2]) & F.col("y").between(box[1], box[3]))
    if ids is not None:
        pos = pos.where(F.col("obj").isin(ids))
    if snaps is not None:
        pos = pos.where(F.col("snap").between(*snaps))
        if "snap_bucket" in pos.columns:
            pos = pos.where(F.col("snap_bucket").between(snaps[0] // bucket, snaps[1] // bucket))
    return pos


def without_noise(pos: DataFrame, clu: DataFrame) -> DataFrame:
    """Positions of clustered objects."""
    return pos.join(clu.select("snap", "obj"), ["snap", "obj"], "left_semi")


def bounds(pos: DataFrame, clu: DataFrame) -> DataFrame:
    """snap, cid, x1, y1, x2, y2, objects: the bounding box of every cluster."""
    return pos.join(clu, ["snap", "obj"]).groupBy("snap", "cid").agg(F.min("x").alias("x1"), F.min("y").alias("y1"), F.max("x").alias("x2"), F.max("y").alias("y2"), F.count(F.lit(1)).alias("objects"))


class ReplaySource(DataSource):
    """``spark.read`` / ``readStream`` format "positions": teams walking in a line, a
    snapshot for each partition or micro-batch.  Options: objects, snapshots, team."""

    @classmethod
    def name(cls) -> str:
        return "positions"

    def schema(self) -> str:
        return "snap int, obj long, x long, y long"

    def _numbers(self) -> tuple[int, int, int]:
        return tuple(int(self.options.get(k, v)) for k, v in (("objects", 40), ("snapshots", 10), ("team", 5)))

    def reader(self, schema) -> DataSourceReader:
        return _Reader(*self._numbers())

    def simpleStreamReader(self, schema) -> SimpleDataSourceStreamReader:
        return _Stream(*self._numbers())


def _snapshot(snap: int, objects: int, team: int) -> Iterator[tuple]:
    for o in range(objects):
        yield snap, o, 1000 + snap * 50 + o % team * 5, 1000 + o // team * 300


class _Reader(DataSourceReader):
    def __init__(self, objects: int, snapshots: int, team: int):
        self.objects, self.snapshots, self.team = objects, snapshots, team

    def partitions(self) -> list[InputPartition]:
        return [InputPartition(s) for s in range(self.snapshots)]

    def read(self, partition: InputPartition) -> Iterator[tuple]:
        return _snapshot(partition.value, self.objects, self.team)


class _Stream(SimpleDataSourceStreamReader):
    def __init__(self, objects: int, snapshots: int, team: int):
        self.objects, self.snapshots, self.team = objects, snapshots, team

    def initialOffset(self) -> dict:
        return {"snap": 0}

    def read(self, start: dict) -> tuple[Iterator[tuple], dict]:
        snap = start["snap"]
        if snap >= self.snapshots:
            return iter(()), start
        return _snapshot(snap, self.objects, self.team), {"snap": snap + 1}

    def readBetweenOffsets(self, start: dict, end: dict) -> Iterator[tuple]:
        return (row for s in range(start["snap"], end["snap"]) for row in _snapshot(s, self.objects, self.team))
