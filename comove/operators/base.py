"""Cut points, components per snapshot, and member strings."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_fallback: list[str] = []
#: Edges up to this many (about 50 MB) are joined to components in one task.
ONE_TASK = 1_000_000


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; a temporary one only where none is named."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not _fallback:
        _fallback.append("file://" + tempfile.mkdtemp(prefix="comove-"))
    return _fallback[0]


def cut(df: DataFrame, name: str = "cut") -> DataFrame:
    """Write and read again, so that lineage ends and lost executors cost nothing."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def members(obj: str = "obj") -> Column:
    """Aggregate: the group's object ids, ascending, joined by commas."""
    return F.array_join(F.transform(F.array_sort(F.collect_set(obj)), lambda o: o.cast("string")), ",")


def joined(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The smallest place connected to each of ``n`` places by the pairs (i, j)."""
    low = np.arange(n)
    while len(i):
        a, b = low[i], low[j]
        apart = a != b
        if not apart.any():
            break
        i, j, a, b = i[apart], j[apart], a[apart], b[apart]
        least = np.minimum(a, b)
        np.minimum.at(low, a, least)
        np.minimum.at(low, b, least)
        while (low[low] != low).any():
            low = low[low]
    return low


def components(edges: DataFrame, by: list[str], one_task: int | None = None) -> DataFrame:
    """``by`` columns, node, label: the smallest node connected to each node of
    ``edges`` (``by``, a, b; long), within equal ``by`` values.

    Few edges (``one_task`` at most) are joined as arrays in one task.  Otherwise two
    star operations alternate until nothing changes; rounds grow with the
    logarithm of the longest chain.
    """
    now = cut(edges.where("a <> b").select(*by, F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).distinct(), "edges")
    if now.count() <= (ONE_TASK if one_task is None else one_task):
        return _components_at_once(now, by)
    mark = None
    while True:
        both = now.unionByName(now.select(*by, F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy(*by, "u").agg(F.least(F.min("v"), F.col("u")).alias("m"))
        large = both.where("v > u").join(low, [*by, "u"]).select(*by, F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
        low = large.groupBy(*by, "u").agg(F.min("v").alias("m"))
        tied = large.join(low, [*by, "u"])
        small = tied.where("v <> m").select(*by, F.col("v").alias("u"), F.col("m").alias("v"))
        now = cut(small.unionByName(low.select(*by, "u", F.col("m").alias("v"))).where("u <> v").distinct(), "edges")
        state = now.agg(F.count(F.lit(1)), F.sum(F.xxhash64(*by, "u", "v").cast("decimal(38,0)"))).first()
        if state == mark:
            break
        mark = state
    heads = now.select(*by, F.col("v").alias("node"), F.col("v").alias("label")).distinct()
    return now.select(*by, F.col("u").alias("node"), F.col("v").alias("label")).unionByName(heads)


def forest(edges: DataFrame, by: list[str]) -> DataFrame:
    """``by``, a, b: few edges with the components of ``edges``; every partition keeps, for
    each of its nodes, one edge to the smallest node that it chains it to."""
    kinds = dict(edges.dtypes)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        held, size = [], 0
        for pdf in batches:
            held.append(pdf)
            size += len(pdf)
            if size >= 1 << 20:
                held = [_chained(held, by)]
                size = 0
        if held:
            yield _chained(held, by)

    return edges.select(*by, "a", "b").mapInPandas(run, ", ".join([*(f"{c} {kinds[c]}" for c in by), "a long", "b long"]))


def _chained(held: list[pd.DataFrame], by: list[str]) -> pd.DataFrame:
    rows = pd.concat(held, ignore_index=True)
    ends = pd.concat([rows[[*by, c]].rename(columns={c: "node"}) for c in "ab"], ignore_index=True)
    code = ends.groupby([*by, "node"], sort=True).ngroup().to_numpy()
    nodes = ends.iloc[np.unique(code, return_index=True)[1]]
    low = joined(len(nodes), code[: len(rows)], code[len(rows) :])
    label = nodes["node"].to_numpy()[low]
    out = nodes.rename(columns={"node": "a"}).assign(b=label)
    return out[out["a"] != out["b"]]


def _components_at_once(edges: DataFrame, by: list[str]) -> DataFrame:
    kinds = dict(edges.dtypes)

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        every = [pdf for pdf in batches if len(pdf)]
        if not every:
            return
        rows = pd.concat(every, ignore_index=True)
        ends = pd.concat([rows[[*by, c]].rename(columns={c: "node"}) for c in "uv"], ignore_index=True)
        code = ends.groupby([*by, "node"], sort=True).ngroup().to_numpy()  # ascending by node within ``by``
        nodes = ends.drop_duplicates().sort_values([*by, "node"], ignore_index=True)
        low = joined(len(nodes), code[: len(rows)], code[len(rows) :])
        yield nodes.assign(label=nodes["node"].to_numpy()[low])

    return edges.coalesce(1).mapInPandas(run, ", ".join([*(f"{c} {kinds[c]}" for c in by), "node long", "label long"]))
