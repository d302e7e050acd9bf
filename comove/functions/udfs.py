"""User-defined functions: only what built-in ones cannot express."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, IntegerType, LongType, StructField, StructType


@F.pandas_udf(DoubleType())
def jaccard(a: pd.Series, b: pd.Series) -> pd.Series:
    """Likeness of two member strings."""
    out = []
    for x, y in zip(a, b):
        p, q = set((x or "").split(",")), set((y or "").split(","))
        out.append(len(p & q) / len(p | q))
    return pd.Series(out)


@F.pandas_udf(DoubleType())
def enclosing_radius(x: pd.Series, y: pd.Series) -> float:
    """Aggregate: distance of the farthest point from the centroid."""
    return float(np.sqrt(((x - x.mean()) ** 2 + (y - y.mean()) ** 2).max()))


@F.udtf(returnType=StructType([StructField("member", LongType()), StructField("position", IntegerType())]))
class MembersOf:
    """Table function: the members of a group, one row each."""

    def eval(self, members: str) -> Iterator[tuple[int, int]]:
        for i, m in enumerate((members or "").split(",")):
            if m:
                yield int(m), i


def register(spark: SparkSession) -> None:
    """SQL names: jaccard, enclosing_radius, members_of, sq_dist."""
    spark.udf.register("jaccard", jaccard)
    spark.udf.register("enclosing_radius", enclosing_radius)
    spark.udtf.register("members_of", MembersOf)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION sq_dist(ax BIGINT, ay BIGINT, bx BIGINT, by BIGINT) RETURNS BIGINT RETURN (ax - bx) * (ax - bx) + (ay - by) * (ay - by)")
