"""Helpers shared by the operators: tables, cut points, ASCII case folding."""

from __future__ import annotations

import ctypes
import functools
import gc
import tempfile
import uuid
from collections.abc import Callable, Hashable, Iterator
from typing import TypeVar

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

UPPER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ"
LOWER = "abcdefghijklmnopqrstuvwxyz"

T = TypeVar("T")
_fallback: list[str] = []
_held: dict[Hashable, object] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share (``spark.checkpoint.dir``).

    Only where the cluster names none (tests, local mode) a temporary folder of
    this machine is made once per process.
    """
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if named:
        return named.rstrip("/")
    if not _fallback:
        _fallback.append("file://" + tempfile.mkdtemp(prefix="shared-"))
    return _fallback[0]


def cut(df: DataFrame, name: str, compression: str | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it again: lineage ends there,
    and a lost executor costs nothing that was written."""
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path, compression=compression)
    return spark.read.schema(df.schema).parquet(path)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def ascii_lower(c: Column) -> Column:
    """Lower-case A-Z and nothing else."""
    return F.translate(c, UPPER, LOWER)


def parts(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def held_by_crc(doc_id: Column, modulus: int, remainder: int) -> Column:
    """Whether crc32 of the id's text leaves ``remainder``."""
    return F.crc32(doc_id.cast("string").cast("binary")) % modulus == remainder


def held(key: Hashable, make: Callable[[], T]) -> T:
    """What a worker process keeps from task to task.  It is one thing at a time: a
    worker that goes on with another operator or model lets go of the one before."""
    if key not in _held:
        _held.clear()
        _held[key] = make()
    return _held[key]


def let_go() -> None:
    """Give freed memory of this process back to the system, which neither Arrow's pool
    nor the C library does by itself."""
    import pyarrow

    pyarrow.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (OSError, AttributeError):
        pass  # another C library


def drop_held() -> None:
    if _held:
        _held.clear()
        gc.collect()
        let_go()


def lean(run: Callable[[Iterator], Iterator]) -> Callable[[Iterator], Iterator]:
    """``run`` for tasks of an operator that holds nothing from task to task: its worker
    drops what an operator before it held, and keeps no freed memory behind it."""

    @functools.wraps(run)
    def task(batches: Iterator) -> Iterator:
        drop_held()
        try:
            yield from run(batches)
        finally:
            let_go()

    return task


#: Bytes of rows that go to a Python worker at once.
BATCH_BYTES = 4 << 20


def bounded_batches(spark: SparkSession) -> None:
    """Lower the session's bound on the bytes of an Arrow batch, where it is higher: whole
    texts are long, and both sides hold several copies of a batch."""
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    now = spark.conf.get(name, str(1 << 30)).lower()
    if not now.rstrip("b").isdigit() or int(now.rstrip("b")) > BATCH_BYTES:
        spark.conf.set(name, BATCH_BYTES)
