"""Training-order materialisation of token sequences.

Texts become sequences of ``LENGTH`` token ids (public vocabulary, an end token
behind each text, the last sequence padded).  Sequences are numbered without
gaps: tasks number their own from 0, and the totals of the tasks before are
added.  A keyed Feistel permutation of the smallest even power of two that holds
all numbers, walked until it falls inside, gives every sequence its slot in the
training order; no shuffle of the order itself is ever computed.

A shard holds ``SHARD`` consecutive slots as records of one fixed stride, so slot
s lies in shard s // SHARD at byte (s % SHARD) * stride, and a reader resumes at
any slot by opening one shard.  Executors share no file system but Spark's, so a
shard is a row (shard, records, body) of a table in the shared folder whose body
is the flat fixed-stride bytes (the table's pages are compressed); ``records`` reads the shards from a slot on and no
others.  ``export`` writes the same bytes as files where a common folder exists.

Cases: null text is empty and consists of the end token; a null id keeps its
sequences, whose records are marked and read back with a null id; an empty table
gives no shard; repeated rows are sequences of their own; a very long text is as
many sequences as it takes; other columns play no part.
"""

from __future__ import annotations

import base64
import os
import zlib
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.llm.bpe import vocabulary_path
from comove.llm.common import bounded_batches, cut, parts

LENGTH, SHARD = 512, 4096
END = 50256
RECORD = np.dtype([("doc_id", "<i8"), ("number", "<i4"), ("tokens", "<i4"), ("known", "<i4"), ("ids", "<u2", (LENGTH,))])
STRIDE = RECORD.itemsize
KEY, TURNS = 0x5EED, 6


def _scramble(x: np.ndarray, key: int) -> np.ndarray:
    x = (x ^ np.uint64(key)) * np.uint64(0x9E3779B97F4A7C15)
    x = (x ^ (x >> np.uint64(29))) * np.uint64(0xBF58476D1CE4E5B9)
    return x ^ (x >> np.uint64(32))


def permute(numbers: np.ndarray, total: int, key: int = KEY, back: bool = False) -> np.ndarray:
    """The keyed permutation of 0 .. total - 1 (or its inverse)."""
    half = max(1, -(-max(1, (total - 1).bit_length()) // 2))
    mask, shift = np.uint64((1 << half) - 1), np.uint64(half)
    keys = [(key * 0x2545F4914F6CDD1D + i * 0x9E3779B9) & (2**64 - 1) for i in range(TURNS)]

    def once(x: np.ndarray) -> np.ndarray:
        left, right = x >> shift, x & mask
        for k in reversed(keys) if back else keys:
            if back:
                left, right = right ^ (_scramble(left, k) & mask), left
            else:
                left, right = right, left ^ (_scramble(right, k) & mask)
        return (left << shift) | right

    out = once(numbers.astype(np.uint64))
    while (outside := np.flatnonzero(out >= total)).size:  # at most a few: the domain is under four times the total
        out[outside] = once(out[outside])
    return out.astype(np.int64)


class Encoder:
    """Token ids by the public byte-level vocabulary."""

    def __init__(self, path: str):
        from comove import _tokenizer_assets
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.encoding = tiktoken.Encoding("byte-level", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})

    def __call__(self, text: str) -> np.ndarray:
        ids = self.encoding.encode_to_numpy(text, disallowed_special=())  # there are no special tokens
        return np.append(ids, END).astype("<u2")


def tokenised(docs: DataFrame, path: str) -> DataFrame:
    """doc_id (0 if null), known (whether it is not), task, start (sequences of
    this task before), sequences, body."""

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encode, squeeze = Encoder(path), zstandard.ZstdCompressor(level=3)
        task, start = TaskContext.get().partitionId(), 0
        for pdf in batches:
            for at in range(0, len(pdf), 500):
                part = pdf.iloc[at : at + 500]
                ids = [encode(t) for t in part["text"]]
                n = np.array([-(-len(i) // LENGTH) for i in ids], np.int64)
                yield pd.DataFrame({
                    "doc_id": part["doc_id"].to_numpy(), "known": part["known"].to_numpy(), "task": task, "start": start + np.cumsum(n) - n, "sequences": n,
                    "body": [squeeze.compress(i.tobytes()) for i in ids],
                })
                start += int(n.sum())

    rows = docs.select(F.coalesce("doc_id", F.lit(0)).cast("long").alias("doc_id"), F.col("doc_id").isNotNull().alias("known"), F.coalesce("text", F.lit("")).alias("text"))
    return cut(rows.mapInPandas(run, "doc_id long, known boolean, task int, start long, sequences long, body binary"), "tokenised")


def dealt(placed: DataFrame, n: int) -> DataFrame:
    """Rows in ``n`` partitions by shard.  Shards are equally full and numbered without
    gaps, so their numbers deal them evenly; a partition by range would run the placing
    twice, once to find its bounds."""
    return placed.repartitionById(n, (F.col("shard") % n).cast("int"))


def materialise(docs: DataFrame, key: int = KEY, path: str | None = None) -> DataFrame:
    """Write all shards; returns their table (shard, records, body)."""
    spark = docs.sparkSession
    bounded_batches(spark)
    path = path or vocabulary_path("byte_bpe_50k.tiktoken")
    rows = tokenised(docs, path)
    # one row a task
    totals = rows.groupBy("task").agg(F.max(F.col("start") + F.col("sequences")).alias("n")).toPandas().sort_values("task")
    total = int(totals["n"].sum())
    before = dict(zip(totals["task"].tolist(), (totals["n"].cumsum() - totals["n"]).tolist()))
    held = spark.sparkContext.broadcast(before)

    def place(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        squeeze, loosen = zstandard.ZstdCompressor(level=3), zstandard.ZstdDecompressor()
        for pdf in batches:
            for at in range(0, len(pdf), 500):
                out: dict[str, list] = {"number": [], "doc_id": [], "known": [], "seq_no": [], "body": []}
                for doc_id, known, task, start, body in zip(*(pdf[c].iloc[at : at + 500] for c in ("doc_id", "known", "task", "start", "body"))):
                    ids = np.frombuffer(loosen.decompress(body), "<u2")
                    for k in range(-(-len(ids) // LENGTH)):
                        out["number"].append(held.value[task] + start + k)
                        out["doc_id"].append(doc_id)
                        out["known"].append(known)
                        out["seq_no"].append(k)
                        out["body"].append(squeeze.compress(ids[k * LENGTH : (k + 1) * LENGTH].tobytes()))
                slot = permute(np.array(out.pop("number"), np.int64), total, key)
                yield pd.DataFrame({"slot": slot, "shard": slot // SHARD} | out)

    placed = rows.mapInPandas(place, "slot long, shard long, doc_id long, known boolean, seq_no int, body binary")
    n = max(1, min(parts(spark), -(-total // SHARD)))
    placed = dealt(placed, n).sortWithinPartitions("slot")

    def write(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        loosen = zstandard.ZstdDecompressor()
        block, filled, shard = np.zeros(SHARD, RECORD), 0, -1

        def closed() -> pd.DataFrame:
            return pd.DataFrame({"shard": [shard], "records": [filled], "body": [block[:filled].tobytes()]})

        for pdf in batches:
            for slot, doc_id, known, seq_no, body in zip(pdf["slot"], pdf["doc_id"], pdf["known"], pdf["seq_no"], pdf["body"]):
                if slot // SHARD != shard:
                    if filled:
                        yield closed()
                    shard, filled = slot // SHARD, 0
                    block[:] = 0
                if slot % SHARD != filled:
                    raise ValueError(f"slot {slot} follows {shard * SHARD + filled - 1}")
                ids = np.frombuffer(loosen.decompress(body), "<u2")
                one = block[filled]
                one["doc_id"], one["known"], one["number"], one["tokens"] = doc_id, known, seq_no, len(ids)
                one["ids"][: len(ids)] = ids
                filled += 1
        if filled:
            yield closed()

    return cut(placed.mapInPandas(write, "shard long, records int, body binary"), "shards", "zstd")


def records(shards: DataFrame, first_slot: int = 0) -> DataFrame:
    """slot, shard, offset, doc_id, seq_no, n_tokens, ids_crc32 from a slot on."""

    schema = pa.schema([("slot", pa.int64()), ("shard", pa.int64()), ("offset", pa.int64()), ("doc_id", pa.int64()), ("seq_no", pa.int32()), ("n_tokens", pa.int32()), ("ids_crc32", pa.int64())])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for shard, body in zip(batch.column("shard").to_pylist(), batch.column("body")):
                skip = max(0, first_slot - shard * SHARD)
                some = np.frombuffer(body.as_buffer(), RECORD)[skip:]
                at = np.arange(skip, skip + len(some))
                crcs = [zlib.crc32(i[:n].tobytes()) for i, n in zip(some["ids"], some["tokens"])]
                columns = [shard * SHARD + at, np.full(len(at), shard), at * STRIDE, pa.array(some["doc_id"].astype(np.int64), mask=some["known"] == 0), some["number"].astype(np.int32), some["tokens"].astype(np.int32), crcs]
                yield pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema)], schema=schema)

    return shards.where(F.col("shard") >= first_slot // SHARD).select("shard", "body").mapInArrow(run, "slot long, shard long, offset long, doc_id long, seq_no int, n_tokens int, ids_crc32 long")


def export(shards: DataFrame, folder: str) -> None:
    """Flat files of fixed stride, in a folder that every executor can write to."""

    def put(rows) -> None:
        os.makedirs(folder, exist_ok=True)
        for r in rows:
            part = f"{folder}/.{r['shard']}.{TaskContext.get().taskAttemptId()}"
            with open(part, "wb") as f:
                f.write(r["body"])
            os.replace(part, f"{folder}/shard-{r['shard']:08d}.bin")

    shards.foreachPartition(put)


def resume(folder: str, slot: int) -> Iterator[tuple[int, int, np.ndarray]]:
    """(slot, doc_id or None, ids) in training order from a slot on, one seek and then in a row."""
    while os.path.exists(name := f"{folder}/shard-{slot // SHARD:08d}.bin"):
        with open(name, "rb") as f:
            f.seek(slot % SHARD * STRIDE)
            rows = np.frombuffer(f.read(), RECORD)
        if not len(rows):
            return
        for r in rows:
            yield slot, int(r["doc_id"]) if r["known"] else None, r["ids"][: r["tokens"]]
            slot += 1
