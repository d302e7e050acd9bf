"""Content-defined chunk fingerprints.

A gear hash rolls over the UTF-8 bytes; a chunk ends where the hash has zero
bits under a mask.  Chunks shorter than the aim need more zero bits than longer
ones (normalised boundaries), so lengths gather around the aim, and an edit moves
only the boundaries near it.  A fingerprint is the set of chunk digests with the
bytes each stands for; likeness is the share of one fingerprint's bytes that the
other contains.

The rolling hash of all places is computed in five doublings over whole arrays,
not by a loop over bytes.

Cases: null text is empty and has an empty fingerprint; two empty fingerprints
are alike (1), an empty and another one are not (0); repeated chunks count with
all their bytes; equal texts have equal fingerprints; null ids come after all
others; rows that repeat an id, null or not, or are equal, each follow one another
and keep a row; a single document is its own successor; an empty table gives no
row; other columns play no part.
"""

from __future__ import annotations

import hashlib
from bisect import bisect_left
from collections.abc import Iterator

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.llm.common import bounded_batches, parts

#: The hash sees this many bytes, so no chunk is shorter.
SIGHT = 32
LEAST, AIM, MOST = 32, 64, 256
#: Zero bits asked before and after the aim.
HARD, EASY = 8, 4
DIGITS = 11
BYTES_AT_ONCE = 1 << 18


def _gear() -> np.ndarray:
    out = []
    for b in range(256):
        out.append(int.from_bytes(hashlib.blake2b(bytes([b]), digest_size=4, key=b"gear").digest(), "big"))
    return np.array(out, np.uint32)


GEAR = _gear()


def rolled(data: np.ndarray) -> np.ndarray:
    """Gear hash at every byte: each older byte counts one bit further left."""
    h = GEAR[data]
    span = 1
    while span < SIGHT:
        older = np.zeros_like(h)
        older[span:] = h[:-span] << np.uint32(span)
        h = h + older
        span *= 2
    return h


def ends_of(hard: list[int], easy: list[int], begin: int, end: int) -> list[int]:
    """Chunk ends in data[begin:end], given the places that pass each mask."""
    out = []
    at = begin
    while end - at > LEAST:
        to = min(end, at + MOST)
        middle = min(to, at + AIM)
        i = bisect_left(hard, at + LEAST)
        if i < len(hard) and hard[i] < middle:
            at = hard[i] + 1
        else:
            i = bisect_left(easy, middle)
            at = easy[i] + 1 if i < len(easy) and easy[i] < to else to
        out.append(at)
    if at < end:
        out.append(end)
    return out


def fingerprints(texts: list[str]) -> list[dict[str, int]]:
    """Chunk digest -> bytes that it stands for, for each text."""
    out: list[dict[str, int]] = []
    at = 0
    while at < len(texts):
        group: list[bytes] = []
        size = 0
        while at < len(texts) and (not group or size < BYTES_AT_ONCE):
            group.append(texts[at].encode())
            size += len(group[-1])
            at += 1
        data = b"".join(group)
        # a chunk is at least SIGHT bytes, so no boundary sees another text's bytes
        top = rolled(np.frombuffer(data, np.uint8)) if data else np.zeros(0, np.uint32)
        easy_at = np.flatnonzero(top >> np.uint32(32 - EASY) == 0)
        hard_at = easy_at[top[easy_at] >> np.uint32(32 - HARD) == 0].tolist()
        easy = easy_at.tolist()
        begin = 0
        for g in group:
            end = begin + len(g)
            chunks: dict[str, int] = {}
            last = begin
            for e in ends_of(hard_at, easy, begin, end):
                key = xxhash.xxh64_hexdigest(data[last:e])[:DIGITS]
                chunks[key] = chunks.get(key, 0) + e - last
                last = e
            out.append(chunks)
            begin = end
    return out


def to_text(chunks: dict[str, int]) -> str:
    """Digests in order, each with its bytes."""
    return " ".join(f"{k}:{n:x}" for k, n in sorted(chunks.items()))


def likeness(own: dict[str, int], other: dict[str, int]) -> float:
    """Share of ``own`` bytes whose chunks ``other`` has too."""
    total = sum(own.values())
    if not total:
        return float(not other)
    return min(1.0, sum(min(n, other[k]) for k, n in own.items() if k in other) / total)


def edited(text: str, after: str) -> str:
    """The last third replaced by as many code points of the next text."""
    cut = len(text) // 3
    return text[: len(text) - cut] + after[:cut]


def in_turn(docs: DataFrame) -> DataFrame:
    """doc_id, text, spot (hash of the text), run: documents dealt into runs of
    descending (doc_id, spot), null ids last.

    Runs are cut at quantiles of all ids.  An id that covers several quantiles, and
    the null id by its share, is cut further at even places of the hash range.
    """
    spark = docs.sparkSession
    docs = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text")).withColumn("spot", F.xxhash64("text"))
    runs = max(1, parts(spark))
    got = docs.agg(F.percentile_approx("doc_id", [i / runs for i in range(1, runs)] or [0.5], 100_000).alias("at"), F.count(F.lit(1)).alias("n"), F.count("doc_id").alias("known")).first()
    even = lambda r: np.array([-(1 << 63) + (k << 64) // r for k in range(1, r)], np.int64)  # noqa: E731  # cuts of the hash range into r parts
    values, times = np.unique(np.array((got.at or []) if runs > 1 else [], np.int64), return_counts=True)
    # runs of null ids come first, then those up to each value
    nulls = even(max(1, round(runs * (got.n - got.known) / max(1, got.n))))
    heavy = {int(v): even(int(r)) for v, r in zip(values, times) if r > 1}
    first = (len(nulls) + 1) * (got.known < got.n) + np.concatenate([[0], np.cumsum(times)])

    @F.pandas_udf("int")
    def run_of(ids: pd.Series, known: pd.Series, spots: pd.Series) -> pd.Series:
        ids, spots = ids.to_numpy(np.int64), spots.to_numpy(np.int64)
        out = first[np.searchsorted(values, ids)]
        for v, cuts in heavy.items():
            own = ids == v
            out[own] += np.searchsorted(cuts, spots[own], "right")
        return pd.Series(np.where(known.to_numpy(bool), out, np.searchsorted(nulls, spots, "right")).astype(np.int32))

    return docs.withColumn("run", run_of(F.coalesce("doc_id", F.lit(0)).cast("long"), F.col("doc_id").isNotNull(), "spot"))


def successors(docs: DataFrame) -> DataFrame:
    """The same rows with guests (column guest): the first row of every run also
    follows the last one of the run before, so that each document's successor
    stands in its own run; the run of the smallest ids ends with the first row of all."""
    dealt = in_turn(docs)
    heads = dealt.groupBy("run").agg(F.max(F.struct(F.col("doc_id").isNotNull().alias("known"), "doc_id", "spot")).alias("head"))
    listed = sorted(heads.collect(), key=lambda r: r.run)  # one row a run, about as many runs as partitions
    if not listed:
        return dealt.withColumn("guest", F.lit(False))
    # the head of run i follows the last document of the next higher run; the highest head follows the smallest id
    pairs = [(r.head.doc_id, r.head.spot, listed[(i + 1) % len(listed)].run) for i, r in enumerate(listed)]
    to = F.broadcast(docs.sparkSession.createDataFrame(pairs, "head_id long, head_spot long, to_run int"))
    first = dealt.join(to, F.col("doc_id").eqNullSafe(F.col("head_id")) & (F.col("spot") == F.col("head_spot"))).groupBy("to_run").agg(F.max(F.struct("text", "doc_id", "spot")).alias("s"))
    guests = first.select("s.doc_id", "s.text", "s.spot", F.col("to_run").alias("run"), F.lit(True).alias("guest"))
    return dealt.withColumn("guest", F.lit(False)).unionByName(guests)


def fingerprint_documents(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint,
    near_edited, near_next.

    Order is by descending doc_id (rows that repeat one: by descending hash of the
    text); null ids stand last.
    """
    bounded_batches(docs.sparkSession)
    kind = dict(docs.dtypes)["doc_id"]
    rows = successors(docs)
    n = parts(docs.sparkSession)
    # guests stand behind the run's last row
    rows = rows.repartitionById(n, F.col("run") % n).sortWithinPartitions("run", "guest", F.col("doc_id").desc_nulls_last(), F.col("spot").desc(), F.col("text").desc())
    sent = rows.select(F.coalesce("doc_id", F.lit(0).cast(kind)).alias("doc_id"), F.col("doc_id").isNotNull().alias("known"), "text", "run", "guest")

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        kept: list[tuple] = []

        def told(rows: list[tuple]) -> pd.DataFrame:
            """All but the last row; a row's successor is the next one."""
            prints = fingerprints([r[2] for r in rows])
            own = [(i, rows[i], rows[i + 1]) for i in range(len(rows) - 1) if not rows[i][4] and rows[i][3] == rows[i + 1][3]]
            changed = [edited(r[2], s[2]) for _, r, s in own]
            other = fingerprints(changed)
            return pd.DataFrame({
                "doc_id": [r[0] for _, r, _ in own],
                "known": [r[1] for _, r, _ in own],
                "n_chars": [len(r[2]) for _, r, _ in own],
                "edited_sha256": [hashlib.sha256(t.encode()).hexdigest() for t in changed],
                "fingerprint": [to_text(prints[i]) for i, _, _ in own],
                "edited_fingerprint": [to_text(p) for p in other],
                "near_edited": [likeness(prints[i], p) for (i, _, _), p in zip(own, other)],
                "near_next": [likeness(prints[i], prints[i + 1]) for i, _, _ in own],
            })

        for pdf in batches:
            for at in range(0, len(pdf), 500):
                part = pdf.iloc[at : at + 500]
                kept += zip(part["doc_id"].tolist(), part["known"].tolist(), part["text"], part["run"], part["guest"])
                if len(kept) > 1:
                    yield told(kept)
                    kept = kept[-1:]

    made = sent.mapInPandas(run, f"doc_id {kind}, known boolean, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")
    return made.withColumn("doc_id", F.when(F.col("known"), F.col("doc_id"))).drop("known")
