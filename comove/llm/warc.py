"""Dictionary-compressed web archives.

An archive is one ``.warc.zst`` byte stream: a skippable frame that holds its
Zstandard dictionary, then a frame for each record, so that any record can be
read alone with the dictionary.  The dictionary is built from records of the
archive itself.  Records with a payload seen elsewhere are revisits that refer
to the one response.

Executors share no local folder, so archives are rows (name, content) of a table
in the shared folder, written by Spark's own writer; ``export`` turns rows into
files where a common file system exists, and both forms are read alike.

Cases: null html is an empty payload; null urls are written as an empty target;
control characters in urls are percent-encoded; rows that repeat a page_id get a
record each; of rows that repeat the response's page_id all are responses; a null
page_id is written as a record without a page number and read back as null, is the
smallest of all ids, and among rows of equal payload is a response only if all are
null; empty tables give no archive; other columns play no part.
"""

from __future__ import annotations

import base64
import hashlib
import os
import struct
from collections.abc import Iterator

import pandas as pd
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from comove.llm.common import bounded_batches, cut

#: Frame number of an embedded dictionary, and the largest dictionary.
DICTIONARY_FRAME = 0x184D2A5D
DICTIONARY_BYTES = 64 << 10
#: Uncompressed bytes after which an archive is closed, and that its dictionary is built from.
ARCHIVE_BYTES, SAMPLE_BYTES = 8 << 20, 2 << 20
LEVEL = 3
DATE = "2024-01-01T00:00:00Z"


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def safe(url: str | None) -> str:
    return "".join(c if c > " " and c != "\x7f" else "".join(f"%{b:02X}" for b in c.encode()) for c in url or "")


def page_name(page_id: int | None) -> str:
    return f"<urn:page:{'' if page_id is None else page_id}>"


def record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One WARC/1.1 record; a revisit has the payload's digest and size only."""
    http = b"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: %d\r\n\r\n" % len(payload)
    block = http if refers_to is not None else http + payload
    kind = "response" if refers_to is None else "revisit"
    head = [
        "WARC/1.1", f"WARC-Type: {kind}", f"WARC-Record-ID: {page_name(page_id)}", f"WARC-Date: {DATE}", f"WARC-Target-URI: {safe(url)}",
        f"WARC-Payload-Digest: sha1:{digest}", "Content-Type: application/http; msgtype=response",
    ]
    if refers_to is not None:
        head += [f"WARC-Refers-To: {page_name(refers_to)}", "WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest"]
    head.append(f"Content-Length: {len(block)}")
    return "\r\n".join(head).encode() + b"\r\n\r\n" + block + b"\r\n\r\n"


def parse(raw: bytes) -> dict:
    """Page, type, size, digest, reference and payload of a record."""
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode().split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    size = int(http.rsplit(b"Content-Length: ", 1)[1])
    number = lambda s: int(n) if (n := s.removeprefix("<urn:page:").removesuffix(">")) else None
    kind = fields["WARC-Type"]
    if kind == "response":
        digest = base32_sha1(payload)
        if digest != fields["WARC-Payload-Digest"].removeprefix("sha1:") or len(payload) != size:
            raise ValueError(f"record {fields['WARC-Record-ID']} is damaged")
    else:
        digest = fields["WARC-Payload-Digest"].removeprefix("sha1:")
    refers = fields.get("WARC-Refers-To")
    return {"page_id": number(fields["WARC-Record-ID"]), "url": fields["WARC-Target-URI"], "payload_bytes": size, "payload_digest": digest, "record_type": kind, "refers_to": None if refers is None else number(refers), "payload": payload}


def dictionary(records: list[bytes]) -> bytes:
    """A trained dictionary; of records too few to train on, their own bytes."""
    samples, size = [], 0
    for r in records:
        if size >= SAMPLE_BYTES:
            break
        samples.append(r[: 64 << 10])
        size += len(samples[-1])
    try:
        return zstandard.train_dictionary(min(DICTIONARY_BYTES, max(1024, size // 10)), samples).as_bytes()
    except zstandard.ZstdError:
        return b"".join(samples)[: DICTIONARY_BYTES]


def pack(records: list[bytes]) -> bytes:
    """The archive of these records."""
    words = dictionary(records)
    own = zstandard.ZstdCompressor(level=LEVEL, dict_data=zstandard.ZstdCompressionDict(words), write_content_size=True)
    return b"".join([struct.pack("<II", DICTIONARY_FRAME, len(words)), words, *map(own.compress, records)])


def unpack(content: bytes) -> Iterator[bytes]:
    """The records of an archive, one after the other."""
    at, own = 0, zstandard.ZstdDecompressor()
    view = memoryview(content)
    while at < len(content):
        magic = struct.unpack_from("<I", content, at)[0]
        if magic & 0xFFFFFFF0 == 0x184D2A50:
            size = struct.unpack_from("<I", content, at + 4)[0]
            if magic == DICTIONARY_FRAME:
                own = zstandard.ZstdDecompressor(dict_data=zstandard.ZstdCompressionDict(bytes(view[at + 8 : at + 8 + size])))
            at += 8 + size
            continue
        one = own.decompressobj()
        # a frame's end shows only when read, so feed it in growing steps
        pieces, fed, step = [], at, 16 << 10
        while True:
            pieces.append(one.decompress(bytes(view[fed : fed + step])))
            fed += step
            if one.eof:
                break
            if fed >= len(content):
                raise ValueError("archive ends inside a record")
            step *= 2
        at = min(fed, len(content)) - len(one.unused_data)
        yield b"".join(pieces)


def marked(pages: DataFrame, least: int = 0) -> DataFrame:
    """page_id, url, html, refers_to: revisits get the page they refer to.

    Digests are grouped with partial maxima; only rows that revisit are joined.
    """
    rows = pages.select("page_id", "url", F.coalesce("html", F.lit("")).alias("html"))
    body = F.col("html").cast("binary")
    prints = rows.where(F.octet_length("html") >= least).select("page_id", F.sha1(body).alias("digest"), F.octet_length("html").alias("bytes"))
    groups = prints.groupBy("digest", "bytes").agg(F.max("page_id").alias("first"), F.count(F.lit(1)).alias("n")).where("n > 1").drop("n")
    again = prints.join(groups, ["digest", "bytes"]).where("first is not null and not page_id <=> first").select(F.col("page_id").alias("again"), "digest", "first").distinct()
    return rows.withColumn("digest", F.sha1(body)).join(again.withColumnRenamed("digest", "again_digest"), F.col("page_id").eqNullSafe(F.col("again")) & (F.col("digest") == F.col("again_digest")), "left").select("page_id", "url", "html", F.col("first").alias("refers_to"))


def write(pages: DataFrame, least: int = 0, archive_bytes: int = ARCHIVE_BYTES) -> DataFrame:
    """Write every page; returns the table of archives (name, records, content)."""
    bounded_batches(pages.sparkSession)
    rows = marked(pages, least)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        task, number = TaskContext.get().partitionId(), 0
        held: list[bytes] = []
        size = 0

        def closed() -> pa.RecordBatch:
            return pa.RecordBatch.from_pydict({"name": [f"pages-{task:06d}-{number:06d}.warc.zst"], "records": [len(held)], "content": [pack(held)]}, pa.schema([("name", pa.string()), ("records", pa.int64()), ("content", pa.binary())]))

        for batch in batches:
            for at in range(0, batch.num_rows, 500):
                part = batch.slice(at, 500).to_pydict()
                for page_id, url, html, refers in zip(part["page_id"], part["url"], part["html"], part["refers_to"]):
                    payload = html.encode()
                    held.append(record(page_id, url, payload, base32_sha1(payload), refers))
                    size += len(held[-1])
                    if size >= archive_bytes:
                        yield closed()
                        held, size, number = [], 0, number + 1
        if held:
            yield closed()

    return cut(rows.mapInArrow(run, "name string, records long, content binary"), "archives")


def read(archives: DataFrame, payloads: bool = False) -> DataFrame:
    """page_id, payload_bytes, payload_digest, record_type, refers_to of every record
    (with ``payloads`` also url and payload); responses are checked on the way."""
    names = ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to"] + ["url", "payload"] * payloads

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in batches:
            for content in pdf["content"]:
                got = [parse(r) for r in unpack(content)]
                out = {c: [g[c] for g in got] for c in names}
                yield pd.DataFrame({c: pd.array(v, "Int64") if c in ("page_id", "refers_to") else v for c, v in out.items()})

    return archives.select("content").mapInPandas(run, "page_id long, payload_bytes long, payload_digest string, record_type string, refers_to long" + ", url string, payload binary" * payloads)


def export(archives: DataFrame, folder: str) -> None:
    """Files of all archives in a folder that every executor can write to (a mounted
    file system).  Each file appears whole under its name or not at all."""

    def put(rows) -> None:
        os.makedirs(folder, exist_ok=True)
        for r in rows:
            part = f"{folder}/.{r['name']}.{TaskContext.get().taskAttemptId()}"
            with open(part, "wb") as f:
                f.write(r["content"])
            os.replace(part, f"{folder}/{r['name']}")

    archives.foreachPartition(put)


def files(spark, folder: str) -> DataFrame:
    """The archives in a folder, as a table that ``read`` takes."""
    found = spark.read.format("binaryFile").option("pathGlobFilter", "*.warc.zst").load(folder)
    return found.select(F.element_at(F.split("path", "/"), -1).alias("name"), "content")
