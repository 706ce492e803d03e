"""Deterministic sharded WARC writer and its reader.

Pages are dealt into shards by ranges of their id and sorted by range. The ranges come from a histogram of payload bytes
over the id range, whose heavy cells are divided again until each fits into a shard or holds a single id, so they depend
on the data alone, however the ids lie; a task holds neighbouring shards. Within a shard the records are sorted by
id, written as one gzip member each, and a new file begins when the compressed size reaches the limit. Headers,
record ids, lengths and digests are made anew from the payload. A file is written under a temporary name of the
attempt and renamed when complete, so that a repeated or speculative task replaces equal bytes by equal bytes; the
manifest lists the files that count, and readers open no others.

Of records with equal payloads of REVISIT_BYTES or more, the one with the smallest id is the response and the others
are revisits. Only (id, digest) pairs are shuffled to find that out; they meet the pages again in the sorted shard.

Defined cases: null html is the empty payload; a null id is the first of shard 0, has an empty id header, and is
never referred to (equal payloads without any id are all responses); rows that share the smallest id and the payload
are all responses; repeated rows give repeated records; an empty table gives no file and an empty manifest; extra
columns are ignored; a record of any size is held in memory once.
"""

from __future__ import annotations

import hashlib
import uuid
import zlib
from collections.abc import Callable, Iterator
from typing import Any

import numpy as np
import pandas as pd
import pyarrow as pa
from pyarrow import fs
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import fresh_path, stored

REVISIT_BYTES = 100
FILE_BYTES = 16 << 20
SHARD_BYTES = 32 << 20
#: Shards of more bytes are made where there would be more of them than this.
MAX_SHARDS = 1 << 16
#: Cells of a histogram, and of all that are made in one pass together.
HISTOGRAM, CELLS = 4096, 1 << 20
DATE = "2024-01-01T00:00:00Z"
LEVEL = 6

_SPACE = uuid.UUID("6ba7b811-9dad-11d1-80b4-00c04fd430c8")
MANIFEST = "shard int, part int, file string, records long, bytes long, first_id long, last_id long, sha256 string"
RECORD = "page_id long, url string, payload_bytes long, payload_digest string, record_type string, refers_to long"


def record_id(page_id: int | None, digest: str) -> str:
    return f"<urn:uuid:{uuid.uuid5(_SPACE, f'page/{page_id}/{digest}')}>"


def make_record(page_id: int | None, url: str | None, payload: bytes, refers_to: int | None) -> bytes:
    digest = hashlib.sha256(payload).hexdigest()
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http if refers_to is not None else http + payload
    head = {
        "WARC-Type": "response" if refers_to is None else "revisit",
        "WARC-Record-ID": record_id(page_id, digest),
        "WARC-Date": DATE,
        "WARC-Target-URI": (url or "").replace("\r", "%0D").replace("\n", "%0A"),
        "X-Page-ID": "" if page_id is None else str(page_id),
        "X-Payload-Length": str(len(payload)),
        "WARC-Payload-Digest": f"sha256:{digest}",
        "WARC-Block-Digest": f"sha256:{hashlib.sha256(block).hexdigest()}",
        "Content-Type": "application/http;msgtype=response",
        "Content-Length": str(len(block)),
    }
    if refers_to is not None:
        head |= {"WARC-Profile": "http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", "WARC-Refers-To": record_id(refers_to, digest), "X-Refers-To-Page-ID": str(refers_to)}
    return _framed(head, block)


def _framed(head: dict[str, str], block: bytes) -> bytes:
    return "".join(["WARC/1.1\r\n", *(f"{k}: {v}\r\n" for k, v in head.items()), "\r\n"]).encode() + block + b"\r\n\r\n"


def _member(record: bytes) -> bytes:
    z = zlib.compressobj(LEVEL, zlib.DEFLATED, 31)  # no time stamp in the header
    return z.compress(record) + z.flush()


def _info(name: str) -> bytes:
    body = b"software: probmatch\r\nformat: WARC File Format 1.1\r\n"
    return _framed({"WARC-Type": "warcinfo", "WARC-Record-ID": f"<urn:uuid:{uuid.uuid5(_SPACE, name)}>", "WARC-Date": DATE, "WARC-Filename": name, "Content-Type": "application/warc-fields", "Content-Length": str(len(body))}, body)


class _Roll:
    """The files of one shard, in order."""

    def __init__(self, folder: str, shard: int, limit: int):
        self.store, self.folder = fs.FileSystem.from_uri(folder)
        self.shard, self.limit, self.part, self.out = shard, limit, 0, None
        self.done: list[tuple] = []

    def add(self, page_id: int | None, record: bytes) -> None:
        data = _member(record)
        if self.out is not None and self.size + len(data) > self.limit and self.records:
            self.close()
        if self.out is None:
            self.name = f"shard-{self.shard:05d}-{self.part:05d}.warc.gz"
            self.temp = f"{self.folder}/_temporary/{uuid.uuid4().hex}-{self.name}"
            self.out, self.size, self.records, self.sum, self.first = self.store.open_output_stream(self.temp, compression=None), 0, 0, hashlib.sha256(), page_id
            self._put(_member(_info(self.name)))
        self._put(data)
        self.records += 1
        self.last = page_id

    def _put(self, data: bytes) -> None:
        self.out.write(data)
        self.sum.update(data)
        self.size += len(data)

    def close(self) -> None:
        if self.out is None:
            return
        self.out.close()
        self.store.move(self.temp, f"{self.folder}/{self.name}")
        self.done.append((self.shard, self.part, self.name, self.records, self.size, self.first, self.last, self.sum.hexdigest()))
        self.out, self.part = None, self.part + 1


def _cell_of(first: np.ndarray, last: np.ndarray, width: np.ndarray) -> Callable[[str], Column]:
    """(interval, cell in it) of an id; interval -1 where it lies in none."""

    @F.pandas_udf("i int, c int")
    def place(ids: pd.Series) -> pd.DataFrame:
        x = ids.to_numpy(np.int64)
        i = np.searchsorted(first, x, "right") - 1
        inside = (i >= 0) & (x <= last[i])
        # differences of longs, as unsigned ones, hold for the whole range
        c = (x.view(np.uint64) - first[i].view(np.uint64)) // width[i]
        return pd.DataFrame({"i": np.where(inside, i, -1).astype(np.int32), "c": np.where(inside, c, 0).astype(np.int32)})

    return place


def shard_starts(slim: DataFrame, shard_bytes: int) -> np.ndarray:
    """First ids of all shards but the first; from (page_id, n). Cells heavier than a shard get a histogram of their own."""
    low, high, total = slim.agg(F.min("page_id"), F.max("page_id"), F.sum("n")).first()
    if low is None:
        return np.empty(0, np.int64)
    limit = max(shard_bytes, -(-total // MAX_SHARDS))
    done: list[tuple[int, int]] = []
    heavy = [(low, high)]
    while heavy:
        cells = max(2, min(HISTOGRAM, CELLS // len(heavy)))
        first, last = np.array([a for a, _ in heavy], np.int64), np.array([b for _, b in heavy], np.int64)
        wide = [(b - a) // cells + 1 for a, b in heavy]
        place = _cell_of(first, last, np.array(wide, np.uint64))
        weight = slim.where("page_id IS NOT NULL").select(place("page_id").alias("at"), "n").where("at.i >= 0").groupBy("at.i", "at.c").agg(F.sum("n").alias("n")).collect()
        divided = []
        for r in weight:
            a = heavy[r.i][0] + r.c * wide[r.i]
            b = min(heavy[r.i][1], a + wide[r.i] - 1)
            if r.n > limit and b > a:
                divided.append((a, b))
            else:
                done.append((a, r.n))
        heavy = sorted(divided)
    starts, held = [], 0
    for a, n in sorted(done):
        if held and held + n > limit:
            starts.append(a)
            held = 0
        held += n
    return np.array(starts, np.int64)


def _shard_of(starts: np.ndarray) -> Callable[[str], Column]:
    @F.pandas_udf("int")
    def shard(ids: pd.Series) -> pd.Series:
        known = ids.notna().to_numpy()
        out = np.zeros(len(ids), np.int32)
        out[known] = np.searchsorted(starts, ids[known].to_numpy(np.int64), "right")
        return pd.Series(out)

    return shard


def write_warc(pages: DataFrame, folder: str | None = None, *, file_bytes: int = FILE_BYTES, shard_bytes: int = SHARD_BYTES) -> tuple[str, DataFrame]:
    """Write a record for each row of (page_id, url, html); the folder and its manifest."""
    spark = pages.sparkSession
    folder = folder or fresh_path(spark, "warc")
    store, root = fs.FileSystem.from_uri(folder)
    store.create_dir(f"{root}/_temporary")
    rows = pages.select(F.col("page_id").cast("long").alias("page_id"), F.col("url").cast("string").alias("url"), F.coalesce(F.col("html").cast("string"), F.lit("")).alias("html"))
    slim = stored(rows.select("page_id", F.octet_length("html").cast("long").alias("n"), F.sha2("html", 256).alias("digest")), "warc-digests")
    starts = shard_starts(slim, shard_bytes)
    shard_of = _shard_of(starts)
    equal = slim.where(F.col("n") >= REVISIT_BYTES)
    first = equal.groupBy("digest").agg(F.min("page_id").alias("first"), F.count(F.lit(1)).alias("c")).where("c > 1 AND first IS NOT NULL").select("digest", "first")
    again = equal.join(first, "digest").where(~F.col("page_id").eqNullSafe(F.col("first"))).select("page_id", "digest", "first").distinct()
    # Decisions (step 0) come before the pages (step 1) of their id; what a shard's sort brings together needs no further join.
    sent = rows.select(shard_of("page_id").alias("shard"), "page_id", F.lit(1).alias("step"), F.col("url").alias("x"), F.col("html").alias("y"), F.lit(None).cast("long").alias("first"))
    sent = sent.unionByName(again.select(shard_of("page_id").alias("shard"), "page_id", F.lit(0).alias("step"), F.col("digest").alias("x"), F.lit("").alias("y"), "first"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        roll: _Roll | None = None
        at: Any = object()
        known: dict[str, int] = {}
        for batch in batches:
            for s, page_id, step, x, y, ref in zip(*(batch.column(i) for i in range(6)), strict=True):
                s, page_id = s.as_py(), page_id.as_py()
                if roll is None or roll.shard != s:
                    if roll is not None:
                        roll.close()
                        yield _manifest(roll.done)
                    roll, at = _Roll(folder, s, file_bytes), object()
                if page_id != at:
                    at, known = page_id, {}
                if step.as_py() == 0:
                    known[x.as_py()] = ref.as_py()
                    continue
                payload = y.as_py().encode()
                refers_to = known.get(hashlib.sha256(payload).hexdigest()) if known else None
                roll.add(page_id, make_record(page_id, x.as_py(), payload, refers_to))
        if roll is not None:
            roll.close()
            yield _manifest(roll.done)

    made = sent.repartitionByRange(len(starts) + 1, "shard").sortWithinPartitions("shard", "page_id", "step", "x", "y").mapInArrow(run, MANIFEST)
    made.write.parquet(f"{folder}/manifest")
    return folder, spark.read.schema(MANIFEST).parquet(f"{folder}/manifest")


def _manifest(rows: list[tuple]) -> pa.RecordBatch:
    types = (pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string())
    names = [x.split()[0] for x in MANIFEST.split(", ")]
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(list(zip(*rows, strict=True)) or [()] * 8, types, strict=True)], names=names)


def members(stream: Any) -> Iterator[bytes]:
    """The decompressed gzip members of a stream, one at a time."""
    z, parts, rest = zlib.decompressobj(31), [], b""
    while True:
        data = rest or stream.read(1 << 20)
        rest = b""
        if not data:
            if parts:
                raise ValueError("the archive ends within a record")
            return
        parts.append(z.decompress(data))
        if z.eof:
            yield b"".join(parts)
            rest, z, parts = z.unused_data, zlib.decompressobj(31), []


def parse_record(record: bytes) -> tuple[dict[str, str], bytes]:
    head, _, rest = record.partition(b"\r\n\r\n")
    lines = head.decode().split("\r\n")
    if not lines[0].startswith("WARC/1."):
        raise ValueError(f"not a WARC record: {lines[0][:40]}")
    fields = dict(line.split(": ", 1) if ": " in line else (line.rstrip(":"), "") for line in lines[1:])
    return fields, rest[: int(fields["Content-Length"])]


def _number(x: str) -> int | None:
    return int(x) if x else None


def _read(record: bytes) -> tuple | None:
    fields, block = parse_record(record)
    kind = fields["WARC-Type"]
    if kind not in ("response", "revisit"):
        return None
    if fields["WARC-Block-Digest"] != f"sha256:{hashlib.sha256(block).hexdigest()}":
        raise ValueError(f"block digest of {fields['WARC-Record-ID']} does not agree")
    digest, size = fields["WARC-Payload-Digest"].removeprefix("sha256:"), int(fields["X-Payload-Length"])
    if kind == "response":
        payload = block.partition(b"\r\n\r\n")[2]
        if (hashlib.sha256(payload).hexdigest(), len(payload)) != (digest, size):
            raise ValueError(f"payload digest of {fields['WARC-Record-ID']} does not agree")
    return _number(fields["X-Page-ID"]), fields["WARC-Target-URI"], size, digest, kind, _number(fields.get("X-Refers-To-Page-ID", ""))


def read_warc(spark: SparkSession, folder: str) -> DataFrame:
    """The records of the files in the folder's manifest, digests checked; a file is streamed, a record held at a time."""
    types = (pa.int64(), pa.string(), pa.int64(), pa.string(), pa.string(), pa.int64())
    names = [x.split()[0] for x in RECORD.split(", ")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        store, root = fs.FileSystem.from_uri(folder)
        for batch in batches:
            for file in batch.column(0).to_pylist():
                rows: list[tuple] = []
                with store.open_input_stream(f"{root}/{file}", compression=None) as stream:
                    for record in members(stream):
                        if (row := _read(record)) is not None:
                            rows.append(row)
                        if len(rows) >= 5000:
                            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)
                            rows = []
                if rows:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*rows, strict=True), types, strict=True)], names=names)

    files = spark.read.schema(MANIFEST).parquet(f"{folder}/manifest").select("file")
    return files.repartition(spark.sparkContext.defaultParallelism * 4, "file").mapInArrow(run, RECORD)


def archive_report(pages: DataFrame) -> DataFrame:
    """Write the archives, then what a reader finds in them."""
    folder, _ = write_warc(pages)
    return read_warc(pages.sparkSession, folder).select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to")


ORACLE = """
WITH p AS (SELECT page_id, strlen(coalesce(html, ''))::BIGINT AS payload_bytes, sha256(coalesce(html, '')) AS payload_digest FROM pages),
f AS (SELECT *, min(page_id) OVER (PARTITION BY payload_digest) AS first FROM p)
SELECT page_id, payload_bytes, payload_digest, CASE WHEN payload_bytes >= 100 AND page_id <> first THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN payload_bytes >= 100 AND page_id <> first THEN first END AS refers_to FROM f
"""
