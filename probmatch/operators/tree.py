"""Shape of the signature directory of texts whose postings aren't stored.

The directory has nearly as many leaves as there are postings, many times the disk of the texts. Few postings share their gram
and first tags with another one, and one that doesn't is a list of its own. So postings are taken in passes by their first
letters, and each pass reads twice: first every posting sends a hash of (gram, l0, r0), some two bytes in sorted runs, which
gives a bitmap of those seen again; then those that the bitmap holds meet by their whole tags and are counted, the others are
counted where they are spelled. A clash in the bitmap sends a posting in vain and changes no count.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.io import drop_stored, fresh_path
from .index import LEAF_MAX, Index, directory, strips

#: Positions a pass at most, by one or more first letters; so few need no passes.
PASS, SMALL = 1 << 29, 1 << 22
#: Postings that a task sorts together, and those that it sends whole together.
RUN, SENT = 1 << 23, 1 << 20
#: Bits of a hash; bits of the index into the bitmap, at least and at most.
HASH, LEAST, MOST = 38, 16, 30
#: A position of a coded strip that belongs to another chunk.
FOREIGN = 128
#: Groups that hashes are dealt by, as a power of two.
GROUPS = 8
_RUNS = "part int, n long, data binary"


def shape(ix: Index, leaf_max: int = LEAF_MAX) -> DataFrame:
    """(depth, nodes, positions, longest) of `directory` by the level on which lists hang: rows of the directory, positions
    below them, and the most below one. A depth may have several rows."""
    size = len(ix.alphabet.letters)
    wide = ix.bits * ix.sig_len
    if ix.source is None or size * (size + 1) >= FOREIGN or wide > 16 or ix.levels != 3 or size**ix.q > 1 << 31 - 1:
        rows = directory(ix, leaf_max)
        return rows.groupBy("depth").agg(F.count(F.lit(1)).alias("nodes"), F.sum("n_positions").alias("positions"), F.max("n_positions").alias("longest"))
    spark, names = ix.chunks.sparkSession, "depth int, nodes long, positions long, longest long"
    path = fresh_path(spark, "coded")
    coded(ix).write.option("compression", "zstd").option("maxRecordsPerFile", 64).parquet(path)
    rows = spark.read.schema("n long, data binary").parquet(path)
    total = rows.agg(F.sum("n")).first()[0] or 0
    first = 0 if total <= SMALL else next(n for n in range(1, ix.q + 1) if total <= PASS * size**n or n == ix.q)
    clean, out = "spark.sql.classic.shuffleDependency.fileCleanup.enabled", []
    before = spark.conf.get(clean, None)
    # what a pass has shuffled goes with it
    spark.conf.set(clean, "true")
    try:
        for prefix in product(range(size), repeat=first):
            out += [tuple(r) for r in _pass(ix, rows, prefix, total, leaf_max)]
    finally:
        spark.conf.unset(clean) if before is None else spark.conf.set(clean, before)
    drop_stored(spark, path)
    return spark.createDataFrame(out, names)


def coded(ix: Index) -> DataFrame:
    """(n, data): strips of n own positions, a byte each: 0 for none, else one more than the letter plus, where there is
    a second one, the number of letters times one more than that."""
    alphabet, core, halo, theta, seed = ix.alphabet, ix.core, ix.halo, ix.source.theta, ix.source.seed
    size = len(alphabet.letters)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for strip in strips(batches, alphabet, theta, seed, core=core, halo=halo):
            own = strip.own
            spot = own.first[:-1]
            code = own.code[spot]
            out = np.where(code < 0, 0, code + 1).astype(np.uint8)
            out[own.loose] += (size * (own.code[spot[own.loose] + 1] + 1)).astype(np.uint8)
            foreign = np.zeros(own.n, bool)
            for a, n, lo, c in zip(strip.at.tolist(), strip.size.tolist(), strip.lo.tolist(), strip.chunk.tolist(), strict=True):
                foreign[a : a + max(0, c * core - lo)] = True
                foreign[a + max(0, (c + 1) * core - lo) : a + n] = True
            out[foreign] |= FOREIGN
            yield pa.RecordBatch.from_arrays([pa.array([int(((out > 0) & (out < FOREIGN)).sum())]), pa.array([out.tobytes()], pa.binary())], names=["n", "data"])

    return ix.source.texts.select("doc_id", "text").mapInArrow(run, "n long, data binary")


def _postings(data: bytes, ix: tuple, prefix: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray, tuple[np.ndarray, int]]:
    """(position, gram, packed signatures from each position on and their shift) of the postings that begin with prefix."""
    size, hashes, q, length, bits, levels = ix
    raw = np.frombuffer(data, np.uint8)
    byte = raw & (FOREIGN - 1)
    n = len(byte)
    pad = length * levels + q
    sign = np.array([0, *hashes], np.uint16)[np.where(byte > size, 0, byte)]
    sign = np.concatenate([np.zeros(pad, np.uint16), sign, np.zeros(pad + length, np.uint16)])
    packed = np.zeros(n + 2 * pad, np.uint16)
    for i in range(length):
        packed = packed << np.uint16(bits) | sign[i : i + len(packed)]
    kinds = np.arange(size * (size + 1) + 1)
    letter, second = np.where(kinds > 0, (kinds - 1) % size, -1), np.where(kinds > size, (kinds - 1) // size - 1, -1)
    # by letter: the kinds of position that can take it
    takes = (letter == np.arange(size)[:, None]) | (second == np.arange(size)[:, None])
    if n < q:
        return np.empty(0, np.int64), np.empty(0, np.int64), (packed, pad)
    ok = raw[: n - q + 1] < FOREIGN
    for i in range(q):
        ok &= takes[prefix[i]][byte[i : n - q + 1 + i]] if i < len(prefix) else byte[i : n - q + 1 + i] > 0
    at = np.flatnonzero(ok)
    gram = np.full(len(at), sum(c * size ** (len(prefix) - 1 - i) for i, c in enumerate(prefix)), np.int64)
    for i in range(len(prefix), q):
        here = byte[at + i]
        loose = np.flatnonzero(here > size)
        grown = gram * size
        gram = np.concatenate([grown + letter[here], grown[loose] + second[here[loose]]])
        at = np.concatenate([at, at[loose]])
    return at, gram, (packed, pad)


def _keys(at: np.ndarray, gram: np.ndarray, sides: tuple[np.ndarray, int], q: int, length: int) -> np.ndarray:
    """gram, l0 and r0 in one number."""
    packed, pad = sides
    return gram << 32 | packed[at + pad - length].astype(np.int64) << 16 | packed[at + pad + q]


def _deeper(at: np.ndarray, sides: tuple[np.ndarray, int], q: int, length: int) -> np.ndarray:
    """l1, r1, l2 and r2 in one number."""
    packed, pad = sides
    of = lambda d: packed[at + pad + d].astype(np.uint64)
    return of(-2 * length) << np.uint64(48) | of(q + length) << np.uint64(32) | of(-3 * length) << np.uint64(16) | of(q + 2 * length)


def _hash(key: np.ndarray) -> np.ndarray:
    x = key.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)
    return ((x ^ x >> np.uint64(29)) * np.uint64(0xBF58476D1CE4E5B9) >> np.uint64(64 - HASH)).astype(np.int64)


def _pack(x: np.ndarray) -> bytes:
    """Planes of bytes, of which those that hardly vary take little."""
    return pa.compress(np.ascontiguousarray(x.view(np.uint8).reshape(len(x), x.itemsize).T).tobytes(), "zstd", asbytes=True)


def _unpack(data: bytes, n: int, kind: type) -> np.ndarray:
    width = np.dtype(kind).itemsize
    raw = np.frombuffer(pa.decompress(data, n * width, "zstd", asbytes=True), np.uint8)
    return np.ascontiguousarray(raw.reshape(width, n).T).view(kind).ravel()


def _batch(rows: list[tuple]) -> pa.RecordBatch:
    part, n, data = zip(*rows, strict=True)
    return pa.RecordBatch.from_arrays([pa.array(part, pa.int32()), pa.array(n, pa.int64()), pa.array(data, pa.binary())], names=["part", "n", "data"])


def _by_part(batches: Iterator[pa.RecordBatch]) -> dict[int, list[tuple[int, bytes]]]:
    held: dict[int, list[tuple[int, bytes]]] = {}
    for batch in batches:
        for part, n, data in zip(*(c.to_pylist() for c in batch.columns), strict=True):
            held.setdefault(part, []).append((n, data))
    return held


def _pass(ix: Index, rows: DataFrame, prefix: tuple[int, ...], total: int, leaf_max: int) -> list[tuple]:
    spark = rows.sparkSession
    size, q, length = len(ix.alphabet.letters), ix.q, ix.sig_len
    of = (size, list(ix.alphabet.hashes(ix.bits)), q, length, ix.bits, ix.levels)
    bits = int(np.clip(np.ceil(np.log2(1 + 3 * total / size ** len(prefix))), LEAST, MOST))
    parts = max(int(spark.conf.get("spark.sql.shuffle.partitions")), spark.sparkContext.defaultParallelism)
    low = HASH - GROUPS

    def runs(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0

        def flush() -> pa.RecordBatch:
            h = np.concatenate(held)
            h.sort()
            ends = np.searchsorted(h, np.arange((1 << GROUPS) + 1) << low)
            # what is kept is how far each is from the one before, the first of a group from the group's begin
            return _batch([(g, b - a, _pack(np.diff(h[a:b], prepend=g << low).astype(np.uint32))) for g, (a, b) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)) if b > a])

        for batch in batches:
            for data in batch.column(1):
                at, gram, sides = _postings(data.as_py(), of, prefix)
                held.append(_hash(_keys(at, gram, sides, q, length)))
                n += len(at)
                if n >= RUN:
                    yield flush()
                    held, n = [], 0
        if n:
            yield flush()

    def again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for g, own in _by_part(batches).items():
            h = np.concatenate([np.cumsum(_unpack(data, n, np.uint32).astype(np.int64)) for n, data in own])
            h.sort()
            seen = np.zeros(1 << bits - GROUPS, np.uint8)
            seen[h[1:][h[1:] == h[:-1]] >> HASH - bits] = 1
            yield _batch([(g, len(h), pa.compress(np.packbits(seen).tobytes(), "zstd", asbytes=True))])

    found = rows.mapInArrow(runs, _RUNS).repartition(parts, "part").mapInArrow(again, _RUNS)
    each = 1 << bits - GROUPS - 3
    table = np.zeros(1 << bits - 3, np.uint8)
    for r in found.collect():
        table[r.part * each : (r.part + 1) * each] = np.frombuffer(pa.decompress(bytes(r.data), each, "zstd", asbytes=True), np.uint8)
    shared = spark.sparkContext.broadcast(table.tobytes())
    del table

    def sent(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = np.frombuffer(shared.value, np.uint8)
        held, n, single = [], 0, 0

        def flush() -> pa.RecordBatch:
            g, key, deep = (np.concatenate(x) for x in zip(*held, strict=True))
            order = np.argsort(g, kind="stable")
            g, key, deep = g[order], key[order], deep[order]
            ends = np.searchsorted(g, np.arange((1 << GROUPS) + 1))
            return _batch([(i, b - a, _pack(np.stack([key[a:b].astype(np.uint64), deep[a:b]], axis=1).ravel())) for i, (a, b) in enumerate(zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)) if b > a])

        for batch in batches:
            for data in batch.column(1):
                at, gram, sides = _postings(data.as_py(), of, prefix)
                key = _keys(at, gram, sides, q, length)
                h = _hash(key)
                slot = h >> HASH - bits
                hit = np.flatnonzero(table[slot >> 3] & (np.uint8(128) >> (slot & 7).astype(np.uint8)))
                single += len(at) - len(hit)
                held.append((h[hit] >> low, key[hit], _deeper(at[hit], sides, q, length)))
                n += len(hit)
                if n >= SENT:
                    yield flush()
                    held, n = [], 0
        if n:
            yield flush()
        if single:
            yield _batch([(-1, single, None)])

    def counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out = np.zeros((3, 4), np.int64)
        out[:, 0] = 1, 2, 3
        for g, own in _by_part(batches).items():
            if g < 0:
                n = sum(x for x, _ in own)
                out[0, 1:] += n, n, 0
                out[0, 3] = max(out[0, 3], 1)
                continue
            key, deep = np.concatenate([_unpack(data, 2 * n, np.uint64).reshape(n, 2) for n, data in own]).T
            order = np.lexsort((deep, key))
            key, deep = key[order], deep[order]
            new0 = np.concatenate([[True], key[1:] != key[:-1]])
            new1 = new0 | np.concatenate([[True], deep[1:] >> np.uint64(32) != deep[:-1] >> np.uint64(32)])
            new2 = new1 | np.concatenate([[True], deep[1:] != deep[:-1]])
            begins = np.flatnonzero(new2)
            # of each leaf: positions, and those that share its tags on the levels above
            n0, n1 = (np.diff(np.append(np.flatnonzero(new), len(key)))[np.cumsum(new) - 1][begins] for new in (new0, new1))
            n2 = np.diff(np.append(begins, len(key)))
            depth = np.where(n0 <= leaf_max, 1, np.where(n1 <= leaf_max, 2, 3))
            for d in (1, 2, 3):
                own_n = n2[depth == d]
                out[d - 1, 1:3] += len(own_n), own_n.sum()
                out[d - 1, 3] = max(out[d - 1, 3], own_n.max(initial=0))
        out = out[out[:, 1] > 0]
        yield pa.RecordBatch.from_arrays([pa.array(out[:, 0].astype(np.int32)), *(pa.array(out[:, i].copy()) for i in (1, 2, 3))], names=["depth", "nodes", "positions", "longest"])

    met = rows.mapInArrow(sent, _RUNS).repartition(parts, "part").mapInArrow(counted, "depth int, nodes long, positions long, longest long")
    try:
        return met.groupBy("depth").agg(F.sum("nodes"), F.sum("positions"), F.max("longest")).collect()
    finally:
        shared.destroy()
