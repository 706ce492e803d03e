"""Benchmark decontamination by greedy string tiling.

Documents and benchmark items are compared as sequences of lower-cased word tokens. Shared 5-token seeds find the
pairs worth a look. For those, the longest common stretches of unmarked tokens are found by running Karp-Rabin hashes
of falling length, marked on both sides, and so on until none of MIN_TILE tokens is left; a document is contaminated
by an item when its tiles cover at least MIN_COVERAGE of the item, in whatever order they stand.

The benchmark is broadcast while it has at most BROADCAST_CHARS characters (checked by a sum over it); a larger one
is joined with the documents by seed hash, with the seeds dealt out by hash and the tiling done a pair at a time.

Defined cases: a null text is empty; items without a token match nothing; an item shorter than a seed needs all its
tokens in one stretch; null ids pass through like others; repeated documents are judged one by one, repeated item ids
are separate items with the same number; empty tables give an empty result; documents of any length are tiled whole,
in memory proportional to the document.
"""

from __future__ import annotations

import re
import uuid
from collections.abc import Iterator
from typing import Any

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored, unused

MIN_TILE = 5
MIN_COVERAGE = 0.6
#: 4 Mi characters take about 120 MB in a worker and 2.5 s to prepare, once a worker.
BROADCAST_CHARS = 4 << 20

#: Copies of an item's seeds in the join with the documents, so that a frequent seed meets many tasks.
SALTS = 8

_TOKEN = re.compile(r"\w+")
_BASE = np.uint64(0x9E3779B97F4A7C15)


def tokens(text: str | None) -> list[str]:
    return _TOKEN.findall((text or "").lower())


def rolling(ids: np.ndarray, width: int) -> np.ndarray:
    """Karp-Rabin hashes (mod 2^64) of all stretches of a width, by doubling."""
    out = np.zeros(max(0, len(ids) - width + 1), np.uint64)
    if not len(out):
        return out
    h, span, at, power = ids.astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93) ^ (ids.astype(np.uint64) + np.uint64(1)) << np.uint64(7), 1, 0, _BASE
    n = len(out)
    while True:
        if width & span:
            with np.errstate(over="ignore"):
                out = out * power + h[at : at + n]
            at += span
        if span * 2 > width:
            return out
        with np.errstate(over="ignore"):
            h = h[: len(h) - span] * power + h[span:]
            power = power * power
        span *= 2


def longest_tiles(doc: np.ndarray, item: np.ndarray, min_tile: int) -> list[tuple[int, int, int]]:
    """Greedy tiling: (start in item, start in document, length), longest first; every token in one tile at most."""
    free_d, free_i = np.ones(len(doc), bool), np.ones(len(item), bool)
    tiles: list[tuple[int, int, int]] = []
    width = min(len(doc), len(item))
    while width >= min_tile:
        found = _common(doc, item, free_d, free_i, width)
        if not found:
            width = _next_width(doc, item, free_d, free_i, width, min_tile)
            continue
        for i, d in found:
            if free_i[i : i + width].all() and free_d[d : d + width].all():
                free_i[i : i + width] = False
                free_d[d : d + width] = False
                tiles.append((i, d, width))
        width -= 1
    return tiles


def _free_starts(free: np.ndarray, width: int) -> np.ndarray:
    blocked = np.concatenate([[0], np.cumsum(~free)])
    return np.flatnonzero(blocked[width:] == blocked[:-width]) if len(free) >= width else np.empty(0, np.int64)


def _common(doc: np.ndarray, item: np.ndarray, free_d: np.ndarray, free_i: np.ndarray, width: int) -> list[tuple[int, int]]:
    """Stretches of the width, free on both sides, with equal hashes and then equal tokens; in text order of the item.

    The tiles of one width take fewer than 2 * len(item) starts from one another, so that many places always hold a free one."""
    at_i, at_d = _free_starts(free_i, width), _free_starts(free_d, width)
    if not len(at_i) or not len(at_d):
        return []
    h_i, h_d = rolling(item, width)[at_i], rolling(doc, width)[at_d]
    hit = np.flatnonzero(np.isin(h_d, h_i))
    places: dict[int, list[int]] = {}
    for k in hit.tolist():
        places.setdefault(int(h_d[k]), []).append(int(at_d[k]))
    out = []
    for k, i in enumerate(at_i.tolist()):
        out += [(i, d) for d in places.get(int(h_i[k]), ())[: 2 * len(item) + 1] if np.array_equal(item[i : i + width], doc[d : d + width])]
    return out


def _next_width(doc, item, free_d, free_i, width: int, least: int) -> int:
    """The largest width below the given one that still has a common free stretch: a common stretch has common parts, so it can be searched by halving."""
    low, high = least - 1, width - 1
    while low < high:
        mid = (low + high + 1) // 2
        if _common(doc, item, free_d, free_i, mid):
            low = mid
        else:
            high = mid - 1
    return low


class Items:
    """The benchmark's items over one numbering of their tokens; token 0 is any word that no item has."""

    def __init__(self, rows: list[tuple], min_tile: int, min_coverage: float):
        self.min_tile, self.min_coverage = min_tile, min_coverage
        self.ids, self.words, self.items = [], {}, []
        for item_id, text in rows:
            seq = tokens(text)
            if seq:
                self.ids.append(item_id)
                self.items.append(np.array([self.words.setdefault(w, len(self.words) + 1) for w in seq], np.int64))
        self.seeds: dict[int, np.ndarray] = {}
        self.owners: dict[int, dict[int, list[int]]] = {}
        for k, seq in enumerate(self.items):
            width = min(min_tile, len(seq))
            own = self.owners.setdefault(width, {})
            for h in rolling(seq, width).tolist():
                own.setdefault(h, []).append(k)
        for width, own in self.owners.items():
            self.seeds[width] = np.sort(np.array(list(own), np.uint64))

    def compare(self, text: str | None) -> Iterator[tuple[int, float, list[tuple[int, int, int]]]]:
        """(index of an item, coverage, tiles) for each item that the text contaminates."""
        get = self.words.get
        doc = np.array([get(w, 0) for w in tokens(text)], np.int64)
        near: dict[int, int] = {}
        for width, seeds in self.seeds.items():
            known = _free_starts(doc > 0, width)
            if len(known):
                h = rolling(doc, width)[known]
                at = np.minimum(np.searchsorted(seeds, h), len(seeds) - 1)
                for x in np.unique(h[seeds[at] == h]).tolist():
                    for k in self.owners[width][x]:
                        near[k] = near.get(k, 0) + 1
        for k in sorted(near):
            item = self.items[k]
            # no token is covered that isn't in a seed the text has
            if near[k] * min(self.min_tile, len(item)) < self.min_coverage * len(item):
                continue
            inside = np.isin(doc, item)
            tiles = self._tiles(doc, inside, item)
            coverage = sum(t[2] for t in tiles) / len(item)
            if coverage >= self.min_coverage:
                yield k, coverage, tiles

    def _tiles(self, doc: np.ndarray, inside: np.ndarray, item: np.ndarray) -> list[tuple[int, int, int]]:
        """Only stretches of the item's own tokens can be tiled: the rest of a long document is left out."""
        width = min(self.min_tile, len(item))
        edge = np.flatnonzero(np.diff(np.concatenate([[0], inside.view(np.int8), [0]])))
        runs = [(a, b) for a, b in edge.reshape(-1, 2).tolist() if b - a >= width]
        parts, place = [], []
        for a, b in runs:
            parts += [doc[a:b], np.array([-1], np.int64)]  # no stretch crosses a gap
            place += [*range(a, b), -1]
        if not parts:
            return []
        return [(i, place[d], n) for i, d, n in longest_tiles(np.concatenate(parts), item, width)]


#: The items of the last benchmark that this worker has met, by a mark that the driver gives each.
_prepared: dict[str, Items] = {}


def _items_of(mark: str, shared: Any, min_tile: int, min_coverage: float) -> Items:
    if mark not in _prepared:
        _prepared.clear()
        _prepared[mark] = Items(shared.value, min_tile, min_coverage)
    return _prepared[mark]


OUT = "item_id long, coverage double, n_tiles long, longest long, spans string"


def _row(items: Items, k: int, coverage: float, tiles: list[tuple[int, int, int]]) -> tuple:
    by_place = sorted((d, d + n) for _, d, n in tiles)
    return items.ids[k], round(coverage, 6), len(tiles), max(t[2] for t in tiles), ",".join(f"{a}:{b}" for a, b in by_place)


def contamination(docs: DataFrame, benchmark: DataFrame, *, key: str = "doc_id", text: str = "text", min_tile: int = MIN_TILE, min_coverage: float = MIN_COVERAGE, broadcast_chars: int = BROADCAST_CHARS) -> DataFrame:
    """(key, item_id, coverage, n_tiles, longest, spans): spans are the document's covered token stretches."""
    spark = docs.sparkSession
    kind = docs.schema[key].dataType.simpleString()
    slim = docs.selectExpr(f"`{key}` AS k", f"`{text}` AS t")
    items = benchmark.selectExpr("item_id", "text")
    chars = items.agg(F.sum(F.length("text"))).first()[0] or 0
    if chars <= broadcast_chars:
        shared, mark = spark.sparkContext.broadcast([tuple(r) for r in items.collect()]), uuid.uuid4().hex

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known = _items_of(mark, shared, min_tile, min_coverage)
            for batch in batches:
                rows, ids = [], []
                for i, x in enumerate(batch.column(1)):
                    for found in known.compare(x.as_py()):
                        ids.append(i)
                        rows.append(_row(known, *found))
                yield _batch(batch.column(0).take(pa.array(ids, pa.int64())), rows)

        return slim.mapInArrow(run, f"k {kind}, {OUT}").withColumnRenamed("k", key)
    return _by_seed_join(slim, items, kind, min_tile, min_coverage).withColumnRenamed("k", key)


def _batch(keys: pa.Array, rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True)) or [()] * 5
    types = (pa.int64(), pa.float64(), pa.int64(), pa.int64(), pa.string())
    return pa.RecordBatch.from_arrays([keys, *(pa.array(c, t) for c, t in zip(cols, types, strict=True))], names=["k", "item_id", "coverage", "n_tiles", "longest", "spans"])


def _seeds(rows: DataFrame, width: int, own: str, repeats: bool) -> DataFrame:
    """(own, n_tokens, seed): hashes of the stretches of a width, equal ones of a row once unless repeats."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        h = xxhash.xxh3_64_intdigest
        for batch in batches:
            for k, x in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                words = tokens(x.as_py())
                found = rolling(np.array([h(w.encode()) for w in words], np.uint64), width)
                found = found if repeats else np.unique(found)
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(found), v, np.int64)) for v in (k, len(words))] + [pa.array(found.view(np.int64))], names=[own, "n_tokens", "seed"])

    return rows.select(own, "t").mapInArrow(run, f"{own} long, n_tokens long, seed long")


def _by_seed_join(slim: DataFrame, items: DataFrame, kind: str, min_tile: int, min_coverage: float) -> DataFrame:
    """Beyond the bound of a broadcast: pairs by a join of seeds, filtered by the seeds they share, then tiled."""
    docs = stored(slim.withColumn("row", F.monotonically_increasing_id()), "tiling-docs")
    numbered = stored(items.select("item_id", F.col("text").alias("t")).withColumn("item", F.monotonically_increasing_id()), "tiling-items")
    pairs = None
    # Seeds shorter than a tile are for items that are shorter: only lengths that occur cost a pass over the documents.
    short = [r.n for r in _seeds(numbered, 1, "item", True).where(F.col("n_tokens") < min_tile).select(F.col("n_tokens").alias("n")).distinct().collect()]
    for width in sorted({*short, min_tile}):
        have = _seeds(numbered, width, "item", True).where((F.col("n_tokens") == width) if width < min_tile else F.lit(True))
        salted = have.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
        theirs = _seeds(docs, width, "row", False).select("row", "seed").withColumn("salt", F.pmod(F.xxhash64("row"), F.lit(SALTS)).cast("int"))
        shared = salted.join(theirs, ["seed", "salt"]).groupBy("item", "row", "n_tokens").agg(F.count(F.lit(1)).alias("s"))
        good = shared.where(F.col("s") * width >= min_coverage * F.col("n_tokens")).select("item", "row")
        pairs = good if pairs is None else pairs.union(good)
    both = pairs.join(numbered, "item").select("row", "item_id", F.col("t").alias("it")).join(docs, "row").select("k", "t", "item_id", "it")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows, ids = [], []
            for i in range(batch.num_rows):
                own = Items([(batch.column(2)[i].as_py(), batch.column(3)[i].as_py())], min_tile, min_coverage)
                for found in own.compare(batch.column(1)[i].as_py()):
                    ids.append(i)
                    rows.append(_row(own, *found))
            yield _batch(batch.column(0).take(pa.array(ids, pa.int64())), rows)

    return both.mapInArrow(run, f"k {kind}, {OUT}")


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, *, key: str = "doc_id", text: str = "text", min_tile: int = MIN_TILE, min_coverage: float = MIN_COVERAGE, broadcast_chars: int = BROADCAST_CHARS) -> DataFrame:
    """The documents that no item contaminates, all columns as they came; judged in place while the benchmark can be broadcast."""
    spark = docs.sparkSession
    items = benchmark.selectExpr("item_id", "text")
    if (items.agg(F.sum(F.length("text"))).first()[0] or 0) <= broadcast_chars:
        shared, mark = spark.sparkContext.broadcast([tuple(r) for r in items.collect()]), uuid.uuid4().hex
        at = docs.columns.index(text)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            known = _items_of(mark, shared, min_tile, min_coverage)
            for batch in batches:
                yield batch.filter(pa.array([next(known.compare(x.as_py()), None) is None for x in batch.column(at)], pa.bool_()))

        return docs.mapInArrow(run, docs.schema)
    mark = unused(docs, "__gone")
    gone = contamination(docs, benchmark, key=key, text=text, min_tile=min_tile, min_coverage=min_coverage, broadcast_chars=broadcast_chars).select(F.col(key).alias(mark)).distinct()
    return docs.join(gone, F.col(key) == F.col(mark), "left_anti")
