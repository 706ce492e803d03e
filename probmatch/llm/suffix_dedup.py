"""Repeated passages across documents by sparse suffix arrays.

Of all word positions only the content-selected ones are kept: in every window of WINDOW positions the one whose
4-word hash is least. Two equal passages select the same positions inside, so a passage of MIN_WORDS words or more
that stands in two documents has a kept suffix whose first PREFIX words lie within the passage on both sides. The kept
suffixes are sorted by a 64-bit hash of that prefix (equal prefixes become neighbours, which is all that is asked of the
order) and by document; a suffix is matched if a neighbour with an equal prefix stands in another document. A chance
collision here only makes a candidate; what decides below has 128 bits.

From each matched suffix the match is extended to the left and to the right, in each of the ways that make it MIN_WORDS
words long; the extended stretches are sorted and compared with their neighbours again, and those that stand in two
documents are joined to maximal spans. Both sorts are dealt out by ranges of (hash, document), so a passage that every
third document holds is spread over many tasks, and no pair of documents is formed.

Exact copies of a text are one document for the search and all get its result, besides being a repeat of one another.

Defined cases: a null text is empty and never repeats; texts below MIN_WORDS words have no passage; a null doc_id
counts as no document; rows with the same id are the same document, so a passage repeated among them alone is none, but
different texts of one id keep their own spans and get a row each;
an empty table gives an empty result; extra columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import stored, text_of

MIN_WORDS = 50
PREFIX = 25
#: A window of starts plus the prefix fits into the shortest passage.
WINDOW = MIN_WORDS - PREFIX + 1
GRAM = 4
#: Ids of exact copies are broadcast up to this many rows (16 bytes each), merge-joined beyond.
BROADCAST_ROWS = 200_000

_P = np.uint64(0x9E3779B97F4A7C15)
_Q = np.uint64(0xC2B2AE3D27D4EB4F)


def word_hashes(text: str | None) -> np.ndarray:
    h = xxhash.xxh3_64_intdigest
    return np.array([h(w) for w in (text or "").encode().split()], np.uint64)


def stretch_hashes(h: np.ndarray, width: int, base: np.uint64 = _P) -> np.ndarray:
    """Karp-Rabin hashes (mod 2^64) of all stretches of a width, by doubling."""
    n = len(h) - width + 1
    if n <= 0:
        return np.empty(0, np.uint64)
    with np.errstate(over="ignore"):
        out, at, span, power = np.zeros(n, np.uint64), 0, 1, base
        while True:
            if width & span:
                out = out * power + h[at : at + n]
                at += span
            if span * 2 > width:
                break
            h = h[: len(h) - span] * power + h[span:]
            power, span = power * power, span * 2
        out ^= out >> np.uint64(29)
        out *= np.uint64(0xBF58476D1CE4E5B9)
        return out ^ out >> np.uint64(32)


def selected(h: np.ndarray, window: int = WINDOW, prefix: int = PREFIX) -> np.ndarray:
    """Positions with the least gram hash of some window of starts, whose prefix lies within the text."""
    g = stretch_hashes(h, GRAM)[: max(0, len(h) - prefix + 1)]
    if not len(g):
        return np.empty(0, np.int64)
    if len(g) <= window:
        return np.flatnonzero(g == g.min())
    # sliding minimum by doubling
    low, span = g, 1
    while span * 2 <= window:
        low = np.minimum(low[: len(low) - span], low[span:])
        span *= 2
    rest = window - span
    low = np.minimum(low[: len(low) - rest], low[rest:]) if rest else low
    # a position is kept if it equals the minimum of a window that it is in: compare with the largest such minimum
    padded = np.concatenate([np.zeros(window - 1, np.uint64), low, np.zeros(window - 1, np.uint64)])
    high, span = padded, 1
    while span * 2 <= window:
        high = np.maximum(high[: len(high) - span], high[span:])
        span *= 2
    rest = window - span
    high = np.maximum(high[: len(high) - rest], high[rest:]) if rest else high
    return np.flatnonzero(g == high[: len(g)])


def _hashed(batches: Iterator[pa.RecordBatch], min_words: int) -> Iterator[tuple[int, int, np.ndarray]]:
    for batch in batches:
        for k, tx, x in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), strict=True):
            h = word_hashes(x.as_py())
            if len(h) >= min_words:
                yield k, tx, h


def _chunks(found: Iterator[tuple[int, list[np.ndarray]]], names: list[str], rows: int = 200_000) -> Iterator[pa.RecordBatch]:
    keys, cols, n = [], [], 0
    for k, own in found:
        keys.append(np.full(len(own[0]), k, np.int64))
        cols.append(own)
        n += len(own[0])
        if n >= rows:
            yield _joined(keys, cols, names)
            keys, cols, n = [], [], 0
    if n:
        yield _joined(keys, cols, names)


def _joined(keys: list[np.ndarray], cols: list[list[np.ndarray]], names: list[str]) -> pa.RecordBatch:
    data = [np.concatenate(keys), *(np.concatenate(c) for c in zip(*cols, strict=True))]
    return pa.RecordBatch.from_arrays([pa.array(x) for x in data], names=names)


def sparse_suffixes(docs: DataFrame, *, window: int = WINDOW, prefix: int = PREFIX, min_words: int = MIN_WORDS) -> DataFrame:
    """(d, tx, pos, s) of (d, tx, t): the kept suffixes with the hash of their prefix; tx tells apart texts of one id."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def found() -> Iterator[tuple[int, list[np.ndarray]]]:
            for k, tx, h in _hashed(batches, min_words):
                at = selected(h, window, prefix)
                yield k, [np.full(len(at), tx, np.int32), at.astype(np.int32), stretch_hashes(h, prefix)[at].view(np.int64)]

        yield from _chunks(found(), ["d", "tx", "pos", "s"])

    return docs.select("d", "tx", "t").mapInArrow(run, "d long, tx int, pos int, s long")


def neighbours(rows: DataFrame, keys: list[str], rest: list[str]) -> DataFrame:
    """The rows (keys, d, rest; all whole numbers) whose key stands in two documents, with the smallest (lo) and largest (hi) of them.

    Rows are dealt out by ranges of (key, d, ...), sorted, and every row is compared with its neighbours. A key that very
    many documents hold so spans several tasks. A task knows the runs inside it; its first and its last run may go on
    elsewhere, and what such a run has is put together by key afterwards: two keys a task at most, which the driver hands to all.
    """
    names = order = [*keys, "d", *rest]
    nk = len(keys)
    kinds = {f.name: f.dataType.simpleString() for f in rows.schema.fields}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []  # of one run, which may go on
        first = True

        def solved(cols: list[np.ndarray], start_open: bool, end_open: bool) -> pa.RecordBatch:
            n = len(cols[0])
            new = np.ones(n, bool)
            new[1:] = np.logical_or.reduce([c[1:] != c[:-1] for c in cols[:nk]])
            begin = np.flatnonzero(new)
            end = np.append(begin[1:], n)
            lo, hi = cols[nk][begin], cols[nk][end - 1]
            edge = np.zeros(len(begin), bool)
            edge[0], edge[-1] = edge[0] | start_open, edge[-1] | end_open
            keep = np.repeat(edge | (lo < hi), end - begin)
            spread = lambda x: np.repeat(x, end - begin)[keep]
            out = [c[keep] for c in cols] + [spread(lo), spread(hi), spread(edge)]
            return pa.RecordBatch.from_arrays([pa.array(c) for c in out], names=[*names, "lo", "hi", "edge"])

        def joined(parts: list[list[np.ndarray]]) -> list[np.ndarray]:
            return [np.concatenate(c) for c in zip(*parts, strict=True)]

        for batch in batches:
            if not batch.num_rows:
                continue
            cols = [batch.column(i).to_numpy(zero_copy_only=False) for i in range(len(names))]
            whole = np.logical_and.reduce([c == c[-1] for c in cols[:nk]])
            cut = len(whole) - int(whole[::-1].argmin()) if not whole.all() else 0
            goes_on = not held or all(h[0] == c[0] for h, c in zip(held[-1][:nk], cols[:nk], strict=True))
            if cut == 0 and goes_on:
                held.append(cols)
                continue
            yield solved(joined([*held, [c[:cut] for c in cols]]), first, False)
            first, held = False, [[c[cut:] for c in cols]]
        if held:
            yield solved(joined(held), first, True)

    kind = ", ".join(f"{c} {kinds[c]}" for c in names)
    found = rows.select(*names).repartitionByRange(*order).sortWithinPartitions(*order).mapInArrow(run, f"{kind}, lo long, hi long, edge boolean")
    found = stored(found, "neighbours")
    open_ = found.where("edge").groupBy(*keys).agg(F.min("lo").alias("lo"), F.max("hi").alias("hi")).where("lo < hi")
    known = {tuple(r[:nk]): (r.lo, r.hi) for r in open_.collect()}

    def resolved(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            edge = batch.column(len(names) + 2).to_numpy(zero_copy_only=False)
            key = np.stack([batch.column(i).to_numpy(zero_copy_only=False) for i in range(nk)], axis=1)[edge]
            lo, hi = (batch.column(len(names) + i).to_numpy(zero_copy_only=False).copy() for i in (0, 1))
            each, of = np.unique(key, axis=0, return_inverse=True)
            # a run that no other task goes on with, within one document, is (0, 0) here and leaves
            ends = np.array([known.get(tuple(x), (0, 0)) for x in each.tolist()], np.int64).reshape(-1, 2)[of.ravel()]
            lo[edge], hi[edge] = ends[:, 0], ends[:, 1]
            cols = [*(batch.column(i) for i in range(len(names))), pa.array(lo), pa.array(hi)]
            yield pa.RecordBatch.from_arrays(cols, names=[*names, "lo", "hi"]).filter(pa.array(lo < hi))

    return found.mapInArrow(resolved, f"{kind}, lo long, hi long")


def stretches(matched: DataFrame, *, min_words: int = MIN_WORDS, prefix: int = PREFIX) -> DataFrame:
    """(d, tx, start, w1, w2) of (d, tx, t, at): the matched prefixes extended to the left and right to min_words in every way."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        def found() -> Iterator[tuple[int, list[np.ndarray]]]:
            for batch in batches:
                for k, tx, x, at in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2), batch.column(3), strict=True):
                    h = word_hashes(x.as_py())
                    n = len(h) - min_words + 1
                    p = np.array(at.as_py(), np.int64)
                    edge = np.zeros(n + 1, np.int64)
                    np.add.at(edge, np.maximum(p - (min_words - prefix), 0), 1)
                    np.add.at(edge, np.minimum(p + 1, n), -1)
                    start = np.flatnonzero(np.cumsum(edge[:n]) > 0)
                    yield k, [np.full(len(start), tx, np.int32), start.astype(np.int32), stretch_hashes(h, min_words)[start].view(np.int64), stretch_hashes(h, min_words, _Q)[start].view(np.int64)]

        yield from _chunks(found(), ["d", "tx", "start", "w1", "w2"])

    return matched.select("d", "tx", "t", "at").mapInArrow(run, "d long, tx int, start int, w1 long, w2 long")


def repeated_passages(docs: DataFrame, *, key: str = "doc_id", text: str = "text", min_words: int = MIN_WORDS, prefix: int = PREFIX) -> DataFrame:
    """(key, spans, n_words, partner): the word spans [start, stop) of a document that stand in another one too, the words
    they cover, and the smallest document that shares one of them (for the smallest itself, the largest). Documents
    without such a span have no row."""
    window = min_words - prefix + 1
    if window < 1 or prefix < GRAM:
        raise ValueError("prefix must lie between the gram and the shortest passage")
    rows = docs.where(F.col(key).isNotNull() & F.col(text).isNotNull()).select(F.col(key).cast("long").alias("d"), text_of(text).alias("t")).withColumn("tx", F.hash("t"))
    count = F.size(F.filter(F.split("t", r"[ \t-\r]+"), lambda w: w != ""))
    copies = stored(rows.select("d", "tx", F.xxhash64("t").alias("t1"), F.xxhash64(F.lit(1), "t").alias("t2"), count.alias("n")).groupBy("d", "tx", "t1", "t2").agg(F.first("n").alias("n"), F.count(F.lit(1)).alias("c")), "text-copies")
    if not copies.where("c > 1").isEmpty():
        rows = rows.dropDuplicates(["d", "tx"])
    twins = stored(neighbours(copies, ["t1", "t2"], ["tx", "n"]).withColumnsRenamed({"lo": "first", "hi": "last"}), "twins")
    # One of each text goes on; the suffixes of its copies leave here, before anything is compared.
    spare = twins.where("d > first").select("d", "tx")
    few = spare.count() <= BROADCAST_ROWS
    suffixes = stored(sparse_suffixes(rows, window=window, prefix=prefix, min_words=min_words).join(spare.hint("broadcast" if few else "merge"), ["d", "tx"], "left_anti"), "suffixes")
    matched = neighbours(suffixes, ["s"], ["pos", "tx"]).groupBy("d", "tx").agg(F.collect_set("pos").alias("at"))
    around = stored(stretches(rows.join(matched, ["d", "tx"]), min_words=min_words, prefix=prefix), "stretches")
    starts = neighbours(around, ["w1", "w2"], ["start", "tx"]).groupBy("d", "tx").agg(F.sort_array(F.collect_set("start")).alias("s"), F.min("lo").alias("lo"), F.max("hi").alias("hi"))
    begin = F.filter("s", lambda x, j: (j == 0) | (x > F.get("s", j - 1) + min_words))
    end = F.filter("s", lambda x, j: (j == F.size("s") - 1) | (F.get("s", j + 1) > x + min_words))
    spans = F.transform(F.arrays_zip(begin.alias("b"), end.alias("e")), lambda x: F.struct(x["b"].alias("start"), (x["e"] + min_words).alias("stop")))
    found = starts.select("d", "tx", spans.alias("spans"), F.when(F.col("lo") < F.col("d"), F.col("lo")).otherwise(F.col("hi")).alias("partner"))

    # Copies of one text repeat one another from end to end, however the text fares otherwise.
    whole = twins.where(F.col("n") >= min_words).select("d", "tx", F.array(F.struct(F.lit(0).alias("start"), F.col("n").alias("stop"))).alias("spans"), F.when(F.col("first") < F.col("d"), F.col("first")).otherwise(F.col("last")).alias("partner"))
    out = found.join(whole.select("d", "tx").distinct(), ["d", "tx"], "left_anti").union(whole)
    covered = F.aggregate("spans", F.lit(0).cast("long"), lambda a, x: a + x["stop"] - x["start"])
    return out.select(F.col("d").alias(key), "spans", covered.alias("n_words"), "partner")


def report(docs: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    listed = F.array_join(F.transform("spans", lambda s: F.concat(s["start"].cast("string"), F.lit(":"), s["stop"].cast("string"))), ",")
    return repeated_passages(docs, key=key, text=text).select(key, listed.alias("spans"), "n_words", "partner")
