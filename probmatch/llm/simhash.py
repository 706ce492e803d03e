"""SimHash near-duplicates by pivot distance tables.

A fingerprint's distances to reference fingerprints (pivots) are computed once. Two fingerprints within r bits of
each other have distances within r for every pivot, so a pair whose largest coordinate difference exceeds r is
discarded without a look at its bits, and only the survivors are verified.

Distances of random fingerprints to one pivot crowd around 32, so a window on coordinates alone leaves most pairs.
The pivots are therefore laid out in families: those of a family differ from a common base pivot within one band of
bits only, and the difference of their distances to the base's depends on that band alone. r differing bits touch at
most r bands, so a linked pair agrees on all coordinates of at least `bands - r` families; each choice of that many
families gives a block key. Blocks are tried pair by pair with further pivots over all bits as the filter; in a large
block, where pairs would grow with the square, every fingerprint looks up the points within 2 bits of it among those
within 1 bit of others, which finds the same links in linear work. A block beyond HOT_BLOCK members is spread over the
cluster by those points. What leaves a block is a tree, not its pairs.

Equal fingerprints are one node throughout. Defined cases: a null text is empty; a text without words has fingerprint
zero and links like any other; fewer than three words make one shingle; a null doc_id is never a component's id, but
its row gets one (null if its component has no other); repeated rows are alike; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import combinations
from math import comb

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import split_join, stored, text_of, unused
from .graph import components

SHINGLE_WORDS = 3
RADIUS = 3
SEED = 42
PIVOTS_PER_FAMILY = 10
FILTER_PIVOTS = 8
LARGE_BLOCK = 2048
HOT_BLOCK = 50_000
#: Random partners that a fingerprint may meet in its blocks, when the number of bands is chosen.
PARTNERS = 2.0

_LANES = np.uint64(0x0101010101010101)
_SPACE = re.compile(rb"[ \t-\r]+")


def fingerprint_of(text: str | None) -> int:
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    if len(words) < SHINGLE_WORDS:
        shingles = [b" ".join(words)]
    else:
        joined = b" ".join(words)
        length = np.fromiter(map(len, words), np.int64, len(words))
        end = np.cumsum(length + 1) - 1
        first = end - length
        shingles = [joined[a:b] for a, b in zip(first[: 1 - SHINGLE_WORDS].tolist(), end[SHINGLE_WORDS - 1 :].tolist(), strict=True)]
    digest = xxhash.xxh64_intdigest
    h = np.array([digest(s, SEED) for s in shingles], np.uint64)
    # Eight counters a word: every byte of a sum counts one bit, for at most 255 shingles at a time.
    at = np.arange(0, len(h), 255)
    counts = np.stack([np.add.reduceat((h >> np.uint64(i)) & _LANES, at).view(np.uint8).reshape(-1, 8).sum(axis=0, dtype=np.int64) for i in range(8)])
    byte, bit = np.divmod(np.flatnonzero((2 * counts > len(h)).T.ravel()), 8)
    return sum(1 << (8 * int(b) + int(i)) for b, i in zip(byte, bit, strict=True))


def text_hash(text: str) -> Column:
    return F.xxhash64(text_of(text))


def fingerprints(docs: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(key, fp, th): fp is the fingerprint's 64 bits as a long, th a hash of the text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            found = np.array([fingerprint_of(x.as_py()) for x in batch.column(1)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(found), batch.column(2)], names=["k", "fp", "th"])

    kind = docs.schema[key].dataType.simpleString()
    rows = docs.select(F.col(key).alias("k"), F.col(text).alias("t"), text_hash(text).alias("th"))
    return rows.mapInArrow(run, f"k {kind}, fp long, th long").withColumnRenamed("k", key)


def plan_bands(n: int, radius: int = RADIUS) -> int:
    """Number of bands for n distinct fingerprints: the fewest with which random partners stay rare."""
    for bands in range(radius + 1, 17):
        agree = bands - radius
        if comb(bands, agree) * n / 2 ** (64 * agree / bands) <= PARTNERS:
            return bands
    return 16


def _bands(bands: int) -> list[list[int]]:
    edge = [round(64 * i / bands) for i in range(bands + 1)]
    return [list(range(edge[i], edge[i + 1])) for i in range(bands)]


def pivots(bands: int, seed: int = 7) -> tuple[int, list[list[int]], list[int]]:
    """(base, families, others): family i differs from the base within band i; others lie anywhere."""
    rng = np.random.default_rng(seed)
    word = lambda: int(rng.integers(0, 1 << 63)) << 1 | int(rng.integers(0, 2))
    base = word()
    families = []
    for own in _bands(bands):
        mask = sum(1 << b for b in own)
        masks = {1 << own[0], *(m for m in (word() & mask for _ in range(PIVOTS_PER_FAMILY)) if m)}
        families.append([base ^ m for m in sorted(masks)])
    return base, families, [word() for _ in range(FILTER_PIVOTS)]


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def _distance(fp: Column, pivot: int) -> Column:
    return F.bit_count(fp.bitwiseXOR(F.lit(_signed(pivot))))


def block_keys(distinct: DataFrame, bands: int, radius: int = RADIUS) -> DataFrame:
    """(fp, choice, block): a row for each choice of families; block hashes the pivot coordinates of the chosen ones."""
    base, families, _ = pivots(bands)
    rows = distinct.select("fp", *(F.xxhash64(*(_distance(F.col("fp"), p) - _distance(F.col("fp"), base) for p in own)).alias(f"family{i}") for i, own in enumerate(families)))
    choices = list(combinations(range(bands), bands - radius))
    keyed = F.array(*(F.struct(F.lit(c).cast("int").alias("choice"), F.xxhash64(F.lit(c), *(F.col(f"family{i}") for i in chosen)).alias("block")) for c, chosen in enumerate(choices)))
    return rows.select("fp", F.explode(keyed).alias("x")).select("fp", "x.choice", "x.block")


def _linked_pairs(fp: np.ndarray, block: np.ndarray, radius: int, others: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs within the blocks of sorted rows: coordinate differences first, bits of the survivors after."""
    table = np.bitwise_count(fp[None, :] ^ others[:, None]).astype(np.int16)
    left, right = [], []
    at = np.arange(len(fp))
    for step in range(1, len(fp)):
        at = at[at + step < len(fp)]
        at = at[block[at] == block[at + step]]
        if not len(at):
            break
        a = at
        for row in table:
            a = a[np.abs(row[a] - row[a + step]) <= radius]
        a = a[np.bitwise_count(fp[a] ^ fp[a + step]) <= radius]
        left.append(a)
        right.append(a + step)
    return (np.concatenate(left), np.concatenate(right)) if left else (at[:0], at[:0])


def _ball_links(fp: np.ndarray, free: list[int], radius: int = RADIUS) -> tuple[np.ndarray, np.ndarray]:
    """Links that connect one large block: points within 1 bit, looked up from the points within radius - 1 bits."""
    one = np.array([1 << b for b in free], np.uint64)
    near = np.concatenate([fp, *(fp ^ b for b in one)])
    owner = np.tile(np.arange(len(fp)), len(one) + 1)
    points, first = np.unique(near, return_index=True)
    centre = owner[first]
    far = {0}
    for k in range(1, radius):
        far |= {int(np.bitwise_xor.reduce(np.array(c, np.uint64))) for c in combinations(one.tolist(), k)}
    left, right = [], []
    for mask in sorted(far):
        z = fp ^ np.uint64(mask)
        j = np.minimum(np.searchsorted(points, z), len(points) - 1)
        hit = np.flatnonzero((points[j] == z) & (centre[j] != np.arange(len(fp))))
        left.append(hit)
        right.append(centre[j[hit]])
    return np.concatenate(left), np.concatenate(right)


def _roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest index of each of n nodes' components."""
    root = np.arange(n)
    while True:
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        while not np.array_equal(new, hop := new[new]):
            new = hop
        if np.array_equal(new, root):
            return root
        root = new


def _block_trees(keyed: DataFrame, bands: int, radius: int, large: int) -> DataFrame:
    """(a, b): in each block every fingerprint on the first one of its component."""
    others = np.array(pivots(bands)[2], np.uint64)
    own = _bands(bands)
    choices = list(combinations(range(bands), bands - radius))
    free = [[b for i in range(bands) if i not in chosen for b in own[i]] for chosen in choices]

    def solve(fp: np.ndarray, choice: np.ndarray, block: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        edge = np.flatnonzero(np.concatenate([[True], (block[1:] != block[:-1]) | (choice[1:] != choice[:-1])]))
        size = np.diff(np.append(edge, len(fp)))
        run = np.repeat(np.arange(len(edge)), size)
        some = np.flatnonzero((size[run] > 1) & (size[run] <= large))
        if len(some):
            a, b = _linked_pairs(fp[some], run[some], radius, others)
            root = _roots(len(some), a, b)
            hung = np.flatnonzero(root != np.arange(len(some)))
            yield fp[some[hung]], fp[some[root[hung]]]
        for k in np.flatnonzero(size > large):
            part = fp[edge[k] : edge[k] + size[k]]
            root = _roots(len(part), *_ball_links(part, free[int(choice[edge[k]])], radius))
            hung = np.flatnonzero(root != np.arange(len(part)))
            yield part[hung], part[root[hung]]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest: tuple[np.ndarray, ...] | None = None
        for batch in batches:
            if not batch.num_rows:
                continue
            cols = tuple(batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
            if rest is not None:
                cols = tuple(np.concatenate(x) for x in zip(rest, cols, strict=True))
            last = (cols[1] == cols[1][-1]) & (cols[2] == cols[2][-1])
            whole = len(last) - int(last.sum())  # the last block may go on in the next batch
            rest = tuple(x[whole:] for x in cols)
            if whole:
                yield from emit(*(x[:whole] for x in cols))
        if rest is not None:
            yield from emit(*rest)

    def emit(fp: np.ndarray, choice: np.ndarray, block: np.ndarray) -> Iterator[pa.RecordBatch]:
        for a, b in solve(fp.view(np.uint64), choice, block):
            yield pa.RecordBatch.from_arrays([pa.array(a.view(np.int64)), pa.array(b.view(np.int64))], names=["a", "b"])

    return keyed.select("fp", "choice", "block").repartition("choice", "block").sortWithinPartitions("choice", "block", "fp").mapInArrow(run, "a long, b long")


def _hot_links(keyed: DataFrame, bands: int, radius: int) -> DataFrame:
    """The same links for blocks of any size: the points around the fingerprints are rows, dealt out over the cluster."""
    own = _bands(bands)
    choices = list(combinations(range(bands), bands - radius))

    def points(chosen: tuple[int, ...], reach: int) -> Column:
        bits = [1 << b for i in range(bands) if i not in chosen for b in own[i]]
        masks = {0} | {sum(c) for k in range(1, reach + 1) for c in combinations(bits, k)}
        return F.transform(F.array(*(F.lit(_signed(m)) for m in sorted(masks))), lambda m: F.col("fp").bitwiseXOR(m))

    out = None
    for c, chosen in enumerate(choices):
        part = keyed.where(F.col("choice") == c)
        near = part.select("block", "fp", F.explode(points(chosen, 1)).alias("z")).groupBy("block", "z").agg(F.min("fp").alias("b"))
        far = part.select("block", F.col("fp").alias("a"), F.explode(points(chosen, radius - 1)).alias("z"))
        links = far.join(near, ["block", "z"]).where("a <> b").select("a", "b")
        out = links if out is None else out.union(links)
    return out.distinct()


def link_trees(distinct: DataFrame, n: int, *, radius: int = RADIUS, large: int = LARGE_BLOCK, hot: int = HOT_BLOCK, bands: int | None = None) -> DataFrame:
    """(a, b): links, or paths of links, that connect whatever distinct fingerprints within radius bits connect."""
    bands = bands or plan_bands(n, radius)
    keyed = block_keys(distinct, bands, radius)
    if n <= hot:
        return _block_trees(keyed, bands, radius, large)
    # A block can only be hot if as many fingerprints share its key; their number is counted with map-side combining.
    full = stored(keyed.groupBy("choice", "block").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") > hot).select("choice", "block"), "hot-blocks")
    if full.isEmpty():
        return _block_trees(keyed, bands, radius, large)
    return _block_trees(keyed.join(full, ["choice", "block"], "left_anti"), bands, radius, large).union(_hot_links(keyed.join(full, ["choice", "block"], "left_semi"), bands, radius))


def _placed(prints: DataFrame, key: str, **options) -> tuple[DataFrame, int]:
    """(fp, best, component_id, n) of every distinct fingerprint, and the number of documents. best: the smallest (key, th)
    of its component; n: its documents."""
    distinct = stored(prints.groupBy("fp").agg(F.min(key).alias("least"), F.min(F.struct(key, "th")).alias("own"), F.count(F.lit(1)).alias("n")), "distinct-fingerprints")
    size = distinct.agg(F.count(F.lit(1)), F.sum("n")).first()
    roots = components(link_trees(distinct.select("fp"), size[0], **options)).withColumnRenamed("a", "fp")
    placed = stored(distinct.join(roots, "fp", "left").withColumn("root", F.coalesce("root", "fp")), "placed-fingerprints")
    whole = placed.groupBy("root").agg(F.min("least").alias("component_id"), F.min("own").alias("best"), F.count(F.lit(1)).alias("n"))
    back = split_join(placed.select("fp", "root", F.col("n").alias("docs")), whole, "root", size[0])
    return stored(back.select("fp", "best", "component_id", F.col("docs").alias("n")), "fingerprint-components"), size[1] or 0


def near_duplicates(docs: DataFrame, *, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """(key, fp, component_id) for every document."""
    prints = stored(fingerprints(docs, key=key, text=text), "fingerprints")
    placed, total = _placed(prints, key, **options)
    return split_join(prints.select(key, "fp"), placed.drop("best"), "fp", total).select(key, "fp", "component_id")


def report(docs: DataFrame, *, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    out = near_duplicates(docs, key=key, text=text, **options)
    return out.select(key, F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")


def keep_one(docs: DataFrame, *, key: str = "doc_id", text: str = "text", **options) -> DataFrame:
    """One row of each component, the one with the smallest id (of equal ids, the smallest text hash); rows without an id
    stay. Rows are told apart by id and text, so that unrelated texts under one id are decided each by its own component."""
    prints = stored(fingerprints(docs, key=key, text=text).where(F.col(key).isNotNull()), "fingerprints")
    placed, total = _placed(prints, key, **options)
    rows = split_join(prints, placed.drop("component_id"), "fp", total)
    k, th = unused(docs, "__key"), unused(docs, "__th")
    marks = (F.col(key).alias(k), F.col("th").alias(th))
    gone = rows.where(F.struct(key, "th") != F.col("best")).select(*marks).distinct()
    own = (F.col(key) == F.col(k)) & (text_hash(text) == F.col(th))
    kept = docs.join(gone, own, "left_anti")
    again = stored(prints.groupBy(key, "th").agg(F.count(F.lit(1)).alias("c")).where("c > 1").select(*marks), "repeated-rows")
    if again.isEmpty():
        return kept
    once = kept.join(again, own, "left_semi").withColumn(th, text_hash(text)).dropDuplicates([key, th]).drop(th)
    return kept.join(again, own, "left_anti").unionByName(once)
