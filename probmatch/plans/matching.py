"""(k, tau)-matching: the planned pipeline over an index, and the exhaustive scan.

A substring is a match when its chance of lying within k edits of the pattern exceeds tau. The pattern is cut into
k + 1 pieces, one of which must stand exactly in any world within k edits; the pieces probe the index, a descent of the
signature directory prunes what the probes find, the union bound and the nearest world prune starts, bounds decide most
of the rest, and an exact pass over automaton states decides what is left.

Patterns are few: they and their pieces live on the driver and are broadcast. Candidates are grouped by the chunk that
holds their start, with map-side combining. While they are few (BROADCAST_STARTS, counted) they go to the chunks by
broadcast, beyond that both meet in one shuffle.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from dataclasses import dataclass
from itertools import product

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..kernels import automaton, cdf, dp, perturb, sigdp, worlds
from ..kernels.windows import Chunk, windows
from ..operators.index import LONG_STRIP, Index, chunk_of, look_up, strips, tag_columns
from ..sources.io import stored

MATCH = "query_id int, doc_id long, start int, len int, prob double, prob_lo double, prob_hi double, decided_by string"
BATCH = 4096
#: Of windows that share one number of drawn worlds.
PERTURB_BATCH = 256
#: Chances in the windows that are decided together.
WIDE = 1 << 21
#: 16 bytes each.
BROADCAST_STARTS = 1_000_000
#: From this share of uncertain characters on, perturbation is chosen over the CDF's bounds.
HIGH_THETA = 0.24


@dataclass(frozen=True)
class Pattern:
    query_id: int
    p: str
    k: int
    tau: float

    def __post_init__(self):
        if self.k < 0 or self.k >= len(self.p):
            raise ValueError("k must lie between 0 and the pattern's length less one")
        if not 0 <= self.tau < 1:
            raise ValueError("tau must lie in [0, 1)")


@dataclass(frozen=True)
class UncertainPattern:
    """A pattern whose positions are distributions over letters."""

    letters: tuple[dict[str, float], ...]
    k: int
    tau: float

    def worlds(self, most: int = 256) -> list[tuple[str, float]]:
        """Its strings with their chances; more than `most` of them raise."""
        if np.prod([len(x) for x in self.letters], dtype=float) > most:
            raise ValueError("the pattern has too many possible worlds")
        return [("".join(c for c, _ in w), float(np.prod([p for _, p in w]))) for w in product(*(sorted(x.items()) for x in self.letters))]


def default_tau(m: int) -> float:
    return 0.5**m


def pieces(pattern: Pattern) -> list[tuple[int, int, str]]:
    """(number, offset, piece): k + 1 pieces of nearly equal length, the longer ones first."""
    m, n = len(pattern.p), pattern.k + 1
    out, at = [], 0
    for i in range(n):
        size = m // n + (i < m % n)
        out.append((i, at, pattern.p[at : at + size]))
        at += size
    return out


@dataclass(frozen=True)
class Probe:
    """A piece's look-up: the gram (or beginning of grams) at `off` within the piece."""

    number: int
    pattern: Pattern
    offset: int
    piece: str
    off: int
    key: str


def piece_grams(patterns: Sequence[Pattern], ix: Index) -> list[str]:
    """The grams that pieces of the patterns hold: all that list lengths are needed of."""
    return sorted({piece[s : s + ix.q] for x in patterns for _, _, piece in pieces(x) for s in range(len(piece) - ix.q + 1)})


def probes(patterns: Sequence[Pattern], ix: Index, stats: dict[str, int] | None = None) -> list[Probe]:
    """One look-up a piece; of the grams in a longer piece the one with the shortest list, if lists are known. With
    every step-th position kept, a piece is looked up by each of its first `step` grams, one of which is kept."""
    out: list[Probe] = []
    step = ix.meta.get("step", 1)
    for pattern in patterns:
        for _, offset, piece in pieces(pattern):
            spots = list(range(max(1, len(piece) - ix.q + 1)))
            if step > 1:
                if len(piece) < ix.q + step - 1:
                    raise ValueError("pieces are too short for a sampled index")
                spots = spots[:step]
            else:
                spots = [min(spots, key=lambda s: (stats or {}).get(piece[s : s + ix.q], 0))]
            for off in spots:
                out.append(Probe(len(out), pattern, offset, piece, off, piece[off : off + ix.q]))
    return out


def probe(ix: Index, found: Sequence[Probe]) -> DataFrame:
    """(probe, posting columns): the filter on grams reaches the scan, the pieces are broadcast (one row a probe)."""
    spark = ix.postings.sparkSession
    out = None
    for size in sorted({len(x.key) for x in found}):
        own = [x for x in found if len(x.key) == size]
        keys = spark.createDataFrame([(x.number, x.key) for x in own], "probe int, key string")
        if ix.source is not None:
            rows = look_up(ix, sorted({x.key for x in own})).withColumn("key", F.substring("gram", 1, size))
        elif size == ix.q:
            rows = ix.postings.where(F.col("gram").isin(sorted({x.key for x in own}))).withColumn("key", F.col("gram"))
        else:
            begins = None
            for key in sorted({x.key for x in own}):
                begins = F.col("gram").startswith(key) if begins is None else begins | F.col("gram").startswith(key)
            rows = ix.postings.where(begins).withColumn("key", F.substring("gram", 1, size))
        hit = rows.join(F.broadcast(keys), "key").drop("key")
        out = hit if out is None else out.unionByName(hit)
    return out


# --- the directory's descent -----------------------------------------------------------------------------------


def _side_codes(ix: Index, s: str) -> np.ndarray:
    h = ix.alphabet.hashes(ix.bits)
    # a letter that no text has gets a code of its own
    return np.array([h[c] if (c := ix.alphabet.code(x)) >= 0 else 1 << ix.bits for x in s], np.int64)


class Descent:
    """Tables of both sides of a probe. They grow with the tags on the way down; a state is kept for every open level, and
    backtracking returns to it."""

    def __init__(self, ix: Index, x: Probe):
        self.k, self.length, self.bits = x.pattern.k, ix.sig_len, ix.bits
        self.sides = (_side_codes(ix, x.pattern.p[: x.offset + x.off][::-1]), _side_codes(ix, x.pattern.p[x.offset + x.off + len(x.key) :]))
        self.rest = (len(x.pattern.p[x.offset : x.offset + x.off]), len(x.piece[x.off + len(x.key) :]))
        # a gram longer than the piece's rest: the right signature begins q letters on, those between are unknown
        self.gap = ix.q - len(x.key)
        self.bits_of = [sigdp.Side(codes, self.k, 1 << ix.bits) for codes in self.sides] if max(map(len, self.sides)) <= dp.Rows.most else None

    def push(self, tags: np.ndarray, level: int, states: tuple | None) -> tuple[np.ndarray, tuple]:
        """tags[B, 2] of one level under states of the level above: which of them may lead to a match, and their states."""
        total, grown = np.zeros(len(tags), np.int64), []
        for s in (0, 1):
            text = sigdp.unpack(tags[:, s], self.length, self.bits)
            if s == 1 and level == 0 and self.gap:
                text = np.concatenate([np.zeros((len(tags), self.gap), np.int64), text], axis=1)
            codes = self.sides[s][: min(self.rest[s], self.length)]
            if level == 0 and len(codes):  # the piece itself allows no edit
                bad = ((text[:, : len(codes)] != codes) & (text[:, : len(codes)] != 0)).any(axis=1)
                total += np.where(bad, self.k + 1, 0)
            bound, state = sigdp.side_bound(self.sides[s], text, self.k, None if states is None else states[s])
            total += bound
            grown.append(state)
        return total <= self.k, tuple(grown)

    def reached(self, tags: np.ndarray) -> np.ndarray:
        """Rows of tags[N, levels, 2] whose tags may lead to a match on every level; all rows go down together, and those that
        one side rules out leave before the other side is looked at."""
        if self.bits_of is None:
            return np.flatnonzero(self.walk(tags, np.full(len(tags), tags.shape[1])))
        rows, states = np.arange(len(tags)), [x.begin(len(tags)) for x in self.bits_of]
        ones = (1 << self.bits) - 1
        for level in range(tags.shape[1]):
            total = np.zeros(len(rows), np.int64)
            for s in (0, 1):
                side, tag = self.bits_of[s], tags[rows, level, s]
                if s == 1 and level == 0:
                    for _ in range(self.gap):
                        states[s] = side.step(states[s], np.zeros(len(rows), np.int64))
                for i in reversed(range(self.length)):
                    states[s] = side.step(states[s], (tag >> self.bits * i) & ones)
                total = total + side.bound(states[s])
                keep = total <= self.k
                if not keep.all():
                    rows, total = rows[keep], total[keep]
                    states = [tuple([y[keep] for y in part] for part in x) for x in states]
        return rows

    def walk(self, tags: np.ndarray, depth: np.ndarray) -> np.ndarray:
        """tags[N, levels, 2] and the level of each row's list: the rows that a depth-first walk of their tree reaches. The
        children of a node are pushed together; what a node's states cost is given back when its subtree is done."""
        keep = np.zeros(len(tags), bool)

        def below(rows: np.ndarray, level: int, state: tuple | None) -> None:
            children, of = np.unique(tags[rows, level], axis=0, return_inverse=True)
            of = of.ravel()
            above = None if state is None else tuple((np.repeat(col, len(children), axis=0), np.repeat(ended, len(children))) for col, ended in state)
            alive, states = self.push(children, level, above)
            live = alive[of]
            leaf = depth[rows] <= level + 1
            keep[rows[live & leaf]] = True
            deeper = rows[live & ~leaf]
            of = of[live & ~leaf]
            order = np.argsort(of, kind="stable")
            deeper, of = deeper[order], of[order]
            slots = dict(zip(deeper.tolist(), of.tolist(), strict=True))
            for own in np.split(deeper, np.flatnonzero(np.diff(of)) + 1) if len(deeper) else ():
                child = slots[own[0]]
                below(own, level + 1, tuple((col[child : child + 1], ended[child : child + 1]) for col, ended in states))

        if len(tags):
            below(np.arange(len(tags)), 0, None)
        return keep


def _levels(ix: Index, levels: int | None) -> int:
    return min(ix.levels, ix.levels if levels is None else levels)


def prune(ix: Index, rows: DataFrame, found: Sequence[Probe], levels: int | None = None) -> DataFrame:
    """Postings that the descent reaches, in one pass over them: each batch walks the trees of its probes."""
    levels = _levels(ix, levels)
    if not levels:
        return rows
    known = {x.number: Descent(ix, x) for x in found}
    names = rows.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if not batch.num_rows:
                continue
            column = lambda c: batch.column(names.index(c)).to_numpy(zero_copy_only=False)
            number = column("probe")
            tags = np.stack([column(c) for c in tag_columns(levels - 1)], axis=1).astype(np.int64).reshape(len(number), levels, 2)
            depth = np.minimum(column("depth").astype(np.int64), levels) if "depth" in names else np.full(len(number), levels)
            keep = np.zeros(len(number), bool)
            for n in np.unique(number).tolist():
                own = np.flatnonzero(number == n)
                keep[own] = known[n].walk(tags[own], depth[own])
            yield batch.filter(pa.array(keep))

    return rows.mapInArrow(run, rows.schema)


def passed(ix: Index, rows: DataFrame, found: Sequence[Probe]) -> DataFrame:
    """(probe, passed): for each posting the number of levels that it outlasts when the tree is cut off there, in one pass."""
    return passed_all([(ix, found)], rows)


def passed_all(ways: Sequence[tuple[Index, Sequence[Probe]]], rows: DataFrame) -> DataFrame:
    """`passed` for probes of several indexes of as many levels, whose numbers differ."""
    known = {x.number: Descent(ix, x) for ix, found in ways for x in found}
    names, levels = rows.columns, ways[0][0].levels

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            column = lambda c: batch.column(names.index(c)).to_numpy(zero_copy_only=False)
            number, out = column("probe"), np.zeros(batch.num_rows, np.int32)
            tags = np.stack([column(c) for c in tag_columns(levels - 1)], axis=1).astype(np.int64).reshape(len(number), levels, 2)
            depth = column("depth").astype(np.int64) if "depth" in names else np.full(len(number), levels)
            for n in np.unique(number).tolist():
                own = np.flatnonzero(number == n)
                for level in range(1, levels + 1):
                    out[own] += known[n].walk(tags[own, :level], np.minimum(depth[own], level))
            yield pa.RecordBatch.from_arrays([pa.array(number.astype(np.int32)), pa.array(out)], names=["probe", "passed"])

    return rows.mapInArrow(run, "probe int, passed int")


def frontier(ix: Index, rows: DataFrame, found: Sequence[Probe], levels: int | None = None) -> DataFrame:
    """The same postings level by level over the whole index: the distinct tags of a level are tried once, and what hangs
    below those that fail leaves by a semi-join before the next level is looked at."""
    levels = _levels(ix, levels)
    known = {x.number: Descent(ix, x) for x in found}
    depth = F.least(F.col("depth").cast("int"), F.lit(levels)) if "depth" in rows.columns else F.lit(levels)
    rows, done = stored(rows.withColumn("__depth", depth), "frontier"), None
    for level in range(levels):
        names = ["probe", *tag_columns(level)]
        nodes = rows.select(*names).distinct()

        def run(batches: Iterator[pa.RecordBatch], names=names, level=level) -> Iterator[pa.RecordBatch]:
            for batch in batches:
                cols = [batch.column(i).to_numpy(zero_copy_only=False).astype(np.int64) for i in range(len(names))]
                keep = np.zeros(batch.num_rows, bool)
                for n in np.unique(cols[0]).tolist():
                    own, state = np.flatnonzero(cols[0] == n), None
                    for i in range(level + 1):
                        alive, state = known[n].push(np.stack([cols[1 + 2 * i][own], cols[2 + 2 * i][own]], axis=1), i, state)
                    keep[own] = alive
                yield batch.filter(pa.array(keep))

        left = stored(rows.join(nodes.mapInArrow(run, nodes.schema), names, "left_semi").select(*rows.columns), "frontier")
        ended = left.where(F.col("__depth") <= level + 1)
        done = ended if done is None else done.unionByName(ended)
        rows = left.where(F.col("__depth") > level + 1)
    return rows.drop("__depth") if done is None else done.drop("__depth")


# --- from anchors to starts ------------------------------------------------------------------------------------


def expand_starts(rows: DataFrame, found: Sequence[Probe]) -> DataFrame:
    """(query_id, doc_id, start, mass): the starts an anchor allows, and the chance of the union of their anchors."""
    spark = rows.sparkSession
    shift = spark.createDataFrame([(x.number, x.pattern.query_id, x.offset + x.off, x.pattern.k, x.pattern.tau) for x in found], "probe int, query_id int, shift int, k int, tau double")
    at = rows.select("probe", "doc_id", "pos", "g_p").join(F.broadcast(shift), "probe")
    starts = at.select("query_id", "doc_id", "g_p", "tau", F.explode(F.sequence(F.greatest(F.lit(0), F.col("pos") - F.col("shift") - F.col("k")), F.greatest(F.lit(0), F.col("pos") - F.col("shift") + F.col("k")))).alias("start"))
    return starts.groupBy("query_id", "doc_id", "start").agg(F.sum("g_p").alias("mass"), F.max("tau").alias("tau"))


def mass_filter(starts: DataFrame) -> DataFrame:
    """Starts whose anchors' chances add up to more than tau: the chance of a match is at most that of the union of its anchors."""
    return starts.where(F.col("mass") > F.col("tau")).select("query_id", "doc_id", "start")


def _chunk(batch: pa.RecordBatch, i: int, letters: str) -> tuple[int, int, int, Chunk]:
    """(document, first position, length of the text, chunk) of a row that begins with doc_id, lo, n, base, apos, ach, ap."""
    doc, lo, n = (batch.column(c)[i].as_py() for c in range(3))
    list_of = lambda c: batch.column(c)[i].values.to_numpy(zero_copy_only=False)
    return doc, lo, n, chunk_of((lo, batch.column(3)[i].as_py(), list_of(4), batch.column(5)[i].as_py(), list_of(6)), letters)


TEXT = ("doc_id", "lo", "n", "base", "apos", "ach", "ap")


def anchor_chances(ix: Index, rows: DataFrame, found: Sequence[Probe], *, exact: bool = False) -> DataFrame:
    """rows of postings with lo and hi: bounds of the chance that the posting's gram stands there and both sides of the
    pattern lie within k edits of the text beside it. The sides are independent, as they read different characters; each is
    bounded by its own table with a free end. exact: also the chance itself, by all worlds of the sides."""
    known, alphabet = {x.number: x for x in found}, ix.alphabet
    grouped = rows.groupBy("doc_id", "chunk").agg(F.collect_list(F.struct("probe", "pos", "g_p")).alias("cs"))
    joined = ix.chunks.join(grouped, ["doc_id", "chunk"]).select(*TEXT, "chunk", *(F.col(f"cs.{c}").alias(f"c_{c}") for c in ("probe", "pos", "g_p")))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                doc, lo, n, own = _chunk(batch, i, alphabet.letters)
                number, pos, chance = (batch.column(c)[i].values.to_numpy(zero_copy_only=False) for c in (8, 9, 10))
                for x in (known[q] for q in np.unique(number).tolist()):
                    at = np.flatnonzero(number == x.number)
                    start = pos[at].astype(np.int64)
                    low, high, true = _sides(alphabet, own, start - lo, start, n, chance[at], x.pattern, x.offset + x.off, len(x.key), exact)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), x.number, np.int32)), pa.array(np.full(len(at), doc, np.int64)), pa.array(start.astype(np.int32)), pa.array(chance[at]), pa.array(low), pa.array(high), pa.array(true, mask=np.isnan(true))], names=["probe", "doc_id", "pos", "g_p", "lo", "hi", "prob"])

    return joined.mapInArrow(run, "probe int, doc_id long, pos int, g_p double, lo double, hi double, prob double")


def _sides(alphabet, own: Chunk, place: np.ndarray, start: np.ndarray, n, chance: np.ndarray, pattern: Pattern, left_n: int, end: int, exact: bool = False) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bounds of the chance of anchors with both sides, and the chance itself; an anchor of `end` letters stands at place in
    own, at start in a text of n positions, and left_n letters of the pattern lie before it."""
    k = pattern.k
    left, right = pattern.p[:left_n][::-1], pattern.p[left_n + end :]
    w_l, w_r = len(left) + k, len(right) + k

    def side(p: str, dist: np.ndarray, known_n: np.ndarray) -> list[np.ndarray]:
        codes = np.array(alphabet.codes(p), np.int64)
        lo, hi = cdf.bounds_table(codes, dist, k)
        out = [lo[:, len(p)].max(axis=1), np.minimum(1.0, hi[:, len(p)].sum(axis=1))]
        return [*out, worlds.side_distribution(codes, k, dist, known_n)] if exact else out

    a = side(left, own.before(place, w_l), np.minimum(start, w_l))
    b = side(right, own.windows(place + end, w_r), np.minimum(np.maximum(n - start - end, 0), w_r))
    low, high = cdf.combine_sides((a[0], a[1]), (b[0], b[1]), chance, k)
    true = cdf.combine_sides((a[2], a[2]), (b[2], b[2]), chance, k)[0] if exact else np.full(len(place), np.nan)
    return low, high, true


# --- verification ----------------------------------------------------------------------------------------------


#: What decides a window, by the number kept for it.
DECIDED = ("", "closest_world", "pert_lo", "pert_hi", "cdf_lo", "cdf_hi", "sample", "exact_worlds", "exact_states")


@dataclass(frozen=True)
class Options:
    """bounds: any of closest, cdf, pert, in that order of use. rule: cell rule of the CDF's bounds. exact: states, worlds (up
    to max_worlds a window, states beyond) or sample (an estimate from `draws` worlds, with an interval that misses with
    chance delta). t: worlds that perturbation starts from, or `adaptive`. second: perturbation also joins worlds. want_prob:
    the chance of every match. everything: also windows that are no match; without remote, not those that the nearest world
    rules out."""

    bounds: tuple[str, ...] = ("closest", "cdf")
    rule: str = "conditioned"
    exact: str = "states"
    t: int | str = 11
    second: bool = True
    want_prob: bool = False
    everything: bool = False
    remote: bool = True
    max_worlds: int = 1 << 16
    seed: int = 17
    draws: int = 1000
    delta: float = 1e-3

    def __post_init__(self):
        for b in self.bounds:
            if b not in ("closest", "cdf", "pert"):
                raise ValueError(f"no bound {b!r}")
        if self.exact not in ("states", "worlds", "sample"):
            raise ValueError(f"no exact method {self.exact!r}")
        if self.t != "adaptive" and not (isinstance(self.t, int) and self.t > 0):
            raise ValueError("t must be a positive number or 'adaptive'")


def choose_bounds(theta: float) -> tuple[str, ...]:
    """Bounds by the share of uncertain characters: perturbation gains where there are many."""
    return ("closest", "pert") if theta >= HIGH_THETA else ("closest", "cdf")


def theta_of(ix: Index) -> float:
    """Share of uncertain characters, from the chunks (the halos counted with them)."""
    row = ix.chunks.agg(F.sum(F.size(F.array_distinct("apos"))).alias("u"), F.sum(F.length("base")).alias("n")).first()
    return (row.u or 0) / row.n if row.n else 0.0


def _options(ix: Index, bounds: Sequence[str] | str = ("closest", "cdf"), **options) -> Options:
    return Options(choose_bounds(theta_of(ix)) if bounds == "auto" else tuple(bounds), **options)


def _run(ix: Index, patterns: Sequence[Pattern], o: Options, scan: bool):
    """The pass over chunk rows; their starts come with them, or are all of the core's."""
    known, alphabet, core = {x.query_id: x for x in patterns}, ix.alphabet, ix.core
    if max((len(x.p) + x.k for x in patterns), default=0) > ix.halo:
        raise ValueError("the halo is shorter than a window")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                doc, lo, n, own = _chunk(batch, i, alphabet.letters)
                dense = own.dense()
                if scan:
                    c = batch.column(7)[i].as_py()
                    todo = [(q, np.arange(c * core, max(c * core, min(n, (c + 1) * core)), dtype=np.int64)) for q in known]
                else:
                    qs, ss = (batch.column(j)[i].values.to_numpy(zero_copy_only=False) for j in (7, 8))
                    todo = [(q, np.sort(ss[(qs == q) & (ss < n)]).astype(np.int64)) for q in np.unique(qs).tolist()]
                for q, start in todo:
                    for a in range(0, len(start), BATCH):
                        yield from _decide(known[q], alphabet, dense, doc, n, lo, start[a : a + BATCH], o)

    return run


def verify(ix: Index, starts: DataFrame, patterns: Sequence[Pattern], *, few: int = BROADCAST_STARTS, **options) -> DataFrame:
    """Decide (query_id, doc_id, start); options as in Options, bounds also `auto`. Starts and chunks meet in one join, one
    pass over the result decides."""
    if ix.source is not None:
        return verify_all(ix, starts, patterns, [options], few=few).drop("search")
    run = _run(ix, patterns, _options(ix, **options), False)
    grouped = starts.select("doc_id", F.floor(F.col("start") / ix.core).cast("int").alias("chunk"), F.struct("query_id", "start").alias("c")).groupBy("doc_id", "chunk").agg(F.collect_list("c").alias("cs"))
    side = _side(grouped, few)
    rows = ix.chunks.join(side, ["doc_id", "chunk"]).select(*TEXT, F.col("cs.query_id").alias("qs"), F.col("cs.start").alias("ss"))
    return rows.mapInArrow(run, MATCH)


def _side(grouped: DataFrame, few: int) -> DataFrame:
    grouped = stored(grouped, "candidates")
    n = grouped.agg(F.sum(F.size("cs"))).first()[0] or 0
    return F.broadcast(grouped) if n <= few else grouped.hint("merge")


def verify_all(ix: Index, starts: DataFrame, patterns: Sequence[Pattern], ways: Sequence[dict], *, few: int = BROADCAST_STARTS) -> DataFrame:
    """(search, columns of `verify`) of an index that isn't stored, by each of several options, numbered from 0 on. The texts
    themselves meet their starts, which takes a fraction of what their chunks would, and their windows are spelled once."""
    alphabet, core, halo, theta, seed = ix.alphabet, ix.core, ix.halo, ix.source.theta, ix.source.seed
    if max((len(x.p) + x.k for x in patterns), default=0) > halo:
        raise ValueError("the halo is shorter than a window")
    own = [_options(ix, **o) for o in ways]
    groups = {x.query_id: [(i, x, o) for i, o in enumerate(own)] for x in patterns}
    side = _side(starts.groupBy("doc_id").agg(F.collect_list(F.struct("query_id", "start")).alias("cs")), few)
    rows = ix.source.texts.select("doc_id", "text").join(side, "doc_id").select("doc_id", "text", F.col("cs.query_id").alias("qs"), F.col("cs.start").alias("ss"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: dict[int, list[tuple]] = {q: [] for q in groups}
        for batch in batches:
            of = {}
            for r, doc in enumerate(batch.column(0).to_pylist()):
                qs, ss = (batch.column(c)[r].values.to_numpy(zero_copy_only=False).astype(np.int64) for c in (2, 3))
                of[doc] = qs, ss, ss // core
            for strip in strips(iter([batch]), alphabet, theta, seed, core=core, halo=halo):
                found: dict[int, list[np.ndarray]] = {q: [] for q in groups}
                for doc, c, lo, at, n in zip(strip.doc.tolist(), strip.chunk.tolist(), strip.lo.tolist(), strip.at.tolist(), strip.n.tolist(), strict=True):
                    qs, ss, in_chunk = of[doc]
                    here = (in_chunk == c) & (ss < n)
                    for q in np.unique(qs[here]).tolist():
                        found[q].append(np.sort(ss[here & (qs == q)]) - lo + at)
                for q, places in found.items():
                    if not places:
                        continue
                    place = np.concatenate(places)
                    i = strip.owner(place)
                    yield from _hold(alphabet, [groups[q]], held[q], strip.own, place, strip.doc[i], strip.n[i], place + strip.lo[i] - strip.at[i], np.ones(len(place), np.int64))
        for q, waiting in held.items():
            if waiting:
                yield from _decide_held(alphabet, [groups[q]], waiting)

    return rows.mapInArrow(run, f"search int, {MATCH}")


def _decide(x: Pattern, alphabet, dense: np.ndarray, doc, n, lo, start: np.ndarray, o: Options) -> Iterator[pa.RecordBatch]:
    """Windows from start on; doc, n (the text's length) and lo (the position that dense begins with) are one or one each."""
    doc, n, lo = (np.broadcast_to(np.asarray(v, np.int64), start.shape) for v in (doc, n, lo))
    for _, rows in _decide_windows(x, alphabet, windows(dense, start - lo, len(x.p) + x.k), doc, n, start, o):
        yield rows


def _hold(alphabet, groups: Sequence[Sequence[tuple[int, Pattern, Options]]], held: list[tuple], own: Chunk, place: np.ndarray, doc: np.ndarray, n: np.ndarray, start: np.ndarray, of: np.ndarray) -> Iterator[pa.RecordBatch]:
    """Windows from place on in own join those that wait; what is decided once they are many. of: bits of the groups that ask."""
    x = groups[0][0][1]
    width = len(x.p) + x.k
    most = max(1, WIDE // (width * len(alphabet.letters)))
    for a in range(0, len(place), most):
        b = slice(a, a + most)
        held.append((own.windows(place[b], width), doc[b], n[b], start[b], of[b]))
        if sum(len(h[1]) for h in held) >= most:
            yield from _decide_held(alphabet, groups, held)


def _decide_held(alphabet, groups: Sequence[Sequence[tuple[int, Pattern, Options]]], held: list[tuple]) -> Iterator[pa.RecordBatch]:
    """The windows that wait, for each (search, pattern, options) of each group those that it asks for, with the search's
    number. What a window's decision depends on is the window, pattern and options, so groups with the same options share it."""
    dist, doc, n, start, of = (np.concatenate(x) for x in zip(*held, strict=True))
    held.clear()
    ways: dict[Options, list[tuple[int, Pattern, int]]] = {}
    for i, group in enumerate(groups):
        for number, x, o in group:
            ways.setdefault(o, []).append((number, x, 1 << i))
    for o, asked in ways.items():
        part = np.flatnonzero(of & np.bitwise_or.reduce([bit for _, _, bit in asked]))
        if not len(part):
            continue
        # without a copy where all windows are asked for
        own = (dist, doc, n, start) if len(part) == len(of) else (dist[part], doc[part], n[part], start[part])
        for r, rows in _decide_windows(asked[0][1], alphabet, *own, o):
            whose = of[part[r]]
            for number, x, bit in asked:
                mine = (whose & bit) != 0
                got = rows if mine.all() else rows.filter(pa.array(mine))
                if got.num_rows:
                    columns = [pa.array(np.full(got.num_rows, v, np.int32)) for v in (number, x.query_id)]
                    yield pa.RecordBatch.from_arrays([*columns, *got.columns[1:]], names=["search", *got.schema.names])


def _decide_windows(x: Pattern, alphabet, dist: np.ndarray, doc: np.ndarray, n: np.ndarray, start: np.ndarray, o: Options) -> Iterator[tuple[np.ndarray, pa.RecordBatch]]:
    """Rows and, for each, the number of its window."""
    m, k = len(x.p), x.k
    width = m + k
    codes = np.array(alphabet.codes(x.p), np.int64)
    lens = np.arange(max(1, m - k), width + 1)
    inside = start[:, None] + lens <= n[:, None]
    low, high, prob = np.zeros(inside.shape), np.ones(inside.shape), np.full(inside.shape, np.nan)
    by = np.zeros(inside.shape, np.int8)
    open_ = inside.copy()
    # without a copy where all windows are asked for
    of = lambda part: dist if len(part) == len(dist) else dist[part]
    keys = _window_keys(doc, start, o.seed)

    def settle(name_lo: str, name_hi: str) -> None:
        nonlocal open_
        yes, no = open_ & (low > x.tau), open_ & (high <= x.tau)
        by[yes], by[no] = DECIDED.index(name_lo), DECIDED.index(name_hi)
        open_ = open_ & ~yes & ~no

    if "closest" in o.bounds:
        high[~dp.within(codes, dist > 0, k)[:, lens]] = 0.0
        settle("closest_world", "closest_world")
    live = np.flatnonzero(open_.any(axis=1))
    if "pert" in o.bounds and len(live):
        step = PERTURB_BATCH if o.t == "adaptive" else BATCH
        for a in range(0, len(live), step):
            part = live[a : a + step]
            p_lo, p_hi = perturb.adaptive(codes, dist[part], k, lens, keys[part])[:2] if o.t == "adaptive" else perturb.bounds(codes, dist[part], k, lens, o.t, keys[part], second=o.second)
            low[part], high[part] = np.where(open_[part], np.maximum(low[part], p_lo), low[part]), np.where(open_[part], np.minimum(high[part], p_hi), high[part])
        settle("pert_lo", "pert_hi")
        live = np.flatnonzero(open_.any(axis=1))
    if "cdf" in o.bounds and len(live):
        f_lo, f_hi = cdf.cdf_bounds(codes, of(live), k, o.rule)
        low[live] = np.where(open_[live], np.maximum(low[live], f_lo[:, lens]), low[live])
        high[live] = np.where(open_[live], np.minimum(high[live], f_hi[:, lens]), high[live])
        settle("cdf_lo", "cdf_hi")
    ask = open_ | ((low > x.tau) & inside if o.want_prob else False)
    live = np.flatnonzero(ask.any(axis=1))
    if len(live) and o.exact == "sample":
        share = worlds.sample_probability(codes, k, dist[live], keys[live], o.draws)[:, lens]
        prob[live] = np.where(ask[live], share, np.nan)
        wide = worlds.hoeffding(o.draws, o.delta)
        low[live], high[live] = np.where(ask[live], np.maximum(low[live], share - wide), low[live]), np.where(ask[live], np.minimum(high[live], share + wide), high[live])
        by[open_] = DECIDED.index("sample")
    elif len(live):
        if o.exact == "worlds":
            some = live[worlds.count(of(live)) <= o.max_worlds]
            prob[some] = np.where(ask[some], worlds.near(codes, k, of(some))[:, lens], np.nan)
            by[some] = np.where(open_[some], DECIDED.index("exact_worlds"), by[some])
        missing = np.flatnonzero((ask & np.isnan(prob)).any(axis=1))
        if len(missing):
            aut = automaton.build(tuple(codes.tolist()), k, len(alphabet.letters))
            prob[missing] = np.where(ask[missing], automaton.match_probability(aut, dist[missing], k)[:, lens], np.nan)
            by[missing] = np.where(open_[missing], DECIDED.index("exact_states"), by[missing])
    match = np.where(np.isnan(prob), low > x.tau, prob > x.tau)
    r, c = np.nonzero(inside & (by > 0) & (o.remote | (by != DECIDED.index("closest_world"))) if o.everything else inside & match)
    if len(r):
        p = prob[r, c]
        yield r, pa.RecordBatch.from_arrays([
            pa.array(np.full(len(r), x.query_id, np.int32)), pa.array(doc[r]), pa.array(start[r].astype(np.int32)), pa.array(lens[c].astype(np.int32)),
            pa.array(p, mask=np.isnan(p)), pa.array(low[r, c]), pa.array(high[r, c]), pa.array([DECIDED[i] for i in by[r, c].tolist()], pa.string()),
        ], names=[f.split()[0] for f in MATCH.split(", ")])


def _window_keys(doc: np.ndarray, start: np.ndarray, seed: int) -> np.ndarray:
    """What the draws of a window depend on."""
    return (doc.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(seed)) ^ (start.astype(np.uint64) << np.uint64(20))


def _spelled(ix: Index, patterns: Sequence[Pattern]) -> list[Pattern]:
    """The patterns that texts of this alphabet can hold at all."""
    return [x for x in patterns if all(ix.alphabet.code(c) >= 0 for c in x.p)]


def kt_match(ix: Index, patterns: Sequence[Pattern], *, signatures: bool = True, levels: int | None = None, stats: dict[str, int] | None = None, sides: bool = False, **options) -> DataFrame:
    """Matches of the patterns by way of the index; options as in `verify`. A pattern with a letter outside the alphabet has
    none. sides: the union bound adds up what both sides allow instead of the grams' chances alone."""
    patterns = _spelled(ix, patterns)
    if not patterns:
        return ix.chunks.sparkSession.createDataFrame([], MATCH)
    if ix.source is not None:
        return _match_texts(ix, [_search(ix, 0, patterns, signatures=signatures, levels=levels, stats=stats, sides=sides, **options)]).drop("search")
    found = probes(patterns, ix, stats)
    rows = probe(ix, found)
    if signatures:
        rows = prune(ix, rows, found, levels)
    if sides:
        rows = anchor_chances(ix, rows, found).select("probe", "doc_id", "pos", F.col("hi").alias("g_p"))
    return verify(ix, mass_filter(expand_starts(rows, found)), patterns, **options)


def kt_match_all(ix: Index, searches: Sequence[tuple[Sequence[Pattern], dict]]) -> DataFrame:
    """(search, columns of `kt_match`) of several searches, each patterns and the options of `kt_match`, numbered from 0 on. By
    an index that isn't stored all of them take one pass over the texts and share what they look up alike; each decides by
    its own bounds."""
    own = [(i, _spelled(ix, patterns), options) for i, (patterns, options) in enumerate(searches)]
    own = [x for x in own if x[1]]
    if not own:
        return ix.chunks.sparkSession.createDataFrame([], f"search int, {MATCH}")
    if ix.source is not None:
        return _match_texts(ix, [_search(ix, i, patterns, **options) for i, patterns, options in own])
    out = None
    for i, patterns, options in own:
        rows = kt_match(ix, patterns, **options).select(F.lit(i).alias("search"), "*")
        out = rows if out is None else out.unionByName(rows)
    return out


@dataclass(frozen=True)
class _Search:
    number: int
    patterns: Sequence[Pattern]
    #: By pattern: a look-up for each of its pieces.
    found: dict[int, list[Probe]]
    levels: int
    sides: bool
    options: Options


def _search(ix: Index, number: int, patterns: Sequence[Pattern], *, signatures: bool = True, levels: int | None = None, stats: dict[str, int] | None = None, sides: bool = False, **options) -> _Search:
    pieces_of: dict[int, dict[int, Probe]] = {x.query_id: {} for x in patterns}
    for x in probes(patterns, ix, stats):
        pieces_of[x.pattern.query_id].setdefault(x.offset, x)
    return _Search(number, patterns, {q: list(x.values()) for q, x in pieces_of.items()}, _levels(ix, levels) if signatures else 0, sides, _options(ix, **options))


def _match_texts(ix: Index, searches: Sequence[_Search]) -> DataFrame:
    """Matches by an index that isn't stored: the same steps strip by strip, in one pass over the texts. All that a start of a
    chunk's core depends on lies in the chunk, so anchors are never shuffled. A piece longer than a gram is looked up whole."""
    alphabet, core, halo, q, bits, sig_len, theta, seed = ix.alphabet, ix.core, ix.halo, ix.q, ix.bits, ix.sig_len, ix.source.theta, ix.source.seed
    # an anchor lies within a window and k of its start, and its signatures within the gram and the levels beside it
    if max(len(x.p) + 2 * x.k for s in searches for x in s.patterns) + q + ix.levels * sig_len > halo:
        raise ValueError("the halo is shorter than a window and its signatures")
    hashes = alphabet.hashes(bits)
    probe_key = lambda y: (y.pattern.p, y.pattern.k, y.offset, y.off)
    known = {probe_key(y): Descent(ix, y) for s in searches for own in s.found.values() for y in own}
    # what finds the same starts looks them up once; what has the same pattern is decided together, so that its windows are
    # spelled once, whichever of the searches found them
    alike: dict[tuple, list[tuple[int, Pattern, Options]]] = {}
    first: dict[tuple, _Search] = {}
    for s in searches:
        for x in s.patterns:
            by = tuple(probe_key(y) for y in s.found[x.query_id]) if s.levels else (x.p, x.k)
            alike.setdefault(key := (by, x.tau, s.levels, s.sides), []).append((s.number, x, s.options))
            first.setdefault(key, s)
    together: dict[tuple, list[tuple]] = {}
    for key, group in alike.items():
        together.setdefault((group[0][1].p, group[0][1].k, group[0][1].tau), []).append(key)
    # as many as there are bits to note who asks
    packs = [own[i : i + 62] for own in together.values() for i in range(0, len(own), 62)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        # windows wait for those of later strips, so that numpy's calls don't grow with the number of strips
        waiting: list[list[tuple]] = [[] for _ in packs]
        for strip in strips(batches, alphabet, theta, seed, core=core, halo=halo, most=LONG_STRIP):
            own = strip.own
            masks, spelled, masses_of, left_of = own.letter_masks(), {}, {}, {}
            for pack, held in zip(packs, waiting, strict=True):
                of = np.zeros(own.n, np.int64)
                for bit, key_of in enumerate(pack):
                    _, tau, levels, sides = key_of
                    s, x = first[key_of], alike[key_of][0][1]
                    anchors = []
                    for y in s.found[x.query_id]:
                        if y.piece not in spelled:
                            code = np.array(alphabet.codes(y.piece), np.int64)
                            spelled[y.piece] = own.spelled(code, masks)
                            masses_of[y.piece] = own.chance(code, spelled[y.piece])
                        at, mass = spelled[y.piece], masses_of[y.piece]
                        if levels and len(at):
                            key = (*probe_key(y), levels)
                            if key not in left_of:
                                tags = own.sides_at(at + y.off, hashes, q, sig_len, levels, bits).reshape(len(at), levels, 2)
                                left_of[key] = known[key[:-1]].reached(tags)
                            at, mass = at[left_of[key]], mass[left_of[key]]
                        if len(at):
                            i = strip.owner(at)[:, None]
                            begin = at[:, None] - strip.at[i] + strip.lo[i] - y.offset + np.arange(-x.k, x.k + 1)
                            start = np.maximum(0, begin)
                            # of an anchor's starts before the text's begin one is left, the begin itself
                            ok = (start // core == strip.chunk[i]) & (start < strip.n[i]) & ((begin >= 0) | (np.arange(-x.k, x.k + 1) == x.k))
                            anchors.append((y, at, mass, start - strip.lo[i] + strip.at[i], ok))
                    if sides and anchors:
                        # what both sides allow is asked of anchors that have a start with a world within k edits
                        near = np.zeros(own.n, bool)
                        place = np.unique(np.concatenate([place[ok] for _, _, _, place, ok in anchors]))
                        near[place[dp.starts_within(np.array(alphabet.codes(x.p), np.int64), own, masks, place, x.k)]] = True
                        asked, anchors = anchors, []
                        for y, at, mass, place, ok in asked:
                            some = np.flatnonzero((ok & near[np.where(ok, place, 0)]).any(axis=1))
                            if len(some):
                                i = strip.owner(at[some])
                                mass = _sides(alphabet, own, at[some], at[some] - strip.at[i] + strip.lo[i], strip.n[i], mass[some], x, y.offset, len(y.piece))[1]
                                anchors.append((y, at[some], mass, place[some], ok[some]))
                    starts = [place[ok] for _, _, _, place, ok in anchors]
                    masses = [np.broadcast_to(mass[:, None], ok.shape)[ok] for _, _, mass, _, ok in anchors]
                    if not starts:
                        continue
                    of |= (np.bincount(np.concatenate(starts), np.concatenate(masses), own.n) > tau).astype(np.int64) << bit
                place = np.flatnonzero(of)
                if not len(place):
                    continue
                # a start without a world within k edits has no match, by whatever bounds it would be decided
                if not any(o.everything and o.remote for key in pack for _, _, o in alike[key]):
                    place = place[dp.starts_within(np.array(alphabet.codes(x.p), np.int64), own, masks, place, x.k)]
                i = strip.owner(place)
                start = place + strip.lo[i] - strip.at[i]
                yield from _hold(alphabet, [alike[key] for key in pack], held, own, place, strip.doc[i], strip.n[i], start, of[place])
        for pack, held in zip(packs, waiting, strict=True):
            if held:
                yield from _decide_held(alphabet, [alike[key] for key in pack], held)

    return ix.source.texts.select("doc_id", "text").mapInArrow(run, f"search int, {MATCH}")


def kt_match_uncertain(ix: Index, pattern: UncertainPattern, *, most: int = 256, **options) -> DataFrame:
    """(doc_id, start, len, prob) of an uncertain pattern: its worlds are searched in one pass, and their chances add up."""
    own = pattern.worlds(most)
    weight = F.element_at(F.array(*(F.lit(p) for _, p in own)), F.col("query_id"))
    rows = kt_match(ix, [Pattern(i, s, pattern.k, 0.0) for i, (s, _) in enumerate(own, 1)], want_prob=True, **options)
    return rows.groupBy("doc_id", "start", "len").agg(F.sum(F.col("prob") * weight).alias("prob")).where(F.col("prob") > pattern.tau)


def kt_scan(ix: Index, patterns: Sequence[Pattern], *, exact: str = "worlds", bounds: Sequence[str] | str = (), **options) -> DataFrame:
    """The same answer from every start of every text, without an index; narrow."""
    patterns = _spelled(ix, patterns)
    run = _run(ix, patterns, _options(ix, bounds, exact=exact, **options), True)
    return ix.chunks.select(*TEXT, "chunk").mapInArrow(run, MATCH)


def loci(matches: DataFrame) -> DataFrame:
    """(query_id, doc_id, start, end, n): overlapping matching substrings merged, with the number merged."""
    by = Window.partitionBy("query_id", "doc_id").orderBy("start", "stop")
    rows = matches.select("query_id", "doc_id", "start", (F.col("start") + F.col("len")).alias("stop"))
    reach = F.max("stop").over(by.rowsBetween(Window.unboundedPreceding, -1))
    marked = rows.withColumn("new", F.when(F.col("start") < reach, 0).otherwise(1)).withColumn("locus", F.sum("new").over(by.rowsBetween(Window.unboundedPreceding, 0)))
    return marked.groupBy("query_id", "doc_id", "locus").agg(F.min("start").alias("start"), F.max("stop").alias("end"), F.count(F.lit(1)).alias("n")).drop("locus")


def top(matches: DataFrame, n: int) -> DataFrame:
    """The n likeliest matches of each pattern; ties by document, start and length."""
    by = Window.partitionBy("query_id").orderBy(F.desc("prob"), "doc_id", "start", "len")
    return matches.withColumn("rank", F.row_number().over(by)).where(F.col("rank") <= n)
