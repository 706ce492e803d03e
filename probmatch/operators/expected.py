"""The rival semantics: expected edit distance of uncertain windows."""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..kernels import automaton, cdf, dp
from ..kernels.windows import windows
from ..kernels.worlds import by_worlds
from .index import Index, chunk_of

OUT = "query_id int, doc_id long, start int, len int, eed double, lo double, hi double, within double"


def eed_scan(ix: Index, patterns: Sequence, threshold: float, *, lens: str = "all", bounds: bool = False, method: str = "worlds") -> DataFrame:
    """Windows whose expected distance is at most the threshold, every window tried: pieces can't prune here, as worlds
    at any distance count. Worlds are summed in batches; `states` runs the uncapped automaton, which suits short
    patterns under high uncertainty. within: chance of lying within k edits. lens: all of m - k ... m + k, or `same`."""
    letters, core = ix.alphabet.letters, ix.core
    alphabet = ix.alphabet

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for i in range(batch.num_rows):
                doc, c, lo, n = (batch.column(j)[i].as_py() for j in range(4))
                own = chunk_of((lo, batch.column(4)[i].as_py(), batch.column(5)[i].values.to_numpy(zero_copy_only=False), batch.column(6)[i].as_py(), batch.column(7)[i].values.to_numpy(zero_copy_only=False)), letters)
                dense = own.dense()
                for x in patterns:
                    m, k = len(x.p), x.k
                    size = np.array([m]) if lens == "same" else np.arange(max(1, m - k), m + k + 1)
                    aut = automaton.build(alphabet.codes(x.p), m + k, len(letters)) if method == "states" else None
                    for a in range(c * core, min(n, (c + 1) * core), 2048):
                        start = np.arange(a, min(n, (c + 1) * core, a + 2048))
                        yield _rows(x, alphabet, dense, doc, n, lo, start, size, aut, threshold, bounds)

    return ix.chunks.mapInArrow(run, OUT)


def _rows(x, alphabet, dense, doc, n, lo, start, size, aut, threshold, bounds) -> pa.RecordBatch:
    m, k = len(x.p), x.k
    width = int(size.max())
    dist = windows(dense, start - lo, width)
    inside = start[:, None] + size <= n
    # the nearest world bounds the mean from below
    near = dp.closest(np.array(alphabet.codes(x.p)), dist > 0)[:, size]
    ask = inside & (near <= threshold)
    live = np.flatnonzero(ask.any(axis=1))
    eed, within = np.full(inside.shape, np.inf), np.zeros(inside.shape)
    low, high = np.zeros(inside.shape), np.zeros(inside.shape)
    if len(live):
        if aut is not None:
            spread = automaton.prefix_distribution(aut, dist[live], m + k)[:, size]
            eed[live] = spread @ np.arange(m + k + 1)
            within[live] = spread[:, :, : k + 1].sum(axis=2)
        else:
            mean, near_p = by_worlds(np.array(alphabet.codes(x.p)), k, dist[live])
            eed[live], within[live] = mean[:, size], near_p[:, size]
        if bounds:
            f_lo, f_hi = cdf.bounds_table(np.array(alphabet.codes(x.p)), dist[live], m + k)
            # E[d] is the sum over j of the chance that d exceeds j
            low[live] = (1 - np.minimum(1, f_hi[:, m][:, size])).sum(axis=2)
            high[live] = (1 - f_lo[:, m][:, size]).sum(axis=2)
    r, c = np.nonzero(ask & (eed <= threshold))
    return pa.RecordBatch.from_arrays([
        pa.array(np.full(len(r), x.query_id, np.int32)), pa.array(np.full(len(r), doc, np.int64)), pa.array(start[r].astype(np.int32)), pa.array(size[c].astype(np.int32)),
        pa.array(eed[r, c]), pa.array(low[r, c]), pa.array(high[r, c]), pa.array(within[r, c]),
    ], names=[f.split()[0] for f in OUT.split(", ")])


def eed_additive(match_p: Column) -> Column:
    """Sum of mismatch chances of an aligned pair (array of match chances); never below the expected distance."""
    return F.aggregate(match_p, F.lit(0.0), lambda a, x: a + (1 - x))
