"""Starts without a near world leave before their windows are spelled."""

import numpy as np
import pyarrow as pa
import pytest

from probmatch.functions.alphabet import ALPHABETS
from probmatch.kernels import dp, windows
from probmatch.kernels.windows import Chunk
from probmatch.operators.index import Index, Source
from probmatch.plans import matching
from probmatch.plans.matching import Pattern, default_tau


def _chunk(letters: str, n: int = 5000) -> Chunk:
    rng = np.random.default_rng(3)
    code = rng.integers(-1, len(letters), n)
    at = np.sort(rng.choice(n, n // 5, replace=False))
    return Chunk.of_codes(code, at, (code[at] + 1) % len(letters), np.full(len(at), 0.75), letters)


@pytest.mark.parametrize("name", ["dna4", "prot20", "lower26"])
@pytest.mark.parametrize("some", [50, 5000])
@pytest.mark.parametrize("m,k", [(10, 3), (18, 4), (40, 30), (5, 0)])
def test_starts_within_equals_the_nearest_world_of_windows(name, some, m, k):
    own = _chunk(ALPHABETS[name].letters)
    p = np.maximum(own.code[own.first[700 : 700 + m]], 0)
    place = np.sort(np.random.default_rng(4).choice(own.n, some, replace=False))
    place[-1] = own.n - 1
    spelled = own.windows(place, m + k)
    assert (spelled == windows.windows(own.dense(), place, m + k)).all()
    want = (dp.closest(p, spelled > 0)[:, max(1, m - k) :] <= k).any(axis=1)
    got = dp.starts_within(p, own, own.letter_masks(), place, k)
    assert (got == want).all() and (k == 0 or want.any() or some < 5000)


@pytest.mark.parametrize("bits,length", [(2, 8), (2, 4), (3, 8)])
def test_packed_signatures_are_those_of_the_positions(monkeypatch, bits, length):
    own, at = _chunk("ACGT"), np.arange(5000)
    packed = own.sides_at(at, [1, 2, 3, 1], 6, length, 3, bits)
    monkeypatch.setattr(windows, "PACKED", 0)
    assert (packed == own.sides_at(at, [1, 2, 3, 1], 6, length, 3, bits)).all()


class _Texts:
    """Stands for a DataFrame and keeps the pass over its rows."""

    def select(self, *_):
        return self

    def mapInArrow(self, run, _):
        self.run = run
        return self


@pytest.mark.parametrize("sides", [False, True])
def test_windows_are_spelled_of_starts_with_a_near_world_alone(monkeypatch, sides):
    rng, texts, p = np.random.default_rng(5), _Texts(), "ACGTTGCAACGTTGCAAC"
    rows = ["".join("acgt"[i] for i in rng.integers(0, 4, 20_000)) for _ in range(3)]
    rows[1] = rows[1][:500] + p.lower() + rows[1][500:]
    own = [Pattern(1, p, 4, default_tau(len(p)))]
    ix = Index(None, None, ALPHABETS["dna4"], 6, source=Source(texts, 0.16))
    decide, dead = matching._decide_windows, []

    def counted(x, alphabet, dist, *rest):
        dead.append(int((dp.closest(np.array(alphabet.codes(x.p)), dist > 0)[:, len(x.p) - x.k :] > x.k).all(axis=1).sum()))
        return decide(x, alphabet, dist, *rest)

    monkeypatch.setattr(matching, "_decide_windows", counted)
    matching._match_texts(ix, [matching._search(ix, 0, own, signatures=False, sides=sides)])
    found = pa.Table.from_batches(texts.run(iter([pa.RecordBatch.from_pydict({"doc_id": [1, 2, 3], "text": rows})]))).to_pydict()
    assert 2 in found["doc_id"] and dead and not any(dead)
