"""Bounds on the cumulative distribution of the distance, cell by cell of the table.

`conditioned` treats every letter that a text position can take apart while a column is filled: the cell above lies
in the same column and so depends on that letter, the cells to the left don't. `independent` ignores that and is
kept to show what it does; it can leave the true value outside its bounds.
"""

from __future__ import annotations

import numpy as np

from .dp import within

#: Windows whose tables are filled at a time.
TABLES = 4096


def _step(value: np.ndarray | int, k: int) -> np.ndarray:
    return (np.arange(k + 1) >= np.asarray(value)[..., None]).astype(float)


def _shift(f: np.ndarray) -> np.ndarray:
    """F[j - 1], with 0 for j = 0."""
    return np.concatenate([np.zeros((*f.shape[:-1], 1)), f[..., :-1]], axis=-1)


def bounds_table(p: np.ndarray, dist: np.ndarray, k: int, rule: str = "conditioned") -> tuple[np.ndarray, np.ndarray]:
    """Lower and upper bounds of Pr[D <= j] in all cells: two arrays [B, m + 1, W + 1, k + 1]."""
    if rule not in ("conditioned", "independent"):
        raise ValueError(f"no rule {rule!r}")
    b, w, _ = dist.shape
    m = len(p)
    lo = np.zeros((b, m + 1, w + 1, k + 1))
    hi = np.zeros_like(lo)
    lo[:, :, 0] = hi[:, :, 0] = _step(np.arange(m + 1), k)
    lo[:, 0] = hi[:, 0] = _step(np.arange(w + 1), k)
    for j in range(1, w + 1):
        (_conditioned if rule == "conditioned" else _independent)(p, dist[:, j - 1], lo, hi, j, k)
    return lo, hi


def _conditioned(p, weight, lo, hi, j, k):
    b, m = len(weight), len(p)
    # the letters that a position can take, in their order, as many as the most that one has
    most = int((weight > 0).sum(axis=1).max(initial=0))
    letters = np.argsort(weight <= 0, axis=1, kind="stable")[:, :most]
    shares = np.take_along_axis(weight, letters, axis=1)
    none = np.zeros((b, k + 1))
    for letter, share in zip(letters.T[:, :, None], shares.T[:, :, None], strict=True):
        up_lo = up_hi = np.broadcast_to(_step(j, k), (b, k + 1)) if j <= k + 1 else none
        for i in range(max(1, j - k), min(m, j + k) + 1):
            diag_lo, diag_hi = lo[:, i - 1, j - 1], hi[:, i - 1, j - 1]
            same = letter == p[i - 1]
            new_lo = np.where(same, diag_lo, _shift(np.maximum(np.maximum(diag_lo, lo[:, i, j - 1]), up_lo)))
            new_hi = np.where(same, diag_hi, np.minimum(np.minimum(1.0, diag_hi), _shift(diag_hi + hi[:, i, j - 1] + up_hi)))
            lo[:, i, j] += share * new_lo
            hi[:, i, j] += share * new_hi
            up_lo, up_hi = new_lo, new_hi


def _last_row(p: np.ndarray, dist: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The bounds of `bounds_table` by the conditioned rule for the whole pattern within k: two arrays [B, W + 1]. A column at a
    time, budgets and cells before windows, so that what is computed together lies together."""
    b, w, _ = dist.shape
    m, n = len(p), k + 1
    first = lambda v: np.repeat((np.arange(n) >= v).astype(float)[:, None], b, axis=1)
    zero = np.zeros((n, b))
    lo = [first(i) for i in range(m + 1)]
    hi = list(lo)
    out = np.zeros((2, w + 1, b))
    out[:, 0] = lo[m][k]
    for j in range(1, w + 1):
        weight = dist[:, j - 1]
        most = int((weight > 0).sum(axis=1).max(initial=0))
        letters = np.argsort(weight <= 0, axis=1, kind="stable")[:, :most]
        shares = np.take_along_axis(weight, letters, axis=1)
        top = first(j)
        new_lo, new_hi = [top] + [zero] * m, [top] + [zero] * m
        band = range(max(1, j - k), min(m, j + k) + 1)
        for c, (letter, share) in enumerate(zip(letters.T, np.ascontiguousarray(shares.T), strict=True)):
            # windows without so many letters have no share left and keep what they have
            some = slice(None) if c == 0 else np.flatnonzero(share > 0)
            letter, share = letter[some], share[some]
            cells = len(share)
            up_lo = up_hi = first(j)[:, :cells] if j <= k + 1 else zero[:, :cells]
            for i in band:
                diag_lo, diag_hi = lo[i - 1][:, some], hi[i - 1][:, some]
                same = letter == p[i - 1]
                cell_lo, cell_hi = np.zeros((n, cells)), diag_hi.copy()
                best = np.maximum(diag_lo[:-1], lo[i][:-1, some])
                np.maximum(best, up_lo[:-1], out=cell_lo[1:])
                total = diag_hi[:-1] + hi[i][:-1, some]
                total += up_hi[:-1]
                np.minimum(cell_hi, 1.0, out=cell_hi)
                np.minimum(cell_hi[1:], total, out=cell_hi[1:])
                cell_hi[0] = 0.0
                np.copyto(cell_lo, diag_lo, where=same)
                np.copyto(cell_hi, diag_hi, where=same)
                if c == 0:
                    new_lo[i], new_hi[i] = share * cell_lo, share * cell_hi
                else:
                    new_lo[i][:, some] += share * cell_lo
                    new_hi[i][:, some] += share * cell_hi
                up_lo, up_hi = cell_lo, cell_hi
        lo, hi = new_lo, new_hi
        out[0, j], out[1, j] = lo[m][k], hi[m][k]
    return out[0].T, out[1].T


def _independent(p, weight, lo, hi, j, k):
    b, m = len(weight), len(p)
    for i in range(1, m + 1):
        if abs(i - j) > k:
            continue
        match = weight[:, p[i - 1], None] if p[i - 1] >= 0 else np.zeros((b, 1))
        near = [(lo[:, x, y], hi[:, x, y]) for x, y in ((i - 1, j - 1), (i - 1, j), (i, j - 1))]
        best = near[0][0].copy()
        for f, _ in near[1:]:
            # the neighbour that is likeliest to be small: compare from j = 0 on
            differ = f != best
            at = differ.argmax(axis=1)
            rows = np.arange(b)
            better = differ.any(axis=1) & (f[rows, at] > best[rows, at])
            best[better] = f[better]
        lo[:, i, j] = match * near[0][0] + (1 - match) * _shift(best)
        hi[:, i, j] = match * near[0][1] + (1 - match) * np.minimum(1.0, _shift(sum(f for _, f in near)))


def cdf_bounds(p: np.ndarray, dist: np.ndarray, k: int, rule: str = "conditioned") -> tuple[np.ndarray, np.ndarray]:
    """Bounds of Pr[distance of the first j letters <= k], for every j: two arrays [B, W + 1]. Windows without any world
    within k edits have 0 in all cells that count; their tables aren't filled."""
    able = np.flatnonzero(within(p, dist > 0, k).any(axis=1))
    out = np.zeros((2, len(dist), dist.shape[1] + 1))
    for a in range(0, len(able), TABLES):
        part = able[a : a + TABLES]
        if rule == "conditioned":
            lo, hi = _last_row(p, dist[part], k)
            out[0][part], out[1][part] = lo, np.minimum(hi, 1.0)
            continue
        lo, hi = bounds_table(p, dist[part], k, rule)
        out[0][part], out[1][part] = lo[:, len(p), :, k], np.minimum(hi[:, len(p), :, k], 1.0)
    return out[0], out[1]


def combine_sides(left: tuple[np.ndarray, np.ndarray], right: tuple[np.ndarray, np.ndarray], gram_p: np.ndarray, k: int) -> tuple[np.ndarray, np.ndarray]:
    """Bounds of gram_p * Pr[left + right <= k] from the two sides' bounds [B, k + 1]; the sides are independent."""
    out = []
    for l, r in zip(left, right, strict=True):
        mass = np.diff(l, axis=1, prepend=0)
        out.append(gram_p * np.clip((mass * r[:, k::-1]).sum(axis=1), 0, 1))
    return out[0], out[1]
