"""Lower bounds on the distance of a pattern side from what a signature says of the text. Code 0 matches any code."""

from __future__ import annotations

import numpy as np

from . import dp


def distance(a: list[int], b: list[int]) -> int:
    d = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b, 1):
            new.append(min(new[-1] + 1, d[j] + 1, d[j - 1] + (x != y and x != 0 and y != 0)))
        d = new
    return d[-1]


def side_bound(pattern: np.ndarray, text: np.ndarray, k: int, start: tuple[np.ndarray, np.ndarray] | None = None) -> tuple[np.ndarray, tuple[np.ndarray, np.ndarray]]:
    """text[B, l]: codes of the text next to the gram, nearest first. Bound [B] (capped at k + 1) and the state to go on with.

    The state is the last column of the table and the least value that the pattern's last row had so far: an
    alignment of the side ends inside the known text or crosses its last column.
    """
    b, length = text.shape
    m = len(pattern)
    cap = k + 1
    down = np.arange(m + 1, dtype=np.int16)
    if start is None:
        col = np.broadcast_to(np.minimum(np.arange(m + 1), cap), (b, m + 1)).astype(np.int16)
        ended = np.full(b, min(m, cap), np.int16)
    else:
        col, ended = start
    for j in range(length):
        x = text[:, j, None]
        cost = ((x != pattern[None, :]) & (x != 0) & (pattern[None, :] != 0)).astype(np.int16)
        new = np.empty_like(col)
        new[:, 0] = col[:, 0] + 1
        if m:
            np.minimum(col[:, 1:] + 1, col[:, :-1] + cost, out=new[:, 1:])
        col = np.minimum(np.minimum.accumulate(new - down, axis=1) + down, cap).astype(np.int16)
        ended = np.minimum(ended, col[:, m])
    return np.minimum(col.min(axis=1), ended), (col, ended)


class Side:
    """`side_bound` of patterns of at most dp.Rows.most letters, with the cells as bits. A state is those of the last column, and
    those of all columns so far, among which the pattern's last row counts."""

    def __init__(self, pattern: np.ndarray, k: int, kinds: int):
        self.k, self.table = k, dp.Rows(np.full(len(pattern), -1), k, kinds)
        for i, x in enumerate(pattern.tolist(), 1):
            for c in range(kinds):
                if c == 0 or x in (0, c):
                    self.table.bits[c] |= self.table.kind(1 << i)

    def begin(self, n: int) -> tuple[list[np.ndarray], list[np.ndarray]]:
        rows = self.table.begin(n)
        return rows, list(rows)

    def step(self, state: tuple[list[np.ndarray], list[np.ndarray]], codes: np.ndarray) -> tuple[list[np.ndarray], list[np.ndarray]]:
        rows = self.table.step(state[0], self.table.bits[codes])
        return rows, [x | y for x, y in zip(state[1], rows, strict=True)]

    def bound(self, state: tuple[list[np.ndarray], list[np.ndarray]]) -> np.ndarray:
        out = np.full(len(state[0][0]), self.k + 1, np.int64)
        for row, ever in zip(*state, strict=True):
            out -= (row != 0) | ((ever >> self.table.last) != 0)
        return out


def unpack(tag: np.ndarray, letters: int = 8, bits: int = 2) -> np.ndarray:
    """Codes of a packed side, nearest letter first."""
    shift = np.arange(letters - 1, -1, -1) * bits
    return (tag[:, None] >> shift) & ((1 << bits) - 1)
