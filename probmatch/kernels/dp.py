"""Edit-distance tables, over whole batches where a batch makes sense. Plain numpy, no Spark."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np


def table(p: str, x: str) -> np.ndarray:
    """All distances of prefixes of p (rows) and of x (columns)."""
    d = np.zeros((len(p) + 1, len(x) + 1), np.int32)
    d[:, 0], d[0, :] = np.arange(len(p) + 1), np.arange(len(x) + 1)
    for i, c in enumerate(p, 1):
        for j, a in enumerate(x, 1):
            d[i, j] = min(d[i, j - 1] + 1, d[i - 1, j] + 1, d[i - 1, j - 1] + (c != a))
    return d


def path(d: np.ndarray, p: str, x: str, end: int | None = None) -> list[tuple[int, int]]:
    """Cells of one optimal path to (len(p), end), diagonal steps preferred."""
    i, j = len(p), len(x) if end is None else end
    cells = [(i, j)]
    while i or j:
        if i and j and d[i, j] == d[i - 1, j - 1] + (p[i - 1] != x[j - 1]):
            i, j = i - 1, j - 1
        elif i and d[i, j] == d[i - 1, j] + 1:
            i -= 1
        else:
            j -= 1
        cells.append((i, j))
    return cells[::-1]


def distance(p: str, x: str) -> int:
    return int(table(p, x)[-1, -1])


def prefix_distance(p: str, x: str) -> tuple[int, int]:
    """Least distance of p from a prefix of x, and the shortest such prefix."""
    last = table(p, x)[-1]
    return int(last.min()), int(last.argmin())


def closest(p: np.ndarray, able: np.ndarray) -> np.ndarray:
    """able[B, W, A]: letters each position can take. Distance of the nearest world for every prefix length: [B, W + 1]."""
    b, w, _ = able.shape
    m = len(p)
    out = np.empty((b, w + 1), np.int32)
    for j, col in enumerate(columns(~able[:, :, p])):
        out[:, j] = col[:, m]
    return out


class Rows:
    """The cells of a table's column that are at most 0 ... k, as bits of k + 1 words for each text: bit i of word d tells whether
    the first i letters of the pattern lie within d edits of what was read. For patterns of at most `most` letters."""

    most = 62

    def __init__(self, p: np.ndarray, k: int, letters: int):
        self.m, self.k = len(p), k
        self.kind = np.uint32 if self.m < 31 else np.uint64
        self.full, self.one, self.last = self.kind((1 << (self.m + 1)) - 1), self.kind(1), self.kind(self.m)
        #: Where the pattern has each letter; no two letters share a bit.
        self.bits = np.zeros(letters, self.kind)
        for i, c in enumerate(np.asarray(p).tolist(), 1):
            if c >= 0:
                self.bits[c] |= self.kind(1 << i)

    def begin(self, n: int) -> list[np.ndarray]:
        return [np.full(n, self.kind(((1 << (d + 1)) - 1) & int(self.full))) for d in range(self.k + 1)]

    def step(self, rows: list[np.ndarray], able: np.ndarray) -> list[np.ndarray]:
        """After one more letter, of those whose bits are in able."""
        new = [(rows[0] << self.one) & able]
        for d in range(1, self.k + 1):
            row = rows[d - 1] | new[d - 1]
            row <<= self.one
            row |= rows[d - 1]
            row |= (rows[d] << self.one) & able
            row &= self.full
            new.append(row)
        return new

    def within(self, rows: list[np.ndarray]) -> np.ndarray:
        """Whether the whole pattern lies within k edits of what was read."""
        return (rows[-1] >> self.last) != 0


#: Stretches that `starts_within` reads side by side, and the share of the positions from which on it reads them all.
LANES, MANY = 1024, 0.06


def starts_within(p: np.ndarray, own, masks: np.ndarray, place: np.ndarray, k: int) -> np.ndarray:
    """Whether some world of a chunk's positions has a string within k edits of p that begins at place, for each place. Few
    places are each read on their own; of many, all positions are read once, backwards, by the reversed pattern. masks are
    those of the chunk's `letter_masks`."""
    if not len(place):
        return np.zeros(0, bool)
    if len(p) > Rows.most:
        width = len(p) + k
        return (closest(p, own.windows(place, width) > 0) <= k).any(axis=1)
    n, width = own.n, len(p) + k
    if len(place) < MANY * n:
        table = Rows(p, k, len(own.letters))
        able = np.concatenate([own.able(table.bits, masks), np.zeros(width, table.kind)])
        rows, found = table.begin(len(place)), np.zeros(len(place), bool)
        for j in range(width):
            rows = table.step(rows, able[place + j])
            if j + 1 >= len(p) - k:
                found |= table.within(rows)
        return found
    table = Rows(p[::-1], k, len(own.letters))
    size = -(-n // LANES)
    able = np.concatenate([own.able(table.bits, masks), np.zeros(LANES * size - n + width, table.kind)])
    # a lane's stretch and, read first, the positions that its last strings run over
    read = np.ascontiguousarray(np.lib.stride_tricks.sliding_window_view(able, size + width)[::size].T)
    found, rows = np.empty((size, LANES), bool), table.begin(LANES)
    for j in reversed(range(size + width)):
        rows = table.step(rows, read[j])
        for row in rows:  # a string may end anywhere
            row |= table.one
        if j < size:
            found[j] = table.within(rows)
    return found.T.ravel()[place]


def within(p: np.ndarray, able: np.ndarray, k: int) -> np.ndarray:
    """Whether `closest` is at most k, for every prefix length: [B, W + 1]."""
    if len(p) > Rows.most:
        return closest(p, able) <= k
    b, w, letters = able.shape
    table = Rows(p, k, letters)
    mask = np.zeros((w, b), table.kind)
    for c in np.flatnonzero(table.bits):
        mask |= able[:, :, c].T * table.bits[c]
    out, rows = np.zeros((b, w + 1), bool), table.begin(b)
    out[:, 0] = len(p) <= k
    for j in range(w):
        rows = table.step(rows, mask[j])
        if j + 1 >= len(p) - k:
            out[:, j + 1] = table.within(rows)
    return out


def columns(unlike: np.ndarray) -> Iterator[np.ndarray]:
    """unlike[B, W, m]: whether a diagonal step costs. All W + 1 columns [B, m + 1] of the distance tables."""
    b, w, m = unlike.shape
    down = np.arange(m + 1, dtype=np.int32)
    col = np.broadcast_to(down, (b, m + 1)).copy()
    yield col
    for j in range(w):
        new = np.empty_like(col)
        new[:, 0] = j + 1
        np.minimum(col[:, 1:] + 1, col[:, :-1] + unlike[:, j], out=new[:, 1:])
        # steps down the column cost one each: a running minimum of what remains without them
        col = np.minimum.accumulate(new - down, axis=1) + down
        yield col
