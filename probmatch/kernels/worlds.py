"""Possible worlds of whole batches of windows: all of them where they are few, drawn ones where they aren't."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from . import dp

#: Worlds that are spelled out at a time.
BLOCK = 1 << 16


def count(dist: np.ndarray) -> np.ndarray:
    """Number of worlds of each window, as a float."""
    return np.maximum(1, (dist > 0).sum(axis=2)).prod(axis=1, dtype=float)


def blocks(n: np.ndarray, most: int = BLOCK) -> Iterator[np.ndarray]:
    """Indices of windows, as many at a time as have `most` worlds together (a window with more is a block)."""
    at = 0
    total = np.cumsum(n)
    while at < len(n):
        end = max(at + 1, int(np.searchsorted(total, (total[at - 1] if at else 0) + most, "right")))
        yield np.arange(at, end)
        at = end


def by_worlds(codes: np.ndarray, k: int, dist: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Expected distance and chance of lying within k edits for every prefix length, [B, W + 1] each: all worlds of all
    windows are rows of one distance table, in blocks of bounded size. Positions behind a text's end count as some letter."""
    b, w, letters = dist.shape
    dist = dist.copy()
    dist[dist.sum(axis=2) == 0, 0] = 1.0
    mean, near = np.zeros((b, w + 1)), np.zeros((b, w + 1))
    for part in blocks(count(dist)):
        own = dist[part]
        owner, p, world = np.arange(len(part)), np.ones(len(part)), np.empty((len(part), 0), np.int64)
        for j in range(w):
            row, letter = np.nonzero(own[owner, j] > 0)
            owner, world = owner[row], np.concatenate([world[row], letter[:, None]], axis=1)
            p = p[row] * own[owner, j, letter]
        d = dp.closest(codes, np.eye(letters, dtype=bool)[world])
        np.add.at(mean, part[owner], p[:, None] * d)
        np.add.at(near, part[owner], p[:, None] * (d <= k))
    return mean, near


def near(codes: np.ndarray, k: int, dist: np.ndarray) -> np.ndarray:
    """The second of `by_worlds`: the worlds of all windows grow letter by letter with the cells of their columns that lie within
    k, and those that no further letter brings within k edits stop growing."""
    b, w, letters = dist.shape
    m = len(codes)
    if m > dp.Rows.most:
        return by_worlds(codes, k, dist)[1]
    gone = dist.sum(axis=2) == 0
    if gone.any():
        dist = dist.copy()
        dist[gone, 0] = 1.0
    # the letters of all positions one after the other
    flat = np.flatnonzero(dist)
    p_of, place = dist.ravel()[flat], flat // letters
    ways = np.bincount(place, minlength=b * w)
    first = np.cumsum(ways) - ways
    table = dp.Rows(codes, k, letters)
    bits_of = table.bits[flat % letters]
    out = np.zeros((b, w + 1))
    out[:, 0] = m <= k
    for a in range(0, b, BLOCK):
        n = min(b, a + BLOCK) - a
        todo = [(0, np.arange(a, a + n), np.ones(n), table.begin(n))]
        while todo:
            j, owner, p, rows = todo.pop()
            if len(owner) > BLOCK:  # what grows beyond a block is grown in halves
                half = len(owner) // 2
                todo += [(j, owner[half:], p[half:], [x[half:] for x in rows]), (j, owner[:half], p[:half], [x[:half] for x in rows])]
                continue
            while j < w and len(owner) and len(owner) <= BLOCK:
                here = owner * w + j
                n, spot = ways[here], first[here]
                if (top := int(n.max())) > 1:
                    more = [np.flatnonzero(n > i) for i in range(1, top)]
                    take = np.concatenate([np.arange(len(n)), *more])
                    spot = np.concatenate([spot, *(spot[x] + i for i, x in enumerate(more, 1))])
                    owner, p, rows = owner[take], p[take], [x[take] for x in rows]
                p = p * p_of[spot]
                rows = table.step(rows, bits_of[spot])
                j += 1
                if j >= m - k and (good := table.within(rows)).any():
                    out[:, j] += np.bincount(owner[good], p[good], b)
                alive = rows[-1] != 0
                if not alive.all():
                    owner, p, rows = owner[alive], p[alive], [x[alive] for x in rows]
            if j < w and len(owner):
                todo.append((j, owner, p, rows))
    return out


def side_distribution(codes: np.ndarray, k: int, dist: np.ndarray, known: np.ndarray) -> np.ndarray:
    """[B, k + 1]: chance that the distance of a pattern side from its best matching prefix of the text, of which known[B]
    positions exist, is at most 0 ... k."""
    b, w, letters = dist.shape
    dist = dist.copy()
    dist[dist.sum(axis=2) == 0, 0] = 1.0
    out = np.zeros((b, k + 2))
    for part in blocks(count(dist)):
        own = dist[part]
        owner, p, world = np.arange(len(part)), np.ones(len(part)), np.empty((len(part), 0), np.int64)
        for j in range(w):
            row, letter = np.nonzero(own[owner, j] > 0)
            owner, world = owner[row], np.concatenate([world[row], letter[:, None]], axis=1)
            p = p[row] * own[owner, j, letter]
        d = dp.closest(codes, np.eye(letters, dtype=bool)[world])
        d = np.where(np.arange(w + 1) <= known[part][owner][:, None], d, k + 1).min(axis=1)
        np.add.at(out, (part[owner], np.minimum(d, k + 1)), p)
    return np.cumsum(out, axis=1)[:, : k + 1]


def uniform(keys: np.ndarray, draws: np.ndarray, width: int) -> np.ndarray:
    """[B, T, W] numbers in [0, 1) that depend on a window's key, the draw and the position alone: a repeated task draws the same."""
    with np.errstate(over="ignore"):
        x = keys[:, None, None] * np.uint64(0x9E3779B97F4A7C15) + draws[None, :, None].astype(np.uint64) * np.uint64(0xD6E8FEB86659FD93) + np.arange(1, width + 1, dtype=np.uint64) * np.uint64(0xA0761D6478BD642F)
        for shift, factor in ((30, 0xBF58476D1CE4E5B9), (27, 0x94D049BB133111EB)):
            x = (x ^ (x >> np.uint64(shift))) * np.uint64(factor)
    return ((x ^ (x >> np.uint64(31))) >> np.uint64(11)) * 2.0**-53


def draw(dist: np.ndarray, keys: np.ndarray, draws: np.ndarray) -> np.ndarray:
    """[B, T, W] letter codes of drawn worlds."""
    total = np.cumsum(dist, axis=2)
    u = uniform(keys, draws, dist.shape[1]) * total[:, None, :, -1]
    out = (u[..., None] >= total[:, None]).sum(axis=3)
    # rounding may pass the last letter of positive chance
    last = dist.shape[2] - 1 - (dist[:, :, ::-1] > 0).argmax(axis=2)
    return np.minimum(out, last[:, None])


def sample_probability(codes: np.ndarray, k: int, dist: np.ndarray, keys: np.ndarray, draws: int) -> np.ndarray:
    """[B, W + 1]: share of drawn worlds within k edits, for every prefix length."""
    b, w, letters = dist.shape
    hit = np.zeros((b, w + 1))
    step = max(1, BLOCK // max(1, b))
    for a in range(0, draws, step):
        world = draw(dist, keys, np.arange(a, min(draws, a + step)))
        t = world.shape[1]
        hit += (dp.closest(codes, np.eye(letters, dtype=bool)[world.reshape(b * t, w)]) <= k).reshape(b, t, w + 1).sum(axis=1)
    return hit / draws


def hoeffding(draws: int, delta: float) -> float:
    """Half width of an interval that misses the true chance with probability delta at most."""
    return float(np.sqrt(np.log(2 / delta) / (2 * draws)))
