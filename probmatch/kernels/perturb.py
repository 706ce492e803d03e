"""Bounds by local perturbation of one near world and of one far world."""

from __future__ import annotations

import numpy as np

from .dp import columns, path, table, within
from .worlds import draw


def at_least(p: list[float] | np.ndarray, s: int) -> float:
    """Chance that at least s of independent events with chances p happen."""
    if s <= 0:
        return 1.0
    f = np.zeros(s + 1)  # chance of at least j among the events seen so far
    f[0] = 1
    for x in p:
        f[1:] = x * f[:-1] + (1 - x) * f[1:]
    return float(f[s])


def near_world(p: str, dist: list[dict[str, float]]) -> tuple[int, str]:
    """Distance and letters of a closest world: a position that can match is taken to match."""
    m, w = len(p), len(dist)
    d = np.zeros((m + 1, w + 1), np.int32)
    d[:, 0], d[0, :] = np.arange(m + 1), np.arange(w + 1)
    for i in range(1, m + 1):
        for j in range(1, w + 1):
            d[i, j] = min(d[i, j - 1] + 1, d[i - 1, j] + 1, d[i - 1, j - 1] + (p[i - 1] not in dist[j - 1]))
    letters = [max(sorted(x), key=x.get) for x in dist]
    i, j = m, w
    while i or j:
        if i and j and d[i, j] == d[i - 1, j - 1] + (p[i - 1] not in dist[j - 1]):
            if p[i - 1] in dist[j - 1]:
                letters[j - 1] = p[i - 1]
            i, j = i - 1, j - 1
        elif i and d[i, j] == d[i - 1, j] + 1:
            i -= 1
        else:
            j -= 1
    return int(d[m, w]), "".join(letters)


def crucial(p: str, world: str, dist: list[dict[str, float]]) -> list[int]:
    """Uncertain positions that an optimal path enters diagonally at no cost."""
    d = table(p, world)
    cells = path(d, p, world)
    return [j - 1 for (a, b), (i, j) in zip(cells, cells[1:], strict=False) if (i, j) == (a + 1, b + 1) and d[i, j] == d[a, b] and len(dist[j - 1]) > 1]


def lower(p: str, dist: list[dict[str, float]], k: int, world: str | None = None) -> float:
    """Chance that enough crucial positions keep the letters of an adjacent world."""
    if world is None:
        near, world = near_world(p, dist)
    else:
        near = int(table(p, world)[-1, -1])
    if near > k:
        return 0.0
    keep = crucial(p, world, dist)
    return at_least([dist[j][world[j]] for j in keep], len(keep) - (k - near))


def random_world(dist: list[dict[str, float]], seed: tuple[int, ...]) -> str:
    rng = np.random.default_rng(seed)
    out = []
    for x in dist:
        letters = sorted(x)
        out.append(letters[0] if len(letters) == 1 else letters[int(np.searchsorted(np.cumsum([x[c] for c in letters]), rng.random() * (1 - 1e-12), "right"))])
    return "".join(out)


def upper_of(p: str, world: str, dist: list[dict[str, float]], k: int) -> float:
    """1 less the chance that enough uncertain positions keep the letters of a remote world; 1 for an adjacent one."""
    far = int(table(p, world)[-1, -1])
    if far <= k:
        return 1.0
    loose = [j for j, x in enumerate(dist) if len(x) > 1]
    return 1 - at_least([dist[j][world[j]] for j in loose], len(loose) - (far - k - 1))


def upper(p: str, dist: list[dict[str, float]], k: int, t: int, seed: tuple[int, ...]) -> float:
    """From the first remote world among t drawn ones; 1 if there is none."""
    for i in range(t):
        world = random_world(dist, (*seed, i))
        if int(table(p, world)[-1, -1]) > k:
            return upper_of(p, world, dist, k)
    return 1.0


def multi(p: str, dist: list[dict[str, float]], k: int, t: int, seed: tuple[int, ...]) -> tuple[float, float]:
    """The best of the single bounds of t drawn worlds, the nearest one included."""
    lo, hi = lower(p, dist, k), 1.0
    for i in range(t):
        world = random_world(dist, (*seed, i))
        if int(table(p, world)[-1, -1]) <= k:
            lo = max(lo, lower(p, dist, k, world))
        else:
            hi = min(hi, upper_of(p, world, dist, k))
    return lo, hi


# --- batches of windows ----------------------------------------------------------------------------------------

#: Worlds that the second-order bound joins, and the slack of a remote one that it counts at most.
JOINED, SLACK = 3, 3
#: Windows whose tables are filled at a time.
TABLES = 256


def _tables(unlike: np.ndarray) -> np.ndarray:
    """[W + 1, N, m + 1] distance tables."""
    return np.stack(list(columns(unlike)))


def _free_steps(tables: np.ndarray, unlike: np.ndarray, end: int) -> np.ndarray:
    """[N, W]: the pattern position + 1 that an optimal path to (m, end) meets diagonally at no cost, 0 where there is none."""
    n, w, m = unlike.shape
    out = np.zeros((n, w), np.int32)
    row = np.arange(n)
    i, j = np.full(n, m), np.full(n, end)
    for _ in range(m + end):
        here = tables[j, row, i]
        before_j, before_i = np.maximum(j - 1, 0), np.maximum(i - 1, 0)
        cost = unlike[row, before_j, before_i]
        diagonal = (i > 0) & (j > 0) & (tables[before_j, row, before_i] + cost == here)
        free = diagonal & ~cost
        out[row[free], before_j[free]] = i[free]
        up = ~diagonal & (i > 0) & (tables[j, row, before_i] + 1 == here)
        left = ~diagonal & ~up & (j > 0)
        i, j = i - (diagonal | up), j - (diagonal | left)
    return out


def _at_most(change: np.ndarray, limit: np.ndarray) -> np.ndarray:
    """change[N, W]: chances of independent events. Chance that at most limit[N] of them happen."""
    f = np.zeros((len(change), int(limit.max(initial=0)) + 1))
    f[:, 0] = 1
    for x in change.T[:, :, None]:
        f[:, 1:] = f[:, 1:] * (1 - x) + f[:, :-1] * x
        f[:, :1] *= 1 - x
    return np.cumsum(f, axis=1)[np.arange(len(f)), limit]


def _both_at_most(keep: tuple, at: tuple, same: np.ndarray, limit: tuple) -> np.ndarray:
    """Chance that of two sets of positions at most limit[0] and limit[1] change their letters. keep: chances of the letters
    [N, W]; at: which positions are in the sets; same: whether both worlds have the same letter there."""
    n, w = same.shape
    top = [int(x.max(initial=0)) + 1 for x in limit]
    f = np.zeros((n, *top))
    f[:, 0, 0] = 1
    for j in range(w):
        a, b = at[0][:, j], at[1][:, j]
        p, q = keep[0][:, j], keep[1][:, j]
        both = np.where(a & b, np.where(same[:, j], p, 0.0), np.where(a, p, np.where(b, q, 1.0)))
        first = np.where(a & b, np.where(same[:, j], 0.0, q), np.where(a, 1 - p, 0.0))  # only the first set changes
        second = np.where(a & b, np.where(same[:, j], 0.0, p), np.where(b & ~a, 1 - q, 0.0))
        neither = 1 - both - first - second
        new = f * both[:, None, None]
        new[:, 1:] += f[:, :-1] * first[:, None, None]
        new[:, :, 1:] += f[:, :, :-1] * second[:, None, None]
        new[:, 1:, 1:] += f[:, :-1, :-1] * neither[:, None, None]
        f = new
    total = np.cumsum(np.cumsum(f, axis=1), axis=2)
    return total[np.arange(n), limit[0], limit[1]]


def _union(keep: np.ndarray, at: np.ndarray, world: np.ndarray, limit: np.ndarray, alive: np.ndarray, second: bool) -> np.ndarray:
    """keep, at, world [B, T, W], limit, alive [B, T]. The best single chance or, with second, the larger of it and a lower
    bound of the chance that some world's event happens: chances of single events less those of pairs, over the best JOINED
    worlds that add something."""
    b, t, w = at.shape
    change = np.where(at, 1 - keep, 0.0).reshape(b * t, w)
    single = np.where(alive, _at_most(change, np.where(alive, limit, 0).ravel()).reshape(b, t), 0.0)
    best = single.max(axis=1, initial=0.0)
    if not second:
        return best
    capped = np.minimum(np.where(alive, limit, 0), SLACK)
    p = np.where(alive, _at_most(change, capped.ravel()).reshape(b, t), 0.0)
    order = np.argsort(-p, axis=1, kind="stable")[:, :JOINED]
    rows = np.arange(b)
    total, taken = np.zeros(b), []
    for x in order.T:
        gain = p[rows, x].copy()
        for y, used in taken:
            pair = _both_at_most((keep[rows, x], keep[rows, y]), (at[rows, x], at[rows, y]), world[rows, x] == world[rows, y], (capped[rows, x], capped[rows, y]))
            gain -= np.where(used, pair, 0.0)
        good = gain > 0
        total += np.where(good, gain, 0.0)
        taken.append((x, good))
    return np.maximum(best, total)


def bounds(p: np.ndarray, dist: np.ndarray, k: int, lens: np.ndarray, t: int, keys: np.ndarray, *, second: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """Bounds of the chance that the first lens[L] letters of dist[B, W, A] lie within k edits, [B, L] each: 0 where even the
    nearest world is remote; else from it and t drawn ones, adjacent ones from below, remote ones from above. second: also
    joins worlds."""
    able = within(p, dist > 0, k)[:, lens]
    left = np.flatnonzero(able.any(axis=1))
    lo, hi = np.zeros(able.shape), able.astype(float)
    for a in range(0, len(left), TABLES):
        some = left[a : a + TABLES]
        unlike = dist[some][:, :, p] <= 0
        low, high = _from_worlds(p, dist[some], k, lens, t, keys[some], unlike, _tables(unlike), second)
        hi[some] = np.where(able[some], high, 0.0)
        lo[some] = np.minimum(low, hi[some])
    return lo, hi


def _from_worlds(p: np.ndarray, dist: np.ndarray, k: int, lens: np.ndarray, t: int, keys: np.ndarray, unlike: np.ndarray, near: np.ndarray, second: bool) -> tuple[np.ndarray, np.ndarray]:
    """What the nearest world, by its tables, and t drawn worlds say."""
    b, w, _ = dist.shape
    loose = (dist > 0).sum(axis=2) > 1
    lo, hi = np.zeros((b, len(lens))), np.ones((b, len(lens)))
    mode = dist.argmax(axis=2)
    drawn = draw(dist, keys, np.arange(t))
    drawn_unlike = (drawn[..., None] != p).reshape(b * t, w, len(p))
    tables = _tables(drawn_unlike)
    for c, end in enumerate(lens.tolist()):
        met = _free_steps(near, unlike, end)
        world = np.concatenate([np.where(met > 0, p[np.maximum(met - 1, 0)], mode)[:, None], drawn], axis=1)
        d = np.concatenate([near[end, :, -1][:, None], tables[end, :, -1].reshape(b, t)], axis=1)
        adjacent = d <= k
        free = np.zeros((b, t + 1, w), bool)
        free[:, 0] = met > 0
        at = np.flatnonzero(adjacent[:, 1:].ravel())
        if len(at):
            steps = np.zeros((b * t, w), bool)
            steps[at] = _free_steps(tables[:, at], drawn_unlike[at], end) > 0
            free[:, 1:] = steps.reshape(b, t, w)
        keep = np.take_along_axis(np.broadcast_to(dist[:, None], (b, t + 1, *dist.shape[1:])), world[..., None], axis=3)[..., 0]
        inside = np.arange(w) < end
        lo[:, c] = _union(keep, free & loose[:, None] & inside, world, k - d, adjacent, second)
        hi[:, c] = 1 - _union(keep, np.broadcast_to((loose & inside)[:, None], free.shape), world, d - k - 1, ~adjacent, second)
    return lo, hi


def adaptive(p: np.ndarray, dist: np.ndarray, k: int, lens: np.ndarray, keys: np.ndarray, *, epsilon: float = 1e-3, most: int = 32) -> tuple[np.ndarray, np.ndarray, int]:
    """Doubles t until the windows' bounds gain less than epsilon on average; the bounds and the t that was enough."""
    t = 1
    lo, hi = bounds(p, dist, k, lens, t, keys)
    while t < most:
        new_lo, new_hi = bounds(p, dist, k, lens, 2 * t, keys)
        gain = float(np.mean((new_lo - lo) + (hi - new_hi))) if lo.size else 0.0
        lo, hi, t = np.maximum(lo, new_lo), np.minimum(hi, new_hi), 2 * t
        if gain < epsilon:
            break
    return lo, hi, t
