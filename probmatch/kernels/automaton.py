"""Exact probabilities: a capped column of the distance table is the state of an automaton that reads the text."""

from __future__ import annotations

from dataclasses import dataclass
from functools import lru_cache

import numpy as np


@dataclass(frozen=True)
class Automaton:
    step: np.ndarray  # [states, letters]
    end: np.ndarray  # distance of the whole pattern, capped at k + 1
    order: tuple[np.ndarray, ...]
    starts: tuple[np.ndarray, ...]
    targets: tuple[np.ndarray, ...]


@lru_cache(maxsize=256)
def build(pattern: tuple[int, ...], k: int, letters: int) -> Automaton:
    """pattern: letter codes, -1 for a letter that no text has."""
    first = tuple(min(i, k + 1) for i in range(len(pattern) + 1))
    number, queue, rows = {first: 0}, [first], []
    while len(rows) < len(queue):
        col = queue[len(rows)]
        row = []
        for a in range(letters):
            new = [min(col[0] + 1, k + 1)]
            for i, c in enumerate(pattern):
                new.append(min(k + 1, new[i] + 1, col[i + 1] + 1, col[i] + (c != a)))
            key = tuple(new)
            if key not in number:
                number[key] = len(queue)
                queue.append(key)
            row.append(number[key])
        rows.append(row)
    step = np.array(rows, np.int64)
    order, starts, targets = [], [], []
    for a in range(letters):
        o = np.argsort(step[:, a], kind="stable")
        t, s = np.unique(step[o, a], return_index=True)
        order.append(o)
        starts.append(s)
        targets.append(t)
    return Automaton(step, np.array([c[-1] for c in queue]), tuple(order), tuple(starts), tuple(targets))


def prefix_distribution(aut: Automaton, dist: np.ndarray, cap: int) -> np.ndarray:
    """dist[B, W, A] -> [B, W + 1, cap + 1]: chance that the distance of the first j letters is 0 ... cap (the last: cap or more)."""
    b, w, letters = dist.shape
    v = np.zeros((b, len(aut.step)))
    v[:, 0] = 1
    ends = np.minimum(aut.end, cap)
    groups = [np.flatnonzero(ends == d) for d in range(cap + 1)]
    out = np.empty((b, w + 1, cap + 1))
    for j in range(w + 1):
        for d, g in enumerate(groups):
            out[:, j, d] = v[:, g].sum(axis=1)
        if j < w:
            new = np.zeros_like(v)
            for a in range(letters):
                weight = dist[:, j, a]
                if weight.any():
                    new[:, aut.targets[a]] += np.add.reduceat(v[:, aut.order[a]], aut.starts[a], axis=1) * weight[:, None]
            v = new
    return out


def match_probability(aut: Automaton, dist: np.ndarray, k: int) -> np.ndarray:
    """[B, W + 1]: chance that the first j letters lie within k edits."""
    return prefix_distribution(aut, dist, k + 1)[:, :, : k + 1].sum(axis=2)
