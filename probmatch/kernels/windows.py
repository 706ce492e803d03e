"""Chunks of uncertain text as numpy arrays: letters and chances by position, grams, signatures, windows."""

from __future__ import annotations

import numpy as np

#: One position of so many asked for makes up for packing the signatures of all.
PACKED = 64
END = -2  # code of the sentinel behind a text's end


class Chunk:
    """Positions lo ... lo + len(base) - 1 of a text, letters as codes, alternatives in compressed rows."""

    def __init__(self, lo: int, base: str, apos: np.ndarray, ach: str, ap: np.ndarray, letters: str):
        self.lo, self.letters = lo, letters
        table = np.full(256, -1, np.int64)
        table[np.frombuffer(letters.encode("latin-1"), np.uint8)] = np.arange(len(letters))
        code = table[np.frombuffer(base.encode("latin-1", "replace"), np.uint8)]
        n = len(code)
        at = np.asarray(apos, np.int64) - lo
        alt = table[np.frombuffer(ach.encode("latin-1", "replace"), np.uint8)]
        count = np.bincount(at, minlength=n)[:n] if len(at) else np.zeros(n, np.int64)
        self.loose = count > 0
        count = np.where(self.loose, count, 1)
        self.first = np.concatenate([[0], np.cumsum(count)])
        self.code, self.p = np.empty(self.first[-1], np.int64), np.ones(self.first[-1])
        self.code[self.first[:-1][~self.loose]] = code[~self.loose]
        if len(at):
            order = np.argsort(at, kind="stable")
            rank = np.arange(len(at)) - np.searchsorted(at[order], at[order])
            spot = self.first[at[order]] + rank
            self.code[spot], self.p[spot] = alt[order], np.asarray(ap, float)[order]
        self.n, self._padded = n, {}

    @classmethod
    def of_codes(cls, code: np.ndarray, at: np.ndarray, alt: np.ndarray, p: np.ndarray, letters: str) -> Chunk:
        """From codes (below 0: no letter) of which those at `at` have a second letter alt and the chance p of the first."""
        own = cls.__new__(cls)
        own.lo, own.letters, own.n, own._padded = 0, letters, len(code), {}
        own.loose = np.zeros(own.n, bool)
        own.loose[at] = True
        own.first = np.concatenate([[0], np.cumsum(1 + own.loose)])
        own.code, own.p = np.empty(own.first[-1], np.int64), np.ones(own.first[-1])
        own.code[own.first[:-1]] = code
        second = own.first[at] + 1
        own.code[second], own.p[second - 1], own.p[second] = alt, p, 1 - p
        return own

    def spelled(self, key: np.ndarray, masks: np.ndarray) -> np.ndarray:
        """Positions where all letters of key can stand; masks are those of `letter_masks`."""
        if (key < 0).any() or self.n < len(key):
            return np.empty(0, np.int64)
        n, letters = self.n - len(key) + 1, [masks.dtype.type(1 << c) for c in key.tolist()]
        # the first letters by whole columns, which leaves few positions to pick out
        some = (masks[:n] & letters[0]) != 0
        for i in range(1, min(3, len(key))):
            some &= (masks[i : i + n] & letters[i]) != 0
        at = np.flatnonzero(some)
        for i in range(3, len(key)):
            at = at[(masks[at + i] & letters[i]) != 0]
        return at

    def letter_masks(self) -> np.ndarray:
        """The letters that each position can take, as bits."""
        kind = np.uint8 if len(self.letters) <= 8 else np.uint32
        # codes below 0 are the last entries, which hold no letter
        of = np.array([*(1 << i for i in range(len(self.letters))), 0, 0], kind)
        out, more = of[self.code[self.first[:-1]]], np.diff(self.first) - 1
        for i in range(1, int(more.max(initial=0)) + 1):
            at = np.flatnonzero(more >= i)
            out[at] |= of[self.code[self.first[at] + i]]
        return out

    @staticmethod
    def able(bits: np.ndarray, masks: np.ndarray) -> np.ndarray:
        """The bits of all letters in each of masks; bits has an entry for each letter."""
        out = np.zeros(len(masks), bits.dtype)
        for i in range(0, len(bits), 8):
            of, kinds = np.zeros(256, bits.dtype), np.arange(256)
            for j, b in enumerate(bits[i : i + 8]):
                of[kinds >> j & 1 == 1] |= b
            out |= of[masks if masks.dtype == np.uint8 else masks >> i & 255]
        return out

    def chance(self, key: np.ndarray, at: np.ndarray) -> np.ndarray:
        """Chance of key at positions where it can stand."""
        out = np.ones(len(at))
        for i, c in enumerate(key.tolist()):
            spot, last = self.first[at + i], self.first[at + i + 1] - 1
            while (off := (self.code[spot] != c) & (spot < last)).any():
                spot = spot + off
            out *= self.p[spot]
        return out

    def grams(self, q: int, core: tuple[int, int], at: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(relative position, codes [N, q], chance) of every gram that a core position (or one of at) can spell, sentinels
        behind the text's end."""
        n = self.n
        first = np.concatenate([self.first, self.first[-1] + 1 + np.arange(q)])
        code, p = np.concatenate([self.code, np.full(q, END)]), np.concatenate([self.p, np.ones(q)])
        pos = np.arange(max(0, core[0]), min(n, core[1])) if at is None else at
        origin, codes, chance = pos, np.empty((len(pos), 0), np.int64), np.ones(len(pos))
        for i in range(q):
            here = np.minimum(origin + i, n + q - 1)
            ways = first[here + 1] - first[here]
            take = np.repeat(np.arange(len(here)), ways)
            step = np.arange(len(take)) - np.repeat(np.cumsum(ways) - ways, ways)
            spot = first[here[take]] + step
            codes = np.concatenate([codes[take], code[spot][:, None]], axis=1)
            chance, origin = chance[take] * p[spot], origin[take]
        return origin, codes, chance

    def signature_codes(self, hashes: list[int]) -> np.ndarray:
        """Code of each position, 0 where it is uncertain."""
        h = np.array([0, *hashes], np.int64)
        return np.where(self.loose, 0, h[self.code[self.first[:-1]] + 1])

    def sides_at(self, at: np.ndarray, hashes: list[int], q: int, length: int, levels: int, bits: int = 2) -> np.ndarray:
        """[N, 2 * levels]: the packed signatures of all levels, left then right, for the positions at alone."""
        pad = length * levels + q
        if (key := (tuple(hashes), pad)) not in self._padded:  # once for all that is asked of a chunk
            self._padded[key] = np.concatenate([np.zeros(pad, np.int64), self.signature_codes(hashes), np.zeros(pad, np.int64)])
        h = self._padded[key]
        out = np.zeros((len(at), 2 * levels), np.int64)
        if len(at) * PACKED > self.n and bits * length < 32:
            # of many, each position's signatures are packed once, whatever asks for them
            if (packed := (*key, length, bits)) not in self._padded:
                left, right, near = np.zeros(len(h), np.uint32), np.zeros(len(h), np.uint32), h.astype(np.uint32)
                for i in range(length):
                    left <<= np.uint32(bits)
                    right <<= np.uint32(bits)
                    left[i:] |= near[: len(h) - i]
                    right[: len(h) - i] |= near[i:]
                self._padded[packed] = left, right
            left, right = self._padded[packed]
            for level in range(levels):
                out[:, 2 * level] = left[at + pad - 1 - level * length]
                out[:, 2 * level + 1] = right[at + pad + q + level * length]
            return out
        for level in range(levels):
            for i in range(length):
                far, shift = level * length + i, bits * (length - 1 - i)
                out[:, 2 * level] |= h[at + pad - 1 - far] << shift
                out[:, 2 * level + 1] |= h[at + pad + q + far] << shift
        return out

    def sides(self, hashes: list[int], q: int, length: int, level: int, bits: int = 2) -> tuple[np.ndarray, np.ndarray]:
        """Packed left and right signatures of a level for every position, nearest letter in the highest bits."""
        pad = length * (level + 1) + q
        h = np.concatenate([np.zeros(pad, np.int64), self.signature_codes(hashes), np.zeros(pad, np.int64)])
        left, right = np.zeros(self.n, np.int64), np.zeros(self.n, np.int64)
        for i in range(length):
            far = level * length + i
            shift = bits * (length - 1 - i)
            left |= h[pad - 1 - far : pad - 1 - far + self.n] << shift
            right |= h[pad + q + far : pad + q + far + self.n] << shift
        return left, right

    def chances(self, at: np.ndarray) -> np.ndarray:
        """[..., letters]: chances of the positions at; zero where there is none."""
        out = np.zeros((at.size, len(self.letters)))
        flat = at.ravel()
        row = np.flatnonzero((flat >= 0) & (flat < self.n))
        spot, end = self.first[flat[row]], self.first[flat[row] + 1]
        while len(row):
            code = self.code[spot]
            good = code >= 0
            out[row[good], code[good]] += self.p[spot[good]]
            more = spot + 1 < end
            row, spot, end = row[more], spot[more] + 1, end[more]
        return out.reshape(*at.shape, len(self.letters))

    def windows(self, start: np.ndarray, width: int) -> np.ndarray:
        """`windows` of the chunk's own positions, without those between."""
        return self.chances(start[:, None] + np.arange(width))

    def before(self, at: np.ndarray, width: int) -> np.ndarray:
        """[B, width, letters]: the positions before at, nearest first; zero before the chunk's begin."""
        return self.chances(at[:, None] - 1 - np.arange(width))

    def dense(self) -> np.ndarray:
        """Chances [n, letters]."""
        out = np.zeros((self.n, len(self.letters)))
        pos = np.repeat(np.arange(self.n), np.diff(self.first))
        good = self.code >= 0
        np.add.at(out, (pos[good], self.code[good]), self.p[good])
        return out


def windows(dense: np.ndarray, start: np.ndarray, width: int) -> np.ndarray:
    """[B, width, letters]; rows behind the end are zero."""
    at = start[:, None] + np.arange(width)
    return np.where((at < len(dense))[:, :, None], dense[np.minimum(at, len(dense) - 1)], 0.0) if len(dense) else np.zeros((len(start), width, dense.shape[1]))
