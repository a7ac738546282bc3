"""Counts of yes votes on all pairs of a block, half a byte each, and greedy merging on them without a matrix of sums."""

from __future__ import annotations

import numpy as np

from crowdgraph.operators.cluster import DIGITS

#: Records on either side of a tile.
PART = 1500
#: Counts up to which two share a byte.
HALF = 15


def pack(tile: np.ndarray, most: int) -> np.ndarray:
    """A tile of counts up to ``most``: bytes hold a column of its left half and one of its right half, or one column if counts are large."""
    if most > HALF:
        return tile.astype(np.uint8)
    half = (tile.shape[1] + 1) // 2
    out = np.zeros((len(tile), half), np.uint8)
    out |= tile[:, :half]
    out[:, : tile.shape[1] - half] |= tile[:, half:] << 4
    return out


class Packed:
    """Symmetric matrix of counts. ``tiles``: packed ones by (part, part not before it) of the places, ``part`` places each; diagonal ones are whole."""

    def __init__(self, n: int, most: int, part: int = PART) -> None:
        self.n, self.most, self.part = n, most, part
        self.tiles: dict[tuple[int, int], np.ndarray] = {}

    def add(self, i: int, j: int, data: bytes | np.ndarray) -> None:
        """A tile of ``pack``, or its bytes, which are copied."""
        self.tiles[i, j] = data if isinstance(data, np.ndarray) else np.frombuffer(data, np.uint8).copy().reshape(min(self.part, self.n - i * self.part), -1)

    def __len__(self) -> int:
        return self.n

    def _right(self, x: int, out: np.ndarray, at: int) -> None:
        """Fill ``out``, which stands for places from ``at`` on, with the row's tiles from the diagonal on."""
        own, r = divmod(x, self.part)
        for j in range(own, -(-self.n // self.part)):
            b, lo, cols = self.tiles[own, j][r], j * self.part - at, min(self.part, self.n - j * self.part)
            if self.most > HALF:
                out[lo : lo + cols] = b
            else:
                half = (cols + 1) // 2
                np.bitwise_and(b, 15, out[lo : lo + half])
                np.right_shift(b[: cols - half], 4, out[lo + half : lo + cols])

    def __getitem__(self, at: int | tuple) -> np.ndarray:
        """Row ``x``, or ``x, places`` of it."""
        if isinstance(at, tuple):
            x, want = at
            if isinstance(want, slice) and want.stop is None and want.step is None and (want.start or 0) > x:
                lo = x // self.part * self.part
                out = np.empty(self.n - lo, np.uint8)
                self._right(x, out, lo)
                return out[want.start - lo :]
            return self[x][want]
        out, (own, c) = np.empty(self.n, np.uint8), divmod(at, self.part)
        self._right(at, out, 0)
        half = (min(self.part, self.n - own * self.part) + 1) // 2
        for i in range(own):
            t, to = self.tiles[i, own], out[i * self.part : (i + 1) * self.part]
            if self.most > HALF:
                to[:] = t[:, c]
            elif c < half:
                np.bitwise_and(t[:, c], 15, to)
            else:
                np.right_shift(t[:, c - half], 4, to)
        return out


def greedy(yes: np.ndarray | Packed, odds: np.ndarray) -> np.ndarray:
    """The partition of ``cluster.dense_merges`` on ``odds[yes]``, as least places. odds: log-odds by count, rising.

    Sums are held for clusters of two records and more only; single records are read from their counts. A record knows a bound of
    its best sum with a later one; where that partner has gone the row is read again, but not before its bound is the largest.
    """
    n, lab = len(yes), np.arange(len(yes))
    tab = np.round(odds, DIGITS)
    if (np.diff(tab) <= 0).any() or tab[0] > 0:
        raise ValueError("log-odds must rise with the count, and no yes vote must speak against a match")
    key, mate, sure = np.full(n, -np.inf), np.full(n, n), np.ones(n, bool)
    single, gone = np.ones(n, np.uint8), np.zeros(n)
    sums: dict[int, np.ndarray] = {}

    def scan(i: int) -> None:
        best, at = -np.inf, n
        if i in sums:
            row = np.round(sums[i][i + 1 :], DIGITS)
            if len(row):
                k = int(row.argmax())
                best, at = row[k], i + 1 + k
        else:
            row = yes[i, i + 1 :] * single[i + 1 :]
            if len(row) and tab[row[k := int(row.argmax())]] > 0 and single[i + 1 + k]:
                best, at = tab[row[k]], i + 1 + k
            for j, own in sums.items():
                if j > i and ((v := np.round(own[i], DIGITS)) > best or (v == best and j < at)):
                    best, at = v, j
        key[i], mate[i], sure[i] = best, at, True

    def take(i: int) -> np.ndarray:
        if i in sums:
            return sums.pop(i)
        row = odds[yes[i]]
        row += gone
        for j, own in sums.items():
            row[j] = own[i]
        return row

    for i in range(n):
        scan(i)
    while n:
        a = int(key.argmax())
        if key[a] <= 0:
            break
        if not sure[a]:
            scan(a)
            continue
        b = int(mate[a])
        lab[b] = a
        row = take(a)
        row += take(b)
        row[a] = row[b] = gone[b] = key[b] = -np.inf
        single[a] = single[b] = 0
        for j, own in sums.items():
            own[a], own[b] = row[j], -np.inf
        sums[a] = row
        scan(a)
        new, old, was = np.round(row[:a], DIGITS), key[:a], mate[:a]
        more = new > old
        same = (new == old) & sure[:a] & (was >= a)
        sure[:a][((was == a) | (was == b)) & ~more & ~same] = False
        old[more] = new[more]
        was[more | same] = a
        sure[:a][more] = True
        sure[a + 1 : b][mate[a + 1 : b] == b] = False
    while (lab[lab] != lab).any():
        lab = lab[lab]
    return lab


def joined(yes: np.ndarray | Packed, over: float) -> np.ndarray:
    """Components of the pairs with more than ``over`` yes votes, as least places."""
    lab, left = np.arange(len(yes)), np.ones(len(yes), bool)
    for i in range(len(yes)):
        todo = [i] if left[i] else []
        left[i] = False
        while todo:
            hit = np.nonzero((yes[todo.pop()] > over) & left)[0]
            left[hit], lab[hit] = False, i
            todo += hit.tolist()
    return lab
