"""MD5 of many short texts at once: ids of pairs and what follows them, one array operation for each step of the hash."""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np

#: Texts hashed at a time: arrays of that many words stay in a core's cache.
CHUNK = 1 << 15
#: Bytes of a text that fit into one block of the hash with its mark and length.
MOST = 55
_START = (0x67452301, 0xEFCDAB89, 0x98BADCFE, 0x10325476)
_SINE = [int(abs(math.sin(i + 1)) * 2**32) & 0xFFFFFFFF for i in range(64)]
_TURN = [7, 12, 17, 22] * 4 + [5, 9, 14, 20] * 4 + [4, 11, 16, 23] * 4 + [6, 10, 15, 21] * 4


def md5_head(words: list, n: int) -> tuple[np.ndarray, np.ndarray]:
    """First two 32-bit words of the digests of ``n`` one-block texts. words: the 16 of the block, each an integer or an array."""
    a, b, _, _ = _steps(words, n, 64)
    return a + np.uint32(_START[0]), b + np.uint32(_START[1])


def md5_first(words: list, n: int) -> np.ndarray:
    """The first word of ``md5_head`` alone: the last three steps do not touch it."""
    return _steps(words, n, 61)[1] + np.uint32(_START[0])


def _steps(words: list, n: int, steps: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    a, b, c, d = (np.full(n, v, np.uint32) for v in _START)
    f, t = np.empty(n, np.uint32), np.empty(n, np.uint32)
    for i in range(steps):
        if i < 16:
            np.bitwise_xor(c, d, f)
            np.bitwise_and(f, b, f)
            np.bitwise_xor(f, d, f)
            x = words[i]
        elif i < 32:
            np.bitwise_xor(b, c, f)
            np.bitwise_and(f, d, f)
            np.bitwise_xor(f, c, f)
            x = words[(5 * i + 1) % 16]
        elif i < 48:
            np.bitwise_xor(b, c, f)
            np.bitwise_xor(f, d, f)
            x = words[(3 * i + 5) % 16]
        else:
            np.bitwise_not(d, f)
            np.bitwise_or(f, b, f)
            np.bitwise_xor(f, c, f)
            x = words[7 * i % 16]
        np.add(f, a, f)
        if isinstance(x, np.ndarray):
            np.add(f, x, f)
            x = 0
        np.add(f, np.uint32((_SINE[i] + int(x)) & 0xFFFFFFFF), f)
        np.left_shift(f, np.uint32(_TURN[i]), t)
        np.right_shift(f, np.uint32(32 - _TURN[i]), f)
        np.bitwise_or(f, t, f)
        np.add(f, b, a)
        a, b, c, d = d, a, b, c
    return a, b, c, d


def _laid(texts: list[bytes], at: int) -> np.ndarray:
    """(16, n) words of blocks that hold texts of one length from byte ``at`` on, else zero."""
    out = np.zeros((len(texts), 64), np.uint8)
    out[:, at : at + len(texts[0])] = np.frombuffer(b"".join(texts), np.uint8).reshape(len(texts), -1)
    return np.ascontiguousarray(out.view("<u4").T)


def _by_length(ids: np.ndarray) -> list[tuple[int, np.ndarray, list[bytes]]]:
    """Sorted ids in groups whose decimal texts have one length."""
    texts = [b"%d" % x for x in ids.tolist()]
    size = np.array([len(t) for t in texts], np.int64)
    return [(int(s), ids[size == s], [texts[k] for k in np.nonzero(size == s)[0]]) for s in np.unique(size)]


def heads(left: np.ndarray, right: np.ndarray, tail: bytes) -> tuple[np.ndarray, np.ndarray]:
    """First two 32-bit words of the digests of ``left|right|tail`` for listed pairs of ids."""
    out = np.empty((2, len(left)), np.uint32)
    (lefts, at), (rights, to) = (np.unique(x, return_inverse=True) for x in (left, right))
    for size, own, texts in _by_length(lefts):
        head, place = _laid([t + b"|" for t in texts], 0), np.full(len(lefts), -1)
        place[np.searchsorted(lefts, own)] = np.arange(len(own))
        for other, own, texts in _by_length(rights):
            n = size + 1 + other + 1 + len(tail)
            if n > MOST:
                raise ValueError(f"texts of {n} bytes are over {MOST}")
            rest, spot = _laid([t + b"|" + tail + b"\x80" for t in texts], size + 1), np.full(len(rights), -1)
            rest[14] = 8 * n
            spot[np.searchsorted(rights, own)] = np.arange(len(own))
            rows = np.nonzero((place[at] >= 0) & (spot[to] >= 0))[0]
            for k in (rows[x : x + CHUNK] for x in range(0, len(rows), CHUNK)):
                out[:, k] = md5_head(list(head[:, place[at[k]]] | rest[:, spot[to[k]]]), len(k))
    return out[0].byteswap(), out[1].byteswap()


class Blocks:
    """Blocks of the texts ``left|right|tail`` for all ``left < right`` of two sorted lists of ids, a chunk at a time."""

    def __init__(self, left: np.ndarray, right: np.ndarray, tail: bytes) -> None:
        self.left, self.right, self.tail = _by_length(left), _by_length(right), tail

    def __iter__(self) -> Iterator[tuple[np.ndarray, np.ndarray, list]]:
        for size, lefts, texts in self.left:
            head = _laid([t + b"|" for t in texts], 0)
            for other, rights, names in self.right:
                n = size + 1 + other + 1 + len(self.tail)
                if n > MOST:
                    raise ValueError(f"texts of {n} bytes are over {MOST}")
                rest = _laid([t + b"|" + self.tail + b"\x80" for t in names], size + 1)
                rest[14] = 8 * n
                first = np.searchsorted(rights, lefts, "right")
                yield from self._tiles(lefts, rights, head, rest, first)

    @staticmethod
    def _tiles(lefts: np.ndarray, rights: np.ndarray, head: np.ndarray, rest: np.ndarray, first: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray, list]]:
        at = 0
        while at < len(lefts):
            lo = int(first[at])
            if lo == len(rights):
                return
            rows = min(max(1, CHUNK // (len(rights) - lo)), len(lefts) - at)
            for a in range(lo, len(rights), CHUNK):
                b = min(a + CHUNK, len(rights))
                h, r = head[:, at : at + rows], rest[:, a:b]
                words = [int(h[k, 0]) | int(r[k, 0]) if (h[k] == h[k, 0]).all() and (r[k] == r[k, 0]).all() else (h[k][:, None] | r[k]).ravel() for k in range(16)]
                yield np.repeat(lefts[at : at + rows], b - a), np.tile(rights[a:b], rows), words
            at += rows


class Least:
    """The ``k`` pairs with the least first 64 bits of their digests, in the order of the hexadecimal texts, and all that tie with the last."""

    def __init__(self, k: int) -> None:
        self.k, self.bound = k, np.uint64(2**64 - 1)
        self.found: list[tuple[np.ndarray, np.ndarray, np.ndarray]] = []
        self.held = 0

    def add(self, left: np.ndarray, right: np.ndarray, tail: bytes) -> None:
        for u, v, words in Blocks(left, right, tail):
            x, y = md5_head(words, len(u))
            key = x.byteswap().astype(np.uint64) << np.uint64(32) | y.byteswap()
            hit = np.nonzero((key <= self.bound) & (u < v))[0]
            if len(hit):
                self.found.append((key[hit], u[hit], v[hit]))
                self.held += len(hit)
                if self.held > 2 * self.k + CHUNK:
                    self.cut()

    def cut(self) -> tuple[np.ndarray, np.ndarray]:
        if not self.found or not self.k:
            return np.zeros(0, np.int64), np.zeros(0, np.int64)
        key, u, v = (np.concatenate(x) for x in zip(*self.found, strict=True))
        if len(key) > self.k:
            self.bound = np.partition(key, self.k - 1)[self.k - 1]
            keep = key <= self.bound
            key, u, v = key[keep], u[keep], v[keep]
        self.found, self.held = [(key, u, v)], len(key)
        return u, v
