"""Removal of long repeated word passages with a compressed FM-index per shard.

The index is the Burrows-Wheeler transform of a shard's strings in a wavelet tree: one packed bit vector a
level, with a count each 64 bits. Backward search extends a match by one word to the left; the matching
statistic of a place is how far back a match that ends there still occurs twice. Those that reach the
threshold are reported.
"""

from __future__ import annotations

import hashlib

import numpy as np
import xxhash
from pyspark.sql import DataFrame

from crowdgraph.llm import repeats
from crowdgraph.llm.common import map_rows
from crowdgraph.llm.suffix_dedup import suffix_order

LENGTH, GRAM = 35, 16


class WaveletTree:
    """Counts of a letter before a place, for letters 0 .. sigma - 1, level by level from the highest bit."""

    def __init__(self, letters: np.ndarray, sigma: int) -> None:
        self.levels: list[tuple[np.ndarray, np.ndarray, int]] = []
        x = letters
        for bit in reversed(range(max(1, int(sigma - 1).bit_length()))):
            on = (x >> bit & 1).astype(bool)
            packed = np.packbits(on, bitorder="little")
            words = np.zeros(len(packed) // 8 + 2, np.uint64)
            words.view(np.uint8)[: len(packed)] = packed
            before = np.zeros(len(words) + 1, np.int32)
            np.cumsum(np.bitwise_count(words), out=before[1:])
            zeros = int(len(x) - on.sum())
            self.levels.append((words, before, zeros))
            x = np.concatenate([x[~on], x[on]])

    def walk(self, letter: np.ndarray, place: np.ndarray) -> np.ndarray:
        """Where the places before which ``letter`` is counted come to lie on the lowest level."""
        top = len(self.levels) - 1
        for k, (words, before, zeros) in enumerate(self.levels):
            at = place >> 6
            ones = before[at] + np.bitwise_count(words[at] & ((np.uint64(1) << (place & 63).astype(np.uint64)) - np.uint64(1)))
            place = np.where(letter >> (top - k) & 1, zeros + ones, place - ones)
        return place


class FmIndex:
    """Index of strings that end in letter 0; other letters are 1 .. sigma - 1. Order is exact up to ``depth`` letters."""

    def __init__(self, x: np.ndarray, sigma: int, depth: int) -> None:
        self.n = len(x)
        self.order, _, _ = suffix_order(x, depth)
        self.tree = WaveletTree(x[self.order - 1], sigma)
        below = np.concatenate([[0], np.cumsum(np.bincount(x, minlength=sigma))[:-1]])
        self.base = below - self.tree.walk(np.arange(sigma), np.zeros(sigma, np.int64))

    def extend(self, letter: np.ndarray, low: np.ndarray, high: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Interval of letter + match from the interval of the match."""
        base = self.base[letter]
        return base + self.tree.walk(letter, low), base + self.tree.walk(letter, high)

    def matching_statistics(self, query: np.ndarray, ends: np.ndarray, most: int, least_hits: int = 2) -> tuple[np.ndarray, np.ndarray]:
        """For each place in ``ends``: letters, at most ``most``, of the longest match ending before it with
        ``least_hits`` occurrences, and the first row of that match. Letter 0 ends a match; all places step back together."""
        size, row = np.zeros(len(ends), np.int64), np.zeros(len(ends), np.int64)
        live = np.arange(len(ends))
        low, high = np.zeros(len(ends), np.int64), np.full(len(ends), self.n)
        for k in range(most):
            at = ends[live] - 1 - k
            letter = np.where(at >= 0, query[np.maximum(at, 0)], 0)
            a, b = self.extend(letter, low, high)
            good = (b - a >= least_hits) & (letter > 0)
            live, low, high = live[good], a[good], b[good]
            size[live], row[live] = k + 1, low
            if not len(live):
                break
        return size, row


def kernel(symbols: np.ndarray, starts: np.ndarray, ends: np.ndarray, length: int) -> np.ndarray:
    """Class of the window of ``length`` symbols that starts at each place, -1 where it occurs once or runs over its string."""
    names, ids = np.unique(symbols, return_inverse=True)
    string = np.repeat(np.arange(len(starts)), ends - starts)
    place = np.arange(len(symbols)) + string
    x = np.zeros(len(symbols) + len(starts), np.int64)
    x[place] = ids + 1
    index = FmIndex(x, len(names) + 1, length)
    tail = np.nonzero(np.arange(len(symbols)) - starts[string] >= length - 1)[0]
    out = np.full(len(symbols), -1, np.int64)
    for at in range(0, len(tail), 200_000):
        part = tail[at : at + 200_000]
        size, row = index.matching_statistics(x, place[part] + 1, length)
        hit = size >= length
        out[part[hit] - length + 1] = row[hit]
    return out


def _words(text: bytes) -> np.ndarray:
    return np.array([*map(xxhash.xxh3_64_intdigest, text.split())], np.uint64)


PLAN = repeats.Repeats(LENGTH, GRAM, _words, kernel, "uint64")


def _cut(doc_id: int | None, text: bytes, runs: list | None) -> tuple:
    words = text.split()
    spans = repeats.merged(runs, len(words))
    kept, at = [], 0
    for a, b in spans:
        kept += words[at:a]
        at = b
    kept += words[at:]
    return doc_id, len(words), sum(b - a for a, b in spans), hashlib.sha256(b" ".join(kept)).hexdigest()


def repeated_words(docs: DataFrame, plan: repeats.Repeats = PLAN) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, n_words, n_removed, kept_sha256)``, one row for each row of ``docs``.

    Words are runs of characters other than ASCII white space, unchanged. A word is removed when a window of
    ``plan.length`` words covers it whose words also start at another place of any row, the same row
    included; all windows are judged on the input. Null text: no words. Repeated rows are occurrences of each
    other. Other columns are ignored.
    """
    rows, cover = repeats.covered(docs, plan)
    return map_rows(rows.join(cover, ["tkey", "size"], "left").select("doc_id", "t", "runs"), _cut, "doc_id bigint, n_words bigint, n_removed bigint, kept_sha256 string", None, 500)


def removed_passages(docs: DataFrame, plan: repeats.Repeats = PLAN) -> DataFrame:
    """``(doc_id, passages array<string>)``: the removed runs as text, for rows that have any."""
    rows, cover = repeats.covered(docs, plan)

    def one(doc_id, text, runs):
        words = text.split()
        return doc_id, [b" ".join(words[a:b]).decode("utf-8", "replace") for a, b in repeats.merged(runs, len(words))]

    return map_rows(rows.join(cover, ["tkey", "size"]).select("doc_id", "t", "runs"), one, "doc_id bigint, passages array<string>", None, 500)
