"""Exact removal of long repeated byte strings by threshold-bounded interval expansion.

Per shard the strings are sorted into a Burrows-Wheeler transform. Boundaries between its intervals are found
breadth-first: extending an interval of strings with a common prefix of l bytes backward by each letter before
it gives boundaries of value l, so common prefixes come out by increasing value, and the expansion ends at
the threshold. What has no boundary by then shares the threshold or more.
"""

from __future__ import annotations

import hashlib

import numpy as np
from pyspark.sql import DataFrame

from crowdgraph.llm import repeats
from crowdgraph.llm.common import map_rows

LENGTH, GRAM = 400, 256


def suffix_order(x: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray, int]:
    """(places sorted by their next ``depth`` symbols or more, first boundaries, symbols those look at).

    Doubles the compared length from one packed key; places that are alone early are not sorted again.
    x: non-negative integers, 0 at the end of each string.
    """
    n = len(x)
    if x.max(initial=0) < 256:
        key, done, got = x.astype(np.uint64), 8, 1
        while got < 8:
            key = key << np.uint64(8 * got) | np.concatenate([key[got:], np.zeros(got, np.uint64)])
            got *= 2
    else:
        key, done = x.astype(np.uint64), 1
    order = np.argsort(key)
    edge = np.concatenate([[True], key[order][1:] != key[order][:-1]])
    first = edge.copy()
    rank = np.empty(n, np.int64)
    rank[order] = np.maximum.accumulate(np.where(edge, np.arange(n), 0))
    seen = done
    while done < depth:
        lone = edge & np.append(edge[1:], True)
        todo = np.nonzero(~lone)[0]
        if not len(todo):
            break
        at = order[todo]
        nxt = at + done
        second = np.where(nxt < n, rank[np.minimum(nxt, n - 1)] + 1, 0)
        pair = rank[at] * (n + 1) + second
        by = np.argsort(pair)
        order[todo] = at[by]
        pair = pair[by]
        edge[todo] = np.concatenate([[True], pair[1:] != pair[:-1]])
        rank[order[todo]] = np.maximum.accumulate(np.where(edge[todo], todo, 0))
        done *= 2
    return order, first, seen


def bounded_boundaries(x: np.ndarray, order: np.ndarray, first: np.ndarray, seen: int, length: int) -> np.ndarray:
    """Which places of the transform begin an interval of strings that share under ``length`` symbols with the one before."""
    n = len(x)
    bwt = x[order - 1]
    letters = np.argsort(bwt.astype(np.uint8) if x.max(initial=0) < 256 else bwt, kind="stable")
    step = np.empty(n, np.int64)
    step[letters] = np.arange(n)
    following = np.full(n, n, np.int64)
    same = bwt[letters[1:]] == bwt[letters[:-1]]
    following[letters[:-1][same]] = letters[1:][same]
    run = np.cumsum(np.concatenate([[False], bwt[1:] != bwt[:-1]]))
    run_end = np.append(np.nonzero(np.diff(run))[0], n - 1)
    edge = np.append(first, True)
    base, late = np.nonzero(edge)[0], np.zeros(1, np.int64)
    fresh = base[1:]
    for _ in range(seen, length):
        if not len(fresh):
            break
        low = np.maximum(base[np.searchsorted(base, fresh) - 1], late[np.maximum(np.searchsorted(late, fresh) - 1, 0)])
        a, b = run[low], run[fresh - 1]
        k = b - a + 1
        own = np.repeat(fresh, k)
        at = np.minimum(run_end[np.repeat(a, k) + np.arange(k.sum()) - np.repeat(np.cumsum(k) - k, k)], own - 1)
        last = following[at] >= own
        new = step[at[last]] + 1
        new = np.sort(new[~edge[new]])
        new = new[np.append(True, new[1:] != new[:-1])] if len(new) else new
        edge[new] = True
        late = np.sort(np.concatenate([late, new]), kind="stable")  # two sorted runs
        if len(late) > 64 + len(base) // 16:
            base, late = np.nonzero(edge)[0], np.zeros(1, np.int64)
        fresh = new
    return edge[:n]


def kernel(symbols: np.ndarray, starts: np.ndarray, ends: np.ndarray, length: int) -> np.ndarray:
    """Class of the window that starts at each place, -1 where it occurs once or runs over its string."""
    if symbols.dtype != np.uint8:
        symbols = np.unique(symbols, return_inverse=True)[1]
    sizes = ends - starts
    gap = np.repeat(np.arange(len(starts)), sizes)
    x = np.zeros(len(symbols) + len(starts) + 1, np.int64)
    place = np.arange(len(symbols)) + gap
    x[place] = symbols.astype(np.int64) + 1
    wide = x.max(initial=0) > 255
    if wide and symbols.dtype == np.uint8:  # 256 letters and the end of a string: 255 is the end mark of no UTF-8 text
        x = np.where(x == 256, 255, x)
    order, first, seen = suffix_order(x, length)
    edge = bounded_boundaries(x, order, first, seen, length)
    cls = np.cumsum(edge) - 1
    origin = np.full(len(x), -1, np.int64)
    origin[place] = np.arange(len(symbols))
    far = np.zeros(len(x), bool)
    far[place] = ends[gap] - np.arange(len(symbols)) >= length
    good = far[order]
    count = np.bincount(cls[good], minlength=int(cls[-1]) + 1)
    keep = good & (count[cls] > 1)
    out = np.full(len(symbols), -1, np.int64)
    out[origin[order[keep]]] = cls[keep]
    return out


def _bytes(text: bytes) -> np.ndarray:
    return np.frombuffer(text, np.uint8)


PLAN = repeats.Repeats(LENGTH, GRAM, _bytes, kernel, "uint8")


def _cut(doc_id: int | None, text: bytes, runs: list | None) -> tuple:
    spans = repeats.merged(runs, len(text))
    kept, at = hashlib.sha256(), 0
    for a, b in spans:
        kept.update(text[at:a])
        at = b
    kept.update(text[at:])
    return doc_id, len(text), sum(b - a for a, b in spans), len(spans), kept.hexdigest()


def repeated_bytes(docs: DataFrame, plan: repeats.Repeats = PLAN) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, n_bytes, n_removed, n_spans, kept_sha256)``, one row for each row of ``docs``.

    A byte is removed when a string of ``plan.length`` bytes covers it that also starts at another place of
    any row, the same row included; all strings are judged on the input. Null text: empty. Repeated rows are
    occurrences of each other. Other columns are ignored.
    """
    rows, cover = repeats.covered(docs, plan)
    return map_rows(rows.join(cover, ["tkey", "size"], "left").select("doc_id", "t", "runs"), _cut, "doc_id bigint, n_bytes bigint, n_removed bigint, n_spans bigint, kept_sha256 string", None, 500)


def removed_spans(docs: DataFrame, plan: repeats.Repeats = PLAN) -> DataFrame:
    """``(doc_id, spans array<struct<a,b>>)``: the maximal removed runs themselves, for rows that have any."""
    rows, cover = repeats.covered(docs, plan)
    one = lambda i, t, r: (i, [{"a": a, "b": b} for a, b in repeats.merged(r, len(t))])
    return map_rows(rows.join(cover, ["tkey", "size"]).select("doc_id", "t", "runs"), one, "doc_id bigint, spans array<struct<a:bigint,b:bigint>>", None, 500)


