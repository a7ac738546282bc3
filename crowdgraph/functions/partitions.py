"""Clusterers of a block whose pairs are all answered, on the matrix of its yes votes: the same partitions as ``operators.cluster`` and ``operators.baselines``."""

from __future__ import annotations

import hashlib

import numpy as np

from crowdgraph.functions import packed


def scc(yes: np.ndarray, workers: int, ids: np.ndarray) -> np.ndarray:
    """Least place of each record's cluster, as by all functions here. Pairs across components of likely edges sum to no positive value, so the whole matrix is merged."""
    p = (np.arange(workers + 1) + 0.5) / (workers + 1)
    return packed.greedy(yes, np.log(p / (1 - p)))


def universal(yes: np.ndarray, workers: int, ids: np.ndarray, e: float = 0.0567) -> np.ndarray:
    """``scc`` where every vote moves the log-odds by the same amount, that of an error rate ``e``."""
    return packed.greedy(yes, (2 * np.arange(workers + 1) - workers) * np.log((1 - e) / e))


def majority(yes: np.ndarray, workers: int, ids: np.ndarray) -> np.ndarray:
    """Components of the pairs that most workers call a match."""
    return packed.joined(yes, workers / 2)


def _follow(parent: np.ndarray) -> np.ndarray:
    while (parent[parent] != parent).any():
        parent = parent[parent]
    return parent


def first(yes: np.ndarray, workers: int, ids: np.ndarray) -> np.ndarray:
    """Each record points at the nearest earlier one that it likely matches."""
    out = np.arange(len(yes))
    for j in range(1, len(yes)):
        hit = np.nonzero(2 * yes[j, :j].astype(np.int64) > workers)[0]
        if len(hit):
            out[j] = hit[-1]
    return _follow(out)


def best(yes: np.ndarray, workers: int, ids: np.ndarray) -> np.ndarray:
    """As ``first``, with the earlier record of the most yes votes."""
    out = np.arange(len(yes))
    for j in range(1, len(yes)):
        at = j - 1 - int(yes[j, :j][::-1].argmax())
        if 2 * int(yes[j, at]) > workers:
            out[j] = at
    return _follow(out)


def pivot(yes: np.ndarray, workers: int, ids: np.ndarray, seed: str = "pivot") -> np.ndarray:
    """In hash order a record is a pivot unless it likely matches one before it; it then joins the first."""
    owner, pivots = np.arange(len(yes)), np.zeros(0, np.int64)
    for x in sorted(range(len(ids)), key=lambda k: (hashlib.md5(f"{ids[k]}|{seed}".encode()).hexdigest(), ids[k])):
        hit = np.nonzero(2 * yes[x, pivots].astype(np.int64) > workers)[0]
        if len(hit):
            owner[x] = pivots[hit[0]]
        else:
            pivots = np.append(pivots, x)
    least = np.arange(len(yes))
    np.minimum.at(least, owner, np.arange(len(yes)))
    return least[owner]


METHODS = {"scc": scc, "universal": universal, "majority": majority, "first": first, "best": best, "pivot": pivot}
