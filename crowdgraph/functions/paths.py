"""Strengths of paths in a small dense graph: the strength of a path is its weakest link."""

from __future__ import annotations

import numpy as np


def strongest(w: np.ndarray) -> np.ndarray:
    """Strength of the strongest path between all pairs (0: none), as the least link on a maximum spanning tree."""
    n = len(w)
    best = np.zeros((n, n))
    np.fill_diagonal(best, 1.0)
    a, b = np.nonzero(np.triu(w > 0, 1))
    group, members = np.arange(n), {i: np.array([i]) for i in range(n)}
    for k in np.argsort(-w[a, b], kind="stable"):
        x, y = group[a[k]], group[b[k]]
        if x == y:
            continue
        mx, my = members[x], members.pop(y)
        best[np.ix_(mx, my)] = w[a[k], b[k]]
        best[np.ix_(my, mx)] = w[a[k], b[k]]
        group[my] = x
        members[x] = np.concatenate([mx, my])
    return best


def one_against(yes: np.ndarray, no: np.ndarray) -> np.ndarray:
    """Strength of the strongest path with exactly one link of ``no``, the others being paths of ``yes``.

    At each level that occurs, what ``yes`` joins at it is one component, and a link of ``no`` at it opens all pairs of
    its two components; the highest such level is the strength.
    """
    out = np.zeros(no.shape)
    levels = np.unique(np.concatenate([no[no > 0], yes[(yes > 0) & (yes < 1)]]))
    for t in levels:
        group = (yes >= t).argmax(1)
        a, b = np.nonzero(no >= t)
        if len(a):
            names, at = np.unique(group, return_inverse=True)
            open_ = np.zeros((len(names), len(names)), bool)
            open_[at[a], at[b]] = True
            out[open_[np.ix_(at, at)]] = t
    return out


def strengths(p: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(support, opposition) of all pairs from answered probabilities (nan: not asked): agreeing paths, and paths with exactly one disagreement."""
    known = np.nan_to_num(p, nan=0.5)
    yes = strongest(np.where(known > 0.5, known, 0.0))
    return yes, one_against(yes, np.where(known < 0.5, 1 - known, 0.0))
