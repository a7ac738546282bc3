"""Possible worlds of one cluster: all of them, or a sample, as rows of component labels."""

from __future__ import annotations

import numpy as np


def component_labels(n: int, a: np.ndarray, b: np.ndarray, on: np.ndarray) -> np.ndarray:
    """Least member of the component of every record in every world. on: worlds x edges."""
    lab = np.repeat(np.arange(n, dtype=np.int32)[:, None], len(on), 1)
    off = np.where(on.T, 0, n).astype(np.int32)
    while True:
        was = lab.copy()
        for k, (x, y) in enumerate(zip(a.tolist(), b.tolist(), strict=True)):
            low = np.minimum(lab[x], lab[y])
            np.maximum(low, off[k], low)
            np.minimum(lab[x], low, lab[x])
            np.minimum(lab[y], low, lab[y])
        if (lab == was).all():
            return np.ascontiguousarray(lab.T)


def joined(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least member of the component of every record in the one world where all edges are, by array operations."""
    lab = np.arange(n)
    while True:
        now, x, y = lab.copy(), lab[a], lab[b]
        low = np.minimum(x, y)
        np.minimum.at(now, x, low)
        np.minimum.at(now, y, low)
        while (now[now] != now).any():
            now = now[now]
        if (now == lab).all():
            return lab
        lab = now


def all_worlds(n: int, a: np.ndarray, b: np.ndarray, p: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(labels, probability) of the 2**edges worlds."""
    k = len(a)
    on = (np.arange(1 << k)[:, None] >> np.arange(k) & 1).astype(bool)
    return component_labels(n, a, b, on), np.where(on, p, 1 - p).prod(1)


def sampled_worlds(n: int, a: np.ndarray, b: np.ndarray, p: np.ndarray, samples: int, seed: list[int]) -> tuple[np.ndarray, np.ndarray]:
    on = np.random.default_rng(seed).random((samples, len(a))) < p
    return component_labels(n, a, b, on), np.full(samples, 1 / samples)


def bridges(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Which edges part their component when they go (no parallel edges)."""
    near: list[list[tuple[int, int]]] = [[] for _ in range(n)]
    for k, (x, y) in enumerate(zip(a.tolist(), b.tolist(), strict=True)):
        near[x].append((y, k))
        near[y].append((x, k))
    seen, low, out, clock = [-1] * n, [0] * n, np.zeros(len(a), bool), 0
    for root in range(n):
        if seen[root] >= 0:
            continue
        stack = [(root, -1, iter(near[root]))]
        seen[root] = low[root] = clock
        clock += 1
        while stack:
            x, by, it = stack[-1]
            for y, k in it:
                if k == by:
                    continue
                if seen[y] < 0:
                    seen[y] = low[y] = clock
                    clock += 1
                    stack.append((y, k, iter(near[y])))
                    break
                low[x] = min(low[x], seen[y])
            else:
                stack.pop()
                if stack:
                    up = stack[-1][0]
                    low[up] = min(low[up], low[x])
                    if low[x] > seen[up]:
                        out[by] = True
    return out


def connectivity(n: int, a: np.ndarray, b: np.ndarray, p: np.ndarray, most_edges: int = 20) -> float | None:
    """Exact probability that all ``n`` records hang together; None if a block has more than ``most_edges`` edges.

    Bridges must all exist, and what they join must hang together block by block, so the worlds of a block are
    counted on their own and everything multiplies.
    """
    if n == 1:
        return 1.0
    whole = component_labels(n, a, b, np.ones((1, len(a)), bool))[0]
    if whole.any():
        return 0.0
    cut = bridges(n, a, b)
    value = float(p[cut].prod())
    block = component_labels(n, a[~cut], b[~cut], np.ones((1, int((~cut).sum())), bool))[0]
    for root in np.unique(block):
        own = np.nonzero(~cut & (block[a] == root))[0]
        if not len(own):
            continue
        if len(own) > most_edges:
            return None
        names, ends = np.unique(np.concatenate([a[own], b[own]]), return_inverse=True)
        labels, weight = all_worlds(len(names), ends[: len(own)], ends[len(own) :], p[own])
        value *= float(weight[(labels == 0).all(1)].sum())
    return value


def pair_gains(n: int, a: np.ndarray, b: np.ndarray, p: np.ndarray, samples: int | None = None, seed: list[int] | None = None) -> tuple[float, np.ndarray]:
    """(connectivity, matrix of the connectivity with a certain edge between u and v): all pairs from one pass.

    A certain edge helps exactly the worlds that fall into two components with u and v on different sides.
    """
    labels, w = sampled_worlds(n, a, b, p, samples, seed or [0]) if samples else all_worlds(n, a, b, p)
    first = labels == labels[:, :1]
    rest = np.where(first, n, labels).min(1)
    two = (first | (labels == rest[:, None])).all(1) & (rest < n)
    whole = float(w[first.all(1)].sum())
    if samples:
        whole = (whole * samples + 0.5) / (samples + 1)
    z = first[two].astype(np.float64)
    apart = (z * w[two][:, None]).T @ (1 - z)
    return whole, np.minimum(whole + apart + apart.T, 1.0)
