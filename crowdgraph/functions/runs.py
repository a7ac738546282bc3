"""A whole question loop on one small record set, as a kernel: many runs go in parallel, one per group.

The same steps as ``plans.loop.resolve``, on arrays, with the same limits of exact worlds and samples and the same
order of equal gains under the size rule; a test holds both against each other round by round. It serves experiments that
repeat the loop over methods, errors and seeds, where a cluster runs the grid and not the single loop.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np

from crowdgraph.functions import hashes, paths, worlds
from crowdgraph.operators.cluster import greedy_merges
from crowdgraph.operators.selection import EXACT, SAMPLES, SEED

#: Records up to which the hashes of all pairs are kept.
MATRIX = 2000
#: Pairs that are drawn in hash order at once where they are hashed for it.
DRAWN = 1 << 16


def clusters_of(n: int, a: np.ndarray, b: np.ndarray, p: np.ndarray) -> np.ndarray:
    """Partition by greedy merging, as least members. p: probabilities of the answered pairs."""
    lab = np.arange(n)
    comp = worlds.joined(n, a[p > 0.5], b[p > 0.5])
    k = np.nonzero(comp[a] == comp[b])[0]
    k = k[np.argsort(comp[a[k]], kind="stable")]
    for own in np.split(k, np.nonzero(np.diff(comp[a[k]]))[0] + 1) if len(k) else ():
        for lo, hi, _ in greedy_merges(a[own], b[own], np.log(p[own] / (1 - p[own]))):
            lab[lab == hi] = lo
    return lab


def pair_counts(lab: np.ndarray, truth: np.ndarray) -> tuple[int, int, int]:
    """(pairs rightly together, pairs together, true pairs)."""
    two = lambda x: int(((n := np.unique(x, return_counts=True, axis=0)[1]) * (n - 1) // 2).sum())
    return two(np.stack([lab, truth], 1)), two(lab[:, None]), two(truth[:, None])


def f1_of(tp: float, pred: float, true: float) -> float:
    return 2 * tp / (pred + true) if pred + true else 1.0


class Bits:
    """A symmetric matrix of truth values, a bit each; the diagonal is set."""

    def __init__(self, n: int) -> None:
        self.n, self.held = n, np.zeros((n, (n + 7) // 8), np.uint8)
        self.set(np.arange(n), np.arange(n))

    def set(self, a: np.ndarray, b: np.ndarray) -> None:
        for x, y in ((a, b), (b, a)):
            np.bitwise_or.at(self.held, (x, y >> 3), np.left_shift(1, y & 7).astype(np.uint8))

    def __getitem__(self, at: tuple) -> np.ndarray:
        """By lists of rows and columns, which may be those of ``np.ix_``."""
        a, b = (np.asarray(x) for x in at)
        return (self.held[a, b >> 3] >> (b & 7).astype(np.uint8) & 1).astype(bool)

    def whole(self) -> np.ndarray:
        return np.unpackbits(self.held, axis=1, count=self.n, bitorder="little").astype(bool)


class State:
    """Answers so far, as lists in the order of the pairs, and the partition. The hash order of pairs is a matrix for few records, else hashed where it is asked for."""

    def __init__(self, n: int, seed: str) -> None:
        self.n, self.tail = n, seed.encode()
        self.asked = Bits(n)
        self.code, self.p = np.zeros(0, np.int64), np.zeros(0)
        self.drawn = np.zeros(0, np.int64)
        self.lab = np.arange(n)
        self.order: np.ndarray | None = None

    def add(self, a: np.ndarray, b: np.ndarray, p: np.ndarray) -> None:
        self.asked.set(a, b)
        code = np.concatenate([self.code, np.minimum(a, b) * self.n + np.maximum(a, b)])
        k = np.argsort(code, kind="stable")
        self.code, self.p = code[k], np.concatenate([self.p, p])[k]

    def pairs(self) -> tuple[np.ndarray, np.ndarray]:
        return self.code // self.n, self.code % self.n

    def rank(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Hash of pairs a < b."""
        if self.n > MATRIX:
            return self._hash(a, b)
        if self.order is None:
            self.order = np.zeros((self.n, self.n), np.uint64)
            u, v = np.nonzero(np.triu(~np.eye(self.n, dtype=bool)))
            self.order[u, v] = self._hash(u, v)
        return self.order[a, b]

    def _hash(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        x, y = hashes.heads(a, b, self.tail)
        return x.astype(np.uint64) << np.uint64(32) | y

    def random(self, k: int) -> np.ndarray:
        """The first ``k`` free pairs in hash order: they are among the first k + answered of all."""
        need = min(len(self.code) + k, self.n * (self.n - 1) // 2)
        if len(self.drawn) < need:
            least = hashes.Least(max(need, 2 * len(self.drawn), DRAWN if self.n > MATRIX else 0))
            least.add(np.arange(self.n), np.arange(self.n), self.tail)
            u, v = least.cut()
            self.drawn = (u * self.n + v)[np.lexsort((v, u, least.found[0][0]))]
        free = np.nonzero(~self.asked[self.drawn // self.n, self.drawn % self.n])[0][:k]
        return self.drawn[free]

    def table(self) -> tuple[np.ndarray, list[np.ndarray], np.ndarray, Callable]:
        """(ids, members, sizes, sums between) of clusters; the last gives a matrix of the sums of a weight of the answered pairs, or of their number."""
        ids, inv = np.unique(self.lab, return_inverse=True)
        k, (a, b) = len(ids), self.pairs()
        size, cell = np.bincount(inv, minlength=k), inv[a] * k + inv[b]

        def between(weight: np.ndarray | None = None) -> np.ndarray:
            half = np.bincount(cell, weight, k * k).reshape(k, k)
            return half + half.T

        return ids, np.split(np.argsort(inv, kind="stable"), np.cumsum(size)[:-1]), size, between

    def first_free(self, a: np.ndarray, b: np.ndarray) -> tuple[int, int] | None:
        """The least free pair between two lists of records."""
        free = ~self.asked[np.ix_(a, b)]
        if not free.any():
            return None
        u, v = np.nonzero(free)
        code = (np.minimum(a[u], b[v]) * self.n + np.maximum(a[u], b[v])).min()
        return int(code // self.n), int(code % self.n)


def _unseen_by_size(s: State, tab: tuple, batch: int) -> list[tuple[int, int]]:
    """The first pairs of clusters never compared, by places: the largest two together first, then in the order of places."""
    ids, _, size, _ = tab
    inv = np.searchsorted(ids, s.lab)
    a, b = (inv[x] for x in s.pairs())
    seen = set((np.minimum(a, b) * len(ids) + np.maximum(a, b)).tolist())
    of = {int(x): np.nonzero(size == x)[0] for x in np.unique(size)}
    out: list[tuple[int, int]] = []
    for both in sorted({x + y for x in of for y in of}, reverse=True):
        for i in np.sort(np.concatenate([of[x] for x in of if both - x in of])).tolist():
            j = of[both - int(size[i])]
            for c in j[np.searchsorted(j, i, "right") :].tolist():
                if i * len(ids) + c not in seen:
                    out.append((i, c))
                    if len(out) == batch:
                        return out
    return out


def _unseen_by_hash(s: State, tab: tuple, batch: int) -> list[tuple[int, int]]:
    """The first pairs of clusters never compared in the hash order of their ids, by places, as far as they are among the pairs drawn."""
    ids = tab[0]
    s.random(batch)
    u, v = s.drawn // s.n, s.drawn % s.n
    own = np.nonzero((s.lab[u] == u) & (s.lab[v] == v))[0]
    i, j = np.searchsorted(ids, u[own]), np.searchsorted(ids, v[own])
    inv = np.searchsorted(ids, s.lab)
    a, b = (inv[x] for x in s.pairs())
    free = ~np.isin(i * len(ids) + j, np.minimum(a, b) * len(ids) + np.maximum(a, b))
    return list(zip(i[free][:batch].tolist(), j[free][:batch].tolist(), strict=True))


def _only_unseen(s: State, tab: tuple, batch: int, by: Callable, score: float) -> list[tuple[float, float, int, int, int, int]] | None:
    """``_ranked_clusters`` where clusters are many and pairs never compared, which come before all others, fill the batch; else none."""
    ids, members, size, _ = tab
    if len(ids) <= MATRIX or len(got := by(s, tab, batch)) < batch:
        return None
    first = lambda i, j: sorted((int(members[i][0]), int(members[j][0])))
    return [(score, -float(size[i] + size[j]) if by is _unseen_by_size else 0.0, int(ids[i]), int(ids[j]), *first(i, j)) for i, j in got]


def _ranked_clusters(s: State, tab: tuple, e: np.ndarray, score: np.ndarray, batch: int, weight: np.ndarray | None = None, by_id: bool = False) -> list[tuple[float, float, int, int, int, int]]:
    """Best pairs of clusters with a free pair: (score, second key, cluster, cluster, left, right), lowest first; equal ones by id or by hash."""
    ids, members, size, _ = tab
    i, j = np.nonzero(np.triu(np.outer(size, size) - e > 0, 1))
    if len(i) > batch:
        x = score[i, j]
        keep = x <= np.partition(x, batch - 1)[batch - 1]
        i, j = i[keep], j[keep]
    second = weight[i, j] if weight is not None else np.zeros(len(i))
    last = (ids[j], ids[i]) if by_id else (s.rank(ids[i], ids[j]),)
    order = np.lexsort((*last, second, score[i, j]))[:batch]
    return [(float(score[i[k], j[k]]), float(second[k]), int(ids[i[k]]), int(ids[j[k]]), *pair) for k in order if (pair := s.first_free(members[i[k]], members[j[k]]))]


def by_random(s: State, batch: int, **_: object) -> list[tuple[int, int]]:
    k = s.random(batch)
    return list(zip((k // s.n).tolist(), (k % s.n).tolist(), strict=True))


def by_reliability(s: State, batch: int, zero: str = "literal", tie: str = "size", spread: bool = True, samples: int = SAMPLES, exact: int = EXACT, **_: object) -> list[tuple[int, int]]:
    ids, members, size, between = tab = s.table()
    if zero == "literal" and spread and (got := _only_unseen(s, tab, batch, _unseen_by_size if tie == "size" else _unseen_by_hash, -np.inf)):
        return [x[4:] for x in sorted(got)]
    e = between()
    separation = -np.expm1(between(np.log(s.p)))
    with np.errstate(divide="ignore"):
        gain = np.where(e > 0, -np.log10(separation), {"literal": np.inf, "floor": 6.0, "skip": -1.0}[zero])
    weight = -(size[:, None] + size) * (e == 0) if tie == "size" else None
    got = [x for x in _ranked_clusters(s, tab, e, -np.round(gain, 9), batch, weight, tie == "size") if x[0] < 1]
    if not spread:
        more = []
        for g, w, lo, hi, _, _ in got:
            a, b = np.nonzero(s.lab == lo)[0], np.nonzero(s.lab == hi)[0]
            x, y = np.nonzero(~s.asked[np.ix_(a, b)])
            code = np.sort(np.minimum(a[x], b[y]) * s.n + np.maximum(a[x], b[y]))[: batch - len(more)]
            more += [(g, w, lo, hi, c // s.n, c % s.n) for c in code.tolist()]
            if len(more) >= batch:
                break
        got = more
    if len(got) < batch or not np.isinf(got[-1][0]):
        a, b = s.pairs()
        inside = np.nonzero(s.lab[a] == s.lab[b])[0]
        inside = inside[np.argsort(s.lab[a[inside]], kind="stable")]
        edge = np.searchsorted(s.lab[a[inside]], ids), np.searchsorted(s.lab[a[inside]], ids, "right")
        for c, own in enumerate(members):
            u, v = np.nonzero(np.triu(~s.asked[np.ix_(own, own)], 1))
            if len(u) and len(own) > 2:
                k = inside[edge[0][c] : edge[1][c]]
                now, then = worlds.pair_gains(len(own), np.searchsorted(own, a[k]), np.searchsorted(own, b[k]), s.p[k], None if len(k) <= exact else samples, [SEED, int(ids[c])])
                g = np.round(np.log10(then[u, v] / now), 9) if now > 0 else np.full(len(u), np.inf)
                best = np.lexsort((own[v], own[u], -g))[:batch]
                got += [(-float(g[k]), 0.0, int(ids[c]), int(ids[c]), int(own[u[k]]), int(own[v[k]])) for k in best]
    return [x[4:] for x in sorted(got)[:batch]]


def by_density(s: State, batch: int, **_: object) -> list[tuple[int, int]]:
    _, _, size, between = tab = s.table()
    if got := _only_unseen(s, tab, batch, _unseen_by_hash, 0.0):
        return [x[4:] for x in got]
    e, odds = between(), between(np.log(s.p / (1 - s.p)))
    return [x[4:] for x in _ranked_clusters(s, tab, e, np.round(np.abs(1 / (1 + np.exp(-odds)) - 0.5), 9), batch, e / np.outer(size, size))]


def by_edge_set(s: State, batch: int, **_: object) -> list[tuple[int, int]]:
    *_, between = tab = s.table()
    return [x[4:] for x in _ranked_clusters(s, tab, between(), np.abs(between(np.sign(s.p - 0.5))), batch)]


def by_path(s: State, batch: int, **_: object) -> list[tuple[int, int]]:
    a, b = s.pairs()
    p = np.full((s.n, s.n), np.nan)
    p[a, b] = p[b, a] = s.p
    support, against = paths.strengths(p)
    a, b = np.nonzero(np.triu(~s.asked.whole(), 1))
    weak = np.round(np.abs(support - against)[a, b], 9)
    order = np.lexsort((s.rank(a, b), weak))
    first = np.sort(np.unique((s.lab[a] * s.n + s.lab[b])[order], return_index=True)[1])[:batch]  # one pair for two clusters
    return list(zip(a[order[first]].tolist(), b[order[first]].tolist(), strict=True))


SELECT: dict[str, Callable[..., list[tuple[int, int]]]] = {"reliability": by_reliability, "random": by_random, "density": by_density, "path": by_path, "edge_set": by_edge_set}


def simulate(truth: np.ndarray, yes: np.ndarray | Callable, workers: int, select: str, batch: int, seed_pairs: int, budget: int, target: float | None = None, seed: str = "pick", policy: str = "rebuild", enough: int | None = None, rounds: int | None = None, **options: object) -> list[tuple]:
    """Rounds ``(round, questions, tp, n_pred, n_true, clusters, changed, rebuilt)``. yes: yes votes out of ``workers`` as a matrix of every pair, or what gives them for lists of left and right ends.

    policy "reuse": while the partition stands the queue of two batches is only advanced. ``enough``: rounds after the first with more
    questions are not asked for by the caller, so they are not run; nor are those after round ``rounds``.
    """
    s, log = State(len(truth), seed), []
    todo = by_random(s, seed_pairs)
    asked, k, queue, rebuilt = 0, 0, [], True
    while todo:
        u, v = np.array(todo, np.int64).T
        s.add(u, v, ((yes(u, v) if callable(yes) else yes[u, v]) + 0.5) / (workers + 1))
        asked += len(todo)
        lab = clusters_of(s.n, *s.pairs(), s.p)
        changed, s.lab = not np.array_equal(lab, s.lab), lab
        counts = pair_counts(lab, truth)
        log.append((k, asked, *counts, len(np.unique(lab)), changed, rebuilt))
        if asked >= budget or (target is not None and f1_of(*counts) >= target) or (enough is not None and asked > enough) or k == rounds:
            break
        k += 1
        b = min(batch, budget - asked)
        queue = [x for x in queue if not s.asked[x]]
        rebuilt = changed or policy != "reuse" or len(queue) < b
        if rebuilt:
            queue = SELECT[select](s, b if policy != "reuse" else max(b, 2 * batch), **options)
        todo = queue[:b] or by_random(s, b)
    return log
