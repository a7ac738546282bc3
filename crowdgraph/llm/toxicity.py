"""Toxicity by non-negative positive-unlabelled learning.

A linear model over hashed words and word beginnings is fitted in numpy from confirmed toxic texts and
unlabelled ones. The risk weighs the positive part by the class prior and corrects the unlabelled part for
the positives in it; where that correction would make the negative risk fall below zero, the step goes back.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField, StructType

from crowdgraph.llm.common import as_bytes, map_rows
from crowdgraph.llm.decontaminate import normalised

#: Slots of the hashed features, bytes of the word beginnings that count, words in a task's cache when it is emptied.
SLOTS, BEGINS, CACHE = 1 << 21, (3, 4, 5, 6, 8), 400_000


@dataclass(frozen=True)
class Settings:
    """positives, unlabelled: most rows of either kind that the fit reads (the documented bound of the sample);
    prior: share of toxic texts, None to take it from the labels that may be learned from; screen, purity: a feature takes part if it is so many
    standard errors more frequent among positives than among unlabelled texts, and if the prior and both
    frequencies say that so large a share of the texts that have it is toxic; the rest is the optimiser."""

    positives: int = 3000
    unlabelled: int = 9000
    prior: float | None = None
    epochs: int = 12
    batch: int = 512
    rate: float = 0.05
    decay: float = 1e-5
    beta: float = 0.0
    gamma: float = 1.0
    screen: float = 5.0
    purity: float = 0.6
    seed: int = 7


def slots(word: bytes) -> list[int]:
    """Feature slots of a word: itself and its beginnings."""
    h = xxhash.xxh3_64_intdigest
    return [h(word, 1) & (SLOTS - 1), *(h(word[:n], 1 + n) & (SLOTS - 1) for n in BEGINS if len(word) > n)]


def features(text: bytes) -> np.ndarray:
    """Distinct slots of a whole text."""
    return np.unique(np.array([s for w in set(normalised(text)) for s in slots(w)], np.uint32))


def held_out(doc_id: Column) -> Column:
    """Rows whose labels are never learned from; a null id is not held out, and has no label."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 5 == 0, F.lit(False))


def _scores(weights: np.ndarray, bias: float, rows: list[np.ndarray]) -> np.ndarray:
    return np.array([weights[r].sum() for r in rows]) + bias


def screened(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float, s: Settings = Settings()) -> np.ndarray:
    """Which slots are clearly more frequent among positives than among unlabelled texts."""
    share = []
    for rows in (positive, unlabelled):
        seen = np.zeros(SLOTS, np.float32)
        for r in rows:
            seen[r] += 1
        share.append((seen, np.float32(max(1, len(rows)))))
    (a, n), (b, m) = share
    at = np.nonzero(a)[0]
    a, b = a[at], b[at]
    pooled = (a + b + 1) / (n + m)
    out = np.zeros(SLOTS, bool)
    out[at] = (a / n - b / m > s.screen * np.sqrt(pooled * (1 / n + 1 / m))) & (prior * a / n >= s.purity * b / m)
    return out


def fit(positive: list[np.ndarray], unlabelled: list[np.ndarray], prior: float, s: Settings = Settings()) -> tuple[np.ndarray, float]:
    """(weights, bias) of least non-negative risk under the sigmoid loss, by Adam over mixed batches."""
    known = screened(positive, unlabelled, prior, s)
    place = np.cumsum(known) - 1
    pos, unl = ([place[r[known[r]]] for r in rows] for rows in (positive, unlabelled))
    size = int(known.sum())
    w, bias = np.zeros(size + 1), float(np.log(max(prior, 1e-6) / max(1 - prior, 1e-6)))
    w[-1] = bias
    m, v, t = np.zeros_like(w), np.zeros_like(w), 0
    rng = np.random.default_rng(s.seed)
    if not pos or not unl:
        return np.zeros(SLOTS, np.float32), bias

    def slope(rows: list[np.ndarray], push: np.ndarray) -> np.ndarray:
        flat = np.concatenate([*rows, np.zeros(0, np.int64)])
        g = np.bincount(flat, np.repeat(push, [len(r) for r in rows]), size + 1)
        g[-1] = push.sum()
        return g

    steps = max(1, len(unl) // s.batch)
    for _ in range(s.epochs):
        pu, pp = rng.permutation(len(unl)), rng.permutation(len(pos))
        for k in range(steps):
            ub = [unl[i] for i in pu[k::steps]]
            pb = [pos[i] for i in pp[k::steps]] or [pos[int(rng.integers(len(pos)))]]
            fu, fp = _scores(w, w[-1], ub), _scores(w, w[-1], pb)
            lu, lp = 1 / (1 + np.exp(-np.clip(fu, -40, 40))), 1 / (1 + np.exp(-np.clip(fp, -40, 40)))
            # logistic losses: -log(1 - s) for "negative", -log(s) for "positive"
            negative = np.logaddexp(0, fu).mean() - prior * np.logaddexp(0, fp).mean()
            gu, gp = slope(ub, lu / len(ub)), slope(pb, lp / len(pb))
            if negative >= -s.beta:
                g = prior * slope(pb, (lp - 1) / len(pb)) + gu - prior * gp
            else:
                g = -s.gamma * (gu - prior * gp)
            g[:-1] += s.decay * w[:-1]
            t += 1
            m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
            w -= s.rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
            np.maximum(w[:-1], 0, out=w[:-1])  # screened features speak for toxicity only
    w[-1] -= cut(_scores(w, w[-1], unl), prior)
    w[-1] = min(w[-1], -1e-3)  # a text that shows nothing is not toxic
    full = np.zeros(SLOTS, np.float32)
    full[known] = w[:-1]
    return full, float(w[-1])


def cut(scores: np.ndarray, prior: float) -> float:
    """Where to part unlabelled scores: in the middle of the widest gap that leaves between half and one and a half times the prior above it."""
    x = np.sort(scores)
    low, high = (int(len(x) * max(0.0, 1 - r * prior)) for r in (1.5, 0.5))
    part = x[max(low - 1, 0) : high + 1]
    if len(part) < 2:
        return 0.0
    k = int(np.argmax(np.diff(part)))
    if part[k + 1] - part[k] < 1e-6:
        return 0.0
    return float(part[k] + part[k + 1]) / 2


def sample(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> tuple[list[np.ndarray], list[np.ndarray], float]:
    """Feature rows of the bounded sample and the class prior, from rows that are not held out.

    Different rows are drawn in hash order, at most ``s.positives`` and ``s.unlabelled`` of them however often an id
    or a row repeats, so the broadcast side and what comes to the driver, feature slots only, have a fixed bound. Texts of the
    unlabelled part carry no label.
    """
    known = labels.where(F.col("doc_id").isNotNull() & F.col("toxic").isNotNull() & ~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    prior = s.prior
    if prior is None:
        n, toxic = known.agg(F.count(F.lit(1)), F.sum((F.col("toxic") == 1).cast("int"))).first()
        prior = (toxic or 0) / n if n else 0.0
    # rows are drawn, not ids: a row is its id and its text, and rows that are equal in both are one
    row = docs.where(F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", F.xxhash64("text").alias("th"))
    drawn = lambda df, n, *by: df.orderBy(F.xxhash64(*by), *by).limit(n)
    toxic = drawn(known.where("toxic = 1").select("doc_id"), s.positives, "doc_id")
    pos = drawn(row.join(F.broadcast(toxic), "doc_id").distinct(), s.positives, "doc_id", "th").withColumn("is_pos", F.lit(True))
    unl = drawn(row.distinct(), s.unlabelled, "doc_id", "th").withColumn("is_pos", F.lit(False))
    texts = docs.select("doc_id", F.xxhash64("text").alias("th"), as_bytes().alias("t"))
    rows = texts.join(F.broadcast(pos.unionByName(unl)), ["doc_id", "th"])
    got = map_rows(rows.select("doc_id", "th", "is_pos", "t"), lambda i, h, p, t: (i, h, p, features(t).tobytes()), "doc_id bigint, th bigint, is_pos boolean, f binary")
    got = got.groupBy("doc_id", "th", "is_pos").agg(F.first("f").alias("f")).select("is_pos", "f")
    parts = {True: [], False: []}
    got = got.toArrow()  # at most positives + unlabelled rows
    for is_pos, f in zip(got.column(0), got.column(1), strict=True):
        parts[is_pos.as_py()].append(np.frombuffer(f.as_buffer(), np.uint32))
    for own in parts.values():
        own.sort(key=lambda f: (len(f), xxhash.xxh3_64_intdigest(f.tobytes())))
    return parts[True], parts[False], min(max(prior, 1e-4), 0.9)


class Scorer:
    """A fitted model with a cache of the slots that count of each word."""

    def __init__(self, weights: np.ndarray, bias: float) -> None:
        self.weights, self.bias, self.cache = weights, bias, {}

    def score(self, text: bytes) -> float:
        cache, found = self.cache, set()
        if len(cache) > CACHE:
            cache.clear()
        for w in set(normalised(text)):
            if (x := cache.get(w)) is None:
                x = cache[w] = tuple(k for k in slots(w) if self.weights[k])
            if x:
                found.update(x)
        total = self.bias + sum(float(self.weights[k]) for k in sorted(found))
        return float(1 / (1 + np.exp(-min(max(total, -40), 40))))


def with_score(docs: DataFrame, weights: np.ndarray, bias: float, name: str = "score") -> DataFrame:
    """All columns of ``docs`` and the score of the whole text (null: as empty). Texts alone decide the score."""
    at, out = docs.columns.index("text"), [*docs.columns, name]
    keep = np.nonzero(weights)[0].astype(np.int32)
    values = weights[keep]

    def run(batches):
        full = np.zeros(SLOTS, np.float32)
        full[keep] = values
        model = Scorer(full, bias)
        for b in batches:
            got = [model.score(t or b"") for t in b.column(at).cast(pa.binary()).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(got, pa.float64())], names=out)

    return docs.mapInArrow(run, StructType([*docs.schema.fields, StructField(name, DoubleType())]))


def score(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    """``docs(doc_id, text)``, ``labels(doc_id, toxic)`` -> ``(doc_id, held_out, score, predicted)``, one row for each row of ``docs``.

    Null text: empty, which scores the bias. Null ids and repeated rows stay. Without any label to learn
    from, every score is below one half. Labels of held-out rows are never read for the fit.
    """
    pos, unl, prior = sample(docs, labels, s)
    weights, bias = fit(pos, unl, prior, s)
    out = with_score(docs.select("doc_id", "text"), weights, bias)
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def keep_clean(docs: DataFrame, labels: DataFrame, s: Settings = Settings()) -> DataFrame:
    """The rows of ``docs`` whose score is under one half, with the columns of ``docs``."""
    pos, unl, prior = sample(docs, labels, s)
    return with_score(docs, *fit(pos, unl, prior, s), "_toxic_score").where("_toxic_score < 0.5").drop("_toxic_score")
