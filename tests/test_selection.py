import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from crowdgraph.operators import selection


def frames(spark, sizes, seen):
    rows, at = [], 0
    for c, s in sizes.items():
        rows += [(at + i, c) for i in range(s)]
        at += s
    a = spark.createDataFrame(rows, "record_id bigint, cluster_id bigint")
    return a, spark.createDataFrame([(lo, hi) for lo, hi in seen], "lo bigint, hi bigint")


@pytest.mark.parametrize("k", [1, 7, 40, 500])
def test_unseen_pairs_by_size_equal_enumeration(spark, k):
    rng = np.random.default_rng(k)
    ids = sorted(rng.choice(500, 24, replace=False).tolist())
    sizes = {c: int(rng.integers(1, 5)) for c in ids}
    every = list(itertools.combinations(ids, 2))
    seen = {p for p in every if rng.random() < 0.3 or sizes[p[0]] + sizes[p[1]] == 7}
    want = sorted((-(sizes[a] + sizes[b]), a, b) for a, b in every if (a, b) not in seen)[:k]
    got = selection.unseen_pairs(*frames(spark, sizes, seen), k).collect()
    assert sorted((-r.weight, r.lo, r.hi) for r in got) == want


def test_unseen_pairs_of_many_clusters(spark):
    m, k = 3200, 100
    a = spark.range(m + 40).select("id", F.when(F.col("id") >= m, F.col("id") - m).otherwise(F.col("id")).alias("c")).toDF("record_id", "cluster_id")
    seen = [(i, j) for i, j in itertools.combinations(range(40), 2) if (i + j) % 3]
    s = spark.createDataFrame(seen, "lo bigint, hi bigint")
    size = lambda c: 2 if c < 40 else 1
    free = ((-(size(i) + size(j)), i, j) for i, j in itertools.combinations(range(m), 2) if not (j < 40 and (i + j) % 3))
    want = sorted(free)[: 3 * k]
    got = selection.unseen_pairs(a, s, 3 * k).collect()
    assert sorted((-r.weight, r.lo, r.hi) for r in got) == want
    step, start = selection.stride(m * (m - 1) // 2, 7)
    pairs = [(i, j) for j in range(m) for i in range(j)]
    walk = (pairs[(n * step + start) % len(pairs)] for n in range(len(pairs)))
    want = list(itertools.islice((p for p in walk if p not in set(seen)), k))
    drawn = selection.unseen_pairs(a, s, k, "hash").collect()
    assert sorted((r.lo, r.hi) for r in drawn) == sorted(want)


def test_unseen_pairs_when_few_or_none_are_left(spark):
    sizes = {3: 2, 5: 1, 9: 1}
    for tie in ("size", "hash"):
        a, s = frames(spark, sizes, {(3, 5), (5, 9)})
        assert [(r.lo, r.hi) for r in selection.unseen_pairs(a, s, 10, tie).collect()] == [(3, 9)]
        a, s = frames(spark, sizes, {(3, 5), (5, 9), (3, 9)})
        assert selection.unseen_pairs(a, s, 10, tie).count() == 0
        a, s = frames(spark, {4: 3}, set())
        assert selection.unseen_pairs(a, s, 10, tie).count() == 0
