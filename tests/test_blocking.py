import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from crowdgraph.operators import blocking


@pytest.mark.parametrize("cell", [50, 1000])
def test_large_blocks_return_every_pair(spark, monkeypatch, cell):
    monkeypatch.setattr(blocking, "CELL", cell)
    n = 230
    want = set(itertools.combinations(range(n), 2))
    pairs = lambda df: sorted((r.left_id, r.right_id) for r in df.collect())
    words = spark.range(n).select(F.col("id").alias("record_id"), F.lit("red small box").alias("payload"))
    assert pairs(blocking.minhash_pairs(words)) == sorted(want)
    assert pairs(blocking.block_pairs(words, F.col("payload"))) == sorted(want)
    one = blocking.plane_pairs(words.withColumn("payload", F.array(F.lit(1.0), F.lit(2.0))), 2)
    assert pairs(one) == sorted(want)


def test_recall_of_bands_of_minima(spark):
    rng = np.random.default_rng(3)
    rows = []
    for i in range(80):
        base = rng.choice(4000, 30, replace=False).tolist()
        for k in range(3):
            rows.append((3 * i + k, " ".join(f"w{x}" for x in base[: 30 - k] + [5000 + 10 * i + j for j in range(k)])))
    sets = {r: set(t.split()) for r, t in rows}
    alike = {(a, b) for a in sets for b in range(a + 1, min(a + 3, len(rows))) if b in sets and len(sets[a] & sets[b]) >= 0.8 * len(sets[a] | sets[b])}
    got = {(r.left_id, r.right_id) for r in blocking.minhash_pairs(spark.createDataFrame(rows, "record_id bigint, payload string")).collect()}
    assert len(alike) > 150 and len(alike & got) >= 0.9 * len(alike)


def test_recall_of_random_planes(spark):
    rng = np.random.default_rng(4)
    rows = []
    for i in range(100):
        base = rng.normal(size=64)
        rows += [(2 * i + k, (base + 0.12 * k * rng.normal(size=64)).tolist()) for k in (0, 1)]
    got = {(r.left_id, r.right_id) for r in blocking.plane_pairs(spark.createDataFrame(rows, "record_id bigint, payload array<double>"), 64).collect()}
    assert sum((2 * i, 2 * i + 1) in got for i in range(100)) >= 90


def degrees(pairs):
    n = {}
    for r in pairs.collect():
        for x in (r.left_id, r.right_id):
            n[x] = n.get(x, 0) + 1
    return n


def test_links_count_what_the_pairs_list(spark):
    rng = np.random.default_rng(6)
    names = ["red bolt", "Red  bolt!", "bolt red", "hot ring", "", "old pin", "new hot ring x", "hot ring x"]
    goods = spark.createDataFrame([(i, names[rng.integers(len(names))]) for i in range(120)], "record_id bigint, payload string")
    key = blocking.normal_key(F.col("payload"))
    want = degrees(blocking.block_pairs(goods, key))
    got = blocking.block_links(goods.unionByName(goods), key).collect()
    assert {r.record_id: r.n_links for r in got} == {i: want.get(i, 0) for i in range(120)} and len(got) == 120
    assert sorted(map(tuple, blocking.block_pairs(goods, key, single=True).collect())) == sorted(map(tuple, blocking.block_pairs(goods, key).collect()))

    rows = blocking.minhash_links(goods).collect()
    member = {r.right_id: r.left_id for r in rows if r.kind == "member"}
    link = {(r.left_id, r.right_id) for r in rows if r.kind == "link"}
    meet = lambda a, b: member[a] == member[b] or (min(member[a], member[b]), max(member[a], member[b])) in link
    assert {(a, b) for a in member for b in member if a < b and meet(a, b)} == {tuple(r) for r in blocking.minhash_pairs(goods).collect()}
    assert len(rows) < 120 + 40

    vectors = spark.createDataFrame([(i, rng.normal(size=8).tolist()) for i in range(150)] + [(150 + i, [1.0] * 8) for i in range(9)] + [(200, None)], "record_id bigint, payload array<double>")
    for tables, bits in ((4, 3), (3, 8), (1, 2)):
        want = degrees(blocking.plane_pairs(vectors, 8, tables, bits))
        got = blocking.plane_links(vectors, 8, tables, bits).collect()
        assert {r.record_id: r.n_links for r in got} == {r.record_id: want.get(r.record_id, 0) for r in vectors.collect()} and len(got) == 160
        assert len({r.class_id for r in got if 150 <= r.record_id < 159}) == 1
