import hashlib

import numpy as np
from pyspark.sql import functions as F

from crowdgraph.functions import hashes
from crowdgraph.operators import questions


def test_digests_equal_those_of_the_library(monkeypatch):
    monkeypatch.setattr(hashes, "CHUNK", 64)
    ids = np.sort(np.array([-(2**63), -12, -3, 0, 5, 9, 10, 77, 100, 12345, 2**40, 2**63 - 1, *range(200, 290)]))
    seen = set()
    for u, v, words in hashes.Blocks(ids, ids, b"pick"):
        a, b = hashes.md5_head(words, len(u))
        for x, y, p, q in zip(u.tolist(), v.tolist(), a.tolist(), b.tolist(), strict=True):
            assert hashlib.md5(f"{x}|{y}|pick".encode()).digest()[:8] == p.to_bytes(4, "little") + q.to_bytes(4, "little")
            if x < y:
                assert (x, y) not in seen
                seen.add((x, y))
    assert len(seen) == len(ids) * (len(ids) - 1) // 2


def test_first_pairs_of_blocks_without_listing_them(spark, monkeypatch):
    monkeypatch.setattr(questions, "CELL", 30)
    monkeypatch.setattr(questions, "MOST_PAIRS", 10)
    own = spark.range(300).select((F.col("id") * 7 - 50).alias("record_id"), F.when(F.col("id") % 11 != 0, F.col("id") % 3).cast("string").alias("block"))
    rows = [(r.record_id, r.block) for r in own.collect()]
    all_ = [(a, b) for a, x in rows for b, y in rows if a < b and x is not None and x == y]
    key = lambda p: (hashlib.md5(f"{p[0]}|{p[1]}|pick".encode()).hexdigest(), *p)
    got = lambda df: [tuple(r) for r in df.collect()]
    for k in (0, 1, 250, 10**6):
        assert sorted(got(questions.first_in_blocks(own.unionByName(own), k))) == sorted(sorted(all_, key=key)[:k])
    some = own.select("record_id").limit(40)
    ids = sorted(r.record_id for r in some.collect())
    every = sorted(((a, b) for a in ids for b in ids if a < b), key=key)
    edges = spark.createDataFrame(every[:20:2], "left_id bigint, right_id bigint")
    assert sorted(got(questions.first_unasked(some, edges, 15))) == sorted([p for p in every if p not in every[:20:2]][:15])
    assert questions.first_in_blocks(own.where("false"), 5).count() == 0


def test_components_merged_together_as_alone():
    import pyarrow as pa

    from crowdgraph.operators import cluster

    rng = np.random.default_rng(5)
    rows = []
    for c in range(40):
        n = int(rng.integers(2, 9)) if c != 20 else 60
        rows += [(100 * c, 100 * c + a, 100 * c + b, float(np.round(rng.normal(0.3, 1), 1))) for a in range(n) for b in range(a + 1, n)]
    table = pa.table({k: [r[i] for r in rows] for i, k in enumerate(("component", "left_id", "right_id", "log_odds"))})
    want = {}
    for c in {r[0] for r in rows}:
        own = [r for r in rows if r[0] == c]
        lab = {x: x for r in own for x in r[1:3]}
        for a, b, _ in cluster.greedy_merges(*(np.array([r[i] for r in own]) for i in (1, 2, 3))):
            lab = {x: a if y == b else y for x, y in lab.items()}
        want.update(lab)
    for size in (1, 7, 50, 5000):
        got = [r for b in cluster._merge_batches(iter(table.to_batches(max_chunksize=size))) for r in zip(*(c.to_pylist() for c in b.columns), strict=True)]
        assert len(got) == len(want) and dict(got) == want
