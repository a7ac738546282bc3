import numpy as np
import pytest
from pyspark.sql import functions as F

from crowdgraph import catalog
from crowdgraph.functions import hashes, packed
from crowdgraph.operators import cluster
from crowdgraph.plans import workloads


@pytest.fixture
def people(spark):
    recs = spark.range(3, 63).select(F.col("id").alias("record_id"), F.lit(None).cast("string").alias("payload"), F.expr("if(id = 9, null, cast(id % 7 as string))").alias("truth"))
    return recs, recs.select("record_id", F.expr("if(record_id = 20, null, if(record_id < 40, 'a', if(record_id < 60, 'b', 'c')))").alias("block"))


def test_blocks_merged_whole_are_those_of_listed_pairs(spark, people, monkeypatch):
    recs, own = people
    errors, methods = (0.0567, 0.25), ("scc", "first", "best", "pivot")
    rows = lambda: {(e, m): sorted(map(tuple, a.select("record_id", "cluster_id").collect())) for e, m, a in workloads.all_clustered(spark, own, recs, errors, methods, 4)}
    got = rows()
    monkeypatch.setattr(workloads, "WHOLE", 10)
    want = rows()
    assert len(got) == 8 and all(len(x) == 60 for x in got.values()) and got == want


def test_no_pair_is_listed_for_blocks_merged_whole(spark, people, monkeypatch):
    recs, own = people
    monkeypatch.setattr(workloads, "_counts", lambda *a, **k: pytest.fail("pairs are listed"))
    monkeypatch.setattr(workloads.records, "blocks", lambda *a: own)
    monkeypatch.setitem(workloads.records.FIXTURES, "people", lambda *a: recs)
    monkeypatch.setitem(workloads.records.FIXTURES, "vendors", lambda *a: recs)
    assert workloads.clusterers(spark, "").count() == 16


@pytest.mark.parametrize("whole", [10, 1000])
def test_tiles_of_many_tasks_are_those_of_listed_pairs(spark, people, monkeypatch, whole):
    recs, own = people
    levels, methods = [(1, 0.25), (4, 0.25), (10, 0.1)], ("scc", "universal", "majority", "first", "best", "pivot")
    rows = lambda: {(x, m): sorted(map(tuple, a.select("record_id", "cluster_id").collect())) for x, m, a in workloads.clustered_at(spark, own, recs, levels, methods, spam_share=0.3)}
    with monkeypatch.context() as m:
        m.setattr(workloads, "_repeats", lambda recs: True)
        want = rows()
    monkeypatch.setattr(workloads, "PART", 8)
    monkeypatch.setattr(workloads, "WHOLE", whole)
    monkeypatch.setattr(workloads, "_counts", lambda *a, **k: pytest.fail("pairs are listed"))
    assert len(want) == 18 and rows() == want


def test_merging_on_counts_is_that_on_sums():
    rng = np.random.default_rng(1)
    for n, w, e, part in ((1, 10, 0.1, 4), (61, 1, 0.25, 10), (80, 10, 0.05, 200), (70, 5, 0.4, 8), (75, 20, 0.25, 16), (66, 10, 0.5, 10)):
        truth = rng.integers(0, 5, n)
        yes = np.triu(rng.binomial(w, np.where(truth[:, None] == truth, 1 - e, e)), 1).astype(np.uint8)
        yes = yes + yes.T
        held = packed.Packed(n, w, part)
        for i in range(-(-n // part)):
            for j in range(i, -(-n // part)):
                held.add(i, j, packed.pack(yes[i * part : (i + 1) * part, j * part : (j + 1) * part], w).tobytes())
        assert all((held[x] == yes[x]).all() and (held[x, x + 1 :] == yes[x, x + 1 :]).all() for x in range(n))
        p = (np.arange(w + 1) + 0.5) / (w + 1)
        odds, want = np.log(p / (1 - p)), np.arange(n)
        for a, b, _ in cluster.dense_merges(odds[yes]):
            want[want == b] = a
        assert (packed.greedy(held, odds) == want).all()


def test_first_word_alone_is_that_of_the_digest():
    for u, v, words in hashes.Blocks(np.arange(95, 105), np.arange(95, 1005), b"3|s42"):
        assert (hashes.md5_first(words, len(u)) == hashes.md5_head(words, len(u))[0]).all()


def test_large_blocks_of_the_queries_list_no_pair(spark, people, monkeypatch):
    recs, own = people
    monkeypatch.setattr(workloads, "_counts", lambda *a, **k: pytest.fail("pairs are listed"))
    monkeypatch.setattr(workloads.records, "blocks", lambda *a: own)
    monkeypatch.setattr(workloads.records, "vendors", lambda *a: recs)
    monkeypatch.setattr(workloads, "WHOLE", 10)
    assert workloads.collusion(spark, "").count() == 3
    assert catalog.QUERIES["baseline_exhaustive"](spark, "").count() == 60


def test_workers_are_compared_on_all_pairs(spark, monkeypatch):
    sf = "/root/testdata/sf0.01"
    recs = workloads.records.vendors(spark, sf)
    want = [(w, *workloads.scored(cluster.cluster_scc(workloads.asked_edges(spark, sf, "vendors", None, 0.25, w)[2], recs), recs).first()) for w in (1, 3)]
    monkeypatch.setattr(workloads, "asked_pairs", lambda *a: pytest.fail("some pairs only are asked"))
    assert sorted(map(tuple, workloads.redundancy(spark, sf).collect()))[:2] == want
    assert "LIMIT" not in catalog.ORACLES["w08_workers"]
