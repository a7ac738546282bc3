import numpy as np
import pytest
from pyspark.sql import functions as F

from crowdgraph.operators import cluster, components, graph, questions
from crowdgraph.plans import workloads
from crowdgraph.sources import crowd


def test_matrix_merges_as_the_heap_does(monkeypatch):
    rng = np.random.default_rng(8)
    for n in (46, 60, 90):
        a, b = np.nonzero(np.triu(rng.random((n, n)) < 0.9, 1))
        same = a % 5 == b % 5
        x = np.clip(np.where(same, 8, 2) + rng.integers(-3, 4, len(a)), 0, 10) + 0.5
        odds = np.log(x / (11 - x))
        ids = rng.permutation(1000)[:n]
        u, v = np.minimum(ids[a], ids[b]), np.maximum(ids[a], ids[b])
        by_matrix = list(cluster.greedy_merges(u, v, odds))
        with monkeypatch.context() as m:
            m.setattr(cluster, "DENSE", 0)
            by_heap = list(cluster.greedy_merges(u, v, odds))
        assert [x[:2] for x in by_matrix] == [x[:2] for x in by_heap] and len(by_heap) > n / 2
        assert np.allclose([x[2] for x in by_matrix], [x[2] for x in by_heap])
        assert list(cluster.dense_merges(np.zeros((n, n)))) == []
    assert list(cluster.dense_merges(np.zeros((0, 0)))) == []


def test_many_edges_among_few_records_are_merged(spark, monkeypatch):
    n = 60
    rows = [(i, j, 0.9 if i % 3 == j % 3 else 0.6 if (i, j) in ((0, 1), (1, 2)) else 0.1) for i in range(n) for j in range(i + 1, n)]
    e = spark.createDataFrame(rows, "left_id bigint, right_id bigint, p double").withColumn("log_odds", F.ln(F.col("p") / (1 - F.col("p"))))
    recs = spark.range(n).select(F.col("id").alias("record_id"))
    monkeypatch.setattr(cluster, "MOST_EDGES", 100)
    assert {tuple(r) for r in cluster.cluster_scc(e, recs).collect()} == {(i, i % 3) for i in range(n)}
    monkeypatch.setattr(cluster, "MOST_RECORDS", n - 1)
    with pytest.raises(ValueError, match="scc_rounds"):
        cluster.cluster_scc(e, recs)


@pytest.mark.parametrize("spam", [0.0, 0.4])
def test_answers_counted_in_cells(spark, monkeypatch, spam):
    monkeypatch.setattr(crowd, "CELL", 20)
    recs = spark.range(90).select((F.col("id") * 13 - 40).alias("record_id"), F.when(F.col("id") % 7 > 0, F.col("id") % 4).cast("string").alias("truth"))
    own = recs.select("record_id", F.when(F.col("record_id") % 5 > 0, F.col("record_id") % 2).cast("string").alias("block"))
    pairs = own.toDF("left_id", "block").join(own.toDF("right_id", "block"), "block").where("left_id < right_id")
    errors = (0.0567, 0.25)
    got = crowd.answer_blocks(own, recs, 12, errors, "s42", spam)
    for k, e in enumerate(errors):
        want = graph.count_votes(crowd.simulate_votes(questions.publish(pairs, 12), recs, e, "s42", spam))
        assert sorted(map(tuple, got.select("left_id", "right_id", f"yes_{k}", "total").collect())) == sorted(map(tuple, want.collect()))


def test_records_named_twice_are_counted_as_before(spark):
    recs = spark.range(6).select("id").unionByName(spark.range(2).select("id")).select(F.col("id").alias("record_id"), (F.col("id") % 2).cast("string").alias("truth"))
    own = lambda *_: recs.select("record_id", F.lit("all").alias("block"))
    with pytest.MonkeyPatch.context() as m:
        m.setattr(workloads.records, "blocks", own)
        (counts,) = workloads.all_counts(spark, "", "vendors", recs, (0.1,), 3)
        pairs = workloads.universe(spark, "", "vendors", recs)
        want = graph.count_votes(crowd.simulate_votes(questions.publish(pairs, 3), recs, 0.1))
        assert sorted(map(tuple, counts.collect())) == sorted(map(tuple, want.collect()))


def test_components_of_thinned_edges(spark, monkeypatch):
    rng = np.random.default_rng(3)
    u, v = rng.integers(0, 400, 500), rng.integers(0, 400, 500)
    e = spark.createDataFrame([(int(a), int(b)) for a, b in zip(u, v, strict=True)], "left_id bigint, right_id bigint")
    want = {tuple(r) for r in components.connected_components(e).collect()}
    monkeypatch.setattr(components, "MANY", 0)
    for held in (10, 1000):
        monkeypatch.setattr(components, "HELD", held)
        assert {tuple(r) for r in components.connected_components(e).collect()} == want
