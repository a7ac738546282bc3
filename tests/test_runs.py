import hashlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from crowdgraph.functions import hashes, runs, worlds
from crowdgraph.operators import graph, questions
from crowdgraph.plans import workloads
from crowdgraph.sources import crowd

SF = "/root/testdata/sf0.001"


def test_listed_pairs_are_hashed_as_their_texts():
    left, right = np.array([3, 12, 999, 7, 100000]), np.array([12, 7, 1000, 8, 5])
    x, y = hashes.heads(left, right, b"4|s42")
    assert [f"{a:08x}{b:08x}" for a, b in zip(x.tolist(), y.tolist(), strict=True)] == [hashlib.md5(f"{a}|{b}|4|s42".encode()).hexdigest()[:16] for a, b in zip(left, right, strict=True)]


@pytest.mark.parametrize("error", [0.0567, 0.25])
def test_listed_pairs_get_the_votes_of_the_plans(spark, error):
    recs = spark.range(8, 30).select(F.col("id").alias("record_id"), F.expr("if(id = 9, null, cast(id % 4 as string))").alias("truth"))
    want = graph.count_votes(crowd.simulate_votes(questions.publish(questions.all_pairs(recs), 10), recs, error)).collect()
    truth = {r.record_id: r.truth for r in recs.collect()}
    left, right = np.array([r.left_id for r in want]), np.array([r.right_id for r in want])
    same = np.array([truth[a] is not None and truth[a] == truth[b] for a, b in zip(left, right, strict=True)])
    assert crowd.answer_pairs(left, right, same, 10, error).tolist() == [r.yes for r in want]


@pytest.mark.parametrize("at_once", [0, 500])
def test_large_blocks_are_run_and_give_the_rounds_of_listed_votes(spark, monkeypatch, at_once):
    grid = [{"fixture": "vendors", "method": m, "error": 0.25, "seed": "s42", "share": 0.5} for m in ("reliability", "density", "path", "random")]
    rows = lambda: sorted(map(str, workloads.grid_run(spark, SF, grid).collect()))
    monkeypatch.setattr(workloads, "_repeats", lambda recs: True)
    want = rows()
    monkeypatch.undo()
    monkeypatch.setattr(workloads, "AT_ONCE", at_once)
    monkeypatch.setattr(workloads, "MOST", 2)
    assert want and rows() == want


def test_rounds_up_to_enough_are_the_same(spark):
    grid = [{"fixture": "people", "method": "random", "error": 0.0567, "seed": "s42", **x} for x in ({}, {"enough": 8, "label": "short"})]
    log = workloads.grid_run(spark, SF, grid).collect()
    of = lambda m: sorted((r["round"], r.questions, r.f1) for r in log if r.method == m and r.questions <= 8)
    more = workloads.grid_run(spark, SF, [{**g, "enough": 60} if "enough" in g else g for g in grid]).collect()
    upto = lambda m: sorted((r["round"], r.questions, r.f1) for r in more if r.method == m and r.questions <= 60)
    assert of("random") == of("short") and upto("random") == upto("short")


@pytest.mark.parametrize("select", ["reliability", "density", "edge_set", "path", "random"])
def test_hashing_pairs_when_asked_for_changes_no_round(monkeypatch, select):
    rng = np.random.default_rng(3)
    truth = rng.integers(0, 6, 40)
    yes = np.triu(rng.binomial(10, np.where(truth[:, None] == truth, 0.75, 0.25)), 1)
    yes = yes + yes.T
    want = runs.simulate(truth, yes, 10, select, 30, 60, 500)
    monkeypatch.setattr(runs, "MATRIX", 5)
    assert len(want) > 5 and runs.simulate(truth, lambda a, b: yes[a, b], 10, select, 30, 60, 500) == want


def test_components_by_arrays_are_those_of_one_world():
    rng = np.random.default_rng(4)
    a, b = rng.integers(0, 60, (2, 40))
    assert (worlds.joined(60, a, b) == worlds.component_labels(60, a, b, np.ones((1, 40), bool))[0]).all()


@pytest.mark.parametrize("select", ["reliability", "density"])
def test_many_clusters_are_ranked_as_by_matrices(monkeypatch, select):
    rng = np.random.default_rng(5)
    truth = rng.integers(0, 9, 70)
    yes = np.triu(rng.binomial(10, np.where(truth[:, None] == truth, 0.85, 0.15)), 1)
    yes = yes + yes.T
    rounds = lambda **how: runs.simulate(truth, lambda a, b: yes[a, b], 10, select, 12, 24, 900, **how)
    want = rounds(), rounds(tie="hash"), rounds(policy="reuse")
    monkeypatch.setattr(runs, "MATRIX", 5)
    monkeypatch.setattr(runs.State, "table", lambda s, of=runs.State.table: (*(t := of(s))[:3], t[3] if len(t[0]) < 60 else lambda *a: pytest.fail("a matrix of many clusters")))
    assert (rounds(), rounds(tie="hash"), rounds(policy="reuse")) == want


def test_selected_progress_is_known_at_all_counts(spark, monkeypatch):
    people = spark.range(1200).select(F.col("id").alias("record_id"), F.lit(None).cast("string").alias("payload"), (F.col("id") % 90).cast("string").alias("truth"))
    monkeypatch.setitem(workloads.records.FIXTURES, "people", lambda *a: people)
    monkeypatch.setattr(workloads.records, "blocks", lambda *a: people.select("record_id", (F.col("record_id") % 3).cast("string").alias("block")))
    got = workloads.progress_selected(spark, "").collect()
    assert len(got) == 9 and all(r.f1 is not None for r in got)
