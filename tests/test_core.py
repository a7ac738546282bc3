import itertools
import math

import numpy as np
import pytest

from crowdgraph.functions import paths, worlds
from crowdgraph.operators import baselines, cluster, graph, metrics, questions, reliability, selection
from crowdgraph.operators.components import connected_components
from crowdgraph.plans import loop
from crowdgraph.sources import crowd, records


def random_edges(rng, n, share=0.5):
    return [(a, b, float(rng.choice([0.05, 0.2, 0.35, 0.5, 0.6, 0.8, 0.95]))) for a in range(n) for b in range(a + 1, n) if rng.random() < share]


def frame(spark, edges):
    rows = [(a, b, p, math.log(p / (1 - p))) for a, b, p in edges]
    return spark.createDataFrame(rows, "left_id bigint, right_id bigint, p double, log_odds double")


def ids(spark, n):
    return spark.range(n).withColumnRenamed("id", "record_id")


def as_dict(df):
    return {r.record_id: r.cluster_id for r in df.collect()}


def greedy(edges, n):
    """The rule over the whole graph, pair by pair."""
    lab = list(range(n))
    while True:
        s = {}
        for a, b, p in edges:
            k = tuple(sorted((lab[a], lab[b])))
            if k[0] != k[1]:
                s[k] = s.get(k, 0) + math.log(p / (1 - p))
        best = min(((-round(v, 9), k) for k, v in s.items() if round(v, 9) > 0), default=None)
        if not best:
            return dict(enumerate(lab))
        lo, hi = best[1]
        lab = [lo if x == hi else x for x in lab]


def test_worked_example(spark):
    e, r, a = records.toy_edges(spark), records.toy_records(spark), records.toy_assignment(spark)
    assert as_dict(cluster.cluster_scc(e, r)) == {1: 1, 2: 1, 3: 1, 4: 4}
    assert [(x.lo, x.hi, round(x.s, 6)) for x in cluster.scc_trace(e).orderBy("step").collect()] == [(1, 2, 2.197225), (1, 3, 1.386294)]
    t = cluster.merge_table(e, a).first()
    assert round(t.s, 6) == -0.980829
    assert round(reliability.reliability(e, a).first().finite_part, 6) == -0.198185
    q = selection.build_queue(e, a).collect()
    assert [(x.left_id, x.right_id, round(x.gain, 6)) for x in q] == [(1, 3, 0.133894), (3, 4, 0.055517)]


def test_greedy_by_component_is_the_global_rule(spark):
    rng = np.random.default_rng(0)
    for _ in range(4):
        e = random_edges(rng, 14, 0.4)
        assert as_dict(cluster.cluster_scc(frame(spark, e), ids(spark, 14))) == greedy(e, 14)


def test_merges_raise_the_likelihood_by_their_score(spark):
    e = random_edges(np.random.default_rng(3), 10, 0.6)
    df, lab = frame(spark, e), {i: i for i in range(10)}
    like = lambda: sum(math.log(p if lab[a] == lab[b] else 1 - p) for a, b, p in e)
    for m in sorted(cluster.scc_trace(df).collect(), key=lambda r: (r.component, r.step)):
        was = like()
        lab = {k: m.lo if v == m.hi else v for k, v in lab.items()}
        assert like() - was == pytest.approx(m.s) and m.prob == pytest.approx(1 / (1 + math.exp(-m.s))) and m.prob > 0.5
    a = spark.createDataFrame(list(lab.items()), "record_id bigint, cluster_id bigint")
    assert cluster.log_likelihood(df, a).first().log_likelihood == pytest.approx(like())


def test_parallel_first_best_pivot_equal_the_sequential_run(spark):
    import hashlib

    e = random_edges(np.random.default_rng(5), 16, 0.3)
    p = {**{(a, b): x for a, b, x in e}, **{(b, a): x for a, b, x in e}}
    df, rs = frame(spark, e), ids(spark, 16)
    for method, key in (("first", lambda a, b: a), ("best", lambda a, b: (p[a, b], a))):
        lab = {}
        for b in range(16):
            near = [a for a in range(b) if p.get((a, b), 0) > 0.5]
            lab[b] = lab[max(near, key=lambda a: key(a, b))] if near else b
        assert as_dict(cluster.cluster(df, rs, method)) == lab
    order = sorted(range(16), key=lambda x: (hashlib.md5(f"{x}|pivot".encode()).hexdigest(), x))
    owner = {}
    for x in order:
        if x not in owner:
            owner[x] = x
            for y in order:
                if y not in owner and p.get((x, y), 0) > 0.5:
                    owner[y] = x
    least = {o: min(k for k, v in owner.items() if v == o) for o in set(owner.values())}
    assert as_dict(cluster.cluster_pivot(df, rs)) == {k: least[v] for k, v in owner.items()}


def test_rounds_give_a_partition(spark):
    e = random_edges(np.random.default_rng(6), 12, 0.4)
    got = as_dict(cluster.cluster_scc_rounds(frame(spark, e), ids(spark, 12)))
    assert set(got) == set(range(12)) and all(got[v] == v for v in got.values())


def test_components(spark):
    e = spark.createDataFrame([(i, i + 1) for i in range(40)] + [(50, 60), (60, 70), (5, 5), (None, 3)], "left_id bigint, right_id bigint")
    got = as_dict(connected_components(e, spark.createDataFrame([(x,) for x in [*range(41), 50, 60, 70, 99]], "record_id bigint")))
    assert got == {**{i: 0 for i in range(41)}, 50: 50, 60: 50, 70: 50, 99: 99}


def brute_connectivity(n, e):
    total = 0.0
    for on in itertools.product([0, 1], repeat=len(e)):
        lab = list(range(n))
        for (a, b, _), x in zip(e, on):
            if x:
                lab = [lab[a] if y == lab[b] else y for y in lab]
        if len(set(lab)) == 1:
            total += math.prod(p if x else 1 - p for (_, _, p), x in zip(e, on))
    return total


def test_connectivity_and_gains():
    rng = np.random.default_rng(9)
    for _ in range(15):
        n = int(rng.integers(3, 6))
        e = random_edges(rng, n, 0.7)
        if not e:
            continue
        a, b, p = (np.array(c) for c in zip(*e))
        want = brute_connectivity(n, e)
        assert worlds.connectivity(n, a, b, p) == pytest.approx(want)
        now, then = worlds.pair_gains(n, a, b, p)
        assert now == pytest.approx(want)
        for u, v in itertools.combinations(range(n), 2):
            if (u, v) not in {(x, y) for x, y, _ in e}:
                assert then[u, v] == pytest.approx(brute_connectivity(n, [*e, (u, v, 1.0)]))
        labels, _ = worlds.sampled_worlds(n, a, b, p, 20000, [1])
        assert abs((labels == 0).all(1).mean() - want) < 4 * math.sqrt(0.25 / 20000)


def test_gain_grows_with_the_assumed_answer(spark):
    e, a = records.toy_edges(spark), records.toy_assignment(spark)
    got = [selection.gain_given(e, a, 1, 3, q)[1] for q in (0.2, 0.6, 0.99)]
    assert got == sorted(got)


def test_batch_sampling_within_error(spark):
    e, a = records.toy_edges(spark), spark.createDataFrame([(i, 1) for i in range(1, 5)], "record_id bigint, cluster_id bigint")
    lab = reliability.label_edges(e, a)
    exact = reliability.connectivity_exact(lab, a).first().value
    mc = reliability.connectivity_mc(lab, a, 4000).first()
    assert abs(mc.value - exact) < 4 * mc.std_err + 1e-3


def test_incremental_and_weighted_tallies(spark):
    recs = spark.createDataFrame([(i, "x", str(i % 3)) for i in range(12)], "record_id bigint, payload string, truth string")
    votes = crowd.simulate_votes(questions.publish(questions.all_pairs(recs), 6), recs, 0.2)
    key = lambda df: sorted(map(tuple, df.select("left_id", "right_id", "yes", "total").collect()))
    assert key(graph.tally_votes(votes)) == key(graph.update_graph(graph.tally_votes(votes.where("worker_id < 2")), votes.where("worker_id >= 2")))
    assert baselines.tally_weighted(votes).where("p <= 0 or p >= 1").count() == 0


def test_seed_pairs_are_distinct_and_canonical(spark):
    recs = spark.range(300).select((questions.F.col("id") * 7 + 3).alias("record_id"))
    got = questions.seed_pairs(recs, 400).collect()
    assert len({(r.left_id, r.right_id) for r in got}) == 400 and all(r.left_id < r.right_id and r.left_id % 7 == 3 for r in got)
    with pytest.raises(ValueError):
        questions.all_pairs(recs, limit=10)


def test_loop_stops_never_repeats_and_replays(spark):
    recs = spark.createDataFrame([(i, "x", str(i // 3)) for i in range(9)], "record_id bigint, payload string, truth string")
    ask = lambda pairs: crowd.simulate_votes(questions.publish(pairs, 5), recs, 0.0)
    run = loop.resolve(recs, ask, 1000, 12, first=12)
    asked = [tuple(r) for x in run.rounds for r in run.at(x["round"])["asked"].select("left_id", "right_id").collect()]
    assert len(asked) == len(set(asked)) == 36 and run.rounds[-1]["f1"] == 1.0
    part = loop.resolve(recs, ask, 24, 12, first=12)
    more = loop.resolve(recs, ask, 36, 12, run=part)
    assert more.rounds[-1]["questions"] == 36 and sorted(map(tuple, more.at(2)["assignment"].collect())) == sorted(map(tuple, run.at(2)["assignment"].collect()))


def test_export_and_display(spark, tmp_path):
    recs = spark.createDataFrame([(i, "x", str(i // 3)) for i in range(6)], "record_id bigint, payload string, truth string")
    run = loop.resolve(recs, lambda pairs: crowd.simulate_votes(questions.publish(pairs, 5), recs, 0.0), 10, 5, first=5)
    run.export(str(tmp_path), "csv")
    assert spark.read.option("header", "true").csv(f"{tmp_path}/assignment").count() == 6
    nodes, edges = run.display(0, recs)
    assert {r.colour for r in nodes.collect()} == {0, 3} and edges.where("state = 'next'").count() == 5


def test_scores_by_pairs(spark):
    recs = spark.createDataFrame([(i, "x", "ab"[i % 2] if i < 6 else None) for i in range(8)], "record_id bigint, payload string, truth string")
    a = spark.createDataFrame([(i, i // 3) for i in range(8)], "record_id bigint, cluster_id bigint")
    truth = {i: "ab"[i % 2] if i < 6 else None for i in range(8)}
    pairs = list(itertools.combinations(range(8), 2))
    pred = {x for x in pairs if x[0] // 3 == x[1] // 3}
    true = {x for x in pairs if truth[x[0]] is not None and truth[x[0]] == truth[x[1]]}
    r = metrics.pair_scores(a, recs).first()
    assert (r.tp, r.n_pred, r.n_true) == (len(pred & true), len(pred), len(true))


def test_path_strengths():
    p = np.full((4, 4), np.nan)
    for a, b, x in ((0, 1, 0.9), (1, 2, 0.8), (2, 3, 0.1)):
        p[a, b] = p[b, a] = x
    yes, no = paths.strengths(p)
    assert yes[0, 2] == 0.8 and yes[0, 3] == 0 and no[0, 3] == pytest.approx(0.8) and no[2, 3] == pytest.approx(0.9)
