import numpy as np
import pytest
from pyspark.sql import functions as F

from crowdgraph.functions import paths, runs
from crowdgraph.operators import baselines, cluster, graph, questions
from crowdgraph.plans import loop
from crowdgraph.sources import crowd, records


def small(spark, n=24, kinds=7):
    return spark.createDataFrame([(i, f"r{i}", str(i * i % kinds)) for i in range(n)], "record_id bigint, payload string, truth string")


def answers(recs, error=0.25, workers=10):
    return lambda pairs: crowd.simulate_votes(questions.publish(pairs, workers), recs, error)


def rows(df, *cols):
    return sorted(tuple(r) for r in df.select(*cols).collect())


@pytest.mark.parametrize("select", ["reliability", "random"])
def test_kernel_and_loop_agree_round_by_round(spark, select):
    recs = small(spark, 18, 5)
    votes = graph.count_votes(answers(recs)(questions.all_pairs(recs))).collect()
    yes = np.zeros((18, 18))
    for v in votes:
        yes[v.left_id, v.right_id] = yes[v.right_id, v.left_id] = v.yes
    truth = np.array([i * i % 5 for i in range(18)])
    want = runs.simulate(truth, yes, 10, select, 20, 40, 80, None, "pick")
    got = loop.resolve(recs, answers(recs), 80, 20, select=select, first=40, seeding="listed", queue_policy="rebuild")
    assert [(x["questions"], round(x["f1"], 9), x["n_clusters"], x["changed"]) for x in got.rounds] == [(q, round(runs.f1_of(a, b, c), 9), m, ch) for _, q, a, b, c, m, ch, _ in want]


def test_components_touched_alone_are_merged_again(spark):
    recs = small(spark)
    run = loop.resolve(recs, answers(recs), 90, 45, first=45, select="random")
    for x in run.rounds:
        state = run.at(x["round"])
        assert rows(state["assignment"], "record_id", "cluster_id") == rows(cluster.cluster_scc(state["edges"], recs), "record_id", "cluster_id")
        touched = cluster.affected_components(state["edges"], state["edges"].join(state["asked"], ["left_id", "right_id"], "left_semi"))
        before = run.at(x["round"] - 1)["assignment"] if x["round"] else recs.select("record_id", F.col("record_id").alias("cluster_id"))
        moved = state["assignment"].exceptAll(before).join(touched, "record_id", "left_anti")
        assert moved.count() == 0


def test_queue_is_kept_while_the_partition_stands(spark, tmp_path):
    edges, a = records.toy_edges(spark), records.toy_assignment(spark)
    for policy, kept in (("reuse", True), ("rebuild", False)):
        queue = loop._Queue(loop.ResolutionRun(spark, f"{tmp_path}/{policy}"), policy, 2)
        first, built = queue.take(0, 1, edges, a, True, None)
        assert built and rows(first, "left_id", "right_id") == [(1, 3)]
        second, built = queue.take(1, 1, edges, a, False, first)
        assert built != kept and rows(second, "left_id", "right_id") == [(3, 4) if kept else (1, 3)]


def test_methods_share_their_answers(spark):
    recs = small(spark, 8, 3)
    calls = []

    def ask(pairs):
        calls.append(pairs.count())
        return answers(recs)(pairs)

    log = loop.compare(recs, ask, ["reliability", "random"], 28, 14, 14).groupBy("run_id").agg(F.max("questions").alias("q")).collect()
    assert {r.q for r in log} == {28} and sum(calls) == 28  # every pair once, though both runs asked all of them


def test_selectors_against_plain_enumeration(spark):
    recs = small(spark, 14, 4)
    pairs = questions.first_by_hash(questions.all_pairs(recs), 40)
    edges = graph.tally_votes(answers(recs)(pairs))
    a = cluster.cluster_scc(edges, recs)
    lab = {r.record_id: r.cluster_id for r in a.collect()}
    e = {(r.left_id, r.right_id): r for r in edges.collect()}
    free = [(i, j) for i in range(14) for j in range(i + 1, 14) if (i, j) not in e]
    groups = {}
    for (i, j), r in e.items():
        if lab[i] != lab[j]:
            groups.setdefault(tuple(sorted((lab[i], lab[j]))), []).append(r)
    least = {}
    for i, j in free:
        if lab[i] != lab[j]:
            least.setdefault(tuple(sorted((lab[i], lab[j]))), (i, j))
    doubt = {k: round(abs(1 / (1 + np.exp(-sum(r.log_odds for r in g))) - 0.5), 9) for k, g in groups.items()}
    want = sorted((doubt[k], *least[k]) for k in groups if k in least)[:9]
    assert [(round(r.score, 9), r.left_id, r.right_id) for r in baselines.select_uncertain(edges, a, 9).orderBy("rank").collect()] == want
    size = {c: list(lab.values()).count(c) for c in lab.values()}
    cover = lambda k: len(groups[k]) / (size[k[0]] * size[k[1]]) if k in groups else 0.0
    want = sorted((doubt.get(k, 0.0), cover(k), *p) for k, p in least.items())
    got = baselines.select_density(edges, a, 200).orderBy("rank").collect()
    assert [(round(r.score, 9), r.left_id, r.right_id) for r in got] == [(s, i, j) for s, _, i, j in want]
    gap = {k: abs(sum(r.p > 0.5 for r in g) - sum(r.p < 0.5 for r in g)) for k, g in groups.items()}
    want = sorted((float(gap.get(k, 0)), *p) for k, p in least.items())
    assert [(r.score, r.left_id, r.right_id) for r in baselines.select_edge_set(edges, a, 200).orderBy("rank").collect()] == want
    h = {}
    for (i, j), r in e.items():
        for x in (i, j):
            h[x] = h.get(x, 0) - r.p * np.log2(r.p) - (1 - r.p) * np.log2(1 - r.p)
    top = sorted(h, key=lambda x: (-round(h[x], 9), x))[:5]
    want = {min(p for p in free if x in p) for x in top if any(x in p for p in free)}
    assert {(r.left_id, r.right_id) for r in baselines.select_node(edges, recs, 5).collect()} == want
    p = np.full((14, 14), np.nan)
    for (i, j), r in e.items():
        p[i, j] = p[j, i] = r.p
    yes, no = paths.strengths(p)
    want = sorted((round(abs(yes[i, j] - no[i, j]), 9), i, j) for i, j in free)[:20]
    assert [(r.score, r.left_id, r.right_id) for r in baselines.select_path(edges, recs, 20).orderBy("rank").collect()] == want


def test_paths_with_one_disagreement_against_all_walks():
    rng = np.random.default_rng(4)
    for _ in range(10):
        n = 6
        p = np.full((n, n), np.nan)
        for i in range(n):
            for j in range(i + 1, n):
                if rng.random() < 0.5:
                    p[i, j] = p[j, i] = rng.choice([0.05, 0.2, 0.35, 0.6, 0.8, 0.95])
        best = np.zeros((2, n, n))
        best[0][np.arange(n), np.arange(n)] = 1.0
        for _ in range(2 * n):  # relax (disagreements so far, place) until nothing grows
            for i in range(n):
                for k in range(n):
                    for j in range(n):
                        if np.isnan(p[k, j]):
                            continue
                        if p[k, j] > 0.5:
                            for c in (0, 1):
                                best[c, i, j] = max(best[c, i, j], min(best[c, i, k], p[k, j]))
                        elif p[k, j] < 0.5:
                            best[1, i, j] = max(best[1, i, j], min(best[0, i, k], 1 - p[k, j]))
        yes, no = paths.strengths(p)
        assert np.allclose(yes, best[0]) and np.allclose(no, best[1])


def test_oversized_components_are_refused_by_name(spark):
    e = records.toy_edges(spark)
    with pytest.raises(ValueError, match="scc_rounds"):
        cluster.cluster_scc(e, records.toy_records(spark), max_edges=1)
