import numpy as np
import pytest
import xxhash

from crowdgraph.llm import simhash


def brute(texts):
    out = []
    for t in texts:
        words = (t or "").encode().lower().split()
        grams = [b" ".join(words[i : i + 3]) for i in range(max(1, len(words) - 2))] if words else []
        h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
        out.append(sum(1 << b for b in range(64) if h and 2 * sum(x >> b & 1 for x in h) > len(h)))
    return out


def components(ids, prints, t=3):
    parent = list(range(len(ids)))
    for i in range(len(ids)):
        for j in range(i):
            if bin(prints[i] ^ prints[j]).count("1") <= t:
                a, b = i, j
                while parent[a] != a:
                    a = parent[a]
                while parent[b] != b:
                    b = parent[b]
                parent[max(a, b)] = min(a, b)
    root = []
    for i in range(len(ids)):
        while parent[i] != i:
            i = parent[i]
        root.append(i)
    return [min(ids[j] for j in range(len(ids)) if root[j] == root[i]) for i in range(len(ids))]


def test_components_equal_brute_force(spark):
    rng = np.random.default_rng(3)
    words = [f"w{i}" for i in range(80)]
    base = [" ".join(rng.choice(words, 150)) for _ in range(12)]
    texts = ["", None, "one", "  ", "One", "a b"]
    for b in base:
        for k in range(6):
            w = b.split()
            for _ in range(k):
                w[rng.integers(len(w))] = "X"
            texts.append(" ".join(w).upper() if k == 3 else " ".join(w))
    ids = [int(i) for i in rng.permutation(len(texts))]
    df = spark.createDataFrame([(i, t, 1) for i, t in zip(ids, texts)], "doc_id bigint, text string, fp int")
    got = {r.doc_id: (r.fingerprint, r.component_id) for r in simhash.near_duplicates(df).collect()}
    prints = brute(texts)
    want = components(ids, prints)
    assert {i: (f"{p:016x}", c) for i, p, c in zip(ids, prints, want)} == got
    assert len(set(want)) < len(want)


@pytest.mark.parametrize("cell", [3, 4096])
def test_links_connect_every_close_pair(spark, monkeypatch, cell):
    monkeypatch.setattr(simhash, "CELL", cell)
    rng = np.random.default_rng(5)
    seeds = rng.integers(0, 2**63, 30, dtype=np.uint64)
    prints = {int(x) for x in seeds}
    for x in seeds.tolist():
        for _ in range(8):
            prints.add(x ^ sum(1 << int(b) for b in rng.choice(64, rng.integers(1, 5), replace=False)))
    prints = sorted(prints)
    signed = [x - 2**64 if x >= 2**63 else x for x in prints]
    links = [(r.left_id, r.right_id) for r in simhash.links(spark.createDataFrame([(x,) for x in signed], "fp bigint")).collect()]
    assert all(bin((a ^ b) & (2**64 - 1)).count("1") <= 3 for a, b in links)
    want = components(list(range(len(prints))), prints)
    parent = {x: x for x in signed}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in links:
        parent[root(a)] = root(b)
    assert len({(root(s), w) for s, w in zip(signed, want)}) == len(set(want)) == len({root(s) for s in signed})


def test_odd_rows(spark):
    df = spark.createDataFrame([(None, None), (7, "a"), (7, "a"), (3, None)], "doc_id bigint, text string")
    got = sorted((str(r.doc_id), r.fingerprint, r.component_id) for r in simhash.near_duplicates(df).collect())
    assert [g[2] for g in got] == [3, 7, 7, 3] and got[0][1] == "0" * 16
    assert simhash.near_duplicates(df.where("false")).count() == 0
    assert sorted(r.doc_id for r in simhash.keep_one(df).collect()) == [3, 7]


def test_links_are_read_from_short_plans(spark):
    prints = spark.range(50).selectExpr("xxhash64(id) as fp")
    plan = simhash.links(prints)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") <= 6  # 11 when the anchors were counted inside the same plan
