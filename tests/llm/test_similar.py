import numpy as np
import pytest

from crowdgraph.llm import simhash


def shingles(t):
    w = (t or "").encode().lower().split()
    return {b" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))}


def linked(rows):
    """(pairs with a Jaccard similarity of 0.8 or more, least ids of their components)."""
    sets, root, pairs = [shingles(t) for _, t in rows], list(range(len(rows))), set()
    for i in range(len(rows)):
        for j in range(i):
            n = len(sets[i] & sets[j])
            if n >= 0.8 * (len(sets[i]) + len(sets[j]) - n):
                pairs.add((i, j))
                a, b = root[i], root[j]
                root = [a if r == b else r for r in root]
    return pairs, {min(rows[i][0] for i in range(len(rows)) if root[i] == r) for r in set(root)}


def edited(rng):
    words = [f"w{i}" for i in range(400)]
    texts = ["", None, "  ", "one", "One", "a b c d e", "a b c d e f"]
    for length in (40, 90, 200):
        for _ in range(4):
            base = rng.choice(words, length).tolist()
            for k in range(7):
                w = list(base)
                for at in rng.choice(length, min(k, length // 45), replace=False):
                    w[at] = f"x{rng.integers(9)}"
                texts.append(" ".join(w).upper() if k == 3 else " ".join(w) + " tail" * (k % 2))
    return [(int(i), t) for i, t in zip(rng.permutation(len(texts)), texts, strict=True)]


def test_the_stage_against_brute_force(spark):
    rows = edited(np.random.default_rng(4))
    _, want = linked(rows)
    got = {r.doc_id for r in simhash.keep_one_similar(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()}
    assert want <= got  # every link is verified, so nothing goes that brute force keeps
    assert len(got - want) <= 0.1 * (len(rows) - len(want)) and len(want) < 0.5 * len(rows)


def test_bits_of_the_wide_print():
    rng = np.random.default_rng(2)
    for n in (1, 3, 254, 256, 700, 255 * 64 + 5):
        h = rng.integers(0, 2**63, n, dtype=np.uint64)
        x = (h[:, None] ^ simhash.FLIP) * simhash.FACTOR
        x ^= x >> np.uint64(31)
        x *= simhash.FACTOR[::-1]
        x ^= x >> np.uint64(29)
        want = []
        for j in range(x.shape[1]):
            word = sum(1 << b for b in range(64) if 2 * int((x[:, j] >> np.uint64(b) & np.uint64(1)).sum()) > n)
            want += [word & (1 << 31) - 1, word >> 31 & (1 << 31) - 1]
        assert simhash.blocks_of(h) == want


def test_anchors_cover_two_bits(spark):
    rng = np.random.default_rng(5)
    rows = []
    for _ in range(200):
        x = int(rng.integers(0, 2**31))
        a, b = rng.choice(31, 2, replace=False).tolist()
        rows.append((x, x ^ 1 << a, x ^ 1 << a ^ 1 << b))
    df = spark.createDataFrame(rows, "x bigint, y bigint, z bigint")
    near = df.select(*[simhash._anchors(simhash.F.col(c))[1].alias(c) for c in "xyz"])
    assert near.where("not arrays_overlap(x, y) or not arrays_overlap(x, z) or not arrays_overlap(y, z)").count() == 0


def test_rows_without_id_and_repeated_rows(spark):
    text = " ".join(f"w{i}" for i in range(60))
    near = text + " end"
    rows = [(None, near, 1), (9, text, 2), (9, text, 2), (None, "alone " + "b c d e f g " * 9, 3), (None, "alone " + "b c d e f g " * 9, 3)]
    got = simhash.keep_one_similar(spark.createDataFrame(rows, "doc_id bigint, text string, other int"))
    assert got.columns == ["doc_id", "text", "other"] and sorted((str(r.doc_id), r.other) for r in got.collect()) == [("9", 2), ("None", 3)]
    assert simhash.keep_one_similar(got.where("false")).count() == 0


def test_a_large_group_is_one_component(spark):
    rng = np.random.default_rng(8)
    base = [f"w{i}" for i in range(300)]
    rows = []
    for i in range(600):
        w = list(base)
        for at in rng.choice(300, 2, replace=False):
            w[at] = f"x{rng.integers(10**6)}"
        rows.append((i, " ".join(w)))
    got = simhash.keep_one_similar(spark.createDataFrame(rows, "doc_id bigint, text string")).count()
    assert got <= 6


def chain(rng, n, length, step):
    """Texts each ``step`` words away from the one before; only neighbours and near ones are alike."""
    words = [f"w{i}" for i in range(length)]
    out = []
    for k in range(n):
        out.append(" ".join(words))
        for at in range(step):
            words[(k * step + at) * 7 % length] = f"y{rng.integers(10**9)}"
    return out


def test_no_link_is_lost_in_large_groups(spark, monkeypatch):
    monkeypatch.setattr(simhash, "MANY", 4, raising=False)
    monkeypatch.setattr(simhash, "STARS", 1, raising=False)
    monkeypatch.setattr(simhash, "GRID", 7, raising=False)
    rng = np.random.default_rng(11)
    texts = []
    for n, length, step in ((40, 120, 2), (30, 60, 1), (25, 300, 6)):
        texts += chain(rng, n, length, step)
    line = " ".join(f"common{i}" for i in range(30))
    texts += [line + f" {chr(97 + k % 26)}{k}" + " end" * (k % 3) for k in range(60)] + [f"a{k} b c d e f" for k in range(20)]
    rows = [(int(i), t) for i, t in zip(rng.permutation(len(texts)), texts, strict=True)]
    _, want = linked(rows)
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert {r.doc_id for r in simhash.keep_one_similar(df).collect()} == want


def test_the_stage_equals_brute_force(spark):
    rows = edited(np.random.default_rng(21))
    _, want = linked(rows)
    assert {r.doc_id for r in simhash.keep_one_similar(spark.createDataFrame(rows, "doc_id bigint, text string")).collect()} == want
