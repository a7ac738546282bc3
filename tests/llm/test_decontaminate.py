import random
import re

from crowdgraph.llm import decontaminate as dc


def words(t):
    low = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or "")
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", low)


def brute(text, items):
    w = words(text)
    hit, found = set(), set()
    for i, t in items:
        x = words(t)
        for s in range(max(1, len(x) - 9) if x else 0):
            win = x[s : s + 10]
            for p in range(len(w) - len(win) + 1):
                if w[p : p + len(win)] == win:
                    hit.update(range(p, p + len(win)))
                    found |= {i} if i is not None else set()
    return len(w), len(hit), len(found), dc.digest_items(list(found)), bool(hit)


def test_contamination_equals_brute_force(spark):
    rng = random.Random(2)
    vocab = ["a", "b", "É", "x1", "don't", "中文"]
    text = lambda n: "".join(rng.choice(vocab) + rng.choice([" ", ", ", "\n", "--"]) for _ in range(n))
    items = [(i, text(rng.choice([0, 1, 3, 9, 10, 14, 25]))) for i in range(18)] + [(3, text(12)), (None, text(11)), (40, None), (10, "q" * 50)]
    docs = [(i, text(rng.randrange(40)) + (rng.choice(items)[1] or "").upper() + text(5)) for i in range(60)] + [(60, None), (61, ""), (None, "a b"), (5, items[4][1]), (62, "Q" * 50)]
    b = spark.createDataFrame(items, "item_id bigint, text string")
    d = spark.createDataFrame([(*r, "z") for r in docs], "doc_id bigint, text string, n_words string")
    want = sorted((str(i), *brute(t, items)) for i, t in docs)
    for per in (dc.PER_AUTOMATON, 60):
        got = sorted((str(r[0]), *r[1:]) for r in dc.contamination(d, b, per_automaton=per).collect())
        assert got == want
    kept = dc.remove_contaminated(d, b)
    assert kept.columns == d.columns
    assert sorted((str(r[0]), r[1]) for r in kept.collect()) == sorted((str(i), t) for i, t in docs if not brute(t, items)[4])
    assert dc.contamination(d, b.where("false")).where("n_hit > 0").count() == 0 and dc.contamination(d.where("false"), b).count() == 0


def test_offsets_point_into_the_original(spark):
    item = "Alpha beta gamma delta"
    text = "Ünï — ALPHA, béta; alpha--beta GAMMA\ndelta! end"
    d = spark.createDataFrame([(1, text)], "doc_id bigint, text string")
    b = spark.createDataFrame([(9, item)], "item_id bigint, text string")
    (row,) = dc.hit_spans(d, b).collect()
    assert [text[s.start : s.end] for s in row.spans] == ["alpha--beta GAMMA\ndelta"]
