import hashlib
import random
import re

from crowdgraph.llm import secrets


def brute(text, rules=secrets.RULES):
    out = []
    for k, r in enumerate(rules):
        for m in re.finditer(r.pattern, text or "", re.ASCII):
            if len(m.group(r.group)) >= r.least:
                out.append((m.start(), k, m.end()))
    return sorted(out)


def shown(spans):
    return ",".join(f"{secrets.RULES[k].kind}:{a}:{b}" for a, k, b in spans)


BITS = ["token", "TOKEN", "pass", "word", "passwd", "api_key", "apikey", "Secret", " ", "=", ": ", '"', "'", "abcdef012345678", "deadbeef", "Zz09+/_.=-", "é", "中", "\n", "AKIA", "ABCDEFGH01234567", "ghp_", "x" * 36, "xoxb-", "eyJhbGciOi", ".", "://", "u:pw1@h", "https", "-----BEGIN RSA PRIVATE KEY-----", "sk_live_", "K", "ſ"]


def corpus():
    rng = random.Random(6)
    texts = ["".join(rng.choice(BITS) for _ in range(rng.randrange(14))) for _ in range(500)]
    return texts + [None, "", "token=secret:abcdefghijklmnop", 'password = "abcdefghijkl" token=short', "ab" * 5000 + " token: " + "q" * 12, "https://user:hunter22@db.example.com/x", "api_key" * 3 + "=0123456789ab"]


def test_spans_equal_brute_force(spark):
    texts = corpus()
    rows = [(i, t, 1) for i, t in enumerate(texts)] + [(None, texts[-1], 1), (3, texts[3], 1)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, found int")
    got = sorted((str(r.doc_id), r.n_assign, r.n_access, r.n_hex, r.base_sha256, r.spans) for r in secrets.report(df).collect())
    want = []
    for i, t, _ in rows:
        s = brute(t)
        base = [x for x in s if x[1] < 3]
        want.append((str(i), *(sum(x[1] == k for x in s) for k in range(3)), hashlib.sha256(shown(base).encode()).hexdigest(), shown(s)))
    assert got == sorted(want)
    assert len({x[1] for t in texts for x in brute(t)}) >= 8
    assert secrets.report(df.where("false")).count() == 0
    plan = secrets.report(df)._jdf.queryExecution().toString()
    assert "MapInArrow" not in plan and "PythonUDF" not in plan


def test_redaction_leaves_no_secret(spark):
    texts = corpus()
    df = spark.createDataFrame([(i, t, len(t or ""), "z") for i, t in enumerate(texts)], "doc_id bigint, text string, n_chars bigint, found string")
    assert secrets.redact(df).columns == df.columns
    for r in secrets.redact(df).collect():
        t, spans, want, at = texts[r.doc_id], brute(texts[r.doc_id]), "", 0
        merged = []
        for a, _, b in spans:
            if merged and a <= merged[-1][1]:
                merged[-1][1] = max(b, merged[-1][1])
            else:
                merged.append([a, b])
        for a, b in merged:
            want, at = want + t[at:a] + "[SECRET]", b
        want = want + t[at:] if t is not None else None
        assert (r.text, r.n_chars) == (want, len(want or ""))


def test_queries_are_necessary():
    assert secrets.trigram_query(r"[0-9a-f]+") is None
    assert secrets.trigram_query("AKIA[A-Z]+") == {frozenset(["aki", "kia"])}
    assert secrets.trigram_query("(abc|xyzw)q?") == {frozenset(["abc"]), frozenset(["xyz", "yzw"])}
    assert secrets.trigram_query("(abc)*") is None and secrets.trigram_query("(abcd)+x") == {frozenset(["abc", "bcd"])}
    for r in secrets.RULES:
        q = secrets.trigram_query(r.pattern)
        for t in corpus():
            for m in re.finditer(r.pattern, t or "", re.ASCII):
                assert q is None or any(all(x in m.group().lower() for x in c) for c in q)
