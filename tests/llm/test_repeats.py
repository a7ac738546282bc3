import dataclasses
import hashlib
from collections import defaultdict

import numpy as np
import pytest

from crowdgraph.llm import fm_dedup, repeats, suffix_dedup


def brute(seqs, length):
    where = defaultdict(list)
    for d, s in enumerate(seqs):
        for i in range(len(s) - length + 1):
            where[s[i : i + length]].append((d, i))
    hit = [np.zeros(len(s), bool) for s in seqs]
    for v in where.values():
        if len(v) > 1:
            for d, i in v:
                hit[d][i : i + length] = True
    return hit


def windows(strs, length):
    where = defaultdict(list)
    at = 0
    for s in strs:
        for i in range(len(s) - length + 1):
            where[s[i : i + length].tobytes()].append(at + i)
        at += len(s)
    return {tuple(v) for v in where.values() if len(v) > 1}


@pytest.mark.parametrize("kernel,dtype", [(suffix_dedup.kernel, np.uint8), (fm_dedup.kernel, np.uint64)])
def test_kernels_find_the_windows_that_repeat(kernel, dtype):
    rng = np.random.default_rng(0)
    for _ in range(150):
        length, sigma = int(rng.integers(9, 30)), int(rng.integers(1, 4))
        pool = [rng.integers(97, 97 + sigma, 60).astype(dtype) for _ in range(3)]
        strs = []
        for _ in range(int(rng.integers(1, 8))):
            a = int(rng.integers(0, 30))
            s = pool[rng.integers(3)][a : a + int(rng.integers(length, 50))].copy()
            if rng.random() < 0.5:
                s[rng.integers(len(s))] = 120
            strs.append(s)
        ends = np.cumsum([len(s) for s in strs])
        got = defaultdict(list)
        for p, c in enumerate(kernel(np.concatenate(strs), ends - [len(s) for s in strs], ends, length).tolist()):
            if c >= 0:
                got[c].append(p)
        assert {tuple(v) for v in got.values()} == windows(strs, length)


def texts(rng):
    vocab = [f"w{i}é"[: int(rng.integers(2, 5))] for i in range(40)]
    passage = [" ".join(rng.choice(vocab, 30)) for _ in range(4)]
    out = []
    for k in range(40):
        parts = [" ".join(rng.choice(vocab, int(rng.integers(0, 30)))) for _ in range(3)]
        for _ in range(int(rng.integers(0, 3))):
            p = passage[rng.integers(4)]
            if rng.random() < 0.5:
                p = p[int(rng.integers(0, 20)) : -int(rng.integers(1, 20))]
            parts.insert(int(rng.integers(0, 3)), p)
        out.append(" ".join(parts))
    near = " ".join(rng.choice(vocab, 60)).split()
    for _ in range(12):
        w = list(near)
        for _ in range(int(rng.integers(0, 4))):
            w[rng.integers(len(w))] = "EDIT"
        out.append(" ".join(w))
    return out + [None, "", "a " * 200, "a " * 150, "x" * 300, out[0], out[0], out[5], " \n\t "]


@pytest.mark.parametrize("group,block", [(repeats.GROUP, repeats.BLOCK), (3, 64)])
def test_removal_equals_brute_force(spark, monkeypatch, group, block):
    monkeypatch.setattr(repeats, "GROUP", group)
    monkeypatch.setattr(repeats, "BLOCK", block)
    rng = np.random.default_rng(group)
    ts = texts(rng)
    df = spark.createDataFrame([(i if i != 3 else None, t, 1) for i, t in enumerate(ts)], "doc_id bigint, text string, size int")
    plan = dataclasses.replace(suffix_dedup.PLAN, length=50, gram=32)
    raw = [(t or "").encode() for t in ts]
    want = []
    for i, (t, h) in enumerate(zip(raw, brute(raw, 50))):
        kept = bytes(np.frombuffer(t, np.uint8)[~h])
        runs = int(np.diff(np.concatenate([[0], h.astype(int)])).clip(0).sum())
        want.append((str(i if i != 3 else None), len(t), int(h.sum()), runs, hashlib.sha256(kept).hexdigest()))
    got = sorted((str(r[0]), *r[1:]) for r in suffix_dedup.repeated_bytes(df, plan).collect())
    assert got == sorted(want) and any(w[2] for w in want)
    words = [tuple(t.split()) for t in raw]
    plan = dataclasses.replace(fm_dedup.PLAN, length=12, gram=6)
    want = []
    for i, (w, h) in enumerate(zip(words, brute(words, 12))):
        want.append((str(i if i != 3 else None), len(w), int(h.sum()), hashlib.sha256(b" ".join(x for x, y in zip(w, h) if not y)).hexdigest()))
    got = sorted((str(r[0]), *r[1:]) for r in fm_dedup.repeated_words(df, plan).collect())
    assert got == sorted(want) and any(w[2] for w in want)
    assert suffix_dedup.repeated_bytes(df.where("false")).count() == 0


def test_backward_search_counts():
    rng = np.random.default_rng(1)
    x = np.append(rng.integers(1, 4, 200), 0)
    index = fm_dedup.FmIndex(x, 4, 8)
    size, _ = index.matching_statistics(x, np.arange(1, 201), 8)
    s = bytes(x.tolist())
    for e in range(1, 201):
        best = max((k for k in range(1, min(8, e) + 1) if sum(s[i : i + k] == s[e - k : e] for i in range(len(s))) > 1), default=0)
        assert size[e - 1] == best


def test_anchors_in_blocks_are_those_of_the_whole(monkeypatch):
    rng = np.random.default_rng(2)
    x = rng.integers(0, 3, 5000)
    whole = repeats.anchors(x, 40, 16)
    monkeypatch.setattr(repeats, "BLOCK", 300)
    part = repeats.anchors(x, 40, 16)
    assert set(whole[0].tolist()) <= set(part[0].tolist())
