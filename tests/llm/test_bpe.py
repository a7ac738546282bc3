import hashlib
import random

import pytest
from tokenizers import Tokenizer

from crowdgraph.llm import bpe


@pytest.fixture(scope="module")
def lib():
    return Tokenizer.from_file(bpe.default_path())


TEXTS = [
    "", None, " ", "Hello, World's BEST café́ Ärger 123 ab12", "<|startoftext|>hi<|endoftext|> x<|endoftext|", "ΣΑΣ İstanbul ßẞ",
    "　 a b\x1cc\x85d\x00e​f", "\U0001f600\U0001f468‍\U0001f469 !!!??? $$%%% _x_ don't I'LL 's 'S", "́ á̧ 각 Ω ﬁ", "a" * 3000, "=" * 2000 + "ab" * 900,
    "٣½Ⅷ x² 中文字 กำ", "\n\n\t mixed\r\nlines \x0b\x0c",
]


def test_ids_equal_the_library(lib):
    m, rng = bpe.WordBpe(bpe.default_path()), random.Random(4)
    letters = "abcdeTHEing  \n.,'s<|>0éß́Σ中-"
    more = ["".join(rng.choice(letters) for _ in range(rng.randrange(60))) for _ in range(400)]
    for t in [t for t in TEXTS if t is not None] + more:
        want = lib.encode(t, add_special_tokens=False).ids
        assert m.encode(t) == want, t[:50]
        assert m.decode(want) == lib.decode(want, skip_special_tokens=False)


def test_digests(spark, lib):
    df = spark.createDataFrame([(i, t, 5) for i, t in enumerate([*TEXTS, *TEXTS[:3]])] + [(None, "null id", 1)], "doc_id bigint, text string, n_tokens int")
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    got = {r.doc_id: r for r in bpe.digests(df).collect()}
    for i, t in enumerate([*TEXTS, *TEXTS[:3]]):
        ids = lib.encode(t or "", add_special_tokens=False).ids
        assert (got[i].n_tokens, got[i].ids_sha256, got[i].decoded_sha256) == (len(ids), sha(" ".join(map(str, ids))), sha(lib.decode(ids, skip_special_tokens=False)))
    assert bpe.digests(df.where("false")).count() == 0
    wide = bpe.with_counts(df)
    assert wide.columns == ["doc_id", "text", "n_tokens", "n_tokens_2", "ids_sha256", "decoded_sha256"] and wide.count() == len(TEXTS) + 4
    back = {r.doc_id: r.decoded for r in bpe.decode_rows(bpe.encode_rows(df)).collect()}
    assert back[3] == lib.decode(lib.encode(TEXTS[3], add_special_tokens=False).ids, skip_special_tokens=False)


def test_merge_order_equals_naive():
    rng = random.Random(1)
    for _ in range(300):
        merges = {(rng.randrange(4), rng.randrange(4)): None for _ in range(5)}
        merges = {p: (r, 10 + r) for r, p in enumerate(merges)}
        merges.update({(10 + r, 10 + r): (50 + r, 100 + r) for r in range(3)})
        ids = [rng.randrange(4) for _ in range(rng.randrange(14))]
        want = list(ids)
        while True:
            found = [(merges[p][0], i) for i, p in enumerate(zip(want, want[1:])) if p in merges]
            if not found:
                break
            _, i = min(found)
            want[i : i + 2] = [merges[want[i], want[i + 1]][1]]
        assert bpe.merge_symbols(list(ids), merges) == want


def test_a_full_cache_keeps_what_is_met_again(lib, monkeypatch):
    monkeypatch.setattr(bpe, "CACHE", 20)
    m, seen = bpe.WordBpe(bpe.default_path()), []
    plain = m.symbols
    monkeypatch.setattr(m, "symbols", lambda w: seen.append(w) or plain(w))
    sha = lambda s: hashlib.sha256(s.encode()).hexdigest()
    for k in range(9):
        texts = [f"often{chr(97 + k)} again, often x{k}y{k} <|endoftext|>" + " ".join(f"{chr(97 + k)}{chr(97 + j)}q" for j in range(9)), f"a\x1cb{k}\x85c often"]
        for t, got in zip(texts, m.digests([t.encode() for t in texts]), strict=True):
            ids = lib.encode(t, add_special_tokens=False).ids
            assert got == (len(ids), sha(" ".join(map(str, ids))), sha(lib.decode(ids, skip_special_tokens=False)))
    assert seen.count("often") == seen.count("again") == 1
