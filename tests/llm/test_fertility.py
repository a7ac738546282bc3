import math
import re
from collections import Counter

from crowdgraph import _tokenizer_assets
import sentencepiece

from crowdgraph.llm import fertility

WORD = re.compile(r"[^\x20\x09-\x0D]+")


def brute(t):
    t = t or ""
    w = WORD.findall(t)
    grams = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
    rep = {j for i in range(len(w) - 2) if grams[tuple(w[i : i + 3])] > 1 for j in range(i, i + 3)}
    lines = t.split("\n")
    dup = sum(1 for i, x in enumerate(lines) if WORD.search(x) and x in lines[:i])
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), dup, len(rep), len(w) < 50 or 100 * len(rep) > 50 * len(w)


def test_base_counts_and_measures(spark):
    prose = " ".join(f"wörd{i} thing{i % 7}, #x" for i in range(40))
    texts = [None, "", " \n\n ", "a b a b a b c", "x\nx\n \nx \nx", "<a|b> $ & * % # ü", prose, prose + "\n" + prose, "中文 " * 80, "aa bb cc dd " * 30, "é\x85è x"]
    df = spark.createDataFrame([(i, t, "en" if i % 2 else None, True) for i, t in enumerate(texts)] + [(None, prose, "xx", False)], "doc_id bigint, text string, lang string, kept boolean")
    got = {r.doc_id: r for r in fertility.quality(df).collect()}
    sp = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    for i, t in enumerate(texts):
        r = got[i]
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) == brute(t), t
        ids = [x for w in WORD.findall(t or "") for x in sp.encode(w)]
        assert r.n_tokens == len(ids)
        if ids:
            p = [c / len(ids) for c in Counter(ids).values()]
            assert math.isclose(r.token_entropy, -sum(x * math.log2(x) for x in p), abs_tol=1e-9)
            assert math.isclose(r.chars_per_token, r.word_chars / len(ids))
    assert got[6].kept and got[None].kept and got[None].band == "latin" and got[8].band == "han"
    assert not got[7].kept and got[7].base_failed and not got[0].kept
    assert fertility.quality(df.where("false")).count() == 0
    assert fertility.quality(df.drop("lang").where("doc_id = 6")).first().kept


def test_bands_reject():
    band = fertility.BANDS["en"]
    assert fertility.within(band, 100, 2.6, 0.01, 6.0)
    assert not fertility.within(band, 100, 1.0, 0.01, 6.0) and not fertility.within(band, 100, 2.6, 0.5, 6.0)
    assert not fertility.within(band, 100, 2.6, 0.01, 1.0) and fertility.within(band, 10, 2.6, 0.01, 1.0)
