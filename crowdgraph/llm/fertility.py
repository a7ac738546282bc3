"""Quality rules with tokeniser fertility.

A public vocabulary with byte fallback splits every whole text. Three measures follow: characters per token,
share of byte-fallback tokens, entropy of the tokens. A text is rejected where a measure leaves the band of
its language, or of its script where the language has none. With labels the bands are quantiles of the trusted
texts by language or script and length, over all documents; without, or with few trusted texts, fixed wide ones.
"""

from __future__ import annotations

import re

import numpy as np
import sentencepiece
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgraph.llm.common import as_bytes, map_rows
from crowdgraph.plans.materialize import Scratch

#: Bands by language code, by script and by default: characters per token (low, high), most byte-fallback share,
#: least entropy in bits of a text with ENTROPY_WORDS words or more. They are wide and hold only where no
#: trusted texts give narrower ones: they reject what a vocabulary can't read and what says one thing over and over.
LATIN = {"low": 1.25, "high": 9.0, "bytes": 0.20, "entropy": 3.0}
BANDS: dict[str, dict[str, float]] = {
    "en": {"low": 1.3, "high": 9.0, "bytes": 0.15, "entropy": 3.0},
    "de": {"low": 1.25, "high": 9.0, "bytes": 0.15, "entropy": 3.0},
    "fr": {"low": 1.25, "high": 9.0, "bytes": 0.15, "entropy": 3.0},
    "es": {"low": 1.25, "high": 9.0, "bytes": 0.15, "entropy": 3.0},
    "latin": LATIN,
    "greek": {"low": 0.7, "high": 6.0, "bytes": 0.35, "entropy": 3.0},
    "cyrillic": {"low": 1.0, "high": 8.0, "bytes": 0.25, "entropy": 3.0},
    "han": {"low": 0.3, "high": 3.0, "bytes": 0.80, "entropy": 3.0},
    "other": {"low": 0.2, "high": 9.0, "bytes": 0.95, "entropy": 2.0},
}
ENTROPY_WORDS = 50
#: Fitted bands: share of the trusted texts outside each limit, least trusted texts of a band, room over the
#: byte-fallback share of the trusted, and the length classes (powers of two of words; shorter and longer count as the ends).
TAIL, LEAST_TRUSTED, BYTE_ROOM, SHORT, LONG = 0.005, 30, 0.01, 6, 10
SYMBOLS = b"#*$%&|<>"
#: Words in a task's cache when it is emptied.
CACHE = 300_000
SCRIPTS = (("latin", re.compile("[A-Za-zÀ-ɏ]")), ("greek", re.compile("[Ͱ-Ͽ]")), ("cyrillic", re.compile("[Ѐ-ԯ]")), ("han", re.compile("[぀-ヿ㐀-鿿가-힯]")))


def script_of(text: str) -> str:
    """The script with the most letters; "other" when none of the known ones occurs."""
    if text.isascii():
        return "latin"
    counts = [(len(p.findall(text)), name) for name, p in SCRIPTS]
    best = max(counts)
    return best[1] if best[0] else "other"


def repeated_words(words: list[bytes], width: int = 3) -> int:
    """Words inside windows of ``width`` words that occur twice or more, first occurrences included."""
    n = len(words) - width + 1
    if n < 2:
        return 0
    seen: dict[bytes, int] = {}
    ids = np.array([seen.setdefault(w, len(seen)) for w in words], np.uint64)
    key, base = ids[:n], len(seen)
    for j in range(1, width):
        if base * len(seen) >= 1 << 63:
            _, key = np.unique(key, return_inverse=True)
            key, base = key.astype(np.uint64), n
        key, base = key * np.uint64(len(seen)) + ids[j : n + j], base * len(seen)
    order = np.argsort(key)
    key = key[order]
    same = key[1:] == key[:-1]
    hot = order[np.append(same, False) | np.append(False, same)]
    covered = np.zeros(len(words), bool)
    for j in range(width):
        covered[hot + j] = True
    return int(covered.sum())


def base_measures(text: bytes) -> tuple[int, int, int, int, int, bool]:
    """(n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed) of a whole text."""
    words = text.split()
    flat = np.frombuffer(b"".join(words), np.uint8)
    seen: set[bytes] = set()
    dup = 0
    for line in text.split(b"\n"):
        if line.strip():
            dup += line in seen
            seen.add(line)
    again = repeated_words(words)
    return len(words), int(((flat & 0xC0) != 0x80).sum()), len(text) - len(text.translate(None, SYMBOLS)), dup, again, len(words) < 50 or 100 * again > 50 * len(words)


class Fertility:
    """A public vocabulary and its measures. A word is split once with the mark of a word start before it; white
    space itself has no token, so the tokens of a text are those of its words."""

    def __init__(self, path: str) -> None:
        self.model = sentencepiece.SentencePieceProcessor(model_file=path)
        self.byte = np.array([self.model.is_byte(i) for i in range(self.model.get_piece_size())])
        self.cache: dict[bytes, list[int]] = {}

    def measures(self, words: list[bytes], n_chars: int) -> tuple[int, float | None, float | None, float | None]:
        """(tokens, characters per token, byte-fallback share, entropy in bits); no token: nulls."""
        if len(self.cache) > CACHE:
            self.cache.clear()
        fresh = [w for w in {*words} if w not in self.cache]
        if fresh:
            self.cache.update(zip(fresh, self.model.encode([w.decode("utf-8", "replace") for w in fresh], num_threads=1), strict=True))
        cache = self.cache
        ids = np.array([i for w in words for i in cache[w]], np.int64)
        if not len(ids):
            return 0, None, None, None
        counts = np.bincount(ids)
        p = counts[counts > 0] / len(ids)
        return len(ids), n_chars / len(ids), float(self.byte[ids].mean()), float(-(p * np.log2(p)).sum())


def within(band: dict[str, float], n_words: int, per_token: float | None, share: float | None, entropy: float | None) -> bool:
    if per_token is None:
        return False
    return band["low"] <= per_token <= band["high"] and share <= band["bytes"] and (n_words < ENTROPY_WORDS or entropy >= band["entropy"])


def _limits(trusted: DataFrame, *by: str) -> DataFrame:
    ends = lambda c: F.percentile_approx(c, F.array(F.lit(TAIL), F.lit(1 - TAIL)), F.lit(10_000))
    found = trusted.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.struct(ends("chars_per_token").alias("chars"), ends("token_entropy").alias("entropy"), (ends("byte_share")[1] + BYTE_ROOM).alias("bytes")).alias("own"))
    return found.where(F.col("n") >= LEAST_TRUSTED).drop("n")


def _fitted(measured: DataFrame, labels: DataFrame) -> DataFrame:
    """``kept`` by bands of the trusted texts (quality 1) that pass the base rules: of the band and length class, else of the band, else the fixed ones."""
    trusted = labels.where("quality = 1 and doc_id is not null").select("doc_id").distinct()
    size = F.least(F.greatest(F.floor(F.log2("n_words")), F.lit(SHORT)), F.lit(LONG)).cast("int")
    rows = measured.withColumn("size", size)
    good = Scratch(measured.sparkSession, "trusted").save(rows.where("not base_failed and n_tokens > 0").join(trusted.hint("merge"), "doc_id", "left_semi"))
    by_band = _limits(good, "band").withColumnRenamed("own", "rest")
    both = rows.join(F.broadcast(_limits(good, "band", "size")), ["band", "size"], "left").join(F.broadcast(by_band), "band", "left")
    b = F.coalesce("own", "rest")
    inside = F.col("chars_per_token").between(b["chars"][0], b["chars"][1]) & F.col("token_entropy").between(b["entropy"][0], b["entropy"][1]) & (F.col("byte_share") <= b["bytes"])
    kept = ~F.col("base_failed") & F.when(b.isNull(), F.col("kept")).otherwise(F.coalesce(inside, F.lit(False)))
    return both.withColumn("kept", kept).select(*measured.columns)


def rejections(verdicts: DataFrame, labels: DataFrame) -> DataFrame:
    """``(quality, texts, base_failed, out_of_band)``: how many texts of each label the rules and the bands reject (null: unlabelled)."""
    label = labels.where("doc_id is not null").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    return verdicts.join(label, "doc_id", "left").groupBy("quality").agg(F.count(F.lit(1)).alias("texts"), F.count_if("base_failed").alias("base_failed"), F.count_if(~F.col("base_failed") & ~F.col("kept")).alias("out_of_band"))


def quality(docs: DataFrame, path: str | None = None, bands: dict[str, dict[str, float]] | None = None, labels: DataFrame | None = None) -> DataFrame:
    """``docs(doc_id, text, lang)`` -> base counts, fertility measures and verdict, one row for each row of ``docs``.

    Columns: doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, n_tokens,
    chars_per_token, byte_share, token_entropy, band. Null text: no words (base_failed). Null or unknown
    ``lang``, or no such column: the band of the text's script. Repeated rows and null ids stay. With
    ``labels(doc_id, quality)`` the bands are fitted to the trusted texts.
    """
    own = bands or BANDS

    def start() -> Fertility:
        from crowdgraph import _tokenizer_assets

        return Fertility(path or _tokenizer_assets.path("piece_bpe_32k.model"))

    def one(model: Fertility, doc_id, raw: bytes, lang: str | None):
        base = base_measures(raw)
        n, per_token, share, entropy = model.measures(raw.split(), base[1])
        name = lang if lang in own else script_of(raw.decode("utf-8", "replace"))
        kept = not base[5] and within(own[name], base[0], per_token, share, entropy)
        return doc_id, *base, kept, n, per_token, share, entropy, name

    lang = F.col("lang").cast("string") if "lang" in docs.columns else F.lit(None).cast("string")
    schema = "doc_id bigint, n_words bigint, word_chars bigint, n_symbols bigint, n_dup_lines bigint, n_repeat_words bigint, base_failed boolean, kept boolean, n_tokens bigint, chars_per_token double, byte_share double, token_entropy double, band string"
    measured = map_rows(docs.select("doc_id", as_bytes().alias("t"), lang.alias("l")), one, schema, start, 500)
    return measured if labels is None else _fitted(Scratch(docs.sparkSession, "fertility").save(measured), labels)
