"""Byte-pair encoding with a segment tree over adjacent pair ranks, and decoding.

The tree holds, for each place between two neighbouring symbols, the rank of their merge and the place; its
root is the leftmost merge of the lowest rank. A merge changes three leaves, so a word of n symbols takes
O(n log n), however long it is.
"""

from __future__ import annotations

import ctypes
import gc
import hashlib
import json
import re
import unicodedata
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql.types import LongType, StringType, StructField, StructType

from crowdgraph.llm.common import as_bytes, map_rows

#: White space of the pattern language of vocabulary files (Unicode White_Space): fixed values.
SPACE = "\\x09-\\x0d\\x20\\x85\\xa0\\u1680\\u2000-\\u200a\\u2028\\u2029\\u202f\\u205f\\u3000"
#: Stretches, and words, in a task's cache when its older half is let go; rows of a batch taken at a time.
CACHE, ROWS = 120_000, 400
NONE = 1 << 62
#: Ids below this, those of single bytes in most vocabularies, have a table of their pairs.
FEW = 512


def merge_symbols(ids: list[int], merges: dict[tuple[int, int], tuple[int, int]]) -> list[int]:
    """Apply merges, lowest rank first and leftmost among equals, until none is left. merges: pair -> (rank, id)."""
    n = len(ids)
    if n < 2:
        return ids
    size = 1 << (n - 2).bit_length() if n > 2 else 1
    tree = [NONE] * (2 * size)
    rank = lambda i, j: (r[0] << 32 | i) if (r := merges.get((ids[i], ids[j]))) else NONE
    for i in range(n - 1):
        tree[size + i] = rank(i, i + 1)
    for k in range(size - 1, 0, -1):
        tree[k] = min(tree[2 * k], tree[2 * k + 1])

    def put(i: int, value: int) -> None:
        k = size + i
        tree[k] = value
        k >>= 1
        while k:
            low = min(tree[2 * k], tree[2 * k + 1])
            if tree[k] == low:
                break
            tree[k] = low
            k >>= 1

    right, left = list(range(1, n + 1)), list(range(-1, n - 1))
    while tree[1] != NONE:
        i = tree[1] & 0xFFFFFFFF
        j = right[i]
        ids[i] = merges[ids[i], ids[j]][1]
        k = right[i] = right[j]
        if j < n - 1:
            put(j, NONE)
        ids[j] = -1
        if k < n:
            left[k] = i
            put(i, rank(i, k))
        else:
            put(i, NONE)
        if left[i] >= 0:
            put(left[i], rank(left[i], i))
    return [x for x in ids if x >= 0]


class BatchMerger:
    """``merge_symbols`` for many short words at once: one segment tree a row, all rows step together."""

    def __init__(self, merges: dict[tuple[int, int], tuple[int, int]]) -> None:
        keys = np.array([a << 20 | b for a, b in merges], np.int64)
        order = np.argsort(keys)
        self.keys = keys[order]
        self.rank = np.array([r for r, _ in merges.values()], np.int64)[order]
        self.made = np.array([i for _, i in merges.values()], np.int64)[order]

        few = [(a, b, at) for at, (a, b) in enumerate(zip((self.keys >> 20).tolist(), (self.keys & (1 << 20) - 1).tolist(), strict=True)) if a < FEW and b < FEW]
        self.first = np.full((FEW + 1, FEW + 1), -1, np.int32)  # the last row and column stand for no symbol
        for a, b, at in few:
            self.first[a, b] = at

    def look_up(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Place of each pair among the merges, -1 for none."""
        key = a << 20 | b
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where((a >= 0) & (b >= 0) & (self.keys[at] == key), at, -1)

    def run(self, words: list[list[int]]) -> list[list[int]]:
        width = max(map(len, words))
        size = 1 << max(0, (width - 2).bit_length()) if width > 1 else 1
        ids = np.full((len(words), size + 2), -1, np.int64)
        for row, w in enumerate(words):
            ids[row, : len(w)] = w
        end = size + 1
        tree = np.full((len(words), 2 * size), NONE, np.int64)
        a, b = ids[:, :size], ids[:, 1 : size + 1]
        at = self.first[a, b] if ids.max() < FEW else self.look_up(a, b)
        tree[:, size:] = np.where(at >= 0, self.rank[at] << 8 | np.arange(size), NONE)
        for k in range(size - 1, 0, -1):
            tree[:, k] = np.minimum(tree[:, 2 * k], tree[:, 2 * k + 1])
        right = np.tile(np.minimum(np.arange(1, size + 3), end), (len(words), 1))
        left = np.tile(np.maximum(np.arange(-1, size + 1), -1), (len(words), 1))
        rows = np.arange(len(words))
        while len(rows := rows[tree[rows, 1] < NONE]):
            i = tree[rows, 1] & 0xFF
            j = right[rows, i]
            k, h = right[rows, j], left[rows, i]
            ids[rows, i] = self.made[self.look_up(ids[rows, i], ids[rows, j])]
            ids[rows, j] = -1
            right[rows, i] = k
            left[rows, k] = i
            self._put(tree, rows, np.minimum(j, size - 1), size, np.where(j < size, NONE, tree[rows, -1]))
            at = self.look_up(ids[rows, i], ids[rows, k])
            self._put(tree, rows, i, size, np.where(at >= 0, self.rank[at] << 8 | i, NONE))
            has = h >= 0
            if has.any():
                r, x = rows[has], h[has]
                at = self.look_up(ids[r, x], ids[r, i[has]])
                self._put(tree, r, x, size, np.where(at >= 0, self.rank[at] << 8 | x, NONE))
        return [[x for x in row if x >= 0] for row in ids.tolist()]

    @staticmethod
    def _put(tree: np.ndarray, rows: np.ndarray, leaf: np.ndarray, size: int, value: np.ndarray) -> None:
        k = leaf + size
        tree[rows, k] = value
        while (k := k >> 1)[0]:
            tree[rows, k] = np.minimum(tree[rows, 2 * k], tree[rows, 2 * k + 1])


def byte_letters() -> list[str]:
    """The printable letter that stands for each byte in byte-level vocabularies."""
    plain = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
    extra = iter(range(256, 512))
    return [chr(b) if b in set(plain) else chr(next(extra)) for b in range(256)]


class WordBpe:
    """Encoder and decoder of a vocabulary file whose words end in a suffix (lower case, white space dropped)."""

    def __init__(self, path: str) -> None:
        with open(path, encoding="utf-8") as file:
            spec = json.load(file)
        model = spec["model"]
        self.vocab: dict[str, int] = model["vocab"]
        self.suffix: str = model["end_of_word_suffix"] or ""
        self.merges = {}
        for rank, pair in enumerate(model["merges"]):
            a, b = pair if isinstance(pair, list) else pair.split(" ")
            self.merges[self.vocab[a], self.vocab[b]] = (rank, self.vocab[a + b])
        self.special = {t["content"]: t["id"] for t in spec["added_tokens"]}
        self.names = {i: t for t, i in [*self.vocab.items(), *self.special.items()]}
        steps = spec["pre_tokenizer"]["pretokenizers"]
        self.words = regex.compile(steps[0]["pattern"]["Regex"].replace(r"\s", SPACE) if "[^\\s" in steps[0]["pattern"]["Regex"] else steps[0]["pattern"]["Regex"])
        self.cut = re.compile("(" + "|".join(map(re.escape, self.special)) + ")") if self.special else None
        self.gaps = re.compile(f"[{SPACE}]+")
        self.odd = re.compile("[\x1c-\x1f]")
        letters = byte_letters()
        self.inner = [self.vocab.get(x, -1) for x in letters]
        self.last = [self.vocab.get(x + self.suffix, -1) for x in letters]
        self.batch = BatchMerger(self.merges)
        self.digits = {i: str(i) for i in self.names}
        self.cache: dict[str | int, tuple[int, str, str]] = {}
        self.parts: dict[str, tuple[int, str, str]] = {}
        self.old, self.old_parts = dict(self.cache), dict(self.parts)

    def symbols(self, word: str) -> list[int]:
        data = word.encode("utf-8")
        ids = [self.inner[b] for b in data[:-1]]
        ids.append(self.last[data[-1]])
        return [i for i in ids if i >= 0] if -1 in ids else ids

    def split(self, chunk: str) -> list[str]:
        """Words of the pattern in a stretch without white space."""
        if chunk.isascii():  # nothing to compose; ASCII letters alone are one word
            return [chunk.lower()] if chunk.isalpha() else self.words.findall(chunk.lower())
        return self.words.findall(unicodedata.normalize("NFC", chunk).replace("Σ", "σ").lower())

    def chunks(self, text: str) -> list[str | int]:
        """Stretches without white space in order, and the ids of special tokens written out in the text."""
        pieces = self.cut.split(text) if self.cut and "<|" in text else [text]
        out: list[str | int] = []
        for p in pieces:
            if p in self.special:
                out.append(self.special[p])
            else:
                out += [c for c in self.gaps.split(p) if c] if self.odd.search(p) else p.split()
        return out

    def learn(self, chunks: set[str | int]) -> None:
        """Encode the stretches that the cache lacks: short words together, long ones each in its own tree.

        The cache has two halves: when one is full it becomes the older, and what is met again moves to the new one.
        """
        if len(self.cache) > CACHE // 2:
            self.old, self.cache = self.cache, {}
        if len(self.parts) > CACHE // 2:
            self.old_parts, self.parts = self.parts, {}
        cache, parts, text = self.cache, self.parts, self.text
        split: dict[str, list[str]] = {}
        for c in chunks:
            if c not in cache:
                if (known := self.old.get(c)) is not None:
                    cache[c] = known
                elif isinstance(c, int):
                    cache[c] = (1, str(c), self.names[c])
                else:
                    split[c] = self.split(c)
        fresh: dict[int, list[tuple[str, list[int]]]] = {}
        words = {ws[0] for ws in split.values() if len(ws) == 1}.union(*[ws for ws in split.values() if len(ws) != 1])
        for w in words.difference(parts):
            if (known := self.old_parts.get(w)) is not None:
                parts[w] = known
                continue
            ids = self.symbols(w)
            if len(ids) > 33:
                parts[w] = text(merge_symbols(ids, self.merges))
            elif len(ids) < 2:
                parts[w] = text(ids)
            else:
                fresh.setdefault((len(ids) - 2).bit_length(), []).append((w, ids))
        for group in fresh.values():
            for at in range(0, len(group), 8192):
                part = group[at : at + 8192]
                for (w, _), ids in zip(part, self.batch.run([i for _, i in part]), strict=True):
                    parts[w] = text(ids)
        for c, ws in split.items():
            if len(ws) == 1:
                cache[c] = parts[ws[0]]
            else:
                got = [x for w in ws if (x := parts[w])[0]]
                cache[c] = (sum([x[0] for x in got]), " ".join([x[1] for x in got]), " ".join([x[2] for x in got]))

    def text(self, ids: list[int]) -> tuple[int, str, str]:
        """Number of ids, the ids written out, and what they decode to."""
        return len(ids), " ".join([self.digits[i] for i in ids]), " ".join([self.names[i] for i in ids])

    def encode(self, text: str) -> list[int]:
        chunks = self.chunks(text)
        self.learn(set(chunks))
        return [int(i) for c in chunks for i in self.cache[c][1].split()]

    def decode(self, ids: list[int]) -> str:
        """Names of the ids joined by a space: the vocabulary file names no decoder, so word ends stay visible."""
        return " ".join([self.names[i] for i in ids if i in self.names])

    def digests(self, texts: list[bytes]) -> list[tuple[int, str, str]]:
        """For each text: number of ids, SHA-256 of the ids written out, SHA-256 of the decoded text."""
        return [x for part in self._slices(texts) for x in self._digests(part)]

    def _slices(self, texts: list[bytes], limit: int = 4_000_000):
        at = size = 0
        for k, t in enumerate(texts):
            if size and size + len(t) > limit:
                yield texts[at:k]
                at, size = k, 0
            size += len(t)
        yield texts[at:]

    def _digests(self, texts: list[bytes]) -> list[tuple[int, str, str]]:
        """Texts are cut, told apart and joined again as Arrow arrays; those that may hold special tokens or separators of their own, in Python."""
        whole = [t.decode("utf-8", "replace") for t in texts]
        marked = {k: self.chunks(t) for k, t in enumerate(whole) if self.cut and "<|" in t or self.odd.search(t)}
        lists = pc.utf8_split_whitespace(pa.array(["" if k in marked else t for k, t in enumerate(whole)], pa.string()))
        coded = lists.flatten().dictionary_encode()
        stretches = coded.dictionary.to_pylist()
        self.learn({*stretches, *(c for chunks in marked.values() for c in chunks)})
        got = [self.cache[c] for c in stretches]
        count, at = np.array([x[0] for x in got], np.int64), coded.indices.to_numpy()
        size, ends = count[at], lists.offsets.to_numpy()
        total = np.diff(np.append(0, np.cumsum(size))[ends])
        offsets = pa.array(np.append(0, np.cumsum(size > 0))[ends], pa.int32())
        used = pa.array(at[size > 0])
        joined = [pc.binary_join(pa.ListArray.from_arrays(offsets, pa.array([x[k] for x in got], pa.string()).take(used)), " ") for k in (1, 2)]
        sha = lambda data: hashlib.sha256(data).hexdigest()
        out = [(n, sha(a.as_buffer()), sha(b.as_buffer())) for n, a, b in zip(total.tolist(), *joined, strict=True)]
        for k, chunks in marked.items():
            own = [x for c in chunks if (x := self.cache[c])[0]]
            out[k] = (sum([x[0] for x in own]), *(sha(" ".join([x[i] for x in own]).encode()) for i in (1, 2)))
        return out


def give_back() -> None:
    """Return memory that earlier tasks of this worker have freed to the system."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    if (trim := getattr(ctypes.CDLL(None), "malloc_trim", None)) is not None:
        trim(0)


def default_path() -> str:
    from crowdgraph import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


def encode_rows(docs: DataFrame, path: str | None = None) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, ids array<int>)`` of whole texts. Null text: no ids."""
    return map_rows(docs.select("doc_id", as_bytes().alias("t")), lambda m, i, t: (i, m.encode(t.decode("utf-8", "replace"))), "doc_id bigint, ids array<int>", lambda: WordBpe(path or default_path()), 200)


def decode_rows(ids: DataFrame, path: str | None = None) -> DataFrame:
    """``(doc_id, ids)`` -> ``(doc_id, decoded)``; null ids decode to the empty text, unknown ids are left out."""
    return map_rows(ids.select("doc_id", "ids"), lambda m, i, x: (i, m.decode(list(x) if x is not None else [])), "doc_id bigint, decoded string", lambda: WordBpe(path or default_path()), 200)


def digests(docs: DataFrame, path: str | None = None) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, n_tokens, ids_sha256, decoded_sha256)``, one row for each row.

    Null text counts as empty: no tokens. Repeated rows and null ids stay. Nothing is shuffled; a task holds
    one batch of texts and a cache of about ``CACHE`` words.
    """
    return with_counts(docs.select("doc_id", "text"), path).drop("text")


def with_counts(docs: DataFrame, path: str | None = None) -> DataFrame:
    """All columns of ``docs``, then ``n_tokens``, ``ids_sha256`` and ``decoded_sha256`` (with ``_2`` where ``docs`` has that name)."""
    names = [n if n not in docs.columns else n + "_2" for n in ("n_tokens", "ids_sha256", "decoded_sha256")]
    schema = StructType([*docs.schema.fields, StructField(names[0], LongType()), StructField(names[1], StringType()), StructField(names[2], StringType())])
    at, out = docs.columns.index("text"), [*docs.columns, *names]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        give_back()
        model = WordBpe(path or default_path())
        gc.disable()  # the cache holds no cycles, and is walked at each full collection
        try:
            for whole in batches:
                for first in range(0, whole.num_rows, ROWS):
                    b = whole.slice(first, ROWS)
                    got = model.digests([x or b"" for x in b.column(at).cast(pa.binary()).to_pylist()])
                    yield pa.RecordBatch.from_arrays([*b.columns, pa.array([g[0] for g in got], pa.int64()), *(pa.array([g[k] for g in got], pa.string()) for k in (1, 2))], names=out)
        finally:
            gc.enable()

    return docs.mapInArrow(run, schema)
