"""Benchmark decontamination with one Aho-Corasick automaton over normalised questions and answers.

The automaton reads words, not bytes: every word of the benchmark is one letter of its alphabet, any other
word is a letter that no pattern has. Patterns are the windows of the items. A text is scanned once, and a
hit gives word positions, which map to byte and character offsets of the original.
"""

from __future__ import annotations

import hashlib
from collections import defaultdict
from collections.abc import Iterator

import ahocorasick
import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgraph.llm.common import as_bytes, map_rows

#: Fixed values of the contract: words are runs of ASCII letters and digits and of all other characters from U+0080.
WINDOW = 10
TABLE = bytes(c + 32 if 65 <= c <= 90 else c if c > 127 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))
#: Bytes of benchmark text that one automaton holds; a larger benchmark is scanned in several passes.
PER_AUTOMATON = 8_000_000
#: Bytes of benchmark text beyond which the operator refuses: parts wait in the driver until their scan runs, so this bounds what it holds.
MOST_BYTES = 64_000_000


def normalised(text: bytes) -> list[bytes]:
    return text.translate(TABLE).split()


class Automaton:
    """Windows of ``(item_id, text)`` rows as patterns over a private alphabet of words."""

    def __init__(self, items: list[tuple[object, bytes]], window: int = WINDOW) -> None:
        self.letters: dict[bytes, str] = {}
        owners: dict[str, set] = defaultdict(set)
        for item, text in items:
            words = normalised(text)
            if not words:
                continue
            code = "".join([self.letters.setdefault(w, chr(1 + len(self.letters) + 2048 * (len(self.letters) >= 0xD7FF))) for w in words])
            for at in range(max(1, len(code) - window + 1)):
                owners[code[at : at + window]].add(item)
        self.find = ahocorasick.Automaton()
        for code, own in owners.items():
            self.find.add_word(code, (len(code), tuple(x for x in own if x is not None)))
        if owners:
            self.find.make_automaton()
        self.empty = not owners

    def scan(self, words: list[bytes]) -> tuple[np.ndarray, set]:
        """(which words are hit, items with an occurring window)."""
        hit, items = np.zeros(len(words) + 1, np.int64), set()
        if not self.empty:
            get = self.letters.get
            for end, (n, own) in self.find.iter("".join([get(w, "\0") for w in words])):
                hit[end + 1 - n] += 1
                hit[end + 1] -= 1
                items.update(own)
        return np.cumsum(hit[:-1]) > 0, items


def parts(benchmark: DataFrame, per_automaton: int = PER_AUTOMATON) -> Iterator[list[tuple[object, bytes]]]:
    """Rows of the benchmark in parts whose text is about ``per_automaton`` bytes at most, ``MOST_BYTES`` in all."""
    rows = benchmark.select("item_id", as_bytes().alias("t"))
    total = rows.agg(F.sum(F.length("t"))).first()[0] or 0
    if total > MOST_BYTES:
        raise ValueError(f"the benchmark has {total} bytes of text, over {MOST_BYTES}: scan it in several calls")
    n = -(-total // per_automaton) or 1
    for k in range(n):
        own = rows if n == 1 else rows.where(F.pmod(F.xxhash64("item_id", "t"), F.lit(n)) == k)
        yield [(r[0], bytes(r[1])) for r in own.toLocalIterator()]


def _runs(hit: np.ndarray) -> list[tuple[int, int]]:
    edge = np.diff(np.concatenate([[0], hit.astype(np.int8), [0]]))
    return list(zip(np.nonzero(edge == 1)[0].tolist(), np.nonzero(edge == -1)[0].tolist(), strict=True))


def matches(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, per_automaton: int = PER_AUTOMATON) -> DataFrame:
    """``(doc_id, n_words, hit_runs, items)``: maximal runs ``[first, last)`` of hit words, and the item ids found.

    Each part of the benchmark is one automaton, shipped to the tasks within its byte bound, and one more
    scan of the texts; the runs of a row travel with it from scan to scan, so nothing is joined or shuffled.
    """
    schema = "doc_id bigint, t binary, n_words bigint, hit_runs array<struct<first:bigint,last:bigint>>, items array<string>"
    now = docs.select("doc_id", as_bytes().alias("t"), F.lit(0).cast("bigint").alias("n_words"), F.lit(None).cast("array<struct<first:bigint,last:bigint>>").alias("r"), F.lit(None).cast("array<string>").alias("i"))

    for items in parts(benchmark, per_automaton):

        def one(auto: Automaton, doc_id, text, _n, runs, found):
            words = normalised(text)
            hit, own = auto.scan(words)
            for r in runs or ():
                hit[r["first"] : r["last"]] = True
            ids = sorted({*(found or ()), *map(str, own)})
            return doc_id, text, len(words), [{"first": a, "last": b} for a, b in _runs(hit)], ids

        now = map_rows(now, one, schema, lambda items=items: Automaton(items, window), 500)
    return now


def contamination(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW, per_automaton: int = PER_AUTOMATON) -> DataFrame:
    """``(doc_id, n_words, n_hit, n_items, items_sha256, contaminated)``, one row for each row of ``docs``.

    A word is hit when an occurrence of a window covers it: ``window`` consecutive words of an item, or all
    words of a shorter item. Null or empty texts have no words, on either side. An item without an id hits
    words but isn't listed; items that share an id count once. Item ids are sorted as strings.
    """
    found = matches(docs, benchmark, window, per_automaton)
    n_hit = F.aggregate("hit_runs", F.lit(0).cast("bigint"), lambda s, r: s + r["last"] - r["first"])
    return found.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("bigint").alias("n_items"), F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"))


def original_spans(text: str, runs: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Character offsets ``[start, end)`` in ``text`` of runs of words."""
    raw = text.encode("utf-8")
    flat = np.frombuffer(raw.translate(TABLE), np.uint8) != 32
    edge = np.diff(np.concatenate([[0], flat.astype(np.int8), [0]]))
    starts, ends = np.nonzero(edge == 1)[0], np.nonzero(edge == -1)[0]
    chars = np.concatenate([[0], np.cumsum((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80)])
    return [(int(chars[starts[a]]), int(chars[ends[b - 1]])) for a, b in runs]


def hit_spans(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """``(doc_id, spans array<struct<start,end>>)`` in characters of the original text, for rows with a hit."""
    found = matches(docs, benchmark, window).where(F.size("hit_runs") > 0).select("doc_id", "t", "hit_runs")
    one = lambda i, t, runs: (i, [{"start": a, "end": b} for a, b in original_spans(t.decode("utf-8", "replace"), [(r["first"], r["last"]) for r in runs])])
    return map_rows(found, one, "doc_id bigint, spans array<struct<start:bigint,end:bigint>>", None, 200)


def remove_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The rows of ``docs`` without a hit, all columns; the automaton decides in the same scan that reads the row."""
    from pyspark.sql.types import StructType

    at, schema = docs.columns.index("text"), StructType(docs.schema.fields)

    for items in parts(benchmark):

        def run(batches, items=items):
            import pyarrow as pa

            auto = Automaton(items, window)
            for b in batches:
                clean = [not (x.is_valid and auto.scan(normalised(x.as_buffer().to_pybytes()))[0].any()) for x in b.column(at).cast(pa.binary())]
                yield b.filter(pa.array(clean, pa.bool_()))

        docs = docs.mapInArrow(run, schema)
    return docs


def digest_items(items: list[str]) -> str:
    """The digest that ``contamination`` returns, for tests and readers."""
    return hashlib.sha256(",".join(sorted(map(str, items))).encode()).hexdigest()
