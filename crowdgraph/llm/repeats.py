"""Shared plan of the two operators that look for long repeats across a corpus.

A text is a sequence of symbols (bytes, or hashes of words). Every window of ``length`` symbols holds a gram
of ``gram`` symbols that is least by hash in the window; such grams are the anchors of a text, and equal
windows have the same anchor at the same place. So texts are cut into contexts around anchors, contexts are
grouped by the hash of the anchor, equal contexts are counted as one, and a kernel per shard (a Burrows-Wheeler
transform, an FM-index) decides which windows of the remaining contexts occur twice in a group.
"""

from __future__ import annotations

import gc
from collections.abc import Callable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from crowdgraph.llm.common import as_bytes
from crowdgraph.plans.materialize import Scratch

#: Odd multiplier of the rolling hash and its inverse modulo 2**64; finishing multiplier.
STEP, FINISH = 0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93
BACK = pow(STEP, -1, 1 << 64)
#: Symbols hashed at a time; symbols of one kernel run; contexts of a group beyond which its windows are counted across the cluster.
BLOCK, SHARD, GROUP = 1 << 20, 2_000_000, 50_000

Kernel = Callable[[np.ndarray, np.ndarray, np.ndarray, int], np.ndarray]


@dataclass(frozen=True)
class Repeats:
    """symbols: text bytes -> symbols of a whole text; kernel: see ``decide``; dtype of a symbol as stored."""

    length: int
    gram: int
    symbols: Callable[[bytes], np.ndarray]
    kernel: Kernel
    dtype: str


_powers: dict[int, tuple[np.ndarray, np.ndarray]] = {}


def _power(n: int) -> tuple[np.ndarray, np.ndarray]:
    size = 1 << max(12, int(n).bit_length())
    if size not in _powers:
        out = []
        for base in (STEP, BACK):
            p = np.full(size, base, np.uint64)
            p[0] = 1
            out.append(np.multiply.accumulate(p))
        _powers[size] = (out[0], out[1])
    return _powers[size]


def _slide(a: np.ndarray, width: int, f: np.ufunc) -> np.ndarray:
    """f over every window of ``width``, by doubling."""
    done = 1
    while 2 * done <= width:
        a = f(a[:-done], a[done:])
        done *= 2
    return f(a[: -(width - done)], a[width - done :]) if width > done else a


def gram_hashes(x: np.ndarray, gram: int) -> np.ndarray:
    """Hash of each gram of symbols, by where it stands nowhere else than in its content."""
    up, down = _power(len(x) + 1)
    sums = np.zeros(len(x) + 1, np.uint64)
    np.cumsum((x.astype(np.uint64) + np.uint64(1)) * up[: len(x)], out=sums[1:])
    h = (sums[gram:] - sums[:-gram]) * down[: len(x) - gram + 1]
    h ^= h >> np.uint64(32)
    h *= np.uint64(FINISH)
    return h ^ (h >> np.uint64(29))


def anchors(x: np.ndarray, length: int, gram: int) -> tuple[np.ndarray, np.ndarray]:
    """(places, hashes) of the grams that are least in some window of ``length`` symbols; equal least ones all count."""
    n, width = len(x), length - gram + 1
    places, hashes = [], []
    for at in range(0, max(1, n - length + 1), BLOCK):
        part = x[max(0, at - length) : at + BLOCK + 2 * length]
        h = gram_hashes(part, gram)
        least = _slide(h, width, np.minimum)
        rim = np.zeros(width - 1, np.uint64)
        sel = np.nonzero(_slide(np.concatenate([rim, least, rim]), width, np.maximum) == h)[0]
        places.append(sel + max(0, at - length))
        hashes.append(h[sel])
    if len(places) == 1:
        return places[0], hashes[0]
    p, first = np.unique(np.concatenate(places), return_index=True)
    return p, np.concatenate(hashes)[first]


def _anchor_rows(keyed: DataFrame, plan: Repeats) -> DataFrame:
    """``(tkey, size, pos, h, c, n)``: anchors of each distinct text of a batch with the digest of their contexts and of where in them the anchor is."""
    left, right, length, gram, symbols = plan.length - plan.gram, plan.length, plan.length, plan.gram, plan.symbols
    names = ["tkey", "size", "pos", "h", "c", "n"]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            copies: dict[tuple[int, bytes], int] = {}
            for k, t in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                copies[k, t] = copies.get((k, t), 0) + 1
            rows: list[list[np.ndarray]] = [[] for _ in names]
            for (k, t), n in copies.items():
                x = symbols(t)
                if len(x) < length:
                    continue
                pos, h = anchors(x, length, gram)
                raw, w = x.tobytes(), x.itemsize
                c = np.array([xxhash.xxh3_64_intdigest(raw[max(0, p - left) * w : (p + right) * w], min(left, p)) for p in pos.tolist()], np.uint64)
                for col, v in zip(rows, (np.full(len(pos), k), np.full(len(pos), len(t)), pos, h.view(np.int64), c.view(np.int64), np.full(len(pos), n)), strict=True):
                    col.append(v)
            if rows[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c), pa.int64()) for c in rows], names=names)

    return keyed.select("tkey", "t").mapInArrow(run, ", ".join(f"{c} bigint" for c in names))


def _contexts(texts: DataFrame, plan: Repeats) -> DataFrame:
    """``texts(t, asks array<struct<h,c,n,pos>>)`` -> ``(h, c, n, at, ctx)``: the bytes of each asked context, ``at`` symbols before its anchor."""
    left, right, symbols = plan.length - plan.gram, plan.length, plan.symbols

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for t, asks in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                x = symbols(t)
                out += [(a["h"], a["c"], a["n"], min(left, a["pos"]), x[max(0, a["pos"] - left) : a["pos"] + right].tobytes()) for a in asks]
            cols = list(zip(*out, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays([*(pa.array(cols[i], pa.int64()) for i in range(4)), pa.array(cols[4], pa.binary())], names=["h", "c", "n", "at", "ctx"])

    return texts.mapInArrow(run, "h bigint, c bigint, n bigint, at bigint, ctx binary")


def _shared(group: np.ndarray, parts: list[bytes], width: int, dtype: str) -> np.ndarray:
    """For each part the longest beginning, in symbols, that another part of its group has too."""
    size, m = np.dtype(dtype).itemsize, len(parts)
    order = np.array(sorted(range(m), key=lambda i: (group[i], parts[i])), np.int64)
    sizes = np.array([len(p) // size for p in parts], np.int64)
    out = np.zeros(m, np.int64)
    for at in range(0, m - 1, 4096):
        rows = order[at : at + 4097]
        grid = np.frombuffer(b"".join([parts[i].ljust(width * size, b"\0") for i in rows.tolist()]), dtype).reshape(len(rows), width)
        same = grid[1:] == grid[:-1]
        run = np.where(same.all(1), width, same.argmin(1))
        run = np.where(group[rows[1:]] == group[rows[:-1]], np.minimum(run, np.minimum(sizes[rows[1:]], sizes[rows[:-1]])), 0)
        np.maximum.at(out, rows[1:], run)
        np.maximum.at(out, rows[:-1], run)
    return out


def decide(h: np.ndarray, at: np.ndarray, ctx: list[bytes], plan: Repeats) -> list[list[tuple[int, int]]]:
    """For each context the runs ``[first, last)`` of symbols, relative to its anchor, that windows cover which another context of its group has.

    A context is first cut to what some other context of its group shares to either side of the anchor; equal
    remains are one string of the shard. ``plan.kernel(symbols, starts, ends, length)`` gets the strings end
    to end and returns for each place the class of the window that starts there, -1 for none that occurs twice.
    """
    size, left, length, gram = np.dtype(plan.dtype).itemsize, plan.length - plan.gram, plan.length, plan.gram
    after = [x[(a + gram) * size :] for x, a in zip(ctx, at.tolist(), strict=True)]
    before = [np.frombuffer(x, plan.dtype)[:a][::-1].tobytes() for x, a in zip(ctx, at.tolist(), strict=True)]
    r, lo = _shared(h, after, left, plan.dtype), _shared(h, before, left, plan.dtype)
    strings: dict[bytes, int] = {}
    use = np.nonzero(r + lo + gram >= length)[0]
    of = np.array([strings.setdefault(ctx[i][(at[i] - lo[i]) * size : (at[i] + gram + r[i]) * size], len(strings)) for i in use.tolist()], np.int64)
    out: list[list[tuple[int, int]]] = [[] for _ in ctx]
    if not len(use):
        return out
    lengths = np.array([len(s) // size for s in strings], np.int64)
    ends = np.cumsum(lengths)
    starts = ends - lengths
    found = plan.kernel(np.frombuffer(b"".join(strings), plan.dtype), starts, ends, length)
    # the contexts of each string, side by side; a window of a string that several contexts have is a class if it has no other
    order = np.argsort(of, kind="stable")
    first = np.searchsorted(of[order], np.arange(len(lengths) + 1))
    place = np.arange(len(found))
    string = np.searchsorted(ends, place, side="right")
    alone = (found < 0) & (ends[string] - place >= length) & (first[string + 1] - first[string] > 1)
    found = np.where(alone, int(found.max()) + 1 + place, found)
    hot = np.nonzero(found >= 0)[0]
    string = string[hot]
    n = first[string + 1] - first[string]
    place = np.repeat(hot - starts[string], n)
    member = use[order[np.repeat(first[string], n) + np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)]]
    # copies of a window have their anchor at the same place, so one window seen from two anchors is no pair
    _, group = np.unique(np.stack([h[member], place - lo[member]]), axis=1, return_inverse=True)
    pair = np.repeat(found[hot], n) * (len(member) + 1) + group
    _, which, count = np.unique(pair, return_inverse=True, return_counts=True)
    twice = count[which] > 1
    member, place = member[twice], place[twice]
    order = np.lexsort((place, member))
    for i, o in zip(member[order].tolist(), place[order].tolist(), strict=True):
        a = o - int(lo[i])
        if out[i] and a <= out[i][-1][1]:
            out[i][-1] = (out[i][-1][0], a + length)
        else:
            out[i].append((a, a + length))
    return out


def _decided(rows: DataFrame, plan: Repeats) -> DataFrame:
    """Contexts sorted by group -> ``(h, c, runs)`` for those with a repeated window."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[tuple] = []
        size = 0

        def flush(part: list[tuple]) -> pa.RecordBatch:
            runs = decide(np.array([x[0] for x in part], np.int64), np.array([x[2] for x in part], np.int64), [x[3] for x in part], plan)
            keep = [(x[0], x[1], [{"a": a, "b": b} for a, b in r]) for x, r in zip(part, runs, strict=True) if r]
            kind = pa.list_(pa.struct([("a", pa.int64()), ("b", pa.int64())]))
            return pa.RecordBatch.from_arrays([pa.array([k[0] for k in keep], pa.int64()), pa.array([k[1] for k in keep], pa.int64()), pa.array([k[2] for k in keep], kind)], names=["h", "c", "runs"])

        for b in batches:
            for row in zip(*(c.to_pylist() for c in b.columns), strict=True):
                if size > SHARD * np.dtype(plan.dtype).itemsize and row[0] != held[-1][0]:
                    yield flush(held)
                    held, size = [], 0
                held.append(row)
                size += len(row[3])
        if held:
            yield flush(held)

    return rows.select("h", "c", "at", "ctx").mapInArrow(run, "h bigint, c bigint, runs array<struct<a:bigint,b:bigint>>")


def _counted(rows: DataFrame, plan: Repeats) -> DataFrame:
    """The same for groups too large for a task: 128-bit digests of all windows are counted across the cluster."""
    size, length = np.dtype(plan.dtype).itemsize, plan.length

    def digests(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out = []
            for h, c, at, ctx in zip(*(x.to_pylist() for x in b.columns), strict=True):
                out += [(h, c, o - at, xxhash.xxh3_128_digest(ctx[o * size : (o + length) * size])) for o in range(len(ctx) // size - length + 1)]
            cols = list(zip(*out, strict=True)) or [[]] * 4
            yield pa.RecordBatch.from_arrays([*(pa.array(cols[i], pa.int64()) for i in range(3)), pa.array(cols[3], pa.binary())], names=["h", "c", "o", "d"])

    windows = rows.select("h", "c", "at", "ctx").mapInArrow(digests, "h bigint, c bigint, o bigint, d binary")
    twice = windows.groupBy("h", "o", "d").agg(F.count(F.lit(1)).alias("k")).where("k > 1").select("h", "o", "d")
    return windows.join(twice, ["h", "o", "d"]).groupBy("h", "c").agg(F.collect_list(F.struct(F.col("o").alias("a"), (F.col("o") + length).alias("b"))).alias("runs"))


def covered(docs: DataFrame, plan: Repeats) -> tuple[DataFrame, DataFrame]:
    """``docs(doc_id, text)`` -> (rows ``(doc_id, t, tkey, size)``, cover ``(tkey, size, runs)``).

    ``runs`` are ``[a, b)`` of symbols of the text that repeated windows cover, not yet merged. Texts are known by a 64-bit
    hash and their size, so repeated rows share their runs, and each counts as an occurrence.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark, "repeats")

    def free() -> None:
        gc.collect()
        spark.sparkContext._jvm.System.gc()

    left, length = plan.length - plan.gram, plan.length
    keyed = docs.select("doc_id", as_bytes().alias("t"))
    keyed = keyed.withColumn("tkey", F.xxhash64("t")).withColumn("size", F.length("t").cast("bigint"))
    all_anchors = scratch.save(_anchor_rows(keyed, plan))
    often = all_anchors.groupBy("h").agg(F.sum("n").alias("total"), (F.min("c") < F.max("c")).alias("differ")).where("total > 1").select("h", "differ")
    often = scratch.save(often)  # a table of its own leaves the join below free to split a hot anchor
    dup = scratch.save(all_anchors.join(often, "h"))
    scratch.drop(all_anchors)
    del all_anchors, often
    free()
    where = F.struct("tkey", "size", "pos")
    known = dup.where("differ").groupBy("h", "c").agg(F.sum("n").alias("n"), F.min(where).alias("rep"))
    asks = known.select("rep.tkey", "rep.size", F.struct("h", "c", "n", "rep.pos").alias("ask")).groupBy("tkey", "size").agg(F.collect_list("ask").alias("asks"))
    one_text = keyed.join(asks, ["tkey", "size"])
    contexts = scratch.save(_contexts(one_text.select("t", "asks"), plan).dropDuplicates(["h", "c"]))
    free()
    groups = contexts.groupBy("h").agg(F.count(F.lit(1)).alias("k"))
    large = groups.where(F.col("k") > GROUP).select("h")
    runs = scratch.save(_decided(contexts.join(large, "h", "left_anti").repartition("h").sortWithinPartitions("h"), plan).unionByName(_counted(contexts.join(large, "h", "left_semi"), plan)))
    free()
    whole = dup.groupBy("h", "c").agg(F.sum("n").alias("n")).where("n > 1").select("h", "c", F.lit(None).cast(runs.schema["runs"].dataType).alias("runs"))
    decided = scratch.save(runs.unionByName(whole))  # the join below stands alone between two shuffles, so Spark can split a hot context
    # an equal context elsewhere: all of it, if it holds a window; the end of the text cuts it where the symbols end
    own = F.when(F.col("runs").isNull(), F.array(F.struct(F.greatest(F.col("pos") - left, F.lit(0)).alias("a"), (F.col("pos") + length).alias("b")))).otherwise(F.transform("runs", lambda r: F.struct((r["a"] + F.col("pos")).alias("a"), (r["b"] + F.col("pos")).alias("b"))))
    rows = dup.select("tkey", "size", "pos", "h", "c").join(decided, ["h", "c"])
    cover = rows.select("tkey", "size", own.alias("own")).groupBy("tkey", "size").agg(F.flatten(F.collect_set("own")).alias("runs"))
    return keyed, scratch.save(cover)


def merged(runs: list[dict] | None, n: int) -> list[tuple[int, int]]:
    """Maximal runs within ``n`` symbols."""
    out: list[list[int]] = []
    for a, b in sorted((r["a"], min(r["b"], n)) for r in runs or ()):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return [(a, b) for a, b in out]
