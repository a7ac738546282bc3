"""SimHash near-duplicates by anchor-point covering.

A fingerprint of 64 bits is cut into two blocks of 31 bits; two fingerprints that differ in at most three
bits differ in at most one bit of one block. The anchors of a block are the words of the binary Hamming
code of length 31: a perfect covering code of radius 1, so every block value has exactly one anchor within
the radius (its home). Each fingerprint is replicated to the 1 or 16 anchors within radius + 1 of each
block, so it meets the home anchor of every fingerprint that differs from it by one bit of that block.
Fingerprints are compared per anchor only; an anchor returns a spanning forest of the links it holds, never all pairs.

``similar`` links texts that share 0.8 of their shingles. Texts whose fingerprints the covering links come first; an exact
prefix filter on shingles finds all other pairs. Every link is verified on the whole shingle sets. Groups with a common
shingle over ``MANY`` are compared with stars first, then between the components that are left.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from crowdgraph.llm.common import as_bytes, map_rows
from crowdgraph.operators.components import star_forest
from crowdgraph.plans.materialize import Scratch

#: Seed of the shingle hash, block length and threshold of the covering code.
SEED, BLOCK, THRESHOLD = 42, 31, 3
#: Fingerprints on either side of one comparison; larger anchors are cut into a grid of such cells.
CELL = 4096
#: Shingles hashed at a time.
CHUNK = 1 << 15
#: Words in a shingle and least Jaccard similarity of a link: fixed values.
WIDTH, LIKE = 5, 0.8
#: A larger group is compared with as many stars first, then in cells of that many members; none of these changes a result.
MANY, STARS, GRID = 32, 8, 2048
#: Bits of the classes in which shingles are counted, and the count that stands for itself or more.
LOADS, FULL = 21, 65535
#: Blocks of ``blocks_of``.
BLOCKS = 16

_DRAW = np.random.default_rng(SEED).integers(0, 2**63, (2, BLOCKS // 2), dtype=np.uint64)
FLIP, FACTOR = _DRAW[0] << np.uint64(1), _DRAW[1] << np.uint64(1) | np.uint64(1)


def fingerprint(text: bytes, width: int = 3) -> int:
    """Bitwise majority of the shingle hashes of one text, as a signed 64-bit integer (no word: 0)."""
    words = text.lower().split()
    if not words:
        return 0
    flat = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = np.concatenate([[0], ends[:-1] + 1])
    n = max(1, len(words) - width + 1)
    total, take = np.zeros(64, np.int64), min(width, len(words))
    for at in range(0, n, CHUNK):
        spans = zip(starts[at : min(n, at + CHUNK)].tolist(), ends[at + take - 1 : min(n, at + CHUNK) + take - 1].tolist(), strict=True)
        h = np.array([xxhash.xxh64_intdigest(flat[a:b], SEED) for a, b in spans], np.uint64)
        total += np.unpackbits(h.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * total > n, bitorder="little").view(np.int64)[0])


def fingerprints(docs: DataFrame, width: int = 3) -> DataFrame:
    """``(doc_id, fp)`` of whole texts; a null text has no words."""
    return map_rows(docs.select("doc_id", as_bytes().alias("t")), lambda i, t: (i, fingerprint(t, width)), "doc_id bigint, fp bigint")


def _anchors(block: Column) -> tuple[Column, Column]:
    """Home anchor of a 31-bit block, and all anchors within distance 2.

    The syndrome s (the exclusive or of the positions of set bits, from 1) names the bit that leads home;
    the other anchors within 2 flip a pair of positions whose exclusive or is s.
    """
    s = F.lit(0)
    for j in range(5):
        mask = sum(1 << (p - 1) for p in range(1, BLOCK + 1) if p >> j & 1)
        s = s + F.bit_count(block.bitwiseAND(F.lit(mask))).bitwiseAND(F.lit(1)) * (1 << j)
    bit = lambda p: F.when(p == 0, F.lit(0).cast("bigint")).otherwise(F.call_function("shiftleft", F.lit(1).cast("bigint"), (p - 1).cast("int")))
    home = block.bitwiseXOR(bit(s))
    pairs = F.filter(F.sequence(F.lit(1), F.lit(BLOCK)), lambda p: p < p.bitwiseXOR(s))
    far = F.transform(pairs, lambda p: block.bitwiseXOR(bit(p)).bitwiseXOR(bit(p.bitwiseXOR(s))))
    return home, F.when(s == 0, F.array(home)).otherwise(F.concat(F.array(home), far))


def _forest(home: np.ndarray, near: np.ndarray, threshold: int) -> Iterator[tuple[int, int]]:
    """Links between two lists of fingerprints: at most one for each member, which connect what all links connect."""
    bits, label = near.view(np.uint64), np.arange(len(near))
    for x in home.view(np.uint64):
        hit = np.nonzero(np.bitwise_count(bits ^ x) <= threshold)[0]
        if len(hit):
            groups, at = np.unique(label[hit], return_index=True)
            for y in near[hit[at]].tolist():
                yield int(x.view(np.int64)), y
            if len(groups) > 1:
                label[np.isin(label, groups)] = groups[0]


def _compare(batches: Iterator[pa.RecordBatch], threshold: int) -> Iterator[pa.RecordBatch]:
    """Rows sorted by (anchor, cell): home and near fingerprints of one cell follow each other."""
    cols = ("block", "anchor", "ci", "cj", "is_home", "fp")
    rest: list[np.ndarray] | None = None

    def cells(parts: list[np.ndarray]) -> pa.RecordBatch:
        keys = np.stack(parts[:4])
        cut = np.nonzero((keys[:, 1:] != keys[:, :-1]).any(0))[0] + 1
        bounds = [0, *cut.tolist(), len(parts[0])]
        out = []
        for a, b in zip(bounds, bounds[1:], strict=False):
            own = parts[4][a:b].astype(bool)
            out += _forest(parts[5][a:b][own], parts[5][a:b][~own], threshold)
        return pa.RecordBatch.from_arrays([pa.array([x for x, _ in out], pa.int64()), pa.array([y for _, y in out], pa.int64())], names=["left_id", "right_id"])

    for batch in batches:
        part = [batch.column(batch.schema.get_field_index(c)).to_numpy(zero_copy_only=False) for c in cols]
        if rest is not None:
            part = [np.concatenate(x) for x in zip(rest, part, strict=True)]
        if not len(part[0]):
            continue
        last = np.ones(len(part[0]), bool)
        for c in part[:4]:
            last &= c == c[-1]
        n = len(last) - int(last.sum())
        rest = [c[n:] for c in part]
        if n:
            yield cells([c[:n] for c in part])
    if rest is not None and len(rest[0]):
        yield cells(rest)


def links(prints: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """``prints(fp)`` distinct -> ``(left_id, right_id)``: links that connect what all links connect.

    Exact for thresholds up to 3. An anchor that is home to one fingerprint alone keeps no copy of that
    fingerprint; others are joined to the anchors that are home to another. Anchors over ``CELL`` are cut
    into a grid, so no task holds an anchor as a whole.
    """
    if threshold > 3:
        raise ValueError("two blocks cover thresholds up to 3")
    scratch = Scratch(prints.sparkSession, "links")  # each step is a plan of its own: the driver holds small ones
    parts = []
    for block in (0, 1):
        value = F.shiftrightunsigned("fp", BLOCK * block).bitwiseAND(F.lit((1 << BLOCK) - 1))
        home, near = _anchors(F.col("value"))
        parts.append(prints.withColumn("value", value).select("fp", F.lit(block).alias("block"), home.alias("home"), near.alias("near")))
    both = scratch.save(parts[0].unionByName(parts[1]))
    homes = both.select("block", F.col("home").alias("anchor"), "fp")
    counted = scratch.save(homes.groupBy("block", "anchor").agg(F.count(F.lit(1)).alias("n_home"), F.min("fp").alias("one")))
    rows = scratch.save(both.select("block", "fp", F.explode("near").alias("anchor")).join(counted, ["block", "anchor"]).where("n_home > 1 or fp <> one").select("block", "fp", "anchor", "n_home"))
    sizes = scratch.save(rows.groupBy("block", "anchor").agg(F.count(F.lit(1)).alias("n_near")))
    cells = rows.select("block", "anchor", "fp", "n_home").join(sizes, ["block", "anchor"])
    n_i, n_j = F.ceil(F.col("n_home") / CELL).cast("int"), F.ceil(F.col("n_near") / CELL).cast("int")
    place = lambda n: F.pmod(F.xxhash64("fp"), n).cast("int")
    near = cells.select("block", "anchor", "fp", F.lit(False).alias("is_home"), F.explode(F.sequence(F.lit(0), n_i - 1)).alias("ci"), place(n_j).alias("cj"))
    own = homes.join(sizes, ["block", "anchor"]).join(counted.select("block", "anchor", "n_home"), ["block", "anchor"])
    own = own.select("block", "anchor", "fp", F.lit(True).alias("is_home"), place(n_i).alias("ci"), F.explode(F.sequence(F.lit(0), n_j - 1)).alias("cj"))
    laid = near.unionByName(own).repartition("block", "anchor", "ci", "cj").sortWithinPartitions("block", "anchor", "ci", "cj")
    return laid.mapInArrow(lambda it: _compare(it, threshold), "left_id bigint, right_id bigint").where("left_id <> right_id")


def classes(prints: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """``prints(doc_id, fp)`` -> ``(fp, component_id)``: one row for each distinct fingerprint with the least id of its component."""
    scratch = Scratch(prints.sparkSession, "classes")
    by_fp = scratch.save(prints.groupBy("fp").agg(F.min("doc_id").alias("first_id")))
    forest = star_forest(links(by_fp.select("fp"), threshold)).select(F.col("u").alias("fp"), F.col("v").alias("root"))
    rooted = by_fp.join(forest, "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    least = rooted.groupBy("root").agg(F.min("first_id").alias("component_id"))
    return rooted.join(least, "root").select("fp", "component_id")


def shingle_set(text: bytes, width: int = WIDTH) -> np.ndarray:
    """Sorted distinct hashes of the shingles of one text; a text of fewer words is one shingle."""
    words = text.lower().split()
    if len(words) <= width:
        return np.array([xxhash.xxh64_intdigest(b" ".join(words), SEED)], np.uint64)
    flat = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words]) - 1
    starts = [0, *(ends[:-width] + 1).tolist()]
    return np.unique(np.array([xxhash.xxh64_intdigest(flat[a:b], SEED) for a, b in zip(starts, ends[width - 1 :].tolist(), strict=True)], np.uint64))


def key_of(h: np.ndarray) -> int:
    """Name of a shingle set: equal sets are one key."""
    return xxhash.xxh3_64_intdigest(h.tobytes(), len(h)) - (1 << 63)


def blocks_of(h: np.ndarray) -> list[int]:
    """Blocks of the wide fingerprint, the majority bits of ``BLOCKS`` / 2 hashes derived from each shingle's; bits are added in byte lanes."""
    n_words = BLOCKS // 2
    total = np.zeros((8, n_words * 8), np.int64)
    lane = np.uint64(0x0101010101010101)
    for at in range(0, len(h), 255 * 64):
        part = h[at : at + 255 * 64]
        x = np.zeros((-(-len(part) // 255) * 255, n_words), np.uint64)
        x[: len(part)] = (part[:, None] ^ FLIP) * FACTOR
        x[: len(part)] ^= x[: len(part)] >> np.uint64(31)
        x[: len(part)] *= FACTOR[::-1]
        x[: len(part)] ^= x[: len(part)] >> np.uint64(29)
        for k in range(8):
            sums = ((x >> np.uint64(k)) & lane).reshape(-1, 255, n_words).sum(1, dtype=np.uint64)
            total[k] += sums.view(np.uint8).reshape(len(sums), -1).sum(0, dtype=np.int64)
    bits = (2 * total > len(h)).reshape(8, n_words, 8).transpose(1, 2, 0).reshape(n_words, 64)
    words = np.packbits(bits, axis=1, bitorder="little").view(np.uint64).ravel().tolist()
    return [w >> BLOCK * half & (1 << BLOCK) - 1 for w in words for half in (0, 1)]


def prefix_length(n: int) -> int:
    """How many shingles, first in any one order, two sets of a similarity of ``LIKE`` cannot both have without a common one; n: size of the set."""
    return n - math.ceil(LIKE * n - 1e-9) + 1


def counts_of(h: np.ndarray) -> np.ndarray:
    """Shingles by the first byte of their hashes: two sets share no more than the sum of the lesser counts."""
    return np.bincount((h >> np.uint64(56)).astype(np.int64), minlength=256).clip(0, FULL).astype(np.uint16)


def loads(docs: DataFrame) -> np.ndarray:
    """Rank of each of ``1 << LOADS`` classes of shingle hashes by how often its shingles occur in all texts, the rarest 0.

    Only the order of shingles in a prefix hangs on it, never a result.
    """
    n, part = 1 << LOADS, 1 << LOADS - 6

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total, wait, size, seen = np.zeros(n, np.uint32), [], 0, set()

        def add() -> None:
            total[:] += np.bincount((np.concatenate(wait) & np.uint64(n - 1)).astype(np.int64), minlength=n).astype(np.uint32)

        for batch in batches:
            for t in batch.column(0):
                h = shingle_set(t.as_buffer().to_pybytes())
                if (key := key_of(h)) not in seen:
                    seen.add(key)
                    wait.append(h)
                    size += len(h)
                if size > n:
                    add()
                    wait, size = [], 0
        if size:
            add()
        if seen:
            rows = [zlib.compress(total[k * part : (k + 1) * part].tobytes(), 1) for k in range(64)]
            yield pa.RecordBatch.from_arrays([pa.array(range(64), pa.int32()), pa.array(rows, pa.binary())], names=["k", "n"])

    def add_up(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            for k, x in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                sums[k] = sums.get(k, 0) + np.frombuffer(zlib.decompress(x.as_buffer()), np.uint32).astype(np.int64)
        yield pa.RecordBatch.from_arrays([pa.array(sums, pa.int32()), pa.array([zlib.compress(x.tobytes(), 1) for x in sums.values()], pa.binary())], names=["k", "n"])

    total = np.zeros(n, np.int64)
    counted = docs.select(as_bytes().alias("t")).mapInArrow(count, "k int, n binary").repartition(8, "k").mapInArrow(add_up, "k int, n binary")
    for k, x in counted.toLocalIterator():
        total[k * part : (k + 1) * part] = np.frombuffer(zlib.decompress(x), np.int64)
    usual = np.median(total)
    return np.clip(4 * np.log2(np.maximum(1, (total - usual) / (np.sqrt(usual) + 1))), 0, 255).astype(np.uint8)


def shingled(docs: DataFrame) -> DataFrame:
    """``(doc_id, key, size, fp, counts, prefix)`` of whole texts; a null text has no words.

    ``fp`` is the SimHash fingerprint of the set. Sets that a task has met before come without counts and prefix.
    """
    rank = loads(docs)

    def one(seen: set[int], doc_id, text: bytes) -> tuple:
        h = shingle_set(text)
        key = key_of(h)
        if key in seen:
            return doc_id, key, len(h), None, None, None
        seen.add(key)
        bits = np.zeros(64, np.int64)
        for at in range(0, len(h), CHUNK):
            bits += np.unpackbits(h[at : at + CHUNK].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
        fp = int(np.packbits(2 * bits > len(h), bitorder="little").view(np.int64)[0])
        first = np.lexsort((h, rank[(h & np.uint64((1 << LOADS) - 1)).astype(np.int64)]))[: prefix_length(len(h))]
        return doc_id, key, len(h), fp, counts_of(h).tobytes(), h[first].view(np.int64).tolist()

    return map_rows(docs.select("doc_id", as_bytes().alias("t")), one, "doc_id bigint, key bigint, size bigint, fp bigint, counts binary, prefix array<bigint>", set, 500)


def _may_link(n: np.ndarray, m: np.ndarray, at: np.ndarray, to: np.ndarray) -> np.ndarray:
    """Whether sets of n and m shingles whose first common one is at places ``at`` and ``to`` of their orders can be alike."""
    return (np.minimum(n, m) >= LIKE * np.maximum(n, m) - 1e-9) & (np.minimum(n - at, m - to) >= LIKE / (1 + LIKE) * (n + m) - 1e-9)


def _groups(batches: Iterator[pa.RecordBatch], n_keys: int, use: Callable[[list], list[np.ndarray]], names: list[str], kinds: list[pa.DataType]) -> Iterator[pa.RecordBatch]:
    """Call ``use`` on the columns of each run of rows with equal first ``n_keys`` columns, which may go over batches."""
    rest: list[pa.ChunkedArray | pa.Array] | None = None

    def give(cols: list[pa.Array], cut: np.ndarray) -> Iterator[pa.RecordBatch]:
        out: list[list[np.ndarray]] = []
        plain = [c if pa.types.is_binary(c.type) else c.to_numpy(zero_copy_only=False) for c in cols]
        for a, b in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            if b - a > 1:
                out.append(use([c[a:b] if isinstance(c, np.ndarray) else c.slice(a, b - a) for c in plain]))
        if out:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(x), t) for x, t in zip(zip(*out, strict=True), kinds, strict=True)], names=names)

    for batch in batches:
        cols = [pa.concat_arrays([a, b]) for a, b in zip(rest, batch.columns, strict=True)] if rest else batch.columns
        if not len(cols[0]):
            continue
        new = np.zeros(len(cols[0]) - 1, bool)
        for c in cols[:n_keys]:
            x = c.to_numpy(zero_copy_only=False)
            new |= x[1:] != x[:-1]
        cut = np.concatenate([[0], np.nonzero(new)[0] + 1])
        yield from give(cols, cut)
        rest = [c.slice(int(cut[-1])) for c in cols]
    if rest:
        yield from give(rest, np.array([0, len(rest[0])]))


def _meet(rows: list) -> list[np.ndarray]:
    """Sets with one common shingle in their prefixes: all their pairs, or the members themselves where they are over ``MANY``."""
    token, key, size, place = rows
    key, first = np.unique(key, return_index=True)
    size, place, none = size[first], place[first], np.zeros(0, np.int64)
    if len(key) > MANY:
        middle = np.argsort(size, kind="stable")[np.linspace(0, len(key) - 1, STARS).astype(int)]
        a, b = np.repeat(middle, len(key)), np.tile(np.arange(len(key)), STARS)
        ok = (a != b) & _may_link(size[a], size[b], place[a], place[b])
        a, b, more = a[ok], b[ok], np.arange(len(key))
    else:
        a, b = np.triu_indices(len(key), 1)
        ok = _may_link(size[a], size[b], place[a], place[b])
        a, b, more = a[ok], b[ok], none
    left, right = np.minimum(key[a], key[b]), np.maximum(key[a], key[b])
    pad, gap = np.zeros(len(left), np.int64), np.zeros(len(more), np.int64)
    return [np.append(left, key[more]), np.append(right, gap), np.append(pad, np.full(len(more), token[0])), np.append(pad, size[more]), np.append(pad, place[more]), np.append(np.zeros(len(left), bool), np.ones(len(more), bool))]


def _cell(rows: list) -> list[np.ndarray]:
    """One cell of a large group: pairs of different components between its two sides that counts and places allow."""
    _, ci, cj, right, key, size, place, root, counts = rows
    flat = np.frombuffer(b"".join(counts.to_pylist()), np.uint16).reshape(len(key), 256).astype(np.int64)
    right, alone = right.astype(bool), ci[0] == cj[0]
    b, out = np.nonzero(~right if alone else right)[0], []
    for a in np.nonzero(~right)[0].tolist():
        to = b[(root[b] != root[a]) & _may_link(size[a], size[b], place[a], place[b])]
        to = to[key[to] > key[a]] if alone else to
        if len(to):
            to = to[_enough(flat[a], flat[to], size[a], size[to])]
            out.append(np.stack([np.minimum(key[a], key[to]), np.maximum(key[a], key[to])]))
    return list(np.concatenate(out, axis=1)) if out else [np.zeros(0, np.int64)] * 2


def _enough(x: np.ndarray, y: np.ndarray, n: np.ndarray, m: np.ndarray) -> np.ndarray:
    """Whether sets of n and m shingles with these counts can be alike; a full count bounds nothing."""
    return (np.minimum(x, y).sum(-1) >= LIKE / (1 + LIKE) * (n + m) - 1e-9) | (np.maximum(x, y).max(-1) >= FULL)


def _counted(pairs: DataFrame, prints: DataFrame) -> DataFrame:
    """The pairs whose counts allow the similarity."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 2000):
                part = batch.slice(at, 2000)
                x, y = (np.frombuffer(b"".join(part.column(k).to_pylist()), np.uint16).reshape(-1, 256).astype(np.int64) for k in (4, 5))
                ok = _enough(x, y, part.column(2).to_numpy(), part.column(3).to_numpy())
                yield pa.RecordBatch.from_arrays(part.columns[:2], names=["left_id", "right_id"]).filter(pa.array(ok))

    side = lambda k, n, c: prints.select(F.col("key").alias(k), F.col("size").alias(n), F.col("counts").alias(c))
    both = pairs.join(side("left_id", "n", "x"), "left_id").join(side("right_id", "m", "y"), "right_id")
    return both.select("left_id", "right_id", "n", "m", "x", "y").mapInArrow(run, "left_id bigint, right_id bigint")


def _verified(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """The pairs whose shingle sets have a similarity of ``LIKE`` or more."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            keep = []
            for a, b in zip(batch.column(2), batch.column(3), strict=True):
                x, y = np.frombuffer(a.as_buffer(), np.uint64), np.frombuffer(b.as_buffer(), np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                keep.append(both >= LIKE * (len(x) + len(y) - both))
            yield pa.RecordBatch.from_arrays(batch.columns[:2], names=["left_id", "right_id"]).filter(pa.array(keep, pa.bool_()))

    a, b = sets.select(F.col("key").alias("left_id"), F.col("h").alias("a")), sets.select(F.col("key").alias("right_id"), F.col("h").alias("b"))
    return pairs.join(a, "left_id").join(b, "right_id").select("left_id", "right_id", "a", "b").mapInArrow(run, "left_id bigint, right_id bigint")


def _sets(docs: DataFrame, found: DataFrame, keys: DataFrame) -> DataFrame:
    """``(key, h)`` of ``keys``, from one document each; documents without an id are all read again."""
    ids = found.join(keys, "key", "left_semi").groupBy("key").agg(F.min("doc_id").alias("doc_id")).select("doc_id").where("doc_id is not null").distinct()
    some = docs.select("doc_id", "text")
    some = some.join(ids, "doc_id", "left_semi").unionByName(some.where("doc_id is null"))

    def one(doc_id, text: bytes) -> tuple:
        h = shingle_set(text)
        return key_of(h), h.tobytes()

    read = map_rows(some.select("doc_id", as_bytes().alias("t")), one, "key bigint, h binary", None, 200)
    return read.join(keys, "key", "left_semi").groupBy("key").agg(F.first("h").alias("h"))


def similar(docs: DataFrame) -> tuple[DataFrame, DataFrame]:
    """``docs(doc_id, text)`` -> (``(key, root, component_id)``, ``(doc_id, key)``): shingle sets with the least doc_id that links of ``LIKE`` or more reach from them, and the set of every row.

    Exact: every pair of different sets as alike as ``LIKE`` is verified, or both are of one component by verified links already.
    A null id is the least only where a component has no other.
    """
    scratch = Scratch(docs.sparkSession, "similar")
    found = scratch.save(shingled(docs))
    prints = scratch.save(found.where("prefix is not null").dropDuplicates(["key"]).select("key", "size", "fp", "counts"))
    rows = found.select("key", "size", F.posexplode("prefix").alias("place", "token")).select("token", "key", "size", F.col("place").cast("bigint").alias("place"))
    laid = rows.repartition("token").sortWithinPartitions("token")
    names, kinds = ["left_id", "right_id", "token", "size", "place", "open"], [pa.int64()] * 5 + [pa.bool_()]
    met = scratch.save(laid.mapInArrow(lambda it: _groups(it, 1, _meet, names, kinds), "left_id bigint, right_id bigint, token bigint, size bigint, place bigint, open boolean"))

    by_fp = scratch.save(prints.groupBy("fp").agg(F.min("key").alias("key")))
    one = lambda fp, key: by_fp.select(F.col("fp").alias(fp), F.col("key").alias(key))
    near = links(by_fp.select("fp")).toDF("a", "b").join(one("a", "x"), "a").join(one("b", "y"), "b").select("x", "y")
    near = near.unionByName(prints.join(one("fp", "x"), "fp").select("x", F.col("key").alias("y")).where("x <> y"))
    near = near.select(F.least("x", "y").alias("left_id"), F.greatest("x", "y").alias("right_id"))
    near = near.unionByName(met.where("not open").select("left_id", "right_id")).distinct()

    def checked(pairs: DataFrame) -> DataFrame:
        pairs = scratch.save(_counted(pairs, prints))
        keys = scratch.save(pairs.select(F.explode(F.array("left_id", "right_id")).alias("key")).distinct())
        return scratch.save(_verified(pairs, scratch.save(_sets(docs, found, keys))))

    linked = checked(near)
    forest = star_forest(linked).select(F.col("u").alias("key"), F.col("v").alias("root"))
    if not met.where("open").isEmpty():
        linked = linked.unionByName(checked(_rest(met.where("open"), forest, prints, scratch)))
        forest = star_forest(linked).select(F.col("u").alias("key"), F.col("v").alias("root"))
    rooted = found.groupBy("key").agg(F.min("doc_id").alias("first_id")).join(forest, "key", "left").withColumn("root", F.coalesce("root", "key"))
    least = rooted.groupBy("root").agg(F.min("first_id").alias("component_id"))
    return rooted.join(least, "root").select("key", "root", "component_id"), found.select("doc_id", "key")


def _rest(members: DataFrame, forest: DataFrame, prints: DataFrame, scratch: Scratch) -> DataFrame:
    """Members of large groups -> the pairs between different components that places and counts allow; a group is cut into a grid of cells."""
    rows = members.select(F.col("left_id").alias("key"), "token", "size", "place").join(forest, "key", "left").withColumn("root", F.coalesce("root", "key"))
    rows = scratch.save(rows)
    sizes = rows.groupBy("token").agg(F.count(F.lit(1)).alias("n"), F.min("root").alias("a"), F.max("root").alias("b")).where("a <> b")
    rows = rows.join(sizes.select("token", F.ceil(F.col("n") / GRID).cast("int").alias("n")), "token").join(prints.select("key", "counts"), "key")
    own = F.pmod(F.xxhash64("key"), F.col("n")).cast("int")
    other = F.explode(F.sequence(F.lit(0), F.col("n") - 1)).alias("o")
    rows = rows.select("token", own.alias("c"), other, "key", "size", "place", "root", "counts")
    cells = rows.select("token", F.least("c", "o").alias("ci"), F.greatest("c", "o").alias("cj"), (F.col("c") > F.col("o")).alias("right"), "key", "size", "place", "root", "counts")
    laid = cells.repartition("token", "ci", "cj").sortWithinPartitions("token", "ci", "cj")
    return laid.mapInArrow(lambda it: _groups(it, 3, _cell, ["left_id", "right_id"], [pa.int64()] * 2), "left_id bigint, right_id bigint").distinct()


def keep_one_similar(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay when one document of each component of ``similar`` is kept: the one with the least id.

    Of several rows with that id one is kept, by the hash of its text. Rows with a null id go where their
    component has an id; where it has none, one is kept for the component. Columns stay.
    """
    columns = [F.col(c) for c in docs.columns]
    scratch = Scratch(docs.sparkSession, "similar")
    parts = scratch.save(similar(docs)[0])
    first = parts.select(F.col("component_id").alias("doc_id")).where("doc_id is not null").distinct()
    row = lambda df, key: df.groupBy(key).agg(F.min_by(F.struct(*columns), F.xxhash64("text")).alias("_row")).select("_row.*")
    named = row(docs.join(first, "doc_id", "left_semi"), "doc_id")
    at = docs.columns.index("text")
    schema = StructType([*docs.schema.fields, StructField("_key", LongType())])

    def keyed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            key = [key_of(shingle_set(t or b"")) for t in b.column(at).cast(pa.binary()).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(key, pa.int64())], names=[*b.schema.names, "_key"])

    alone = parts.where("component_id is null").select(F.col("key").alias("_key"), "root")
    nameless = docs.where("doc_id is null").mapInArrow(keyed, schema).join(alone, "_key")
    return named.unionByName(row(nameless, "root"))


def near_duplicates(docs: DataFrame, width: int = 3, threshold: int = THRESHOLD) -> DataFrame:
    """``docs(doc_id, text)`` -> ``(doc_id, fingerprint, component_id)``, one row for each row of ``docs``.

    ``component_id`` is the least doc_id that links of ``threshold`` or fewer bits reach. Null text: no
    words, fingerprint zero. A null doc_id is the least only where a component has no other. Repeated
    rows stay, each with its component. Empty input: empty output. Other columns are ignored.
    """
    prints = Scratch(docs.sparkSession, "simhash").save(fingerprints(docs.select("doc_id", "text"), width))
    shown = F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint")
    return prints.join(classes(prints, threshold), "fp").select("doc_id", shown, "component_id")


def keep_one(docs: DataFrame, width: int = 3, threshold: int = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` that stay when one document of each component is kept: the one with the least id.

    Of several rows with that id one is kept, by the hash of its text. Rows with a null id go where their
    component has an id; where it has none, one is kept for each fingerprint. Columns stay.
    """
    columns = [F.col(c) for c in docs.columns]
    scratch = Scratch(docs.sparkSession, "simhash")
    prints = scratch.save(fingerprints(docs.select("doc_id", "text"), width))
    found = scratch.save(classes(prints, threshold))
    first = found.select(F.col("component_id").alias("doc_id")).where("doc_id is not null").distinct()
    row = lambda df, key: df.groupBy(key).agg(F.min_by(F.struct(*columns), F.xxhash64("text")).alias("_row")).select("_row.*")
    named = row(docs.join(first, "doc_id", "left_semi"), "doc_id")
    at = docs.columns.index("text")
    schema = StructType([*docs.schema.fields, StructField("_fp", LongType())])

    def printed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            fp = [fingerprint(t or b"", width) for t in b.column(at).cast(pa.binary()).to_pylist()]
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(fp, pa.int64())], names=[*b.schema.names, "_fp"])

    nameless = docs.where("doc_id is null").mapInArrow(printed, schema).join(found.where("component_id is null").select(F.col("fp").alias("_fp")), "_fp", "left_semi")
    return named.unionByName(row(nameless, "_fp"))
