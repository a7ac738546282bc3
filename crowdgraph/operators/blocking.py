"""Candidate pairs for large record sets: only these are ever asked about."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crowdgraph.plans.materialize import Scratch
from crowdgraph.sources.records import NORMAL, plane_side

#: Records on either side of one cell of a large block.
CELL = 1000


def normal_key(text: Column) -> Column:
    """Lower case, everything but letters and digits one space, trimmed."""
    return F.trim(F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), NORMAL, " "))


def block_pairs(records: DataFrame, key: Column, single: bool = False) -> DataFrame:
    """All pairs of records with one key. A block over ``CELL`` records is cut into a grid of cells, so no task holds it whole.

    ``single``: each record has one key, so no pair comes twice and none is compared with the others.
    """
    k = records.select("record_id", key.alias("k")).where("k is not null").distinct()
    size = k.groupBy("k").agg(F.ceil(F.count(F.lit(1)) / CELL).cast("int").alias("n"))
    k = k.join(size, "k").withColumn("own", F.pmod(F.xxhash64("record_id"), "n").cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("n") - 1)))
    a = k.select("k", F.col("own").alias("i"), F.col("other").alias("j"), F.col("record_id").alias("left_id"))
    b = k.select("k", F.col("other").alias("i"), F.col("own").alias("j"), F.col("record_id").alias("right_id"))
    pairs = a.join(b, ["k", "i", "j"]).where("left_id < right_id").select("left_id", "right_id")
    return pairs if single else pairs.distinct()


def block_links(records: DataFrame, key: Column) -> DataFrame:
    """``(record_id, class_id, n_links)``: what ``block_pairs`` pairs, without the pairs: the least record of the key, and the other records with it."""
    k = records.select("record_id", key.alias("k")).where("k is not null").distinct()
    size = k.groupBy("k").agg(F.min("record_id").alias("class_id"), (F.count(F.lit(1)) - 1).alias("n_links"))
    return k.join(size, "k").select("record_id", "class_id", "n_links")


def tokens(text: Column) -> Column:
    return F.array_distinct(F.filter(F.split(normal_key(text), " "), lambda t: t != ""))


def token_jaccard(records: DataFrame, pairs: DataFrame) -> DataFrame:
    """Jaccard similarity of the words of each candidate pair."""
    t = records.select("record_id", tokens(F.col("payload").cast("string")).alias("t"))
    j = pairs.join(t.select(F.col("record_id").alias("left_id"), F.col("t").alias("a")), "left_id").join(t.select(F.col("record_id").alias("right_id"), F.col("t").alias("b")), "right_id")
    n = F.size(F.array_intersect("a", "b"))
    return j.select("left_id", "right_id", F.when(F.size("a") + F.size("b") > 0, n / (F.size("a") + F.size("b") - n)).otherwise(1.0).alias("jaccard"))


def minhash_pairs(records: DataFrame, bands: int = 8, rows: int = 4) -> DataFrame:
    """Candidates that share a band of minima of hashed words; a row's minima come from its own words only.

    Records with the same words are banded as one, their least, and take its place in every pair.
    """
    member, pairs = _minhash(records, bands, rows)
    p, q = member.toDF("p", "u"), member.toDF("q", "v")
    across = pairs.toDF("p", "q").join(p, "p").join(q, "q").where("u <> v").select(F.least("u", "v").alias("left_id"), F.greatest("u", "v").alias("right_id"))
    return across.unionByName(block_pairs(member, F.col("kind"))).distinct()


def minhash_links(records: DataFrame, bands: int = 8, rows: int = 4) -> DataFrame:
    """``(kind, left_id, right_id)``: what ``minhash_pairs`` pairs, copies not expanded.

    "link": the least records of two different sets of words that share a band, so all records of either meet;
    "member": the least record of a set of words with each record that has these words, itself included.
    """
    member, pairs = _minhash(records, bands, rows)
    links = pairs.select(F.lit("link").alias("kind"), "left_id", "right_id")
    return links.unionByName(member.select(F.lit("member").alias("kind"), F.col("kind").alias("left_id"), F.col("record_id").alias("right_id")))


def _minhash(records: DataFrame, bands: int, rows: int) -> tuple[DataFrame, DataFrame]:
    """(``(kind, record_id)``, pairs of kinds that share a band): a kind is the least record of a set of words."""
    t = records.select("record_id", tokens(F.col("payload").cast("string")).alias("t")).where("size(t) > 0")
    low = lambda k: F.array_min(F.transform("t", lambda w: F.xxhash64(F.lit(k), w)))
    band = lambda b: F.struct(F.lit(b).alias("b"), F.xxhash64(*[low(b * rows + r) for r in range(rows)]).alias("h"))
    t = t.withColumn("t", F.array_sort("t"))
    kinds = t.groupBy("t").agg(F.min("record_id").alias("record_id"))
    keyed = kinds.select("record_id", F.explode(F.array(*[band(b) for b in range(bands)])).alias("x"))
    pairs = block_pairs(keyed.select("record_id", "x"), F.struct("x.b", "x.h"))
    return t.join(kinds.withColumnRenamed("record_id", "kind"), "t").select("kind", "record_id").distinct(), pairs


def cosine(a: Column, b: Column) -> Column:
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda u, v: u.cast("double") * v.cast("double")), F.lit(0.0), lambda s, v: s + v)
    return dot(a, b) / F.sqrt(dot(a, a) * dot(b, b))


def vector_cosine(records: DataFrame, pairs: DataFrame) -> DataFrame:
    v = records.select("record_id", "payload")
    j = pairs.join(v.select(F.col("record_id").alias("left_id"), F.col("payload").alias("a")), "left_id").join(v.select(F.col("record_id").alias("right_id"), F.col("payload").alias("b")), "right_id")
    return j.select("left_id", "right_id", cosine(F.col("a"), F.col("b")).alias("cosine"))


def plane_pairs(records: DataFrame, dim: int, tables: int = 4, bits: int = 8) -> DataFrame:
    """Candidates on one side of all ``bits`` random planes of a table; planes are signs from a hash."""
    code = lambda t: F.struct(F.lit(t).alias("t"), F.concat(*[plane_side(F.col("payload"), t, b, dim) for b in range(bits)]).alias("c"))
    keyed = records.select("record_id", F.explode(F.array(*[code(t) for t in range(tables)])).alias("x"))
    return block_pairs(keyed, F.struct("x.t", "x.c"))


def plane_links(records: DataFrame, dim: int, tables: int = 4, bits: int = 8) -> DataFrame:
    """``(record_id, class_id, n_links)``: what ``plane_pairs`` pairs, counted without the pairs.

    A class has one side of every plane, so its records have the same links; ``n_links`` counts the other records that share
    a table's code, those that share several once: records are counted for each set of tables, and sets of an odd number
    of tables add what those of an even number take away. Up to seven tables of eight bits fit into a key.
    """
    if tables * (bits + 1) > 63:
        raise ValueError("codes and the set of tables must fit into 63 bits")
    code = F.conv(F.concat(*[plane_side(F.col("payload"), t, b, dim) for t in range(tables) for b in range(bits)]), 2, 10).cast("bigint")
    own = Scratch(records.sparkSession, "planes").save(records.select("record_id", code.alias("code")).distinct())
    kinds = own.groupBy("code").agg(F.min("record_id").alias("class_id"), F.count(F.lit(1)).alias("n"))
    held = lambda s: sum(((1 << bits) - 1) << bits * (tables - 1 - t) for t in range(tables) if s >> t & 1)
    sets = F.array(*[F.struct(F.lit(1 if bin(s).count("1") % 2 else -1).alias("sign"), F.col("code").bitwiseAND(F.lit(held(s))).bitwiseOR(F.lit(s << tables * bits)).alias("key")) for s in range(1, 1 << tables)])
    rows = kinds.select("code", "n", F.explode(sets).alias("x")).select("code", "n", "x.sign", "x.key")
    met = rows.groupBy("key").agg(F.sum("n").alias("met"))
    links = rows.join(met, "key").groupBy("code").agg((F.sum(F.col("sign") * F.col("met")) - 1).alias("n_links"))
    return own.join(kinds.select("code", "class_id").join(links, "code"), "code").select("record_id", "class_id", "n_links")


def edit_distance(records: DataFrame, pairs: DataFrame) -> DataFrame:
    t = records.select("record_id", F.col("payload").cast("string").alias("s"))
    j = pairs.join(t.select(F.col("record_id").alias("left_id"), F.col("s").alias("a")), "left_id").join(t.select(F.col("record_id").alias("right_id"), F.col("s").alias("b")), "right_id")
    return j.select("left_id", "right_id", F.levenshtein("a", "b").alias("distance"), (F.soundex("a") == F.soundex("b")).alias("sounds_alike"))
