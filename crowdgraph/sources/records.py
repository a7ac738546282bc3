"""Record sets and fixtures: ``records(record_id, payload, truth)`` from any table."""

from __future__ import annotations

import math
import zlib

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

NORMAL = r"[^a-z0-9]+"


def as_records(df: DataFrame, id_col: str, payload_cols: list[str] | None = None, truth: Column | None = None) -> DataFrame:
    """Any table as a record set. Ids that aren't integers are named by their 64-bit hash."""
    kind = df.schema[id_col].dataType.typeName()
    payload = F.struct(*payload_cols) if payload_cols and len(payload_cols) > 1 else F.col(payload_cols[0]) if payload_cols else F.lit(None).cast("string")
    truth = (truth if truth is not None else F.lit(None)).cast("string")
    if kind in ("long", "integer", "short", "byte"):
        return df.select(F.col(id_col).cast("bigint").alias("record_id"), payload.alias("payload"), truth.alias("truth"))
    numbered = df.select(F.col(id_col).alias("_id")).distinct().select("_id", F.xxhash64("_id").alias("record_id"))
    return df.join(numbered, df[id_col].eqNullSafe(numbered["_id"])).select("record_id", payload.alias("payload"), truth.alias("truth"))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def people(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "customer")
    return as_records(c, "c_custkey", ["c_name"], F.concat_ws("|", F.col("c_nationkey").cast("string"), "c_mktsegment"))


def vendors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_records(table(spark, sf_dir, "supplier"), "s_suppkey", ["s_name"], F.col("s_nationkey"))


def dozen(spark: SparkSession, sf_dir: str | None = None) -> DataFrame:
    """Twelve records of four entities of 2, 3, 4 and 3, small enough to enumerate all worlds."""
    return spark.sql("SELECT id AS record_id, concat('r', id) AS payload, CASE WHEN id < 2 THEN 'a' WHEN id < 5 THEN 'b' WHEN id < 9 THEN 'c' ELSE 'd' END AS truth FROM range(12)")


def shots(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_records(table(spark, sf_dir, "embeddings"), "vec_id", ["embedding"], F.col("label"))


def texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    d = table(spark, sf_dir, "documents")
    return as_records(d, "doc_id", ["text"], F.md5(F.regexp_replace(F.lower("text"), NORMAL, " ")))


def turns(spark: SparkSession, sf_dir: str) -> DataFrame:
    c = table(spark, sf_dir, "conversations").withColumn("id", F.col("conv_id") * 100 + F.col("turn"))
    return as_records(c, "id", ["text"], F.col("conv_id"))


def host(url: Column) -> Column:
    """Host of a URL without the front parts that name the same site."""
    return F.regexp_replace(F.lower(F.regexp_extract(url, r"^[a-zA-Z]+://([^/:?#]+)", 1)), r"^(www|m|blog)\.", "")


def hosts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_records(table(spark, sf_dir, "pages"), "page_id", ["url"], host(F.col("url")))


def goods(spark: SparkSession, sf_dir: str) -> DataFrame:
    return as_records(table(spark, sf_dir, "part"), "p_partkey", ["p_name"], F.concat_ws("|", "p_name", "p_brand"))


def toy_edges(spark: SparkSession) -> DataFrame:
    """The worked example: four records, four answered edges."""
    rows = "VALUES (1L,2L,0.9D),(2L,3L,0.8D),(1L,4L,0.2D),(2L,4L,0.6D) AS t(left_id,right_id,p)"
    return spark.sql(f"SELECT left_id, right_id, 0L AS yes, 0L AS total, p AS ratio, p, ln(p/(1-p)) AS log_odds FROM {rows}")


def toy_fours(recs: DataFrame) -> DataFrame:
    """The edges of the worked example among every four records whose ids follow each other from a multiple of four; absent records have none."""
    spark = recs.sparkSession
    links = spark.sql("SELECT * FROM VALUES (0L,1L,0.9D),(1L,2L,0.8D),(0L,3L,0.2D),(1L,3L,0.6D) AS t(x,y,p)")
    ids = recs.select("record_id", F.floor(F.col("record_id") / 4).alias("four"), (F.col("record_id") % 4).alias("at"))
    a, b = ids.toDF("left_id", "four", "x"), ids.toDF("right_id", "four", "y")
    e = a.join(F.broadcast(links), "x").join(b, ["four", "y"])
    return e.select("left_id", "right_id", F.lit(0).cast("bigint").alias("yes"), F.lit(0).cast("bigint").alias("total"), F.col("p").alias("ratio"), "p", F.ln(F.col("p") / (1 - F.col("p"))).alias("log_odds"))


def toy_records(spark: SparkSession) -> DataFrame:
    return spark.sql("SELECT * FROM VALUES (1L,'A','abc'),(2L,'B','abc'),(3L,'C','abc'),(4L,'D','d') AS t(record_id,payload,truth)")


def toy_assignment(spark: SparkSession) -> DataFrame:
    return spark.sql("SELECT * FROM VALUES (1L,1L),(2L,1L),(3L,1L),(4L,4L) AS t(record_id,cluster_id)")


FIXTURES = {"people": people, "vendors": vendors, "dozen": dozen, "shots": shots, "texts": texts, "turns": turns, "hosts": hosts, "goods": goods}
#: Records that random planes leave in a block of vectors, about.
BLOCK = 500


def blocks(spark: SparkSession, sf_dir: str, fixture: str) -> DataFrame:
    """``(record_id, block)``: only pairs of one block are ever asked about, so that the pairs of a large set need not be listed.

    People meet within their nation, turns within a hundred consecutive conversations, pages within their domain,
    vectors on one side of so many random planes that blocks hold about ``BLOCK`` of them; other sets are one block.
    """
    if fixture == "people":
        return table(spark, sf_dir, "customer").select(F.col("c_custkey").cast("bigint").alias("record_id"), F.col("c_nationkey").cast("string").alias("block"))
    if fixture == "turns":
        c = table(spark, sf_dir, "conversations")
        return c.select((F.col("conv_id") * 100 + F.col("turn")).alias("record_id"), F.floor(F.col("conv_id") / 100).cast("string").alias("block"))
    if fixture == "hosts":
        return table(spark, sf_dir, "pages").select(F.col("page_id").alias("record_id"), F.substring_index(host(F.col("url")), ".", -2).alias("block"))
    recs = FIXTURES[fixture](spark, sf_dir)
    planes = max(0, math.ceil(math.log2(max(1, recs.count()) / BLOCK))) if fixture == "shots" else 0
    if not planes:
        return recs.select("record_id", F.lit("all").alias("block"))
    return recs.select("record_id", F.concat(*[plane_side(F.col("payload"), 0, b, 64) for b in range(planes)]).alias("block"))


def plane_side(vector: Column, t: int, b: int, dim: int) -> Column:
    """"1" or "0": the side of a random plane, whose signs are a hash of table, plane and place."""
    sign = F.array(*[F.lit(1.0 if zlib.crc32(f"{t},{b},{i}".encode()) & 1 else -1.0) for i in range(dim)])
    dot = F.aggregate(F.zip_with(vector, sign, lambda u, v: u.cast("double") * v), F.lit(0.0), lambda s, x: s + x)
    return F.when(dot >= 0, F.lit("1")).otherwise(F.lit("0"))
