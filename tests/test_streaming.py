from pyspark.sql import functions as F

from crowdgraph import sql
from crowdgraph.operators import cluster, graph
from crowdgraph.sources import market, records
from crowdgraph.streaming import votes as S


def write_votes(spark, path, late=False):
    rows = spark.range(120).select((F.col("id") % 5).alias("left_id"), (F.col("id") % 5 + 5).alias("right_id"), (F.col("id") % 8).alias("worker_id"), (F.col("id") % 3 == 0).alias("is_match"), F.timestamp_seconds(F.col("id") * 60 + 1_600_000_000).alias("answered_at"))
    for k in range(4):
        rows.where(F.floor(F.col("answered_at").cast("long") / 60) % 4 == k).coalesce(1).write.mode("append").parquet(path)
    return rows


def run(df, mode, name):
    q = df.writeStream.format("memory").queryName(name).outputMode(mode).trigger(availableNow=True).start()
    q.awaitTermination()
    return df.sparkSession.table(name)


def test_stream_tally_equals_batch_and_increments(spark, tmp_path):
    path = str(tmp_path / "votes")
    rows = write_votes(spark, path)
    want = sorted(map(tuple, graph.tally_votes(rows).select("left_id", "right_id", "yes", "total").collect()))
    out = run(S.running_edges(S.read_votes(spark, path)), "complete", "tally")
    assert sorted(map(tuple, out.select("left_id", "right_id", "yes", "total").collect())) == want
    step = S.IncrementalEdges(spark, str(tmp_path / "edges"))
    S.rounds(S.read_votes(spark, path), step, str(tmp_path / "cp")).awaitTermination()
    assert sorted(map(tuple, step.edges().select("left_id", "right_id", "yes", "total").collect())) == want


def test_windows_joins_and_dedupe(spark, tmp_path):
    path = str(tmp_path / "votes")
    rows = write_votes(spark, path)
    rows.limit(10).coalesce(1).write.mode("append").parquet(path)
    once = run(S.once_each(S.read_votes(spark, path), "10 days"), "append", "once")
    assert once.count() == rows.select("left_id", "right_id", "worker_id").distinct().count()
    rate = run(S.windowed_rate(S.read_votes(spark, path, 10)), "complete", "rate")
    assert rate.agg(F.sum("votes")).first()[0] == 130
    tasks = spark.createDataFrame([(1, 6)], "left_id bigint, right_id bigint")
    assert run(S.with_tasks(S.read_votes(spark, path), tasks), "append", "asked").select("left_id").distinct().count() == 1


def test_market_source(spark):
    market.register(spark)
    batch = spark.read.format("crowd_market").option("pairs", 60).load()
    stream = spark.readStream.format("crowd_market").option("pairs", 60).option("step", 20).load()
    q = stream.writeStream.format("memory").queryName("market").start()
    q.processAllAvailable()
    q.stop()
    assert sorted(map(tuple, spark.table("market").collect())) == sorted(map(tuple, batch.collect())) and batch.count() == 300


def test_sql_surface(spark):
    e = records.toy_edges(spark)
    sql.register(spark, edges=e)
    assert [tuple(r) for r in spark.sql("SELECT * FROM decode_pair(7)").collect()] == [(1, 4)]
    assert abs(spark.sql("SELECT cluster_connectivity(left_id, right_id, p) AS c FROM edges WHERE p > 0.7").first().c - 0.72) < 1e-9
    got = spark.sql("SELECT * FROM greedy_cluster(TABLE(SELECT 1 AS component, left_id, right_id, log_odds FROM edges) PARTITION BY component)")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, cluster.cluster_scc(e, records.toy_records(spark)).collect()))
    both = spark.sql("SELECT logistic(log_odds) AS a, p FROM edges").collect()
    assert all(abs(r.a - r.p) < 1e-9 for r in both)
