"""The surrounding operators a user of the methods needs, one query each, with SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from crowdgraph.catalog import base_sql, parts, r6
from crowdgraph.operators import blocking
from crowdgraph.sources.records import host, table

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str) -> Callable:
    def add(f: Callable) -> Callable:
        QUERIES[name], ORACLES[name] = f, sql
        return f

    return add


def edges_of(spark: SparkSession, d: str) -> DataFrame:
    return parts(spark, d)[2]


def votes_of(spark: SparkSession, d: str) -> DataFrame:
    return parts(spark, d)[1]


def assigned(spark: SparkSession, d: str) -> DataFrame:
    return parts(spark, d)[3]


V, E = base_sql(), base_sql()


@query("scan_parquet", "SELECT s_suppkey, s_nationkey FROM supplier")
def _(spark, d):
    return table(spark, d, "supplier").select("s_suppkey", "s_nationkey")


@query("scan_toy4", "SELECT * FROM (VALUES (1::BIGINT, 2::BIGINT, 0.9::DOUBLE), (2, 3, 0.8), (1, 4, 0.2), (2, 4, 0.6)) t(left_id, right_id, p)")
def _(spark, d):
    from crowdgraph.sources.records import toy_edges

    return toy_edges(spark).select("left_id", "right_id", "p")


@query("project_pairs", E + "SELECT left_id + right_id AS both_ids, round(p * 100, 4) AS percent FROM edges")
def _(spark, d):
    return edges_of(spark, d).select((F.col("left_id") + F.col("right_id")).alias("both_ids"), F.round(F.col("p") * 100, 4).alias("percent"))


@query("project_canonical", "SELECT least(l_partkey, l_suppkey) AS left_id, greatest(l_partkey, l_suppkey) AS right_id FROM lineitem WHERE l_partkey <> l_suppkey")
def _(spark, d):
    from crowdgraph.operators.questions import canonical

    return canonical(table(spark, d, "lineitem"), "l_partkey", "l_suppkey")


@query("filter_edges", E + "SELECT left_id, right_id, yes FROM edges WHERE p > 0.5 AND yes BETWEEN 6 AND 10 AND total IN (10, 9)")
def _(spark, d):
    return edges_of(spark, d).where((F.col("p") > 0.5) & F.col("yes").between(6, 10) & F.col("total").isin(10, 9)).select("left_id", "right_id", "yes")


@query("filter_null_truth", "SELECT d.doc_id, toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id WHERE toxic IS NULL OR toxic IS NOT DISTINCT FROM 1")
def _(spark, d):
    return table(spark, d, "documents").select("doc_id").join(table(spark, d, "labels").select("doc_id", "toxic"), "doc_id", "left").where(F.col("toxic").isNull() | F.col("toxic").eqNullSafe(1))


@query("filter_text", "SELECT doc_id FROM documents WHERE text LIKE '%token%' OR regexp_matches(text, '[0-9]{6,}')")
def _(spark, d):
    return table(spark, d, "documents").where(F.col("text").like("%token%") | F.col("text").rlike("[0-9]{6,}")).select("doc_id")


@query("join_broadcast_truth", "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")
def _(spark, d):
    return table(spark, d, "supplier").join(F.broadcast(table(spark, d, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).select("s_suppkey", "n_name")


@query("join_edges_assignment", E + "SELECT left_id, right_id, cluster_id FROM edges JOIN assignment ON left_id = record_id")
def _(spark, d):
    return edges_of(spark, d).join(assigned(spark, d).hint("merge"), F.col("left_id") == F.col("record_id")).select("left_id", "right_id", "cluster_id")


@query("join_left_isolated", E + "SELECT record_id, count(left_id) AS n FROM records LEFT JOIN edges ON record_id = left_id GROUP BY 1")
def _(spark, d):
    recs, _, e, _ = parts(spark, d)
    return recs.join(e, recs.record_id == e.left_id, "left").groupBy("record_id").agg(F.count("left_id").alias("n"))


@query("join_full_partition", E + "SELECT coalesce(a.record_id, e.left_id) AS id, cluster_id, e.n FROM (SELECT * FROM assignment WHERE record_id > 10) a FULL JOIN (SELECT left_id, count(*) AS n FROM edges GROUP BY 1) e ON a.record_id = e.left_id")
def _(spark, d):
    a = assigned(spark, d).where("record_id > 10")
    e = edges_of(spark, d).groupBy("left_id").agg(F.count(F.lit(1)).alias("n"))
    return a.join(e, a.record_id == e.left_id, "full").select(F.coalesce("record_id", "left_id").alias("id"), "cluster_id", "n")


@query("semi_answered", E + "SELECT record_id FROM records WHERE record_id IN (SELECT left_id FROM edges)")
def _(spark, d):
    recs, _, e, _ = parts(spark, d)
    return recs.join(e.select(F.col("left_id").alias("record_id")), "record_id", "left_semi").select("record_id")


@query("join_interval_round", "WITH r AS (SELECT min(ts) AS lo FROM events), w AS (SELECT range AS k, lo + to_hours(range * 24) AS a, lo + to_hours((range + 1) * 24) AS b FROM r, range(400)) SELECT k, count(*) AS n FROM events JOIN w ON ts >= a AND ts < b GROUP BY 1")
def _(spark, d):
    e = table(spark, d, "events").select(F.col("ts").cast("timestamp_ntz").alias("ts"))
    lo = e.agg(F.min("ts").alias("lo"))
    w = spark.range(400).withColumnRenamed("id", "k").crossJoin(lo).select("k", F.expr("lo + make_dt_interval(0, cast(k * 24 as int))").alias("a"), F.expr("lo + make_dt_interval(0, cast((k + 1) * 24 as int))").alias("b"))
    return e.join(F.broadcast(w), (F.col("ts") >= F.col("a")) & (F.col("ts") < F.col("b"))).groupBy("k").agg(F.count(F.lit(1)).alias("n"))


@query("asof_edge_version", "SELECT a.event_id, (SELECT arg_max(b.value, (b.ts, b.event_id)) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'purchase' AND b.ts <= a.ts) AS last_value FROM events a WHERE a.event_type = 'click'")
def _(spark, d):
    e = table(spark, d, "events")
    w = Window.partitionBy("user_id").orderBy("ts", F.col("event_type") != "purchase", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    out = e.withColumn("last_value", F.last(F.when(F.col("event_type") == "purchase", F.col("value")), ignorenulls=True).over(w))
    return out.where("event_type = 'click'").select("event_id", "last_value")


@query("join_cross_summary", E + "SELECT (SELECT count(*) FROM edges) AS n_edges, (SELECT count(*) FROM records) AS n_records")
def _(spark, d):
    recs, _, e, _ = parts(spark, d)
    return e.agg(F.count(F.lit(1)).alias("n_edges")).crossJoin(recs.agg(F.count(F.lit(1)).alias("n_records")))


@query("star_entity_revenue", "SELECT r_name, c_mktsegment, round(sum(l_extendedprice * (1 - l_discount)), 2) AS revenue FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1, 2")
def _(spark, d):
    t = lambda n: table(spark, d, n)
    j = t("lineitem").join(t("orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(t("customer"), F.col("o_custkey") == F.col("c_custkey")).join(t("nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(t("region"), F.col("n_regionkey") == F.col("r_regionkey"))
    return j.groupBy("r_name", "c_mktsegment").agg(F.round(F.sum(F.col("l_extendedprice") * (1 - F.col("l_discount"))), 2).alias("revenue"))


@query("lateral_topk", "SELECT n_nationkey, t.s_suppkey FROM nation, LATERAL (SELECT s_suppkey FROM supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 2) t")
def _(spark, d):
    table(spark, d, "supplier").createOrReplaceTempView("cg_supplier")
    table(spark, d, "nation").createOrReplaceTempView("cg_nation")
    return spark.sql("SELECT n_nationkey, t.s_suppkey FROM cg_nation, LATERAL (SELECT s_suppkey FROM cg_supplier WHERE s_nationkey = n_nationkey ORDER BY s_acctbal DESC, s_suppkey LIMIT 2) t")


@query("agg_members", E + "SELECT cluster_id, array_to_string(list(record_id ORDER BY record_id), ',') AS members FROM assignment GROUP BY 1")
def _(spark, d):
    return assigned(spark, d).groupBy("cluster_id").agg(F.array_join(F.sort_array(F.collect_list("record_id")).cast("array<string>"), ",").alias("members"))


@query("agg_distinct_workers", "SELECT event_type, count(DISTINCT user_id) AS workers FROM events GROUP BY 1")
def _(spark, d):
    return table(spark, d, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("workers"))


@query("agg_product", E + "SELECT least(lc, rc) AS lo, greatest(lc, rc) AS hi, round(exp(sum(ln(p))), 8) AS product FROM sides GROUP BY 1, 2")
def _(spark, d):
    from crowdgraph.operators.cluster import sides

    _, _, e, a = parts(spark, d)
    return sides(e, a).groupBy(F.least("lc", "rc").alias("lo"), F.greatest("lc", "rc").alias("hi")).agg(F.round(F.exp(F.sum(F.ln("p"))), 8).alias("product"))


@query("agg_argext", E + "SELECT left_id, arg_max(right_id, (p, right_id)) AS best, bool_and(p > 0.01) AS all_over, bool_or(p > 0.9) AS some_sure FROM edges GROUP BY 1")
def _(spark, d):
    return edges_of(spark, d).groupBy("left_id").agg(F.max_by("right_id", F.struct("p", "right_id")).alias("best"), F.bool_and(F.col("p") > 0.01).alias("all_over"), F.bool_or(F.col("p") > 0.9).alias("some_sure"))


@query("agg_stats", "SELECT l_returnflag, round(stddev_samp(l_quantity), 6) AS spread, round(corr(l_quantity, l_extendedprice), 6) AS corr, round(quantile_cont(l_quantity, 0.5), 6) AS median FROM lineitem GROUP BY 1")
def _(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.stddev_samp("l_quantity"), 6).alias("spread"), F.round(F.corr("l_quantity", "l_extendedprice"), 6).alias("corr"), F.round(F.median("l_quantity"), 6).alias("median"))


@query("agg_label_counts", E + "SELECT count(*) FILTER (lc = rc) AS inside, count(*) FILTER (lc <> rc) AS across FROM sides")
def _(spark, d):
    from crowdgraph.operators.cluster import sides

    _, _, e, a = parts(spark, d)
    return sides(e, a).agg(F.count_if(F.col("lc") == F.col("rc")).alias("inside"), F.count_if(F.col("lc") != F.col("rc")).alias("across"))


@query("pivot_error", V + "SELECT worker_id, count(*) FILTER (is_match) AS yes, count(*) FILTER (NOT is_match) AS no FROM votes GROUP BY 1")
def _(spark, d):
    p = votes_of(spark, d).groupBy("worker_id").pivot("is_match", [True, False]).count()
    return p.select("worker_id", F.coalesce("true", F.lit(0)).cast("bigint").alias("yes"), F.coalesce("false", F.lit(0)).cast("bigint").alias("no"))


@query("unpivot_scores", E + "SELECT left_id, right_id, 'yes' AS measure, yes AS n FROM edges UNION ALL SELECT left_id, right_id, 'total', total FROM edges")
def _(spark, d):
    return edges_of(spark, d).unpivot(["left_id", "right_id"], ["yes", "total"], "measure", "n")


def grouped(kind: str) -> tuple[str, Callable]:
    sets = {"gsets": "GROUPING SETS ((l_returnflag), (l_linestatus), ())", "rollup": "ROLLUP (l_returnflag, l_linestatus)", "cube": "CUBE (l_returnflag, l_linestatus)"}[kind]
    sql = f"SELECT l_returnflag, l_linestatus, count(*) AS n, sum(l_linenumber)::BIGINT AS s FROM {{t}} GROUP BY {sets}"

    def run(spark: SparkSession, d: str) -> DataFrame:
        li = table(spark, d, "lineitem")
        if kind in ("rollup", "cube"):
            return getattr(li, kind)("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.sum("l_linenumber").alias("s"))
        li.createOrReplaceTempView("cg_lineitem")
        return spark.sql(sql.format(t="cg_lineitem").replace("::BIGINT", ""))

    return sql.format(t="lineitem"), run


for _kind in ("gsets", "rollup", "cube"):
    _sql, _run = grouped(_kind)
    query(f"{_kind}_error", _sql)(_run)


@query("having_merges", E + "SELECT least(lc, rc) AS lo, greatest(lc, rc) AS hi FROM sides WHERE lc <> rc GROUP BY 1, 2 HAVING sum(log_odds) > 0")
def _(spark, d):
    from crowdgraph.operators.cluster import merge_table

    _, _, e, a = parts(spark, d)
    return merge_table(e, a).where("s > 0").select("lo", "hi")


@query("win_rank_queue", E + "SELECT left_id, right_id, rank() OVER (PARTITION BY left_id ORDER BY yes DESC)::INT AS rk, dense_rank() OVER (PARTITION BY left_id ORDER BY yes DESC)::INT AS dr, row_number() OVER (PARTITION BY left_id ORDER BY yes DESC, right_id)::INT AS rn, ntile(3) OVER (PARTITION BY left_id ORDER BY yes DESC, right_id)::INT AS nt, round(percent_rank() OVER (PARTITION BY left_id ORDER BY yes DESC), 6) AS pr, round(cume_dist() OVER (PARTITION BY left_id ORDER BY yes DESC), 6) AS cd FROM edges")
def _(spark, d):
    w, u = Window.partitionBy("left_id").orderBy(F.desc("yes")), Window.partitionBy("left_id").orderBy(F.desc("yes"), "right_id")
    return edges_of(spark, d).select("left_id", "right_id", F.rank().over(w).alias("rk"), F.dense_rank().over(w).alias("dr"), F.row_number().over(u).alias("rn"), F.ntile(3).over(u).alias("nt"), F.round(F.percent_rank().over(w), 6).alias("pr"), F.round(F.cume_dist().over(w), 6).alias("cd"))


@query("win_lag_progress", "SELECT event_id, value - lag(value) OVER w AS step, lead(value) OVER w AS nxt, first_value(value) OVER w AS fst, nth_value(value, 2) OVER w AS snd FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(spark, d):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, d, "events").select("event_id", (F.col("value") - F.lag("value").over(w)).alias("step"), F.lead("value").over(w).alias("nxt"), F.first_value("value").over(w).alias("fst"), F.nth_value("value", 2).over(w).alias("snd"))


@query("win_running_cost", E + "SELECT left_id, right_id, sum(total) OVER (PARTITION BY left_id ORDER BY right_id ROWS UNBOUNDED PRECEDING)::BIGINT AS votes_so_far FROM edges")
def _(spark, d):
    w = Window.partitionBy("left_id").orderBy("right_id").rowsBetween(Window.unboundedPreceding, 0)
    return edges_of(spark, d).select("left_id", "right_id", F.sum("total").over(w).alias("votes_so_far"))


@query("win_range_rate", "SELECT event_id, count(*) OVER (PARTITION BY event_type ORDER BY epoch(ts)::BIGINT RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS recent FROM (SELECT event_id, event_type, ts FROM events)")
def _(spark, d):
    e = table(spark, d, "events").withColumn("s", F.round(F.unix_micros(F.col("ts").cast("timestamp")) / 1000000).cast("bigint"))
    return e.select("event_id", F.count(F.lit(1)).over(Window.partitionBy("event_type").orderBy("s").rangeBetween(-3600, 0)).alias("recent"))


@query("topk_queue", E + "SELECT left_id, right_id, yes FROM edges ORDER BY yes DESC, left_id, right_id LIMIT 25")
def _(spark, d):
    return edges_of(spark, d).orderBy(F.desc("yes"), "left_id", "right_id").limit(25).select("left_id", "right_id", "yes")


@query("topk_per_cluster", E + "SELECT left_id, right_id FROM (SELECT *, row_number() OVER (PARTITION BY left_id ORDER BY yes DESC, right_id) AS n FROM edges) WHERE n <= 2")
def _(spark, d):
    w = Window.partitionBy("left_id").orderBy(F.desc("yes"), "right_id")
    return edges_of(spark, d).withColumn("n", F.row_number().over(w)).where("n <= 2").select("left_id", "right_id")


@query("limit_offset", E + "SELECT left_id, right_id FROM edges ORDER BY left_id, right_id LIMIT 20 OFFSET 20")
def _(spark, d):
    return edges_of(spark, d).orderBy("left_id", "right_id").offset(20).limit(20).select("left_id", "right_id")


@query("set_union_votes", V + "SELECT left_id, right_id, worker_id FROM votes WHERE worker_id < 3 UNION ALL SELECT left_id, right_id, NULL FROM votes WHERE worker_id >= 8")
def _(spark, d):
    v = votes_of(spark, d)
    return v.where("worker_id < 3").select("left_id", "right_id", "worker_id").unionByName(v.where("worker_id >= 8").select("right_id", "left_id"), allowMissingColumns=True)


@query("set_except_partition", V + "SELECT left_id FROM votes EXCEPT ALL SELECT left_id FROM votes WHERE worker_id > 1")
def _(spark, d):
    v = votes_of(spark, d)
    return v.select("left_id").exceptAll(v.where("worker_id > 1").select("left_id"))


@query("set_intersect_methods", V + "SELECT left_id FROM votes INTERSECT SELECT right_id FROM votes")
def _(spark, d):
    v = votes_of(spark, d)
    return v.select("left_id").intersect(v.select("right_id"))


@query("set_distinct", V + "SELECT DISTINCT left_id, is_match FROM votes")
def _(spark, d):
    return votes_of(spark, d).select("left_id", "is_match").distinct()


@query("subq_exists", "SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l_orderkey = o_orderkey AND l_quantity > 49)")
def _(spark, d):
    table(spark, d, "orders").createOrReplaceTempView("cg_orders")
    table(spark, d, "lineitem").createOrReplaceTempView("cg_lineitem")
    return spark.sql("SELECT o_orderkey FROM cg_orders o WHERE EXISTS (SELECT 1 FROM cg_lineitem l WHERE l_orderkey = o_orderkey AND l_quantity > 49)")


@query("subq_scalar", "SELECT s_suppkey FROM supplier s WHERE s_acctbal > (SELECT avg(s_acctbal) FROM supplier t WHERE t.s_nationkey = s.s_nationkey)")
def _(spark, d):
    table(spark, d, "supplier").createOrReplaceTempView("cg_supplier")
    return spark.sql("SELECT s_suppkey FROM cg_supplier s WHERE s_acctbal > (SELECT avg(s_acctbal) FROM cg_supplier t WHERE t.s_nationkey = s.s_nationkey)")


@query("recursive_reach", base_sql(asked=200, recursive=True) + ", hop AS (SELECT left_id AS a, right_id AS b FROM edges WHERE p > 0.5), reach(a, b) AS (SELECT a, b FROM hop UNION ALL SELECT r.a, h.b FROM reach r JOIN hop h ON h.a = r.b) SELECT DISTINCT a, b FROM reach")
def _(spark, d):
    from crowdgraph.plans.materialize import Scratch

    Scratch(spark, "reach").save(parts(spark, d, asked=200)[2].where("p > 0.5").select(F.col("left_id").alias("a"), F.col("right_id").alias("b"))).createOrReplaceTempView("cg_hop")
    return spark.sql("WITH RECURSIVE reach(a, b) AS (SELECT a, b FROM cg_hop UNION ALL SELECT r.a, h.b FROM reach r JOIN cg_hop h ON h.a = r.b) SELECT DISTINCT a, b FROM reach")


@query("str_normalize_docs", "SELECT doc_id, md5(trim(regexp_replace(lower(text), '[^a-z0-9]+', ' ', 'g'))) AS k, length(text) AS n FROM documents")
def _(spark, d):
    return table(spark, d, "documents").select("doc_id", F.md5(blocking.normal_key(F.col("text"))).alias("k"), F.length("text").cast("bigint").alias("n"))


@query("str_page_host", r"SELECT page_id, regexp_replace(lower(regexp_extract(url, '^[a-zA-Z]+://([^/:?#]+)', 1)), '^(www|m|blog)\.', '') AS host FROM pages")
def _(spark, d):
    return table(spark, d, "pages").select("page_id", host(F.col("url")).alias("host"))


@query("str_levenshtein", "SELECT s_suppkey, levenshtein(s_name, 'Supplier#000000042')::INT AS n FROM supplier")
def _(spark, d):
    return table(spark, d, "supplier").select("s_suppkey", F.levenshtein("s_name", F.lit("Supplier#000000042")).alias("n"))


@query("date_votes_daily", "SELECT date_trunc('day', ts)::DATE AS day, count(*) AS n, max(datediff('day', ts::DATE, (ts + INTERVAL 36 HOUR)::DATE))::INT AS ahead FROM events GROUP BY 1")
def _(spark, d):
    e = table(spark, d, "events")
    return e.groupBy(F.to_date("ts").alias("day")).agg(F.count(F.lit(1)).alias("n"), F.max(F.datediff(F.to_date(F.expr("ts + INTERVAL 36 HOURS")), F.to_date("ts"))).alias("ahead"))


@query("math_logodds", E + "SELECT left_id, right_id, round(ln(p / (1 - p)), 6) AS lo, round(log10(p), 6) AS lg, round(exp(p), 6) AS ex, round(pow(p, 2), 6) AS sq, round(sqrt(p), 6) AS rt FROM edges")
def _(spark, d):
    return edges_of(spark, d).select("left_id", "right_id", F.round(F.ln(F.col("p") / (1 - F.col("p"))), 6).alias("lo"), F.round(F.log10("p"), 6).alias("lg"), F.round(F.exp("p"), 6).alias("ex"), F.round(F.pow("p", F.lit(2)), 6).alias("sq"), F.round(F.sqrt("p"), 6).alias("rt"))


@query("arr_members", E + "SELECT cluster_id, len(list_intersect(list(record_id), list(record_id + 1))) AS chained, count(*) AS n FROM assignment GROUP BY 1")
def _(spark, d):
    a = assigned(spark, d).groupBy("cluster_id").agg(F.collect_list("record_id").alias("m"))
    return a.select("cluster_id", F.size(F.array_intersect("m", F.transform("m", lambda x: x + 1))).cast("bigint").alias("chained"), F.size("m").cast("bigint").alias("n"))


@query("arr_cosine", "SELECT vec_id, round(list_dot_product(embedding::DOUBLE[], embedding::DOUBLE[]), 5) AS norm2 FROM embeddings")
def _(spark, d):
    return table(spark, d, "embeddings").select("vec_id", F.round(F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double")), 5).alias("norm2"))


@query("map_assignment", E + "SELECT record_id, cluster_id AS found FROM assignment WHERE record_id < 10")
def _(spark, d):
    a = assigned(spark, d).where("record_id < 10")
    m = a.agg(F.map_from_entries(F.collect_list(F.struct("record_id", "cluster_id"))).alias("m"))
    return m.select("m", F.explode(F.map_keys("m")).alias("record_id")).select("record_id", F.element_at("m", F.col("record_id")).alias("found"))


@query("json_events_pair", "SELECT event_id, (props->>'$.k')::INT AS k, json_extract_string(props, '$.k') AS s FROM events")
def _(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"), F.get_json_object("props", "$.k").alias("s"))


@query("null_safe_ratio", E + "SELECT record_id, coalesce(round(y / nullif(t, 0), 6), -1) AS share FROM records LEFT JOIN (SELECT left_id, sum(yes) AS y, sum(total) AS t FROM edges GROUP BY 1) ON record_id = left_id")
def _(spark, d):
    recs, _, e, _ = parts(spark, d)
    s = e.groupBy("left_id").agg(F.sum("yes").alias("y"), F.sum("total").alias("t"))
    return recs.join(s, recs.record_id == s.left_id, "left").select("record_id", F.coalesce(F.round(F.try_divide("y", "t"), 6), F.lit(-1.0)).alias("share"))


@query("win_tumbling_votes", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, count(*) AS n FROM events GROUP BY 1")
def _(spark, d):
    return table(spark, d, "events").groupBy(F.window("ts", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


@query("win_sliding_votes", "SELECT time_bucket(INTERVAL 1 HOUR, ts) - to_hours(k) AS start, count(*) AS n FROM events, (VALUES (0), (1)) v(k) GROUP BY 1")
def _(spark, d):
    return table(spark, d, "events").groupBy(F.window("ts", "2 hours", "1 hour").alias("w")).agg(F.count(F.lit(1)).alias("n")).select(F.col("w.start").alias("start"), "n")


@query("win_session_workers", "WITH s AS (SELECT user_id, ts, CASE WHEN ts < lag(ts) OVER w + INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts) AS k FROM s) SELECT user_id, min(ts) AS start, count(*) AS n FROM g GROUP BY user_id, k")
def _(spark, d):
    return table(spark, d, "events").groupBy("user_id", F.session_window("ts", "30 minutes").alias("w")).agg(F.count(F.lit(1)).alias("n")).select("user_id", F.col("w.start").alias("start"), "n")
