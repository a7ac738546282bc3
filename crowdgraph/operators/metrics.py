"""Cost and accuracy of a resolution."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def pair_scores(assignment: DataFrame, records: DataFrame) -> DataFrame:
    """One row ``(tp, n_pred, n_true, precision, recall, f1)`` over pairs of records, from group sizes alone.

    Records without truth are in no true pair. Nothing predicted, or nothing true, scores 1 on that side.
    """
    t = assignment.join(records.select("record_id", "truth"), "record_id")
    cells = t.groupBy("cluster_id", "truth").agg(F.count(F.lit(1)).alias("n"))
    two = lambda c: (F.col(c) * (F.col(c) - 1) / 2).cast("bigint")
    tp = cells.where("truth is not null").agg(F.coalesce(F.sum(two("n")), F.lit(0)).alias("tp"))
    pred = cells.groupBy("cluster_id").agg(F.sum("n").alias("n")).agg(F.coalesce(F.sum(two("n")), F.lit(0)).alias("n_pred"))
    true = cells.where("truth is not null").groupBy("truth").agg(F.sum("n").alias("n")).agg(F.coalesce(F.sum(two("n")), F.lit(0)).alias("n_true"))
    out = tp.crossJoin(pred).crossJoin(true)
    precision = F.when(F.col("n_pred") > 0, F.col("tp") / F.col("n_pred")).otherwise(1.0)
    recall = F.when(F.col("n_true") > 0, F.col("tp") / F.col("n_true")).otherwise(1.0)
    f1 = F.when(F.col("n_pred") + F.col("n_true") > 0, 2 * F.col("tp") / (F.col("n_pred") + F.col("n_true"))).otherwise(1.0)
    return out.select("tp", "n_pred", "n_true", precision.alias("precision"), recall.alias("recall"), f1.alias("f1"))


def question_cost(edges: DataFrame, unit_price: float = 0.01) -> DataFrame:
    """One row: distinct pairs asked, votes bought, what they cost."""
    return edges.agg(F.count(F.lit(1)).alias("questions"), F.coalesce(F.sum("total"), F.lit(0)).alias("votes")).withColumn("reward", F.col("votes") * unit_price)


def questions_to_target(log: DataFrame, target: float) -> DataFrame:
    """``(run_id, questions)``: fewest questions at which a run's F1 reached ``target``; null where it never did."""
    return log.groupBy("run_id").agg(F.min(F.when(F.col("f1") >= target, F.col("questions"))).alias("questions"))


def cost_reduction(costs: DataFrame) -> DataFrame:
    """``costs(dataset, path, density, ours)`` -> with the percentage that ours saves over either."""
    cut = lambda c: F.round(100 * (1 - F.col("ours") / F.col(c)), 2)
    return costs.select("dataset", "path", "density", "ours", cut("path").alias("saved_path"), cut("density").alias("saved_density"))


def as_of(log: DataFrame, budgets: DataFrame) -> DataFrame:
    """``(run_id, budget, f1)``: F1 after the last round within each budget, by one pass over rounds and budgets in order of questions."""
    marks = log.select("run_id").distinct().crossJoin(F.broadcast(budgets.select("budget"))).select("run_id", F.col("budget").alias("at"), F.lit(1).alias("mark"), F.lit(None).cast("double").alias("f1"))
    rows = log.select("run_id", F.col("questions").alias("at"), F.lit(0).alias("mark"), "f1").unionByName(marks)
    w = Window.partitionBy("run_id").orderBy("at", "mark").rowsBetween(Window.unboundedPreceding, 0)
    return rows.withColumn("f1", F.last("f1", ignorenulls=True).over(w)).where("mark = 1").select("run_id", F.col("at").alias("budget"), "f1")


def quality_gain(log: DataFrame, ours: str, base: str, budgets: DataFrame) -> DataFrame:
    """``(budget, f1_ours, f1_base, gain_percent)`` at equal budgets."""
    at = as_of(log, budgets)
    a = at.where(F.col("run_id") == ours).select("budget", F.col("f1").alias("f1_ours"))
    b = at.where(F.col("run_id") == base).select("budget", F.col("f1").alias("f1_base"))
    return a.join(b, "budget").withColumn("gain_percent", F.when(F.col("f1_base") > 0, 100 * (F.col("f1_ours") / F.col("f1_base") - 1)))


def judged(votes: DataFrame, records: DataFrame) -> DataFrame:
    from crowdgraph.sources.crowd import with_truth

    return with_truth(votes, records).withColumn("wrong", F.col("is_match") != F.col("same"))


def vote_error(votes: DataFrame, records: DataFrame) -> DataFrame:
    return judged(votes, records).agg(F.count(F.lit(1)).alias("votes"), F.avg(F.col("wrong").cast("int")).alias("error"))


def error_by_worker(votes: DataFrame, records: DataFrame) -> DataFrame:
    return judged(votes, records).groupBy("worker_id").agg(F.count(F.lit(1)).alias("votes"), F.avg(F.col("wrong").cast("int")).alias("error"))


def majority_error(votes: DataFrame, records: DataFrame) -> DataFrame:
    """One row: pairs, mean error of a pair, pairs whose majority is wrong, pairs without a majority."""
    per = judged(votes, records).groupBy("left_id", "right_id").agg(F.avg(F.col("wrong").cast("int")).alias("e"))
    return per.agg(F.count(F.lit(1)).alias("pairs"), F.avg("e").alias("mean_error"), F.count_if(F.col("e") > 0.5).alias("wrong_majority"), F.count_if(F.col("e") == 0.5).alias("tied"))


def size_histogram(assignment: DataFrame) -> DataFrame:
    per = assignment.groupBy("cluster_id").agg(F.count(F.lit(1)).alias("size"))
    return per.groupBy("size").agg(F.count(F.lit(1)).alias("clusters"))


def run_profile(log: DataFrame) -> DataFrame:
    """Per run: rounds, rounds that changed the partition, rounds whose queue was not built anew (``rebuilt``), questions, votes."""
    return log.groupBy("run_id").agg(F.count(F.lit(1)).alias("rounds"), F.count_if(F.col("changed")).alias("changed_rounds"), F.count_if(~F.col("rebuilt")).alias("rebuilds_avoided"), F.max("questions").alias("questions"), F.max("votes").alias("votes"))


def coverage(n_records: int, edges: DataFrame) -> DataFrame:
    return edges.agg((F.count(F.lit(1)) / (n_records * (n_records - 1) / 2)).alias("coverage"))
