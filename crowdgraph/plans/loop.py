"""The question loop on DataFrames, with every round kept so that runs can be replayed and resumed."""

from __future__ import annotations

import time
from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from crowdgraph.operators import baselines, cluster, graph, metrics, questions, selection
from crowdgraph.plans.materialize import Scratch, shared_dir

Crowd = Callable[[DataFrame], DataFrame]


@dataclass
class ResolutionRun:
    """Rounds of one run as Parquet under ``root/<table>/round=<r>``; a round's folder is replaced whole, so writing it again is harmless."""

    spark: SparkSession
    root: str
    rounds: list[dict] = field(default_factory=list)
    stopped: bool = False

    def write(self, name: str, r: int, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{name}/round={r}"
        df.write.mode("overwrite").parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def table(self, name: str, r: int) -> DataFrame:
        return self.spark.read.parquet(f"{self.root}/{name}/round={r}")

    def at(self, r: int) -> dict[str, DataFrame]:
        """State after round ``r``: asked pairs, edges, assignment."""
        return {n: self.table(n, r) for n in ("asked", "edges", "assignment")}

    def log(self) -> DataFrame:
        names = ["round", "questions", "votes", "f1", "n_clusters", "changed", "rebuilt"]
        return self.spark.createDataFrame([tuple(x[n] for n in names) for x in self.rounds], "round int, questions bigint, votes bigint, f1 double, n_clusters bigint, changed boolean, rebuilt boolean").select(F.lit("run").alias("run_id"), "*")

    def stop(self) -> None:
        self.stopped = True

    def export(self, path: str, fmt: str = "parquet") -> None:
        """Results, answers and the questions asked last, as files."""
        last = self.rounds[-1]["round"]
        for name, df in self.at(last).items():
            df.write.mode("overwrite").format(fmt).option("header", "true").save(f"{path}/{name}")

    def display(self, r: int, records: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(nodes with cluster and colour of the true entity, edges with asked or next)."""
        nodes = display_nodes(records, self.table("assignment", r))
        asked = graph.display_edges(self.table("edges", r)).withColumn("state", F.lit("asked"))
        nxt = self.table("asked", r + 1).select("left_id", "right_id", F.lit(None).cast("double").alias("p"), F.lit(1).alias("width"), F.lit("next").alias("state")) if any(x["round"] == r + 1 for x in self.rounds) else asked.limit(0)
        return nodes, asked.unionByName(nxt)


def display_nodes(records: DataFrame, assignment: DataFrame) -> DataFrame:
    """``(record_id, cluster_id, colour)``: entities are numbered by their least record, so no sort over all rows is needed."""
    first = records.where("truth is not null").groupBy("truth").agg(F.min("record_id").alias("colour"))
    return records.join(assignment, "record_id").join(first, "truth", "left").select("record_id", "cluster_id", "colour")


def select_batch(select: str, edges: DataFrame, assignment: DataFrame, records: DataFrame, b: int, zero_policy: str = "literal", tie: str = "size", spread: bool = True) -> DataFrame:
    if select == "reliability":
        return selection.build_queue(edges, assignment, b, zero_policy, tie, spread=spread).select("left_id", "right_id")
    if select in ("density", "uncertain", "edge_set"):
        return getattr(baselines, f"select_{select}")(edges, assignment, b).select("left_id", "right_id")
    return getattr(baselines, f"select_{select}")(edges, records, b).select("left_id", "right_id")


class _Queue:
    """The priority queue between rounds: kept while the partition stands, built anew when it has changed or run short."""

    def __init__(self, run: ResolutionRun, policy: str, depth: int, **how: object) -> None:
        if policy not in ("reuse", "refresh_touched", "rebuild"):
            raise ValueError(f"no queue policy {policy!r}")
        self.run, self.policy, self.depth, self.how, self.now = run, policy, depth, how, None

    def take(self, r: int, b: int, edges: DataFrame, assignment: DataFrame, changed: bool, asked: DataFrame) -> tuple[DataFrame, bool]:
        """(the best ``b`` pairs, whether the queue was built anew)."""
        build = lambda: selection.build_queue(edges, assignment, max(b, self.depth), **self.how)
        fresh = changed or self.now is None or self.policy == "rebuild"
        if not fresh:
            rebuilt = touched = None
            if self.policy == "refresh_touched":
                rebuilt, touched = build(), asked
            left = self.run.write("queue", r, selection.advance_queue(self.now, asked, rebuilt, touched, self.policy))
            fresh = left.limit(b).count() < b
            self.now = left
        if fresh:
            self.now = self.run.write("queue", r, build())
        return selection.next_batch(self.now, b).select("left_id", "right_id"), fresh


def resolve(
    records: DataFrame,
    crowd: Crowd,
    budget: int,
    batch: int,
    method: str = "scc",
    select: str = "reliability",
    first: int = 50,
    root: str | None = None,
    run: ResolutionRun | None = None,
    zero_policy: str = "literal",
    tie: str = "size",
    on_round: Callable[[ResolutionRun], None] | None = None,
    spread: bool = True,
    queue_policy: str = "reuse",
    depth: int | None = None,
    seeding: str = "drawn",
    target: float | None = None,
) -> ResolutionRun:
    """Seed, then cluster, select and ask in batches until ``budget`` questions, or until every pair has been asked.

    ``crowd(pairs) -> votes``. With ``run`` the loop goes on after its last round. The driver sees counts and
    flags; pairs, votes and assignments stay tables. After a round only the components of likely edges that its
    answers touch are clustered again (method "scc"), and the detector compares those records alone. While the partition
    stands, the reliability queue of ``depth`` pairs (two batches by default) is only advanced; see ``advance_queue``
    for ``queue_policy``. ``seeding``: "drawn" numbers pairs and lists none but the first ones; "listed" takes them in hash
    order of all pairs, for small sets whose order another engine reproduces. ``target``: stop at this F1.
    """
    spark = records.sparkSession
    n = records.count()
    run = run or ResolutionRun(spark, root or f"{shared_dir(spark)}/run-{time.time_ns()}")
    universe = n * (n - 1) // 2
    has_truth = bool(records.where("truth is not null").limit(1).count())
    alone = records.select("record_id", F.col("record_id").alias("cluster_id"))
    parts = alone.withColumnRenamed("cluster_id", "component")
    if run.rounds:
        r, state = run.rounds[-1]["round"], run.at(run.rounds[-1]["round"])
        edges, assignment, asked_n, votes_n = state["edges"], state["assignment"], run.rounds[-1]["questions"], run.rounds[-1]["votes"]
        asked, changed = state["asked"], True
        if method == "scc":
            parts = run.table("components", r)
    else:
        r, edges, assignment, asked_n, votes_n, asked, changed = -1, None, alone, 0, 0, None, True
    queue = _Queue(run, queue_policy, depth or 2 * batch, zero_policy=zero_policy, tie=tie, spread=spread)
    seed = questions.seed_pairs if seeding == "drawn" else questions.first_of_all
    while asked_n < min(budget, universe) and not run.stopped:
        r += 1
        room = min(budget, universe) - asked_n
        began, rebuilt = time.time(), True
        if edges is None:
            todo = seed(records, min(first, room))
        elif select == "reliability":
            todo, rebuilt = queue.take(r, min(batch, room), edges, assignment, changed, asked)
        else:
            todo = select_batch(select, edges, assignment, records, min(batch, room), zero_policy, tie, spread)
        todo = run.write("asked", r, todo)
        got = todo.count()
        if not got and edges is not None:
            todo = run.write("asked", r, questions.first_unasked(records, edges, min(batch, room)))
            got = todo.count()
        if not got:
            break
        asked = todo
        votes = run.write("votes", r, crowd(todo))
        edges = run.write("edges", r, graph.tally_votes(votes) if edges is None else graph.update_graph(edges, votes))
        if method == "scc":
            new, parts = cluster.update_scc(edges, assignment, parts, edges.join(todo, ["left_id", "right_id"], "left_semi"))
            parts = run.write("components", r, parts)
        else:
            new = cluster.cluster(edges, records, method)
        new = run.write("assignment", r, new)
        changed = cluster.partition_changed(assignment, new)
        assignment = new
        asked_n, votes_n = asked_n + got, votes_n + votes.count()
        f1 = metrics.pair_scores(assignment, records).first().f1 if has_truth else None
        run.rounds.append({"round": r, "questions": asked_n, "votes": votes_n, "f1": f1, "n_clusters": assignment.select("cluster_id").distinct().count(), "changed": changed, "rebuilt": rebuilt, "seconds": time.time() - began})
        if on_round:
            on_round(run)
        if target is not None and f1 is not None and f1 >= target:
            break
    return run


class SharedAnswers:
    """A crowd that several runs share: a pair is bought once, whoever asks first, and all runs get the same votes."""

    def __init__(self, spark: SparkSession, crowd: Crowd) -> None:
        self.crowd, self.scratch, self.pool, self.bought = crowd, Scratch(spark, "answers"), None, 0

    def __call__(self, pairs: DataFrame) -> DataFrame:
        key = ["left_id", "right_id"]
        todo = pairs.select(key) if self.pool is None else pairs.select(key).join(self.pool.select(key).distinct(), key, "left_anti")
        todo = self.scratch.save(todo)
        n = todo.count()
        if n:
            self.bought += n
            new = self.crowd(todo)
            old, self.pool = self.pool, self.scratch.save(new if self.pool is None else self.pool.unionByName(new))
            if old is not None:
                self.scratch.drop(old)
        return self.pool.join(pairs.select(key), key, "left_semi")


def compare(records: DataFrame, crowd: Crowd, selects: list[str], budget: int, batch: int, first: int = 50, seeding: str = "drawn") -> DataFrame:
    """Logs of several selectors on the same answers: a pair that more than one of them asks is bought once."""
    shared, logs = SharedAnswers(records.sparkSession, crowd), None
    for s in selects:
        log = resolve(records, shared, budget, batch, select=s, first=first, seeding=seeding).log().withColumn("run_id", F.lit(s))
        logs = log if logs is None else logs.unionByName(log)
    return logs
