"""Accuracy and cost of a ranking."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from tuplescout.plans.intent import intent_graph


def hits(ranking: DataFrame, truth: DataFrame, on: list[str]) -> DataFrame:
    """rank, hit (0/1)."""
    return ranking.join(truth.select(*on).distinct().withColumn("hit", F.lit(1)), on, "left").select("rank", F.coalesce("hit", F.lit(0)).alias("hit"))


def _by_k(df: DataFrame, ks: list[int], value) -> DataFrame:
    return reduce(DataFrame.unionByName, (df.where(F.col("rank") <= k).agg(value(k).alias("value")).select(F.lit(k).cast("long").alias("k"), "value") for k in ks))


def precision(ranking: DataFrame, truth: DataFrame, on: list[str], ks: list[int]) -> DataFrame:
    return _by_k(hits(ranking, truth, on), ks, lambda k: F.coalesce(F.sum("hit"), F.lit(0)) / F.lit(float(k)))


def recall(ranking: DataFrame, truth: DataFrame, on: list[str], ks: list[int]) -> DataFrame:
    n = truth.select(*on).distinct().count()
    return _by_k(hits(ranking, truth, on), ks, lambda k: F.coalesce(F.sum("hit"), F.lit(0)) / F.lit(float(max(1, n))))


def average_precision(ranking: DataFrame, truth: DataFrame, on: list[str], ks: list[int]) -> DataFrame:
    """Mean precision at the hits' ranks, over min(k, size of the truth) of them."""
    n = truth.select(*on).distinct().count()
    h = hits(ranking, truth, on).withColumn("upto", F.sum("hit").over(Window.orderBy("rank")))  # at most the largest k rows
    return _by_k(h, ks, lambda k: F.coalesce(F.sum(F.col("hit") * F.col("upto") / F.col("rank")), F.lit(0.0)) / F.lit(float(max(1, min(k, n)))))


def ndcg(ranking: DataFrame, graded: DataFrame, on: list[str], ks: list[int], counts: DataFrame | None = None) -> DataFrame:
    """graded: on, gain. Gains are discounted by log2(rank + 1); the ideal order has the largest gains first.

    counts: (gain, n) of all that is graded, where that is too much to list; graded then has the ranking's rows only."""
    gains = ranking.join(graded, on, "left").select("rank", F.coalesce("gain", F.lit(0)).alias("gain"))
    if counts is not None:
        each = counts.select("gain", F.explode(F.sequence(F.lit(1), F.least("n", F.lit(max(ks))).cast("int"))).alias("no"))
    else:
        each = graded
    best = each.orderBy(F.desc("gain")).limit(max(ks)).select(F.row_number().over(Window.orderBy(F.desc("gain"))).alias("rank"), "gain")
    discounted = lambda df: _by_k(df, ks, lambda k: F.coalesce(F.sum(F.col("gain") / F.log2(F.col("rank") + 1)), F.lit(0.0)))
    ideal = discounted(best).withColumnRenamed("value", "ideal")
    return discounted(gains).join(ideal, "k").select("k", F.when(F.col("ideal") > 0, F.col("value") / F.col("ideal")).otherwise(0.0).alias("value"))


def kendall_tau(ranking: DataFrame, score: str, grade: str) -> DataFrame:
    """tau-b of two columns over a ranking's rows (at most k, so pairs are few)."""
    a, b = ranking.select("rank", F.col(score).alias("s"), F.col(grade).alias("g")), ranking.select(F.col("rank").alias("r2"), F.col(score).alias("s2"), F.col(grade).alias("g2"))
    p = a.join(F.broadcast(b), F.col("rank") < F.col("r2")).select(F.signum(F.col("s") - F.col("s2")).alias("x"), F.signum(F.col("g") - F.col("g2")).alias("y"))
    return p.agg((F.sum(F.col("x") * F.col("y")) / F.sqrt(F.sum(F.abs("x")) * F.sum(F.abs("y")))).alias("tau"))


def jaccard(a: DataFrame, b: DataFrame) -> float:
    """Shared rows by all rows of two sets."""
    both = a.intersect(b).count()
    union = a.union(b).distinct().count()
    return both / union if union else 1.0


def pearson(ranking: DataFrame, score: str, grade: str) -> DataFrame:
    return ranking.agg(F.corr(score, grade).alias("r"))


def weight_ratio(edges: list[tuple[str, str, str, float]], entities: list[str], m: int, strategy: str = "grow") -> float:
    """Weight of a greedy intent by the weight of the best one of as many edges; for at most 24 edges."""
    greedy, best = (intent_graph(edges, entities, m, s, None) for s in (strategy, "exact"))
    top = best.score(best.full)
    return greedy.score(greedy.full) / top if top else 1.0


def run_facts(spark: SparkSession, run: Callable[[], object]) -> dict[str, int]:
    """What a search takes: jobs, stages and tasks, bytes shuffled, spilled and read, from the session's own bookkeeping.

    Stages that never ran, or that the store holds no longer (spark.ui.retainedStages), are left out."""
    store, tracker = spark.sparkContext._jsc.sc().statusStore(), uuid.uuid4().hex
    spark.sparkContext.setJobGroup(tracker, "measured")
    try:
        run()
    finally:
        spark.sparkContext._jsc.clearJobGroup()
    spark.sparkContext._jsc.sc().listenerBus().waitUntilEmpty()
    jobs = list(spark.sparkContext.statusTracker().getJobIdsForGroup(tracker))
    stages = {s for j in jobs for s in spark.sparkContext.statusTracker().getJobInfo(j).stageIds}
    out = {"jobs": len(jobs), "stages": 0, "tasks": 0, "shuffle_bytes": 0, "spilled_bytes": 0, "input_bytes": 0}
    for s in stages:
        try:
            data = store.lastStageAttempt(s)
        except Py4JJavaError as error:
            if "NoSuchElementException" not in str(error):
                raise
            continue
        if data.numCompleteTasks():
            for key, value in (("stages", 1), ("tasks", data.numCompleteTasks()), ("shuffle_bytes", data.shuffleWriteBytes()), ("spilled_bytes", data.diskBytesSpilled()), ("input_bytes", data.inputBytes())):
                out[key] += value
    return out


def plan_facts(df: DataFrame) -> dict[str, int]:
    """What the physical plan has: exchanges, broadcasts, joins by kind, code-generated stages, Python nodes."""
    import re

    text = df._jdf.queryExecution().executedPlan().toString()
    count = lambda pattern: len(re.findall(pattern, text))
    return {"exchanges": count(r"(?<!Broadcast)Exchange (?:hash|range|Single|Round)"), "broadcasts": count(r"BroadcastExchange"), "sort_merge": count(r"SortMergeJoin"),
            "shuffled_hash": count(r"ShuffledHashJoin"), "broadcast_hash": count(r"BroadcastHashJoin"), "nested_loop": count(r"NestedLoopJoin|CartesianProduct"), "python": count(r"Python|Pandas|Arrow")}
