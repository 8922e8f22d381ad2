"""Measures: precision at k (C1, C1a), time (C2), exclusion sets (C3), gains (C4), access counts (C5), speed-up (C6),
score error (C7)."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def precision_at_k(result: DataFrame, truth: DataFrame, k: int) -> DataFrame:
    """(qid, precision): the share of the true best k that the result has; queries without truth are left out."""
    t = truth.where(F.col("rank") <= k).select("qid", "doc_id")
    size = t.groupBy("qid").agg(F.count(F.lit(1)).alias("n"))
    hits = t.join(result.where(F.col("rank") <= k).select("qid", "doc_id"), ["qid", "doc_id"], "left_semi").groupBy("qid").agg(F.count(F.lit(1)).alias("hit"))
    return size.join(hits, "qid", "left").select("qid", F.round(F.coalesce("hit", F.lit(0)) / F.col("n"), 6).alias("precision"))


def precision_with_ties(result: DataFrame, exact: DataFrame, truth: DataFrame, k: int, eps: float = 1e-6) -> DataFrame:
    """(qid, precision) where a returned document counts if its exact score reaches the k-th exact score."""
    least = truth.where(F.col("rank") <= k).groupBy("qid").agg(F.min("score").alias("least"), F.count(F.lit(1)).alias("n"))
    got = result.where(F.col("rank") <= k).select("qid", "doc_id").join(exact.select("qid", "doc_id", "score"), ["qid", "doc_id"]).join(least, "qid")
    hits = got.groupBy("qid").agg(F.count_if(F.col("score") >= F.col("least") - eps).alias("hit"))
    return least.join(hits, "qid", "left").select("qid", F.round(F.least(F.coalesce("hit", F.lit(0)) / F.col("n"), F.lit(1.0)), 6).alias("precision"))


def timed(run: Callable[[], DataFrame], repeats: int = 3) -> float:
    """Mean wall time of running a plan to its end without keeping rows."""
    total = 0.0
    for _ in range(repeats):
        began = time.perf_counter()
        run().write.format("noop").mode("overwrite").save()
        total += time.perf_counter() - began
    return total / repeats


def speedup(slow: float, fast: float) -> float:
    return slow / fast if fast else float("inf")


def exclusion(costs: DataFrame, documents: int) -> DataFrame:
    """(qid, excluded, share) at the end of the rounds of all shards."""
    last = costs.groupBy("qid", "shard").agg(F.max("excluded").alias("excluded"))
    return last.groupBy("qid").agg(F.sum("excluded").alias("excluded")).withColumn("share", F.round(F.col("excluded") / documents, 6))


def accesses(costs: DataFrame) -> DataFrame:
    """(qid, sorted, random, rounds): list positions read while not excluded, values looked up, rounds."""
    return costs.groupBy("qid").agg(F.sum("sorted").alias("sorted"), F.sum("random").alias("random"), (F.max("round") + 1).cast("long").alias("rounds"))


def score_error(result: DataFrame, exact: DataFrame) -> DataFrame:
    """(qid, error, inversions): mean distance from the exact score, and the share of pairs put in the wrong order."""
    both = result.select("qid", "doc_id", "rank", F.col("score").alias("got")).join(exact.select("qid", "doc_id", "score"), ["qid", "doc_id"])
    err = both.groupBy("qid").agg(F.round(F.avg(F.abs(F.col("got") - F.col("score"))), 6).alias("error"))
    a, b = both.select("qid", F.col("rank").alias("ra"), F.col("score").alias("sa")), both.select("qid", F.col("rank").alias("rb"), F.col("score").alias("sb"))
    pairs = a.join(b, "qid").where("ra < rb").groupBy("qid").agg(F.round(F.avg(F.when(F.col("sa") < F.col("sb") - 1e-9, 1.0).otherwise(0.0)), 6).alias("inversions"))
    return err.join(pairs, "qid", "left").select("qid", "error", F.coalesce("inversions", F.lit(0.0)).alias("inversions"))
