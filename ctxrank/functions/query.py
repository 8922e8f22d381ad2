"""Query vectors (M4), weighted keywords (M4a) and revision by feedback."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .weights import unit


def vector(spark: SparkSession, weights: dict[str, float], qid: int = 0) -> DataFrame:
    """A unit query of keywords with weights (1 for plain ones)."""
    rows = [(qid, t, float(w)) for t, w in weights.items()]
    return unit(spark.createDataFrame(rows, "qid int, term string, weight double"), ["qid"])


def feedback(q: DataFrame, postings: DataFrame, liked: list[int], disliked: list[int], a: float = 1.0, b: float = 0.75, g: float = 0.15) -> DataFrame:
    """Relevance feedback: the query moved towards the mean of liked and away from that of disliked documents."""
    def mean(ids: list[int], factor: float) -> DataFrame:
        chosen = postings.where(F.col("doc_id").isin(ids))
        return chosen.groupBy("term").agg((F.sum("weight") * factor / max(1, len(ids))).alias("weight"))

    qid = F.lit(0)
    parts = q.select("term", (F.col("weight") * a).alias("weight")).unionByName(mean(liked, b)).unionByName(mean(disliked, -g))
    summed = parts.groupBy("term").agg(F.sum("weight").alias("weight")).where("weight > 0")
    return unit(summed.select(qid.alias("qid"), "term", "weight"), ["qid"])
