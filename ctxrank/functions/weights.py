"""Postings with binary, tf or tf-idf weights (M2) and unit rows (M3)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def vocabulary(postings: DataFrame) -> DataFrame:
    """(term, df)."""
    return postings.groupBy("term").agg(F.count(F.lit(1)).alias("df"))


def unit(df: DataFrame, by: list[str], col: str = "weight") -> DataFrame:
    """Rows of one ``by`` group scaled to length one; groups of length zero vanish."""
    norm = F.sqrt(F.sum(F.col(col) * F.col(col)).over(Window.partitionBy(*by)))
    return df.withColumn("__n", norm).where("__n > 0").withColumn(col, F.col(col) / F.col("__n")).drop("__n")


def build(toks: DataFrame, scheme: str = "tfidf", documents: int | None = None) -> DataFrame:
    """Postings (doc_id, term, weight) of unit length; idf is ln(1 + m / df)."""
    tf = toks.groupBy("doc_id", "term").agg(F.count(F.lit(1)).cast("double").alias("tf"))
    if scheme == "binary":
        raw = tf.withColumn("weight", F.lit(1.0))
    elif scheme == "tf":
        raw = tf.withColumn("weight", F.col("tf"))
    elif scheme == "tfidf":
        if documents is None:
            raise ValueError("tfidf needs the number of documents")
        df = tf.groupBy("term").agg(F.count(F.lit(1)).alias("df"))
        raw = tf.join(df, "term").withColumn("weight", F.col("tf") * F.log(F.lit(1.0) + F.lit(float(documents)) / F.col("df")))
    else:
        raise ValueError(scheme)
    return unit(raw.select("doc_id", "term", "weight"), ["doc_id"])


def check_weights(postings: DataFrame) -> DataFrame:
    """Raises at run time on null, negative or non-finite weights, which the bounds don't allow."""
    ok = F.col("weight").isNotNull() & (F.col("weight") >= 0) & (F.col("weight") < float("inf"))
    return postings.withColumn("weight", F.when(ok, F.col("weight")).otherwise(F.raise_error("weights must be finite and not negative").cast("double")))
