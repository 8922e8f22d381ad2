"""Context files through Spark's own readers, which reach any store: one ``concept<TAB>term<TAB>weight`` line per entry, ``#`` comments."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def write_context(u: DataFrame, path: str) -> None:
    """Context files of (concept, term, weight) rows."""
    u.select(F.concat_ws("\t", F.col("concept").cast("string"), "term", F.col("weight").cast("string")).alias("value")).write.text(path)


def read_context(spark: SparkSession, path: str, ctx_id: int = 0) -> DataFrame:
    """Context files through Spark's own text reader, which reaches any store."""
    parts = F.split("value", "\t")
    lines = spark.read.text(path).where("value <> '' AND value NOT LIKE '#%'")
    return lines.select(F.lit(ctx_id).alias("ctx_id"), parts[0].cast("int").alias("concept"), parts[1].alias("term"), parts[2].cast("double").alias("weight"))
