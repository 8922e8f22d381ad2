"""Tokens of texts (M1), stop words (M1a), stems (M1b) and compounds."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

NOT_LETTERS = r"[^\p{L}]+"
#: English suffix rules (pattern, replacement), applied in this order
SUFFIXES = [(r"(?<=\p{L}{3})(?:ing|ed)$", ""), (r"(?<=\p{L}{3})ies$", "y"), (r"(?<=\p{L}{3})(?<!s)s$", "")]


def tokens(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", pattern: str = NOT_LETTERS) -> DataFrame:
    """(id, term) per occurrence; null and empty texts have none."""
    words = F.split(F.lower(F.coalesce(F.col(text_col), F.lit(""))), pattern)
    return df.select(F.col(id_col).alias("doc_id"), F.explode(words).alias("term")).where("term <> ''")


def placed_tokens(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", pattern: str = NOT_LETTERS) -> DataFrame:
    """(id, pos, term), positions counted from 0 over non-empty terms."""
    words = F.filter(F.split(F.lower(F.coalesce(F.col(text_col), F.lit(""))), pattern), lambda w: w != "")
    return df.select(F.col(id_col).alias("doc_id"), F.posexplode(words).alias("pos", "term"))


def drop_stopwords(toks: DataFrame, words: list[str]) -> DataFrame:
    """Without the given words; the list is small and broadcast."""
    spark = toks.sparkSession
    return toks.join(F.broadcast(spark.createDataFrame([(w,) for w in words], "term string")), "term", "left_anti")


def drop_frequent(toks: DataFrame, share: float) -> DataFrame:
    """Without terms in more than a share of the documents that have tokens."""
    m = toks.select(F.count_distinct("doc_id").alias("m"))
    df = toks.groupBy("term").agg(F.count_distinct("doc_id").alias("df"))
    often = df.crossJoin(F.broadcast(m)).where(F.col("df") > share * F.col("m")).select("term")
    return toks.join(often, "term", "left_anti")


def stem(toks: DataFrame, rules: list[tuple[str, str]] = SUFFIXES) -> DataFrame:
    term = F.col("term")
    for pattern, to in rules:
        term = F.regexp_replace(term, pattern, to)
    return toks.withColumn("term", term)


def compounds(placed: DataFrame, min_count: int) -> DataFrame:
    """(term, n): adjacent pairs seen at least ``min_count`` times, joined by an underscore."""
    w = Window.partitionBy("doc_id").orderBy("pos")
    pairs = placed.withColumn("next", F.lead("term").over(w)).where("next is not null")
    return pairs.groupBy(F.concat_ws("_", "term", "next").alias("term")).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_count)
