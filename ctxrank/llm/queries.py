"""One query per operator over its whole table, and the SQL that checks it where SQL can express it."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import digest_round_trip
from .common import read_table
from .exact_dedup import exact_dedup
from .langid import identify
from .lm_score import score as lm_score
from .ngram_join import link_components
from .packing import pack
from .pii import pii_report
from .quality import classify
from .url_filter import judge
from .vector_search import top_k


def held_out(n: int):
    """Whether crc32 of the doc_id as text leaves remainder 2 of ``n``; a null doc_id is never held out."""
    return F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % n == 2, F.lit(False))


def op1_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link_components(read_table(spark, sf_dir, "documents"))


def op2_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classify(read_table(spark, sf_dir, "documents"), read_table(spark, sf_dir, "labels"))


def op3_vector_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    return top_k(read_table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op4_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest_round_trip(read_table(spark, sf_dir, "documents"))


def op5_lm_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lm_score(read_table(spark, sf_dir, "documents"), held_out(7))


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pack(read_table(spark, sf_dir, "documents"))


def op7_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup(read_table(spark, sf_dir, "documents"))


def op8_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify(read_table(spark, sf_dir, "documents"), held_out(4))


def op9_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pii_report(read_table(spark, sf_dir, "documents"))


def op10_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(read_table(spark, sf_dir, "pages"))


def url_aliases(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``judge`` on pages that link: five pages in turn form a chain of canonical links and redirects, as the given pages
    declare none."""
    pages = read_table(spark, sf_dir, "pages").select("page_id", "url")
    after = pages.select((F.col("page_id") - 1).alias("page_id"), F.col("url").alias("next"))
    tag = F.when(F.col("page_id") % 2 == 0, F.concat(F.lit('<link rel="canonical" href="'), "next", F.lit('">'))).otherwise(F.concat(F.lit('<meta http-equiv="refresh" content="0; url='), "next", F.lit('">')))
    linked = pages.join(after, "page_id", "left").select("page_id", "url", F.when(F.col("page_id") % 5 != 4, tag).alias("html"))
    return judge(linked).select("page_id", "verdict", "reason")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_ngram_join": op1_ngram_join,
    "op2_quality": op2_quality,
    "op3_vector_search": op3_vector_search,
    "op4_bpe": op4_bpe,
    "op5_lm_score": op5_lm_score,
    "op6_packing": op6_packing,
    "op7_exact_dedup": op7_exact_dedup,
    "op8_language": op8_language,
    "op9_pii": op9_pii,
    "op10_url_filter": op10_url_filter,
    "url_aliases": url_aliases,
}
