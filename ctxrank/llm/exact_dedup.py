"""Exact deduplication with a heavy-hitter split (DataFrame operations only).

1. Each text is reduced to the SHA-256 of its A-Z-lower-cased form, beside a row id; this thin table is
   written once to the shared folder.
2. A Misra-Gries style frequent-items sketch (``approx_top_k``) names at most ``HEAVY_LIMIT`` candidate
   digests; an exact map-side-combined aggregate verifies their counts and finds their winners.
3. The verified winners (at most ``HEAVY_LIMIT`` rows, whatever the input) are broadcast, so rows of heavy
   groups are decided where they are read; all other digests take ordinary shuffles of thin rows: winners are
   aggregated map-side and joined back, so a group that the broadcast has no room for can be split as well.

The sketch only decides which way a digest goes; results are exact either way.

Cases: null text counts as empty; null doc_ids lose against any other; of rows that repeat both doc_id and
text exactly one is kept; an empty table gives an empty result; columns other than doc_id and text are ignored.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import ascii_lower, materialise

HEAVY_LIMIT = 1024  # rows broadcast at most
SKETCH_ITEMS = 16384  # counters of the sketch
HEAVY_ROWS = 64  # smaller groups aren't worth a broadcast row


def digests(docs: DataFrame) -> DataFrame:
    """(doc_id, digest, row) with one row per document, written to the shared folder."""
    return materialise(docs.select("doc_id", F.sha2(ascii_lower(F.col("text")), 256).alias("digest"), F.monotonically_increasing_id().alias("row")), "digests")


def heavy_winners(table: DataFrame) -> DataFrame:
    """At most ``HEAVY_LIMIT`` rows (digest, winner, group_size) of verified frequent digests."""
    sketch = table.agg(F.expr(f"approx_top_k(digest, {HEAVY_LIMIT}, {SKETCH_ITEMS})").alias("top"))
    candidates = sketch.select(F.explode("top").alias("x")).select("x.item", "x.count").where(F.col("count") >= HEAVY_ROWS).select(F.col("item").alias("digest"))
    exact = table.join(F.broadcast(candidates), "digest").groupBy("digest").agg(F.max(F.struct("doc_id", "row")).alias("winner"), F.count(F.lit(1)).alias("group_size"))
    return exact.where(F.col("group_size") >= HEAVY_ROWS)


def decide(table: DataFrame) -> DataFrame:
    """(doc_id, row, digest, keep_id, group_size, kept) for every row of ``digests``."""
    heavy = F.broadcast(heavy_winners(table))
    fast = table.join(heavy, "digest", "inner")
    rest = table.join(heavy, "digest", "left_anti")
    winners = rest.groupBy("digest").agg(F.max(F.struct("doc_id", "row")).alias("winner"), F.count(F.lit(1)).alias("group_size"))
    slow = rest.join(winners.hint("merge"), "digest").select("digest", "doc_id", "row", "winner", "group_size")
    both = fast.select(*slow.columns).unionByName(slow)
    return both.select("doc_id", "row", "digest", F.col("winner.doc_id").alias("keep_id"), "group_size", (F.col("row") == F.col("winner.row")).alias("kept"))


def exact_dedup(docs: DataFrame) -> DataFrame:
    """One row per document: doc_id, keep_id, group_size, kept, text_sha256."""
    return decide(digests(docs)).select("doc_id", "keep_id", F.col("group_size").cast("long"), "kept", F.col("digest").alias("text_sha256"))


def keep_distinct(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that stay, with all their columns.

    Dropped (doc_id, digest) pairs are removed by an anti join, so texts move at most once; rows that repeat a
    kept document in doc_id and text are reduced to one afterwards, only where there are any.
    """
    decided = materialise(decide(digests(docs)), "decided")
    pairs = decided.groupBy("doc_id", "digest").agg(F.max("kept").alias("stays"), F.count(F.lit(1)).alias("rows"))
    keyed = docs.withColumn("__digest", F.sha2(ascii_lower(F.col("text")), 256))

    def without(side: DataFrame, how: str) -> DataFrame:
        return keyed.join(side, keyed["doc_id"].eqNullSafe(side["d"]) & (keyed["__digest"] == side["g"]), how)

    thin = pairs.select(F.col("doc_id").alias("d"), F.col("digest").alias("g"), "stays", "rows")
    repeated = thin.where(F.col("stays") & (F.col("rows") > 1)).select("d", "g")
    if repeated.isEmpty():
        return without(thin.where(~F.col("stays")).select("d", "g").hint("shuffle_hash"), "left_anti").select(*docs.columns)
    single = without(thin.where(~F.col("stays") | (F.col("rows") > 1)).select("d", "g").hint("shuffle_hash"), "left_anti")
    one = without(repeated, "left_semi").dropDuplicates(["doc_id", "__digest"])
    return single.unionByName(one).select(*docs.columns)
