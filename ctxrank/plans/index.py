"""Inverted lists in bands (I1), their directory (I1a), random access (I2) and ranked concept streams."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

BAND_BASE = 4  # each band of a list is about this many times longer than the one before


def build_lists(postings: DataFrame, shards: int = 1, base: int = BAND_BASE, buckets: int | None = None) -> DataFrame:
    """(shard, term, depth, band, doc_id, weight): lists by falling weight, depth from 1 within shard and term.

    With several shards a frequent term's list is split over them, so no list is one task. ``buckets``: whole shards are
    dealt into so many partitions, once, for ``materialise_by``.
    """
    shard = F.pmod(F.xxhash64("doc_id"), F.lit(shards)).cast("int") if shards > 1 else F.lit(0)
    w = Window.partitionBy("shard", "term").orderBy(F.desc("weight"), "doc_id")
    rows = postings.where("weight > 0").withColumn("shard", shard)
    ranked = (rows.repartition(buckets, "shard") if buckets else rows).withColumn("depth", F.row_number().over(w))
    band = F.floor(F.log(F.col("depth").cast("double")) / F.log(F.lit(float(base))) + 1e-9).cast("int")
    return ranked.select("shard", "term", "depth", band.alias("band"), "doc_id", "weight")


def bands(lists: DataFrame) -> DataFrame:
    """(shard, term, band, n, w_max, w_min): what thresholds need, without reading the lists."""
    return lists.groupBy("shard", "term", "band").agg(F.count(F.lit(1)).alias("n"), F.max("weight").alias("w_max"), F.min("weight").alias("w_min"))


def directory(lists: DataFrame) -> DataFrame:
    """(term, n, shards): where a keyword's blocks are; found by term, as a hash or tree would."""
    return lists.groupBy("term").agg(F.count(F.lit(1)).alias("n"), F.count_distinct("shard").alias("shards"))


def prune_terms(lists: DataFrame, u: DataFrame) -> DataFrame:
    """Only the lists of context words: a literal filter that reaches the scan (a few hundred words at most)."""
    return lists.where(F.col("term").isin([r.term for r in u.select("term").distinct().collect()]))


def lookup(postings: DataFrame, keys: DataFrame, u: DataFrame) -> DataFrame:
    """(doc_id, concept, weight) of (doc_id, concept) keys: one batched join instead of point reads."""
    ctx = F.broadcast(u.select("concept", "term", F.col("weight").alias("uw")))
    wanted = keys.select("doc_id", "concept").distinct().join(ctx, "concept")
    return wanted.join(postings.select("doc_id", "term", "weight"), ["doc_id", "term"]).groupBy("doc_id", "concept").agg(F.sum(F.col("weight") * F.col("uw")).alias("weight"))


def concept_lists(lists: DataFrame, u: DataFrame) -> DataFrame:
    """Lists joined to the concepts that use them: concept, term, depth, doc_id, weight, uw, n (the list's length)."""
    sizes = lists.groupBy("term").agg(F.max("depth").alias("n"))
    ctx = F.broadcast(u.select("concept", "term", F.col("weight").alias("uw")).join(sizes, "term"))
    return lists.join(ctx, "term")


def threshold_curve(lists: DataFrame, u: DataFrame) -> DataFrame:
    """(concept, depth, tau): the most that a document not yet met at that depth can score; a list that has ended
    adds nothing."""
    rows = concept_lists(lists, u)
    open_part = F.when(F.col("depth") < F.col("n"), F.col("weight") * F.col("uw")).otherwise(0.0)
    return rows.groupBy("concept", "depth").agg(F.least(F.lit(1.0), F.round(F.sum(open_part), 12)).alias("tau"))


def first_seen(lists: DataFrame, u: DataFrame) -> DataFrame:
    """(concept, doc_id, depth): the least depth at which a document stands in any list of the concept."""
    return concept_lists(lists, u).groupBy("concept", "doc_id").agg(F.min("depth").alias("depth"))


def emit(d_u: DataFrame, curve: DataFrame, first: DataFrame) -> DataFrame:
    """(concept, doc_id, weight, depth): when each document leaves its concept's queue, the first depth at which it has
    been met and scores above the threshold. An as-of join: running minimum of depth over falling thresholds."""
    docs = d_u.where("weight > 0").select("concept", F.round("weight", 12).alias("value"), F.lit(0).alias("kind"), F.lit(None).cast("int").alias("at"), "doc_id", "weight")
    taus = curve.select("concept", F.col("tau").alias("value"), F.lit(1).alias("kind"), F.col("depth").alias("at"), F.lit(None).cast("long").alias("doc_id"), F.lit(None).cast("double").alias("weight"))
    w = Window.partitionBy("concept").orderBy("value", "kind").rowsBetween(Window.unboundedPreceding, 0)
    passed = docs.unionByName(taus).withColumn("free", F.min("at").over(w)).where("kind = 0")
    return passed.join(first, ["concept", "doc_id"]).select("concept", "doc_id", "weight", F.greatest("free", "depth").alias("depth"))


def concept_stream(lists: DataFrame, postings: DataFrame, u: DataFrame, concept: int) -> DataFrame:
    """The documents of one concept in falling score with the depth at which each is emitted; no k is needed."""
    from ..functions.score import project

    one = u.where(F.col("concept") == concept)
    return emit(project(postings, one), threshold_curve(lists, one), first_seen(lists, one)).orderBy(F.desc("weight"), "doc_id")


def ta_topk(lists: DataFrame, weights: dict[str, float], k: int) -> tuple[DataFrame, int]:
    """The classical threshold algorithm for a weighted sum with fixed k: (doc_id, score) and the depth at which it stops.

    The depth doubles until k documents met so far reach the threshold there; only the prefix is ever scored.
    """
    spark = lists.sparkSession
    ctx = F.broadcast(spark.createDataFrame([(t, float(x)) for t, x in weights.items()], "term string, x double"))
    mine = lists.join(ctx, "term")
    depth = max(1, k)
    longest = mine.agg(F.max("depth")).first()[0] or 0
    while True:
        seen = mine.where(F.col("depth") <= depth).select("doc_id").distinct()
        scores = mine.join(seen, "doc_id").groupBy("doc_id").agg(F.sum(F.col("weight") * F.col("x")).alias("score"))
        tau = mine.where(F.col("depth") == depth).agg(F.coalesce(F.sum(F.col("weight") * F.col("x")), F.lit(0.0))).first()[0]
        top = scores.orderBy(F.desc(F.round("score", 9)), "doc_id").limit(k)
        if depth >= longest or top.where(F.col("score") >= tau - 1e-12).count() >= k:
            return top.select("doc_id", F.round("score", 6).alias("score")), depth
        depth *= 2
