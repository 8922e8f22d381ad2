"""Baselines: full scan (B1, B1a), accumulators (B2, B2a, B2b), naive ranked (B3, B3a), query rewriting (B4), cosine."""

from __future__ import annotations

import heapq
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import score as S
from ..sources.tables import materialise


def scan_vectors(postings: DataFrame, q: DataFrame, u: DataFrame, k: int) -> DataFrame:
    """Full scan over documents in row form: every document's map of weights is reinterpreted, then the best are kept.

    The context is one literal-sized map per concept, broadcast with the query vectors.
    """
    rows = postings.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("term", "weight"))).alias("d"))
    ctx = u.groupBy("concept").agg(F.collect_list(F.struct("term", "weight")).alias("ws"))
    all_ctx = F.broadcast(ctx.agg(F.array_sort(F.collect_list(F.struct("concept", "ws"))).alias("ctx")))
    value = lambda c: F.aggregate(c["ws"], F.lit(0.0), lambda s, w: s + w["weight"] * F.coalesce(F.try_element_at("d", w["term"]), F.lit(0.0)))
    vectors = rows.crossJoin(all_ctx).select("doc_id", F.transform("ctx", lambda c: F.struct(c["concept"].alias("concept"), value(c).alias("weight"))).alias("xs"))
    norm = F.sqrt(F.aggregate("xs", F.lit(0.0), lambda s, x: s + x["weight"] * x["weight"]))
    qs = F.broadcast(S.project_queries(q, u).groupBy("qid").agg(F.map_from_entries(F.collect_list(F.struct("concept", "qhat"))).alias("q")))
    dots = F.aggregate("xs", F.lit(0.0), lambda s, x: s + x["weight"] * F.coalesce(F.try_element_at("q", x["concept"]), F.lit(0.0)))
    return S.ranked(vectors.withColumn("n", norm).where("n > 0").crossJoin(qs).select("qid", "doc_id", (dots / F.col("n")).alias("score")).where("score > 0"), k)


SCAN_SQL = """
    WITH du AS (SELECT p.doc_id, c.concept, sum(p.weight * c.weight) AS x FROM {postings} p JOIN {context} c ON p.term = c.term GROUP BY p.doc_id, c.concept),
         qu AS (SELECT q.qid, c.concept, sum(q.weight * c.weight) AS y FROM {query} q JOIN {context} c ON q.term = c.term GROUP BY q.qid, c.concept),
         dn AS (SELECT doc_id, sqrt(sum(x * x)) AS n FROM du GROUP BY doc_id),
         qn AS (SELECT qid, sqrt(sum(y * y)) AS n FROM qu GROUP BY qid),
         s AS (SELECT qu.qid, du.doc_id, sum(x * y) AS dot FROM du JOIN qu ON du.concept = qu.concept GROUP BY qu.qid, du.doc_id),
         f AS (SELECT s.qid, s.doc_id, s.dot / (dn.n * qn.n) AS score FROM s JOIN dn ON s.doc_id = dn.doc_id JOIN qn ON s.qid = qn.qid WHERE dn.n > 0 AND qn.n > 0),
         r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, doc_id) AS rank FROM f)
    SELECT qid, doc_id, round(score, 6) AS score, CAST(rank AS INT) AS rank FROM r WHERE rank <= {k}"""


def scan_sql(spark: SparkSession, postings: DataFrame, q: DataFrame, u: DataFrame, k: int) -> DataFrame:
    """Full scan in relational form, as SQL text over views."""
    return spark.sql(SCAN_SQL.replace("{k}", str(int(k))), postings=postings, context=u, query=q)


def accumulate_plain(postings: DataFrame, q: DataFrame, k: int) -> DataFrame:
    """Accumulators without context: only the query words' lists are read."""
    words = [r.term for r in q.select("term").distinct().collect()]
    return S.ranked(S.cosine(postings.where(F.col("term").isin(words)), q), k)


cosine_topk = accumulate_plain


def accumulate_topk(postings: DataFrame, q: DataFrame, u: DataFrame, k: int) -> DataFrame:
    """Accumulators per document and concept: exact; only lists of context words are read."""
    words = [r.term for r in u.select("term").distinct().collect()]
    return S.ranked(S.context_cosine(S.project(postings.where(F.col("term").isin(words)), u), S.project_queries(q, u)), k)


def accumulate_diagonal(postings: DataFrame, q: DataFrame, u: DataFrame, k: int) -> DataFrame:
    """The per-keyword form: every keyword is scaled by its sum over concepts, so cross-keyword terms are lost."""
    g = F.broadcast(u.groupBy("term").agg(F.sum("weight").alias("g")))
    scaled = postings.join(g, "term").select("doc_id", "term", (F.col("weight") * F.col("g")).alias("x"))
    norms = scaled.groupBy("doc_id").agg(F.sqrt(F.sum(F.col("x") * F.col("x"))).alias("n"))
    qs = q.join(g, "term").select("qid", "term", (F.col("weight") * F.col("g")).alias("y"))
    qn = F.sqrt(F.sum(F.col("y") * F.col("y")).over(Window.partitionBy("qid")))
    qs = F.broadcast(qs.withColumn("y", F.col("y") / qn))
    dots = scaled.join(qs, "term").groupBy("qid", "doc_id").agg(F.sum(F.col("x") * F.col("y")).alias("dot"))
    return S.ranked(dots.join(norms, "doc_id").where("n > 0").select("qid", "doc_id", (F.col("dot") / F.col("n")).alias("score")), k)


def rewrite_topk(postings: DataFrame, q: DataFrame, u: DataFrame, k: int) -> DataFrame:
    """Only the query is moved through the context (there and back): a different ranking by design."""
    there = q.join(u.select("concept", "term", F.col("weight").alias("uw")), "term").groupBy("qid", "concept").agg(F.sum(F.col("weight") * F.col("uw")).alias("x"))
    back = there.join(u.select("concept", "term", "weight"), "concept").groupBy("qid", "term").agg(F.sum(F.col("x") * F.col("weight")).alias("weight"))
    norm = F.sqrt(F.sum(F.col("weight") * F.col("weight")).over(Window.partitionBy("qid")))
    return S.ranked(S.cosine(postings, back.withColumn("weight", F.col("weight") / norm)), k)


MERGES = {"cosine", "sum", "min", "max", "product", "avg"}
FIRST, FURTHER = 1024, 16  # ranks of the first prefix of the streams, and growth of the next ones
SMALL_ROWS = 1_000_000  # documents that a semi-join may broadcast
BLOCK = 4096  # depths per block of the search for the depth at which naive ranked stops


def streams_by_rank(d_u: DataFrame) -> DataFrame:
    """(concept, doc_id, weight, depth): concept streams by falling weight, with ranks from 1.

    Rows are sorted in ranges, so a concept's stream is spread over as many tasks as it fills; a rank is the place in the
    range and what the concept has in earlier ranges, one row for each range and concept.
    """
    keyed = d_u.where("weight > 0").select("concept", "doc_id", "weight", (-F.round("weight", 12)).alias("key"))
    order = ["concept", "key", "doc_id"]
    placed = keyed.repartitionByRange(*order).sortWithinPartitions(*order).select("concept", "doc_id", "weight", F.spark_partition_id().alias("range"), F.monotonically_increasing_id().alias("at"))
    placed = materialise(placed, "streams")
    sizes = placed.groupBy("range", "concept").agg(F.count(F.lit(1)).alias("n"), F.min("at").alias("first"))
    earlier = Window.partitionBy("concept").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    offsets = sizes.select("range", "concept", (F.coalesce(F.sum("n").over(earlier), F.lit(0)) + 1 - F.col("first")).alias("shift"))
    return placed.join(F.broadcast(offsets), ["range", "concept"]).select("concept", "doc_id", "weight", (F.col("at") + F.col("shift")).cast("int").alias("depth"))


def weight_bins(weight: Column) -> Column:
    """Numbers that rise with the rounded weights by which streams are sorted, 256 for every doubling."""
    return F.floor(F.log2(F.greatest(F.round(weight, 12), F.lit(1e-12))) * 256).cast("int")


def prefix_rows(d_u: DataFrame, sizes: DataFrame, limit: int) -> DataFrame:
    """The rows of ``d_u`` that hold the first ``limit`` ranks of each concept: all from the bin where they end, and one
    bin below, for sums that differ in their last place. ``sizes``: rows by concept and bin."""
    above = F.sum("n").over(Window.partitionBy("concept").orderBy(F.desc("bin")).rowsBetween(Window.unboundedPreceding, -1))
    least = sizes.withColumn("above", F.coalesce(above, F.lit(0))).where(F.col("above") < limit).groupBy("concept").agg((F.min("bin") - 1).alias("least"))
    return d_u.join(F.broadcast(least), "concept").where(weight_bins(F.col("weight")) >= F.col("least")).drop("least")


def stopping_depths(known: DataFrame, thr: DataFrame, k: int) -> DataFrame:
    """(qid, stop): the first depth at which k of the documents seen by then reach the threshold there.

    That is where the k-th best score seen reaches it. Documents are dealt into blocks of depths; a block starts from the
    k best scores of all blocks before it, so one pass over the documents answers all depths.
    """
    block = lambda c: F.floor((F.col(c) - 1) / BLOCK).cast("int").alias("block")
    none = F.lit(None).cast("double")
    docs = known.select("qid", block("seen"), "seen", F.round("score", 9).alias("score"), none.alias("thr"))
    depths = materialise(thr.select("qid", block("depth"), F.col("depth").alias("seen"), none.alias("score"), F.round("thr", 9).alias("thr")), "depths")
    w = Window.partitionBy("qid", "block").orderBy(F.desc("score"))
    best = docs.withColumn("n", F.row_number().over(w)).where(F.col("n") <= k).select("qid", "block", "score")
    asked = depths.select("qid", "block").distinct().withColumn("score", none)

    def carry(table: pa.Table) -> pa.Table:
        scores: dict[int, list[float]] = {}
        for b, x in sorted(zip(table.column("block").to_pylist(), table.column("score").to_pylist(), strict=True), key=lambda r: r[0]):
            scores.setdefault(b, []).extend([] if x is None else [x])
        held, out = [], []
        for b, xs in scores.items():
            out.append(held)
            held = heapq.nlargest(k, held + xs)
        qid = table.column("qid")[0].as_py()
        return pa.table({"qid": pa.array([qid] * len(out), pa.int32()), "block": pa.array(list(scores), pa.int32()), "held": pa.array(out, pa.list_(pa.float64()))})

    heads = best.unionByName(asked).groupBy("qid").applyInArrow(carry, "qid int, block int, held array<double>")
    empty = F.lit(None).cast("array<double>")
    rows = docs.withColumn("held", empty).unionByName(depths.withColumn("held", empty)).unionByName(heads.select("qid", "block", F.lit(0).alias("seen"), none.alias("score"), none.alias("thr"), "held"))

    def first(table: pa.Table) -> pa.Table:
        seen, score, thr = (table.column(n).to_numpy() for n in ("seen", "score", "thr"))
        heap = sorted(next(x for x in table.column("held").to_pylist() if x is not None))
        levels, found = np.flatnonzero(~np.isnan(thr)), np.flatnonzero(~np.isnan(score))
        levels, found = levels[np.argsort(seen[levels])], found[np.argsort(seen[found])]
        ends = np.searchsorted(seen[found], seen[levels], "right").tolist()
        values, at, stop = score[found].tolist(), 0, []
        for depth, least, end in zip(seen[levels].tolist(), thr[levels].tolist(), ends, strict=True):
            for x in values[at:end]:
                if len(heap) < k:
                    heapq.heappush(heap, x)
                elif x > heap[0]:
                    heapq.heapreplace(heap, x)
            at = end
            if len(heap) == k and heap[0] >= least:
                stop = [depth]
                break
        return pa.table({"qid": pa.array([table.column("qid")[0].as_py()] * len(stop), pa.int32()), "stop": pa.array(stop, pa.int32())})

    return rows.groupBy("qid", "block").applyInArrow(first, "qid int, stop int").groupBy("qid").agg(F.min("stop").alias("stop"))


def monotone_topk(d_u: DataFrame, qhat: DataFrame, c: int, k: int, merge: str = "cosine") -> DataFrame:
    """Naive ranked: concept streams sorted by score, merged by a threshold algorithm that trusts ``merge`` to be monotone.

    Set form: a document is seen at its least rank in any stream; the threshold at a depth merges the streams' values
    there; the answer is the best k of those seen at the first depth at which k seen documents reach the threshold.
    With a monotone merge this is exact; with cosine it stops too early. Ranks are taken a prefix at a time, the first
    FIRST, then FURTHER times as many, for the queries that have not stopped; one that never stops is merged to the end.
    Only the rows of a prefix are sorted and written; how many rows a stream has by weight says where the prefix ends.
    """
    if merge not in MERGES:
        raise ValueError(f"merge is one of {sorted(MERGES)}")
    used = d_u.join(F.broadcast(qhat.select("concept").distinct()), "concept") if merge != "cosine" else d_u
    used = used.where("weight > 0")
    sizes = materialise(used.groupBy("concept", weight_bins(F.col("weight")).alias("bin")).agg(F.count(F.lit(1)).alias("n")), "sizes")
    longest = sizes.groupBy("concept").agg(F.sum("n").alias("n")).agg(F.max("n")).first()[0] or 0
    qhat = materialise(qhat, "queries")
    waiting, limit, parts = {r.qid for r in qhat.select("qid").distinct().collect()}, FIRST, []
    while waiting:
        rows = materialise(prefix_rows(used, sizes, limit), "prefix")
        known, stops = merged_until(used, streams_by_rank(rows), qhat, sorted(waiting), limit, k, merge)
        done = waiting if limit >= longest else set(stops)
        parts.append((known.where(F.col("qid").isin(sorted(done))), {q: stops.get(q, 2**31 - 1) for q in done}))
        waiting, limit = waiting - done, limit * FURTHER
    spark = d_u.sparkSession
    ends = F.broadcast(spark.createDataFrame([(q, stop) for _, of in parts for q, stop in of.items()], "qid int, stop int"))
    found = [known for known, of in parts if of]
    seen = reduce(DataFrame.unionByName, found) if found else spark.createDataFrame([], f"qid int, doc_id {dict(d_u.dtypes)['doc_id']}, score double, seen int")
    return S.ranked(seen.join(ends, "qid").where("seen <= stop").select("qid", "doc_id", "score"), k)


def merged_until(d_u: DataFrame, streams: DataFrame, qhat: DataFrame, qids: list[int], limit: int, k: int, merge: str) -> tuple[DataFrame, dict[int, int]]:
    """(qid, doc_id, score, seen) of the documents met in the first ``limit`` ranks, and the depth at which each of ``qids``
    stops there, if it does. Only these documents are scored; that takes all of their concept scores."""
    near, asked = streams.where(F.col("depth") <= limit), qhat.where(F.col("qid").isin(qids))
    first = materialise(near.groupBy("doc_id").agg(F.min("depth").alias("seen")), "first")
    met = first.select("doc_id") if first.count() <= SMALL_ROWS else first.select("doc_id").hint("merge")
    rows = d_u.join(met, "doc_id", "left_semi").select("concept", "doc_id", "weight")
    scores = S.context_cosine(rows, asked) if merge == "cosine" else monotone_scores(rows, asked, merge)
    # Thresholds per depth and query: streams past their end count as 0.
    at = near.select("concept", "depth", F.col("weight").alias("t"))
    if merge == "cosine":
        norms = at.groupBy("depth").agg(F.sqrt(F.sum(F.col("t") * F.col("t"))).alias("n"))
        dots = at.join(F.broadcast(asked), "concept").groupBy("qid", "depth").agg(F.sum(F.col("t") * F.col("qhat")).alias("dot"))
        thr = dots.join(norms, "depth").select("qid", "depth", (F.col("dot") / F.col("n")).alias("thr"))
    else:
        thr = merged(at.join(F.broadcast(asked), "concept"), ["qid", "depth"], "t", merge, asked).select("qid", "depth", F.col("score").alias("thr"))
    known = materialise(scores.join(first, "doc_id").select("qid", "doc_id", "score", "seen"), "seen")
    return known, {r.qid: r.stop for r in stopping_depths(known, thr, k).collect()}


def merged(rows: DataFrame, keys: list[str], value: str, merge: str, qhat: DataFrame) -> DataFrame:
    """``keys`` and score: weighted values of a query's concepts merged; absent ones count as 0."""
    n = qhat.groupBy("qid").agg(F.count(F.lit(1)).alias("concepts"))
    x = F.col(value) * F.col("qhat") if merge in ("sum", "avg") else F.col(value)
    agg = {"sum": F.sum(x), "avg": F.sum(x), "min": F.min(x), "max": F.max(x), "product": F.product(x)}[merge]
    out = rows.groupBy(*keys).agg(agg.alias("score"), F.count(F.lit(1)).alias("got")).join(F.broadcast(n), "qid")
    if merge == "avg":
        return out.withColumn("score", F.col("score") / F.col("concepts"))
    if merge in ("min", "product"):
        return out.withColumn("score", F.when(F.col("got") == F.col("concepts"), F.col("score")).otherwise(0.0))
    return out


def monotone_scores(d_u: DataFrame, qhat: DataFrame, merge: str) -> DataFrame:
    """(qid, doc_id, score) of a monotone merge over the query's concepts."""
    return merged(d_u.join(F.broadcast(qhat), "concept"), ["qid", "doc_id"], "weight", merge, qhat).select("qid", "doc_id", "score")
