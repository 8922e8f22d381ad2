"""Scores: plain cosine (M5), Boolean and fuzzy matching (M5a), concept projection (M7, M8), context cosine (M9, M9a),
two contexts compared (M9b) and witnesses that cosine is not monotone (M10).

Everything is keyed by ``qid`` so that one plan answers any number of queries over one read of the postings.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..sources.tables import materialise


def ranked(scores: DataFrame, k: int) -> DataFrame:
    """The best ``k`` per qid by (score rounded to 9 places, doc_id): qid, doc_id, score, rank."""
    w = Window.partitionBy("qid").orderBy(F.desc(F.round("score", 9)), "doc_id")
    return scores.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("qid", "doc_id", F.round("score", 6).alias("score"), "rank")


def cosine(postings: DataFrame, q: DataFrame) -> DataFrame:
    """(qid, doc_id, score) of unit rows and unit queries: the query is small and broadcast."""
    return postings.join(F.broadcast(q.select("qid", "term", F.col("weight").alias("qw"))), "term").groupBy("qid", "doc_id").agg(F.sum(F.col("weight") * F.col("qw")).alias("score"))


def boolean(postings: DataFrame, terms: list[str], mode: str = "all") -> DataFrame:
    """doc_id of documents with all, or any, of the terms."""
    hits = postings.where(F.col("term").isin(terms)).groupBy("doc_id").agg(F.count_distinct("term").alias("n"))
    return hits.where(F.col("n") >= (len(set(terms)) if mode == "all" else 1)).select("doc_id")


def fuzzy(postings: DataFrame, q: DataFrame, norm: str = "min") -> DataFrame:
    """(qid, doc_id, score) by a monotone merge of weights; for min and product all terms must be there."""
    size = q.groupBy("qid").agg(F.count(F.lit(1)).alias("n"))
    hits = postings.join(F.broadcast(q.select("qid", "term")), "term")
    merge = {"min": F.min("weight"), "max": F.max("weight"), "product": F.product("weight")}[norm]
    scored = hits.groupBy("qid", "doc_id").agg(merge.alias("score"), F.count(F.lit(1)).alias("got"))
    return scored.select("qid", "doc_id", "score") if norm == "max" else scored.join(F.broadcast(size), "qid").where("got = n").select("qid", "doc_id", "score")


def project(postings: DataFrame, u: DataFrame) -> DataFrame:
    """D_u (doc_id, concept, weight): the context is small and broadcast; one shuffle by document."""
    ctx = F.broadcast(u.select("concept", "term", F.col("weight").alias("uw")))
    return postings.join(ctx, "term").groupBy("doc_id", "concept").agg(F.sum(F.col("weight") * F.col("uw")).alias("weight"))


def project_queries(q: DataFrame, u: DataFrame) -> DataFrame:
    """(qid, concept, qhat): queries in concept space, unit; queries that no concept knows vanish."""
    x = q.join(u.select("concept", "term", F.col("weight").alias("uw")), "term").groupBy("qid", "concept").agg(F.sum(F.col("weight") * F.col("uw")).alias("qw"))
    norm = F.sqrt(F.sum(F.col("qw") * F.col("qw")).over(Window.partitionBy("qid")))
    return x.withColumn("qhat", F.col("qw") / norm).where("qhat > 0").select("qid", "concept", "qhat")


def query_vectors(q: DataFrame, u: DataFrame, c: int) -> dict[int, list[float]]:
    """qid -> unit vector of c concept weights; c doubles per query reach the driver."""
    out: dict[int, list[float]] = {}
    for r in project_queries(q, u).collect():
        out.setdefault(r.qid, [0.0] * c)[r.concept] = r.qhat
    return out


def context_cosine(d_u: DataFrame, qhat: DataFrame) -> DataFrame:
    """(qid, doc_id, score): cosine in concept space; documents without context or without a common concept vanish.

    Norms and dot products come from one pass over D_u: the concept scores of a document are one group.
    """
    norms = d_u.groupBy("doc_id").agg(F.sqrt(F.sum(F.col("weight") * F.col("weight"))).alias("n"), F.collect_list(F.struct("concept", "weight")).alias("xs"))
    parts = norms.where("n > 0").select("doc_id", "n", F.explode("xs").alias("x")).select("doc_id", "n", "x.concept", "x.weight")
    hits = parts.join(F.broadcast(qhat), "concept")
    return hits.groupBy("qid", "doc_id").agg((F.sum(F.col("weight") * F.col("qhat")) / F.max("n")).alias("score"))


def context_cosine_slim(postings: DataFrame, relation: DataFrame, links: DataFrame, q: DataFrame) -> DataFrame:
    """(qid, doc_id, score) of R^T d against C R^T q: documents skip the concept-concept step."""
    rel = relation.select("term", "concept", "weight")
    d_r = project(postings, rel)
    q_r = q.join(rel.select("term", "concept", F.col("weight").alias("r")), "term").groupBy("qid", "concept").agg(F.sum(F.col("weight") * F.col("r")).alias("w"))
    q_c = q_r.join(links.select(F.col("concept_b").alias("concept"), "concept_a", F.col("weight").alias("c")), "concept").groupBy("qid", "concept_a").agg(F.sum(F.col("w") * F.col("c")).alias("qw"))
    norm = F.sqrt(F.sum(F.col("qw") * F.col("qw")).over(Window.partitionBy("qid")))
    qhat = q_c.withColumn("qhat", F.col("qw") / norm).select("qid", F.col("concept_a").alias("concept"), "qhat")
    return context_cosine(d_r, qhat)


def compare_contexts(postings: DataFrame, q: DataFrame, u1: DataFrame, u2: DataFrame, k: int) -> DataFrame:
    """(qid, doc_id, rank1, rank2): where two users' contexts put the best documents of the same query."""
    first, second = (ranked(context_cosine(project(postings, u), project_queries(q, u)), k).select("qid", "doc_id", F.col("rank").alias(name)) for u, name in ((u1, "rank1"), (u2, "rank2")))
    return first.join(second, ["qid", "doc_id"], "full_outer")


def dense(d_u: DataFrame, c: int) -> DataFrame:
    """(doc_id, v array<double> of length c)."""
    m = d_u.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct("concept", "weight"))).alias("m"))
    return m.select("doc_id", F.transform(F.sequence(F.lit(0), F.lit(c - 1)), lambda h: F.coalesce(F.try_element_at("m", h), F.lit(0.0))).alias("v"))


def dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


TILE = 8192  # rows per bit set of ``dominators``


def prefixes(order: np.ndarray) -> np.ndarray:
    """Bit sets over the rows of an order: number r holds its first r rows."""
    bits = np.zeros((len(order) + 1, -(-len(order) // 64)), np.uint64)
    bits[np.arange(1, len(order) + 1), order // 64] = np.uint64(1) << (order % 64).astype(np.uint64)
    return np.bitwise_or.accumulate(bits, axis=0, out=bits)


def dominators(v: np.ndarray, score: np.ndarray, w: np.ndarray, t: np.ndarray, step: int = 512) -> tuple[np.ndarray, np.ndarray]:
    """For each row of (v, score): how many rows of (w, t) are at least as large in every coordinate but score less, and the
    first of them (-1: none). By tiles of (w, t): a bit set for each rank in each coordinate, and their intersections."""
    count, first = np.zeros(len(score), np.int64), np.full(len(score), -1)
    for start in range(0, len(t), TILE):
        tile = [*w[start : start + TILE].T, t[start : start + TILE]]
        orders = [np.argsort(x, kind="stable") for x in tile]
        bits = [prefixes(o) for o in orders]
        whole = bits[-1][-1].copy()
        bits[:-1] = [whole & ~b for b in bits[:-1]]
        ranks = [np.searchsorted(x[o], y, "left") for x, o, y in zip(tile, orders, [*v.T, score - 1e-9], strict=True)]
        some = np.flatnonzero(np.all([r < len(tile[-1]) for r in ranks[:-1]], axis=0) & (ranks[-1] > 0))
        for i in range(0, len(some), step):
            rows = some[i : i + step]
            hit = bits[0][ranks[0][rows]]
            for b, r in zip(bits[1:], ranks[1:], strict=True):
                hit &= b[r[rows]]
            n = np.bitwise_count(hit).sum(axis=1, dtype=np.int64)
            count[rows] += n
            new = np.flatnonzero((n > 0) & (first[rows] < 0))
            word = (hit[new] != 0).argmax(axis=1)
            low = hit[new, word]
            first[rows[new]] = start + word * 64 + np.bitwise_count((low & (~low + np.uint64(1))) - np.uint64(1))
    return count, first


def dominated(d_u: DataFrame, qhat: list[float], block: int = 1 << 17) -> DataFrame:
    """(doc_id, score, dominated, by, by_score, pairs): every document, whether another is at least as large in every
    concept but scores less, the least id of such a document, its score and how many there are. Blocks of documents are
    compared with each other, and equal documents of a block once; documents without any concept have no score and don't
    take part. Each row is sent to all blocks, so blocks are as large as a task's bit sets allow."""
    q = F.array(*[F.lit(x) for x in qhat])
    rows = dense(d_u, len(qhat)).where(F.exists("v", lambda x: x != 0))
    rows = materialise(rows.withColumn("score", dot(F.col("v"), q) / F.sqrt(dot(F.col("v"), F.col("v")))), "scored")
    n = max(1, -(-rows.count() // block))
    dealt = rows.withColumn("at", F.pmod(F.xxhash64("doc_id"), F.lit(n)).cast("int"))
    every = F.explode(F.sequence(F.lit(0), F.lit(n - 1)))
    low, high = dealt.withColumn("i", F.col("at")).withColumn("j", every), dealt.withColumn("j", F.col("at")).withColumn("i", every)
    id_type, width = rows.schema["doc_id"].dataType.simpleString(), len(qhat)

    def compare(lows: pa.Table, highs: pa.Table) -> pa.Table:
        (ids, v, s), (other, w, t) = ((x.column("doc_id"), x.column("v").combine_chunks().flatten().to_numpy().reshape(-1, width), x.column("score").to_numpy()) for x in (lows, highs))
        order = np.array(pc.sort_indices(other), dtype=np.int64)
        kinds, kind = np.unique(np.column_stack([v, s]), axis=0, return_inverse=True)
        count, first = (x[kind.reshape(-1)] for x in dominators(kinds[:, :-1], kinds[:, -1], w[order], t[order]))
        hits = np.flatnonzero(count)
        at = order[first[hits]]
        return pa.table({"doc_id": ids.take(hits), "by": other.take(at), "by_score": t[at], "pairs": count[hits]})

    found = low.groupBy("i", "j").cogroup(high.groupBy("i", "j")).applyInArrow(compare, f"doc_id {id_type}, by {id_type}, by_score double, pairs long")
    best = found.groupBy("doc_id").agg(F.min(F.struct("by", "by_score")).alias("best"), F.sum("pairs").alias("pairs"))
    return rows.join(best, "doc_id", "left").select("doc_id", F.round("score", 6).alias("score"), F.col("pairs").isNotNull().alias("dominated"), F.col("best.by").alias("by"), F.round("best.by_score", 6).alias("by_score"), F.coalesce("pairs", F.lit(0).cast("long")).alias("pairs"))
