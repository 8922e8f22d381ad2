"""Experiment workloads on the given tables: matrices (W1 to W4), contexts, queries, and the sweeps."""

from __future__ import annotations

import time
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import context, text, weights
from ..functions import score as S
from ..sources.tables import ONCE, discard, materialise, materialise_by, scratch, settings, table
from . import baselines as B
from . import metrics, shards


def cust_name(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dense: customers by part names, summed quantities."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    p = table(spark, sf_dir, "part").select("p_partkey", "p_name")
    raw = li.join(o, li["l_orderkey"] == o["o_orderkey"]).join(p, li["l_partkey"] == p["p_partkey"]).groupBy(F.col("o_custkey").alias("doc_id"), F.col("p_name").alias("term")).agg(F.sum("l_quantity").alias("weight"))
    return weights.unit(raw, ["doc_id"])


def emb_halves(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Dense: vectors split into positive and negative halves, so that weights aren't negative."""
    e = table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("doc_id"), F.posexplode("embedding").alias("pos", "x"))
    x = F.col("x").cast("double")
    return weights.unit(e.select("doc_id", F.concat(F.when(x >= 0, "p").otherwise("n"), F.col("pos").cast("string")).alias("term"), F.abs(x).alias("weight")).where("weight > 0"), ["doc_id"])


def cust_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sparse: customers by parts."""
    li = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity")
    o = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey")
    raw = li.join(o, li["l_orderkey"] == o["o_orderkey"]).groupBy(F.col("o_custkey").alias("doc_id"), F.col("l_partkey").cast("string").alias("term")).agg(F.sum("l_quantity").alias("weight"))
    return weights.unit(raw, ["doc_id"])


def order_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Sparse, many short rows: orders by parts."""
    li = table(spark, sf_dir, "lineitem")
    raw = li.groupBy(F.col("l_orderkey").alias("doc_id"), F.col("l_partkey").cast("string").alias("term")).agg(F.sum("l_quantity").alias("weight"))
    return weights.unit(raw, ["doc_id"])


def docs(spark: SparkSession, sf_dir: str, scheme: str = "tfidf") -> DataFrame:
    d = table(spark, sf_dir, "documents")
    return weights.build(text.tokens(d), scheme, d.count())


MATRICES = {"dense": cust_name, "emb": emb_halves, "sparse": cust_part, "short": order_part, "docs": docs}


def zipf_matrix(spark: SparkSession, m: int, l: int, fill: float, s: float = 1.0, seed: int = 1) -> DataFrame:  # noqa: E741
    """The generator itself: every document has fill * l columns, drawn by integer arithmetic, weights 1 / rank^s."""
    per = max(1, round(fill * l))
    step = next(x for x in range(max(1, l // 2) | 1, l + l, 2) if _coprime(x, l))
    rows = spark.range(m).select(F.col("id").alias("doc_id"), F.explode(F.sequence(F.lit(0), F.lit(per - 1))).alias("i"))
    col = F.pmod(F.col("doc_id") * 7919 + F.col("i") * step + seed, F.lit(l))
    rank = F.pmod(F.col("doc_id") * 31 + F.col("i") * 17 + seed, F.lit(per)) + 1
    return weights.unit(rows.select("doc_id", F.concat(F.lit("t"), col.cast("string")).alias("term"), (F.lit(1.0) / F.pow(rank.cast("double"), F.lit(s))).alias("weight")), ["doc_id"])


def _coprime(a: int, b: int) -> bool:
    while b:
        a, b = b, a % b
    return a == 1


@dataclass
class Workload:
    """A matrix with its context and queries; the matrix is written once."""

    postings: DataFrame
    u: DataFrame
    q: DataFrame
    c: int
    documents: int

    @property
    def qhat(self) -> DataFrame:
        return S.project_queries(self.q, self.u)

    def exact(self, k: int) -> DataFrame:
        return B.accumulate_topk(self.postings, self.q, self.u, k)


def eligible(vocab: DataFrame, matrix: str, m: int) -> DataFrame:
    """Terms that contexts draw from: of texts those in at least 5 documents and at most 40 % of them."""
    return vocab.where(F.col("df").between(5, 0.4 * m)) if matrix == "docs" else vocab


def workload(spark: SparkSession, sf_dir: str, matrix: str, c: int = 16, words: int = 3, n: int = 30, odd_weight: float = 1.0, kind: str = "random", postings: DataFrame | None = None, by_document: bool = False) -> Workload:
    """``postings``: the matrix, if another workload has written it already. ``by_document``: the matrix is written in
    buckets of documents, context and queries as tables, so that a document's rows are together and small sides are known."""
    if postings is None:
        rows = MATRICES[matrix](spark, sf_dir)
        postings = materialise_by(rows, matrix, "doc_id", int(spark.conf.get("spark.sql.shuffle.partitions"))) if by_document else materialise(rows, matrix)
    m = table(spark, sf_dir, "documents").count() if matrix == "docs" else postings.select("doc_id").distinct().count()
    vocab = eligible(weights.vocabulary(postings), matrix, m)
    vocab = materialise(vocab, "vocabulary") if by_document else vocab
    u = context.synthetic(vocab, c)
    q = context.queries(vocab, c, n, words, odd_weight) if kind == "random" else u.where(F.col("concept") < n).select(F.col("concept").alias("qid"), "term", "weight")
    return Workload(postings, materialise(u, "context"), materialise(q, "queries"), c, m) if by_document else Workload(postings, u, q, c, m)


METHODS = ("accumulate", "scan", "cone", "box", "monotone", "rewrite", "cosine", "diagonal")
TIMED = ("scan", "accumulate", "cone", "monotone", "rewrite")
BUCKET_ROWS, SLICE_ROWS = 500_000, 60_000_000  # of copied documents, about: postings per bucket, postings written at once
#: While methods are timed: joined contexts and queries are estimated at the product of their sizes, a few MB.
TIMING = ONCE | {"spark.sql.autoBroadcastJoinThreshold": str(16 << 20)}


def run_method(w: Workload, name: str, k: int, lists: DataFrame | None = None) -> DataFrame:
    """Ranked rows of a method; each is run with its defaults. ``lists``: the pruning engine's lists, built beforehand."""
    if name == "accumulate":
        return w.exact(k)
    if name == "scan":
        return B.scan_sql(w.postings.sparkSession, w.postings, w.q, w.u, k)
    if name in ("cone", "box"):
        return shards.cone_topk_shards(w.postings, w.q, w.u, w.c, k, bound=name, lists=lists)[0]
    if name == "monotone":
        return B.monotone_topk(S.project(w.postings, w.u), w.qhat, w.c, k)
    return {"rewrite": B.rewrite_topk, "diagonal": B.accumulate_diagonal}[name](w.postings, w.q, w.u, k) if name != "cosine" else B.cosine_topk(w.postings, w.q, k)


def precision_sweep(w: Workload, ks=(5, 10, 20, 50, 100), methods=METHODS) -> DataFrame:
    """(method, k, precision): mean over queries for every k."""
    top = max(ks)
    truth = materialise(w.exact(top), "truth")
    parts = []
    for name in methods:
        deep = materialise(run_method(w, name, top), name) if name != "monotone" else None
        for k in ks:
            got = deep if deep is not None else run_method(w, name, k)
            parts.append(metrics.precision_at_k(got, truth, k).agg(F.round(F.avg("precision"), 4).alias("precision")).select(F.lit(name).alias("method"), F.lit(k).alias("k"), "precision"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def replicated(w: Workload, times: int) -> Workload:
    """The workload with every document ``times`` times, under new ids."""
    spark = w.postings.sparkSession
    last, n = w.postings.agg(F.max("doc_id"), F.count(F.lit(1))).first()
    buckets = max(int(spark.conf.get("spark.sql.shuffle.partitions")), -(-n * times // BUCKET_ROWS))
    at_once = max(1, SLICE_ROWS // max(n, 1))
    parts = []
    for i in range(0, times, at_once):
        copy = F.explode(F.sequence(F.lit(i), F.lit(min(i + at_once, times) - 1)))
        parts.append(w.postings.withColumn("i", copy).select((F.col("doc_id") + F.col("i") * ((last or 0) + 1)).alias("doc_id"), "term", "weight"))
    return Workload(materialise_by(parts[0], "copies", "doc_id", buckets, more=parts[1:]), w.u, w.q, w.c, w.documents * times)


def time_rows(w: Workload, k: int, methods=TIMED, repeats: int = 1, lists: DataFrame | None = None) -> list[tuple[str, float, float]]:
    """(method, seconds, speed-up over the accumulators) of all queries of a workload (C2, C6). Postings and the pruning
    engine's lists are there already, as the published indexes are; ``lists``, if they are written. What a method writes is
    deleted when it has been timed."""
    lists = lists if lists is not None else shards.context_lists(w.postings, w.u.drop("ctx_id"))
    took = {}
    for name in methods:
        with scratch(), settings(w.postings.sparkSession, TIMING):
            took[name] = metrics.timed(lambda n=name: run_method(w, n, k, lists), repeats)
    base = took.get("accumulate", min(took.values()))
    return [(name, round(t, 3), round(metrics.speedup(base, t), 3)) for name, t in took.items()]


def time_sweep(points: Iterable[tuple[int, Workload, int]], methods=TIMED, repeats: int = 1) -> DataFrame:
    """(at, method, seconds, speedup) for (value of the varied parameter, workload, k) points (W7 to W9, W12). The lists
    are written once for the points of a workload that follow each other, and deleted after the last of them."""
    rows, last, lists, spark = [], None, None, None
    for at, w, k in points:
        if w is not last:
            if lists is not None:
                discard(lists)
            last, lists, spark = w, shards.context_lists(w.postings, w.u.drop("ctx_id")), w.postings.sparkSession
        rows += [(at, *row) for row in time_rows(w, k, methods, repeats, lists)]
    discard(lists)
    return spark.createDataFrame(rows, "at int, method string, seconds double, speedup double")


def by_concepts(spark: SparkSession, sf_dir: str, matrix: str, cs: tuple[int, ...], k: int) -> list[tuple[int, Workload, int]]:
    """Points of ``time_sweep`` for contexts of ``cs`` concepts over one matrix, which is written once."""
    first = workload(spark, sf_dir, matrix, c=cs[0], by_document=True)
    return [(c, first if c == cs[0] else workload(spark, sf_dir, matrix, c=c, postings=first.postings, by_document=True), k) for c in cs]


def by_copies(spark: SparkSession, sf_dir: str, matrix: str, times: tuple[int, ...], k: int) -> Iterator[tuple[int, Workload, int]]:
    """Points of ``time_sweep`` for ``times`` copies of the documents. The copies of a point are written when it is asked
    for, and deleted when the next one is."""
    w = workload(spark, sf_dir, matrix, by_document=True)
    for n in times:
        copies = replicated(w, n)
        yield n, copies, k
        discard(copies.postings)


def positions(w: Workload) -> int:
    """List positions that the accumulators read for all queries: the whole lists of context words."""
    terms = [r.term for r in w.u.select("term").distinct().collect()]
    return w.postings.where(F.col("term").isin(terms)).count() * w.qhat.select("qid").distinct().count()


def access_sweep(w: Workload, k: int = 10) -> DataFrame:
    """(method, sorted, random, excluded_share): what the pruning variants read against the accumulators."""
    lists = shards.context_lists(w.postings, w.u.drop("ctx_id"))
    rows = [("accumulate", float(positions(w)), 0.0, 0.0)]
    variants = [("cone/exact", {"floor": "exact", "seed_wave": False}), ("cone/safe", {"floor": "safe"}), ("cone/corner", {}), ("box/corner", {"bound": "box"}),
                ("box/no feedback", {"bound": "box", "exclude": False}), ("box/random", {"bound": "box", "access": "random"}), ("box/sorted only", {"bound": "box", "access": "sorted_only"})]
    for name, options in variants:
        _, costs = shards.cone_topk_shards(w.postings, w.q, w.u, w.c, k, lists=lists, **options)
        a = metrics.accesses(costs).agg(F.sum("sorted"), F.sum("random")).first()
        share = metrics.exclusion(costs, w.documents).agg(F.avg("share")).first()[0]
        rows.append((name, float(a[0]), float(a[1]), round(share, 4)))
    return w.postings.sparkSession.createDataFrame(rows, "method string, sorted double, random double, excluded_share double")


def floor_gain(workloads: dict[str, Workload], k: int = 10) -> DataFrame:
    """(workload, floor, seconds, reads, gain): the partial floor off and on (C4, W10); gain is the ratio of reads."""
    rows = []
    for name, w in workloads.items():
        lists, first = shards.context_lists(w.postings, w.u.drop("ctx_id")), 0.0
        for floor in ("exact", "corner"):
            began = time.perf_counter()
            _, costs = shards.cone_topk_shards(w.postings, w.q, w.u, w.c, k, bound="box", floor=floor, seed_wave=False, lists=lists)
            a = metrics.accesses(costs).agg(F.sum("sorted"), F.sum("random")).first()
            reads = float(a[0] + a[1])
            first = first or reads
            rows.append((name, floor, round(time.perf_counter() - began, 3), reads, round(first / max(reads, 1.0), 4)))
    return next(iter(workloads.values())).postings.sparkSession.createDataFrame(rows, "workload string, floor string, seconds double, reads double, gain double")
