"""Cone-pruned top-k with all rounds inside a shard (V7): documents are independent, so each shard runs the rounds over
its own lists as vector blocks and returns its best k and its counts; the shards' rows are merged by one more top-k.

A shard holds lists and nothing else. A round reads one band of every list and leaves out positions of excluded
documents; a concept score is fetched when its document is met in one of the concept's lists, and a document is scored
only once all of its concept scores are known. Counts are of what was read: list positions that were not skipped, and
weights looked up by document.

A first wave scores a hash sample of documents exactly; the k-th best of a subset never exceeds the true one, so it is
a floor that all shards start from.

Access regimes (P6): ``full`` looks up a met document's score in the concepts that met it and in the significant one,
``random`` looks up all of its concepts at once, ``sorted_only`` never looks up, and keeps an interval per concept.
Scores other than cosine (V8) come with their own bound (``functions.bounds``).
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import bounds, cone
from ..functions import score as S
from ..functions.bounds import far_radius, near_radius
from ..sources.tables import materialise, materialise_by
from .index import build_lists, prune_terms

SAMPLE = 101  # one in so many documents is scored in the first wave
SHARD_ROWS, LEAST_ROWS = 500_000, 100_000  # list positions per shard, about: at most, and if there are fewer shards than cores
ACCESS = ("full", "random", "sorted_only")


class Shard:
    """Lists of a shard by term: documents (numbered in order of id) by falling weight with band edges, and by document."""

    def __init__(self, doc_id: np.ndarray, term: np.ndarray, band: np.ndarray, weight: np.ndarray):
        self.ids, at = np.unique(doc_id, return_inverse=True)
        self.bands = int(band.max()) + 1 if len(band) else 0
        self.lists: dict[int, tuple[np.ndarray, np.ndarray, np.ndarray]] = {}
        self.by_doc: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        order = np.lexsort((at, -weight, band, term))
        at, term, band, weight = at[order], term[order], band[order], weight[order]
        kinds, first = np.unique(term, return_index=True)
        for t, i, j in zip(kinds.tolist(), first, np.append(first[1:], len(term)), strict=True):
            edges = i + np.searchsorted(band[i:j], np.arange(self.bands + 1))
            self.lists[t] = at[i:j], weight[i:j], edges - i
            by = np.argsort(at[i:j])
            self.by_doc[t] = at[i:j][by], weight[i:j][by]

    def band(self, t: int, r: int) -> tuple[np.ndarray, np.ndarray]:
        docs, weights, edges = self.lists[t]
        return docs[edges[r] : edges[r + 1]], weights[edges[r] : edges[r + 1]]

    def after(self, t: int, r: int) -> float:
        """The largest weight of the list beyond band r."""
        _, weights, edges = self.lists[t]
        return float(weights[edges[r + 1]]) if edges[r + 1] < len(weights) else 0.0

    def lookup(self, t: int, docs: np.ndarray) -> np.ndarray:
        have, weights = self.by_doc[t]
        at = np.minimum(np.searchsorted(have, docs), len(have) - 1)
        return np.where(have[at] == docs, weights[at], 0.0)


class Context:
    """Concepts over the lists of a shard: the terms of each concept and their weights, and the thresholds per round."""

    def __init__(self, shard: Shard, rows: list[tuple[int, int, float]], c: int):
        self.shard, self.c = shard, c
        self.terms: list[list[tuple[int, float]]] = [[] for _ in range(c)]
        self.concepts: dict[int, list[tuple[int, float]]] = {}
        for h, t, w in rows:
            if t in shard.lists:
                self.terms[h].append((t, w))
                self.concepts.setdefault(t, []).append((h, w))
        # Scores that some query has looked up serve the others as well.
        self.cached = np.full((c, len(shard.ids)), np.nan)
        self.taus = np.array([[min(1.0, sum(w * shard.after(t, r) for t, w in ts)) for ts in self.terms] for r in range(shard.bands)]).reshape(-1, c)

    def value(self, h: int, docs: np.ndarray) -> np.ndarray:
        fresh = docs[np.isnan(self.cached[h, docs])]
        if len(fresh):
            self.cached[h, fresh] = sum((w * self.shard.lookup(t, fresh) for t, w in self.terms[h]), np.zeros(len(fresh)))
        return self.cached[h, docs]


@dataclass
class Reads:
    sorted: int = 0
    random: int = 0


class Partial:
    """What is known of each document's concept scores: lo <= score <= lo + open, exactly where ``known``."""

    def __init__(self, ctx: Context, reads: Reads, access: str):
        m = len(ctx.shard.ids)
        self.ctx, self.reads, self.access = ctx, reads, access
        self.lo = np.zeros((m, ctx.c))
        self.known = np.zeros((m, ctx.c), bool)
        self.found = np.zeros(m, bool)
        self.out = np.zeros(m, bool)

    def fetch(self, h: int, docs: np.ndarray) -> None:
        docs = docs[~self.known[docs, h]]
        if len(docs):
            self.lo[docs, h] = self.ctx.value(h, docs)
            self.known[docs, h] = True
            self.reads.random += len(docs) * len(self.ctx.terms[h])

    def complete(self, docs: np.ndarray) -> None:
        for h in range(self.ctx.c):
            self.fetch(h, docs)

    def read(self, r: int, sig: int, exclude: bool) -> None:
        """Band r of every list; positions of excluded documents are skipped."""
        met = np.zeros((self.ctx.c, len(self.found)), bool)
        for t, uses in self.ctx.concepts.items():
            docs, weights = self.ctx.shard.band(t, r)
            if exclude and len(docs):
                stay = ~self.out[docs]
                docs, weights = docs[stay], weights[stay]
            self.reads.sorted += len(docs)
            for h, w in uses:
                met[h, docs] = True
                if self.access == "sorted_only":
                    self.lo[docs, h] += w * weights
        every = met.any(axis=0)
        self.found |= every
        if self.access == "sorted_only":
            return
        met[:, self.out] = False
        every = np.flatnonzero(every & ~self.out)
        if self.access == "random":
            self.complete(every)
            return
        for h in np.flatnonzero(met.any(axis=1)).tolist():
            self.fetch(h, np.flatnonzero(met[h]))
        self.fetch(sig, every)

    def highest(self, rows: np.ndarray, r: int) -> np.ndarray:
        """Upper ends of the concept scores of ``rows`` after round r."""
        tau = self.ctx.taus[r]
        if self.access != "sorted_only":
            return np.where(self.known[rows], self.lo[rows], tau)
        # Lists in which a document has been met add nothing more.
        left = np.tile(np.array([sum(w * self.ctx.shard.after(t, r) for t, w in ts) for ts in self.ctx.terms]), (len(self.ctx.shard.ids), 1))
        for t, uses in self.ctx.concepts.items():
            docs, _, edges = self.ctx.shard.lists[t]
            most = self.ctx.shard.after(t, r)
            if most > 0:
                for h, w in uses:
                    left[docs[: edges[r + 1]], h] -= w * most
        return np.minimum(self.lo[rows] + np.maximum(left[rows], 0.0), 1.0)


def run_rounds(ctx: Context, qhat: np.ndarray, k: int, bound: str = "cone", floor_mode: str = "corner", near: str = "safe", sig: str | int = "max", exclude: bool = True, seed: float = 0.0, access: str = "full", score: str = "cosine"):
    """Numbers and scores of the best k documents of a shard, and what each round read and left."""
    if access not in ACCESS:
        raise ValueError(f"access is one of {ACCESS}")
    measure = bounds.SCORES[score]
    s = cone.significant(list(qhat), sig)
    reads = Reads()
    state = Partial(ctx, reads, access)
    exact = np.full(len(ctx.shard.ids), np.nan)
    floor, counts = seed, []
    cone_test = bound == "cone" and score == "cosine" and access != "sorted_only"

    def settle(docs: np.ndarray) -> None:
        """Score documents whose concept scores are all known."""
        docs = docs[np.isnan(exact[docs])]
        exact[docs] = measure.value(state.lo[docs], qhat)

    for r in range(ctx.shard.bands):
        before = reads.sorted, reads.random
        state.read(r, s, exclude)
        tau = ctx.taus[r]
        live = np.flatnonzero(state.found & ~state.out)
        high = state.highest(live, r)
        if access == "sorted_only":
            whole = ~(high > state.lo[live] + 1e-15).any(axis=1)
        else:
            state.known[:, tau <= 0] = True
            whole = state.known[live].all(axis=1)
        settle(live[whole])
        partly = live[~whole]
        lo, hi = state.lo[partly], high[~whole]
        if floor_mode == "corner":
            sure = np.concatenate([exact[live[whole]], measure.least(lo, hi, qhat)])
        else:
            if floor_mode in ("safe", "printed") and floor > 0 and len(partly) and access != "sorted_only" and score == "cosine":
                w = state.lo[partly, s]
                p = w[:, None] * qhat / qhat[s]
                ends = np.where(np.abs(tau - p) > np.abs(p), tau, 0.0)
                far = np.sqrt(((np.where(state.known[partly], lo, ends) - p) ** 2).sum(1))
                inside = (w > 0) & (far < near_radius(w, qhat[s], floor, floor_mode if floor_mode == "printed" else near) - cone.EPS)
                state.complete(partly[inside])
                settle(partly[inside])
                partly, lo, hi = partly[~inside], lo[~inside], hi[~inside]
            scored = np.flatnonzero(~np.isnan(exact) & ~state.out)
            sure = exact[scored]
        if len(sure) >= k:
            floor = max(floor, float(np.partition(sure, len(sure) - k)[len(sure) - k]) - 1e-12)
        if floor > 0 and len(partly):
            if cone_test:
                w = state.lo[partly, s]
                p = w[:, None] * qhat / qhat[s]
                near_p = np.where(state.known[partly], lo, np.clip(p, 0.0, tau))
                far = far_radius(w, qhat[s], floor)
                drop = np.isfinite(far) & (np.sqrt(((near_p - p) ** 2).sum(1)) > far + cone.EPS)
            elif score == "cosine" and access != "sorted_only":
                drop = cone.box_bound(np.where(state.known[partly], lo, np.nan), tau, qhat) < floor - cone.EPS
            else:
                drop = measure.most(lo, hi, qhat) < floor - cone.EPS
            state.out[partly[drop]] = True
        counts.append((r, reads.sorted - before[0], reads.random - before[1], int(state.out.sum()), int((~np.isnan(exact)).sum()), floor))
    ok = np.flatnonzero(~state.out & (np.nan_to_num(exact, nan=0.0) > 0))
    order = ok[np.lexsort((ok, -np.round(exact[ok], 9)))][:k]
    return order, exact[order], counts


def context_lists(postings: DataFrame, u: DataFrame, shards: int | None = None, base: int = 4) -> DataFrame:
    """(shard, tno, band, doc_id, weight), written once, in buckets of shards: the lists of context words, numbered by
    ``term_numbers``."""
    spark, mine = u.sparkSession, prune_terms(postings, u)
    if shards is None:
        n = mine.count()
        shards = max(1, -(-n // SHARD_ROWS), min(-(-n // LEAST_ROWS), spark.sparkContext.defaultParallelism))
    numbers = F.broadcast(spark.createDataFrame(sorted(term_numbers(u).items()) or [("", 0)], "term string, tno int"))
    mine = mine.join(numbers, "term").select("doc_id", F.col("tno").alias("term"), "weight")
    # More buckets than shards, so that few have several.
    lists = build_lists(mine, shards, base, buckets=4 * shards).select("shard", F.col("term").alias("tno"), "band", "doc_id", "weight")
    return materialise_by(lists, "context-lists", "shard", 4 * shards, dealt=True)


def term_numbers(u: DataFrame) -> dict[str, int]:
    return {t: i for i, t in enumerate(sorted(r.term for r in u.select("term").distinct().collect()))}


def search(lists: DataFrame, q: DataFrame, u: DataFrame, c: int, k: int, seeds: dict | None = None, **options) -> DataFrame:
    """Best documents and costs of every shard, query and context of ``u`` (by its ctx_id, 0 if it has none)."""
    u = u if "ctx_id" in u.columns else u.withColumn("ctx_id", F.lit(0))
    numbers = term_numbers(u)
    contexts: dict[int, list[tuple[int, int, float]]] = {}
    for r in u.select("ctx_id", "concept", "term", "weight").collect():
        contexts.setdefault(r.ctx_id, []).append((r.concept, numbers[r.term], r.weight))
    vectors = [(ctx, qid, np.array(v)) for ctx in sorted(contexts) for qid, v in S.query_vectors(q, u.where(F.col("ctx_id") == ctx), c).items()]
    seeds = seeds or {}
    names = ["ctx_id", "qid", "shard", "kind", "doc_id", "score", "round", "sorted", "random", "excluded", "complete", "floor"]

    def run(table: pa.Table) -> pa.Table:
        shard = Shard(*(table.column(n).to_numpy() for n in ("doc_id", "tno", "band", "weight")))
        number = table.column("shard")[0].as_py()
        known = {ctx: Context(shard, rows, c) for ctx, rows in contexts.items()}
        out = []
        for ctx, qid, qhat in vectors:
            order, scores, counts = run_rounds(known[ctx], qhat, k, seed=seeds.get((ctx, qid), 0.0), **options)
            out += [(ctx, qid, number, "doc", int(shard.ids[i]), float(x), 0, 0, 0, 0, 0, 0.0) for i, x in zip(order, scores, strict=True)]
            out += [(ctx, qid, number, "cost", 0, 0.0, *row) for row in counts]
        columns = list(zip(*out, strict=True)) if out else [[] for _ in names]
        kinds = [pa.int32(), pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.float64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64()]
        return pa.table([pa.array(col, kind) for col, kind in zip(columns, kinds, strict=True)], names=names)

    schema = "ctx_id int, qid int, shard int, kind string, doc_id long, score double, round int, sorted long, random long, excluded long, complete long, floor double"
    return lists.groupBy("shard").applyInArrow(run, schema)


def sample_floors(postings: DataFrame, q: DataFrame, u: DataFrame, k: int) -> dict:
    """(ctx_id, qid) -> a score that the k-th best document reaches at least, from the first wave."""
    sample = materialise(postings.where(F.pmod(F.xxhash64("doc_id"), F.lit(SAMPLE)) == 0), "sample")
    out = {}
    for ctx in [r.ctx_id for r in u.select("ctx_id").distinct().collect()] if "ctx_id" in u.columns else [0]:
        one = u.where(F.col("ctx_id") == ctx) if "ctx_id" in u.columns else u
        best = S.ranked(S.context_cosine(S.project(sample, one), S.project_queries(q, one)), k).where(F.col("rank") == k)
        out |= {(ctx, r.qid): r.score - 1e-5 for r in best.select("qid", "score").collect()}
    return out


def cone_topk_shards(postings: DataFrame, q: DataFrame, u: DataFrame, c: int, k: int, *, bound: str = "cone", floor: str = "corner", near: str = "safe", sig: str | int = "max", exclude: bool = True, shards: int | None = None, base: int = 4, seed_wave: bool = True, access: str = "full", score: str = "cosine", lists: DataFrame | None = None, by_context: bool = False) -> tuple[DataFrame, DataFrame]:
    """(ranked, costs): costs has qid, shard, round, sorted, random, excluded, complete, floor.

    ``lists``: what ``context_lists`` wrote for the same context, if it is there already. ``by_context``: ``u`` holds
    several contexts by ctx_id, and rows are ranked for each of them.
    """
    u = u if by_context or "ctx_id" not in u.columns else u.drop("ctx_id")
    lists = lists if lists is not None else context_lists(postings, u, shards, base)
    seeds = sample_floors(postings, q, u, k) if seed_wave and score == "cosine" else {}
    rows = materialise(search(lists, q, u, c, k, seeds, bound=bound, floor_mode=floor, near=near, sig=sig, exclude=exclude, access=access, score=score), "shards")
    docs, costs = rows.where("kind = 'doc'"), rows.where("kind = 'cost'").drop("kind", "doc_id", "score")
    if not by_context:
        return S.ranked(docs.select("qid", "doc_id", "score"), k), costs.drop("ctx_id")
    key = docs.select(F.struct("ctx_id", "qid").alias("qid"), "doc_id", "score")
    return S.ranked(key, k).select("qid.ctx_id", "qid.qid", "doc_id", "score", "rank"), costs
