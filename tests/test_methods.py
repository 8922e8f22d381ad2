"""Worked examples, and every pruning variant against the exact baseline."""

from __future__ import annotations

from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from ctxrank.functions import context, query
from ctxrank.functions import score as S
from ctxrank.plans import baselines as B
from ctxrank.plans import index as I
from ctxrank.plans import metrics, prune, shards
from ctxrank.plans import workloads as W


def rows(df):
    return sorted((r.qid, r.rank, r.doc_id, round(r.score, 5)) for r in df.collect())


@pytest.fixture(scope="module")
def dense(spark, small):
    return W.workload(spark, small, "dense", c=8, words=4, n=3)


@pytest.fixture(scope="module")
def truth(dense):
    return rows(dense.exact(10))


def test_cosine_is_not_monotone(spark):
    d_u = spark.createDataFrame([(1, 0, 0.2), (1, 1, 0.2), (2, 0, 0.2), (2, 1, 0.8)], "doc_id long, concept int, weight double")
    h = 0.5**0.5
    qhat = spark.createDataFrame([(0, 0, h), (0, 1, h)], "qid int, concept int, qhat double")
    got = {r.doc_id: r.score for r in S.context_cosine(d_u, qhat).collect()}
    assert got[1] == pytest.approx(1.0) and got[2] == pytest.approx(0.857493, abs=1e-5)
    assert [(r.doc_id, r.by) for r in S.dominated(d_u, [h, h]).where("dominated").collect()] == [(1, 2)]


def test_registered_precision_sweep_has_all_methods(spark, small):
    from ctxrank.method_queries import QUERIES

    got = {(r.method, r.k): r.precision for r in QUERIES["precision_sweep"](spark, small).collect()}
    assert set(got) == {(m, k) for m in W.METHODS for k in (5, 10, 20, 50, 100)}
    assert all(got[m, k] == 1.0 for m in ("accumulate", "cone", "box") for k in (5, 10, 20, 50, 100))
    assert all(0 <= p <= 1 for p in got.values())


def test_dominated_covers_all_documents(spark):
    rng = np.random.default_rng(3)
    v = rng.integers(0, 5, (700, 3)).astype(float)
    q = [0.6, 0.0, 0.8]
    d_u = spark.createDataFrame([(i, h, float(x)) for i, r in enumerate(v) for h, x in enumerate(r) if x], "doc_id long, concept int, weight double")
    got = {r.doc_id: r for r in S.dominated(d_u, q, 150).collect()}
    used = [i for i in range(700) if v[i].any()]
    s = {i: float(v[i] @ q / np.sqrt(v[i] @ v[i])) for i in used}
    assert sorted(got) == used
    for i in used:
        by = [j for j in used if (v[i] <= v[j]).all() and s[i] > s[j] + 1e-9]
        assert (got[i].dominated, got[i].by, got[i].pairs) == (bool(by), by[0] if by else None, len(by))
        assert got[i].score == pytest.approx(s[i], abs=1e-6) and (not by or got[i].by_score == pytest.approx(s[by[0]], abs=1e-6))
    assert any(r.dominated and r.doc_id >= 300 for r in got.values())
    assert S.dominated(d_u.where("doc_id < 12"), q, 2).count() == sum(i < 12 for i in used)
    assert not S.dominated(d_u.limit(0), q).collect()


@pytest.mark.parametrize("tile", [64, 70, 8192])
def test_dominators_are_those_of_all_pairs(monkeypatch, tile):
    monkeypatch.setattr(S, "TILE", tile)
    rng = np.random.default_rng(5)
    for n in (0, 1, 300):
        v, s = rng.integers(0, 6, (n, 3)) / 2.0, rng.integers(0, 40, n) / 40.0
        count, first = S.dominators(v, s, v, s, step=97)
        for i in range(n):
            hit = (s < s[i] - 1e-9) & (v >= v[i]).all(axis=1)
            assert (count[i], first[i]) == (hit.sum(), hit.argmax() if hit.any() else -1)


def test_dominated_sends_each_row_to_few_blocks(spark, monkeypatch):
    """At 900,000 documents no row is copied more than eight times for each side."""
    sent = []
    monkeypatch.setattr(S.F, "sequence", lambda a, b, plain=F.sequence: sent.append(str(b)) or plain(a, b))
    few = spark.createDataFrame([(1, 0, 0.5), (2, 0, 0.7)], "doc_id long, concept int, weight double")
    frame = type(few)
    monkeypatch.setattr(frame, "count", lambda self: 900_000)
    S.dominated(few, [1.0])
    assert max(int(x.split("'")[1]) for x in sent) < 8


def test_relation_covers_the_whole_vocabulary(spark, tmp_path):
    from ctxrank.method_queries import QUERIES

    terms = ["tion", "étion", "ètion", "tioné", "tiôn", "çtionx", "the", "thé", "über", "日本", "with", "tha", "that"]
    labels = ["the", "that", "tion", "with"]
    spark.createDataFrame([(1, " ".join(terms))], "doc_id long, text string").write.parquet(f"{tmp_path}/documents.parquet")

    def distance(a, b):
        row = list(range(len(b) + 1))
        for i, x in enumerate(a, 1):
            last, row = row, [i]
            for j, y in enumerate(b, 1):
                row.append(min(last[j] + 1, row[-1] + 1, last[j - 1] + (x != y)))
        return row[-1]

    want = {(t, c): round(1 - distance(t, x) / max(len(t), len(x)), 6) for t in terms for c, x in enumerate(labels) if distance(t, x) <= 1}
    got = {(r.term, r.concept): r.weight for r in QUERIES["relate_levenshtein"](spark, str(tmp_path)).collect()}
    assert got == pytest.approx(want) and ("étion", 2) in got and ("thé", 0) in got


def test_a_sweep_writes_the_lists_of_a_workload_once(spark, small, monkeypatch):
    built, build = [], W.shards.context_lists
    monkeypatch.setattr(W.shards, "context_lists", lambda *a: built.append(build(*a)) or built[-1])
    given, run = [], W.run_method
    monkeypatch.setattr(W, "run_method", lambda w, n, k, lists=None: given.append((n, k, lists)) or run(w, n, k, lists))
    a, b = (W.workload(spark, small, "dense", c=c, n=2) for c in (2, 3))
    got = [(r.at, r.method) for r in W.time_sweep([(3, a, 3), (5, a, 5), (6, b, 5)], ("accumulate", "cone")).collect()]
    assert got == [(at, m) for at in (3, 5, 6) for m in ("accumulate", "cone")]
    assert len(built) == 2
    assert [(n, k, built.index(of)) for n, k, of in given] == [(m, k, i) for k, i in ((3, 0), (5, 0), (5, 1)) for m in ("accumulate", "cone")]



def test_sweep_over_concepts_writes_its_matrix_once(spark, small):
    (a, first, _), (b, second, _) = W.by_concepts(spark, small, "dense", (2, 3), 10)
    assert (a, first.c, b, second.c) == (2, 2, 3, 3) and first.postings is second.postings
    assert sorted(second.u.collect()) == sorted(W.workload(spark, small, "dense", c=3).u.collect())


def test_a_timed_sweep_groups_documents_without_a_shuffle_and_leaves_no_scratch(spark, small):
    from ctxrank.sources.tables import settings, shared_folder

    (_, w, k), = W.by_concepts(spark, small, "dense", (3,), 5)
    spark.conf.set("spark.sql.adaptive.enabled", "false")
    try:
        with settings(spark, W.TIMING):
            plans = [W.run_method(w, m, k)._jdf.queryExecution().executedPlan().toString() for m in ("scan", "accumulate", "rewrite")]
    finally:
        spark.conf.unset("spark.sql.adaptive.enabled")
    assert all("Exchange" in p and "Exchange hashpartitioning(doc_id" not in p and "Exchange hashpartitioning(qid" in p for p in plans)
    rounds = Path(shared_folder(spark).removeprefix("file://")) / "rounds"
    before = set(rounds.iterdir())
    assert len(W.time_sweep([(3, w, k)], ("accumulate", "cone", "monotone")).collect()) == 3
    assert set(rounds.iterdir()) == before


def test_prefixes_hold_the_first_ranks_and_little_else(dense):
    d_u = S.project(dense.postings, dense.u).where("weight > 0")
    sizes = d_u.groupBy("concept", B.weight_bins(F.col("weight")).alias("bin")).agg(F.count(F.lit(1)).alias("n"))
    whole, n = {(r.concept, r.depth): r.doc_id for r in B.streams_by_rank(d_u).collect()}, d_u.count()
    for limit in (1, 7, 2**30):
        prefix = B.prefix_rows(d_u, sizes, limit)
        got = {(r.concept, r.depth): r.doc_id for r in B.streams_by_rank(prefix).where(F.col("depth") <= limit).collect()}
        assert got == {key: doc for key, doc in whole.items() if key[1] <= limit}
        assert prefix.count() < n / 2 or limit > 7


def test_copies_are_written_in_slices_and_one_point_at_a_time(spark, small, monkeypatch):
    from ctxrank.sources.tables import shared_folder

    rounds = Path(shared_folder(spark).removeprefix("file://")) / "rounds"
    there = lambda: sum(p.name.startswith("copies_") for p in rounds.iterdir())
    before, whole = there(), {}
    for rows in (1, 10**9):
        monkeypatch.setattr(W, "SLICE_ROWS", rows)
        whole[rows] = []
        for n, w, _ in W.by_copies(spark, small, "dense", (1, 3), 10):
            assert there() == before + 1
            ids = sorted((r.term, r.doc_id) for r in w.postings.collect())
            whole[rows].append(ids)
            assert len(set(ids)) == len(ids) == n * len(whole[rows][0])
    assert whole[1] == whole[10**9] and there() == before


def test_scans_equal_accumulators(spark, dense, truth):
    assert rows(B.scan_sql(spark, dense.postings, dense.q, dense.u, 10)) == truth
    assert rows(B.scan_vectors(dense.postings, dense.q, dense.u, 10)) == truth


@pytest.mark.parametrize("options", [{}, {"bound": "box"}, {"floor": "exact", "seed_wave": False}, {"floor": "safe"}, {"floor": "printed"}, {"exclude": False}, {"sig": "second"}])
def test_shard_engine_is_exact(dense, truth, options):
    assert rows(shards.cone_topk_shards(dense.postings, dense.q, dense.u, dense.c, 10, shards=2, **options)[0]) == truth


@pytest.mark.parametrize("options", [{}, {"bound": "box", "schedule": "sig_first"}])
def test_round_engine_is_exact(dense, truth, options):
    result = prune.cone_topk(dense.postings, dense.q, dense.u, dense.c, 10, **options)
    assert rows(result.ranked) == truth
    assert result.costs["rounds"] == len(result.per_round)


def test_partial_floor_reads_no_more(dense):
    counts = {}
    for floor in ("exact", "corner"):
        costs = shards.cone_topk_shards(dense.postings, dense.q, dense.u, dense.c, 10, shards=1, floor=floor, bound="box", seed_wave=False)[1]
        counts[floor] = metrics.accesses(costs).agg(F.sum("sorted")).first()[0]
    assert counts["corner"] <= counts["exact"]


def test_naive_ranked_loses_and_monotone_merge_does_not(dense, truth):
    d_u = S.project(dense.postings, dense.u)
    exact = sorted(S.ranked(B.monotone_scores(d_u.where("weight > 0"), dense.qhat, "sum"), 10).collect())
    assert sorted(B.monotone_topk(d_u, dense.qhat, dense.c, 10, "sum").collect()) == exact
    naive = metrics.precision_at_k(B.monotone_topk(d_u, dense.qhat, dense.c, 10), dense.exact(10), 10).agg(F.avg("precision")).first()[0]
    assert naive < 1


@pytest.mark.parametrize("merge", ["cosine", "sum"])
def test_naive_ranked_by_prefixes_scores_only_what_it_meets(dense, monkeypatch, merge):
    d_u, scored = S.project(dense.postings, dense.u), []
    plain = B.merged_until
    monkeypatch.setattr(B, "merged_until", lambda *a: scored.append((out := plain(*a))[0].select("doc_id").distinct().count()) or out)
    got = {}
    for first, further in ((2**30, 2), (2, 32), (20, 32)):
        scored.clear()
        monkeypatch.setattr(B, "FIRST", first)
        monkeypatch.setattr(B, "FURTHER", further)
        got[first] = rows(B.monotone_topk(d_u, dense.qhat, dense.c, 5, merge)), scored.copy()
    assert got[2][0] == got[20][0] == got[2**30][0] != [] and len(got[2**30][1]) == 1
    assert merge != "cosine" or got[20][1][0] < got[2**30][1][0]


def test_identity_context_is_plain_cosine(dense):
    u = context.identity(dense.postings)
    assert rows(B.accumulate_topk(dense.postings, dense.q, u, 10)) == rows(B.cosine_topk(dense.postings, dense.q, 10)) == rows(B.rewrite_topk(dense.postings, dense.q, u, 10))


def test_streams_fall_and_respect_thresholds(dense):
    lists = I.build_lists(dense.postings)
    got = [(r.weight, r.depth) for r in I.concept_stream(lists, dense.postings, dense.u, 1).collect()]
    assert got == sorted(got, key=lambda x: -x[0])
    curve = {r.depth: r.tau for r in I.threshold_curve(lists, dense.u.where("concept = 1")).collect()}
    assert all(w > curve[d] - 1e-9 for w, d in got)
    taus = [curve[d] for d in sorted(curve)]
    assert taus == sorted(taus, reverse=True) and taus[-1] == 0


def test_zero_contexts_and_short_results(spark):
    p = spark.createDataFrame([(1, "a", 1.0), (2, "b", 1.0), (3, "c", 1.0)], "doc_id long, term string, weight double")
    u = spark.createDataFrame([(0, 0, "a", 1.0), (0, 1, "a", 0.6), (0, 1, "b", 0.8)], "ctx_id int, concept int, term string, weight double")
    q = query.vector(spark, {"a": 1.0})
    assert [r[1] for r in rows(B.accumulate_topk(p, q, u, 10))] == [1, 2]
    assert rows(shards.cone_topk_shards(p, q, u, 2, 10)[0]) == rows(B.accumulate_topk(p, q, u, 10)) == rows(prune.cone_topk(p, q, u, 2, 10).ranked)
    nothing = query.vector(spark, {"zzz": 1.0})
    assert not prune.cone_topk(p, nothing, u, 2, 10).ranked.collect()


def test_equal_documents_rank_by_id(spark):
    p = spark.createDataFrame([(i, t, x) for i in (5, 3, 9, 1) for t, x in (("a", 0.6), ("b", 0.8))], "doc_id long, term string, weight double")
    u = spark.createDataFrame([(0, 0, "a", 1.0), (0, 1, "b", 1.0)], "ctx_id int, concept int, term string, weight double")
    q = query.vector(spark, {"a": 1.0, "b": 0.5})
    assert [r[2] for r in rows(shards.cone_topk_shards(p, q, u, 2, 3)[0])] == [1, 3, 5]


def test_unsafe_near_radius_exceeds_the_safe_one():
    x = shards.near_radius(np.array([0.5]), 0.7, 0.95, "printed"), shards.near_radius(np.array([0.5]), 0.7, 0.95, "safe")
    assert x[0] > x[1]


@pytest.mark.parametrize("options", [{"access": "random"}, {"access": "sorted_only"}, {"bound": "box", "access": "sorted_only", "shards": 3}])
def test_access_regimes_are_exact(dense, truth, options):
    assert rows(shards.cone_topk_shards(dense.postings, dense.q, dense.u, dense.c, 10, **options)[0]) == truth


def test_excluded_documents_are_not_read(monkeypatch):
    rng = np.random.default_rng(4)
    x = rng.random((400, 6)) * (rng.random((400, 6)) < 0.7)
    x /= np.maximum(np.linalg.norm(x, axis=1), 1e-9)[:, None]
    doc, term = np.nonzero(x)
    weight = x[doc, term]
    depth = np.empty(len(doc), np.int64)
    for t in range(6):
        depth[term == t] = np.argsort(np.argsort(-weight[term == t]))
    shard = shards.Shard(doc, term, np.floor(np.log2(depth + 1)).astype(int), weight)
    uses = [(t // 2, t, 0.7) for t in range(6)]
    q = np.array([0.9, 0.3, 0.3]) / np.linalg.norm([0.9, 0.3, 0.3])
    exact = shards.bounds.Cosine.value(np.stack([0.7 * (x[:, 2 * h] + x[:, 2 * h + 1]) for h in range(3)], axis=1), q)
    best = np.lexsort((np.arange(400), -np.round(exact, 9)))[:5]
    looked: list[int] = []
    plain = shards.Shard.lookup
    monkeypatch.setattr(shards.Shard, "lookup", lambda self, t, docs: looked.append(len(docs)) or plain(self, t, docs))
    taken = {}
    for name, options in {"all": {"exclude": False}, "box": {}, "sorted": {"access": "sorted_only"}}.items():
        looked.clear()
        order, _, counts = shards.run_rounds(shards.Context(shard, uses, 3), q, 5, bound="box", **options)
        assert shard.ids[order].tolist() == best.tolist()
        taken[name] = sum(r[1] for r in counts), sum(looked)
    assert taken["all"][0] == len(doc) and taken["box"][0] < len(doc) and taken["sorted"][1] == 0
    assert taken["box"][1] <= taken["all"][1] <= 6 * 400


@pytest.mark.parametrize("name", ["cosine", "dice", "jaccard"])
def test_bounds_of_intervals_hold_and_are_reached(name):
    rng = np.random.default_rng(8)
    score = shards.bounds.SCORES[name]
    for _ in range(40):
        q = rng.random(4)
        q /= np.linalg.norm(q)
        lo = rng.random((1, 4)) * (rng.random((1, 4)) < 0.6)
        hi = lo + rng.random((1, 4)) * (rng.random((1, 4)) < 0.8)
        xs = lo + rng.random((4000, 4)) * (hi - lo)
        values = score.value(xs, q)
        most = score.most(lo, hi, q)[0]
        assert values.max() <= most + 1e-9 and values.min() >= score.least(lo, hi, q)[0] - 1e-9
        assert most <= values.max() + 0.1
