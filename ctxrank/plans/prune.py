"""Cone-pruned top-k (M17 to M20, V1 to V6) in rounds over list bands.

A round reads one band of the context words' lists, leaves out what is excluded, completes the newly met concept
scores by one batched lookup, lowers the thresholds, refreshes every query's floor, and tests the documents that are
partly known. The state (qid, doc_id, v, status) is written to the shared folder every round, so plans stay small.
Exclusion is an anti join on (qid, doc_id), distributed like the state: it may hold most documents. The driver holds c
thresholds and one floor per query.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame, Observation, Window
from pyspark.sql import functions as F

from ..functions import cone
from ..functions import score as S
from ..sources.tables import discard, materialise
from . import index as I


@dataclass
class Result:
    ranked: DataFrame
    costs: dict[str, float] = field(default_factory=dict)
    per_round: list[dict[str, float]] = field(default_factory=list)


def thresholds(meta: dict[tuple[str, int], float], u_rows: list[tuple[int, str, float]], c: int, band: int) -> list[float]:
    """tau after a band: the largest weight of the next band of every list, 0 past its end."""
    tau = [0.0] * c
    for concept, term, weight in u_rows:
        tau[concept] += weight * meta.get((term, band + 1), 0.0)
    return [min(1.0, t) for t in tau]


def cone_topk(postings: DataFrame, q: DataFrame, u: DataFrame, c: int, k: int, *, bound: str = "cone", floor: str = "corner", near: str = "safe",
              schedule: str = "lockstep", sig: str | int = "max", exclude: bool = True, shards: int = 1, base: int = I.BAND_BASE, lists: DataFrame | None = None) -> Result:
    """The best ``k`` documents per query by cosine in concept space.

    bound: ``cone`` (the far radius) or ``box`` (the exact bound). floor: ``exact`` (complete documents only),
    ``safe``/``printed`` (documents inside the cone are scored at once) or ``corner`` (a certain score of every partly
    known document). exclude: whether dropped documents leave the index scan.
    """
    spark = postings.sparkSession
    lists = I.prune_terms(lists if lists is not None else I.build_lists(postings, shards, base), u)
    lists = materialise(lists, "lists", partition=["band"])  # a round reads the files of its band only
    mine = materialise(postings.join(F.broadcast(u.select("term").distinct()), "term", "left_semi"), "forward")
    u_rows = [(r.concept, r.term, r.weight) for r in u.select("concept", "term", "weight").collect()]
    meta: dict[tuple[str, int], float] = {}
    for r in I.bands(lists).groupBy("term", "band").agg(F.max("w_max").alias("w")).collect():
        meta[r.term, r.band] = r.w
    # A band that a list skips in one shard may be present in another; what follows is at most the next one present.
    top_band = max((b for _, b in meta), default=-1)
    for term in {t for t, _ in meta}:
        for b in range(top_band - 1, -1, -1):
            meta[term, b] = max(meta.get((term, b), 0.0), meta.get((term, b + 1), 0.0))
    vectors = S.query_vectors(q, u, c)
    sigs = {qid: cone.significant(v, sig) for qid, v in vectors.items()}
    floors = dict.fromkeys(vectors, 0.0)
    ctx = F.broadcast(u.select("concept", "term").distinct())
    empty = spark.createDataFrame([], "qid int, doc_id long, v array<double>, status string")
    state, costs, rounds = empty, {"sorted": 0.0, "random": 0.0, "skipped": 0.0}, []
    if not vectors:
        return Result(spark.createDataFrame([], "qid int, doc_id long, score double, rank int"), costs | {"rounds": 0.0}, rounds)

    def query_table() -> DataFrame:
        rows = [(qid, v, sigs[qid], v[sigs[qid]], floors[qid]) for qid, v in vectors.items()]
        return F.broadcast(spark.createDataFrame(rows, "qid int, qhat array<double>, sig int, q_sig double, floor double"))

    # Reading order: every concept's bands in step, or the significant concepts' lists completely first.
    sig_terms = [t for h, t, _ in u_rows if h in set(sigs.values())]
    steps = [("band", b) for b in range(top_band + 1)]
    if schedule == "sig_first":
        steps = [("sig", top_band)] + steps
    read_sig, previous = False, {}
    for kind, b in steps:
        if kind == "sig":
            block, read_sig = lists.where(F.col("term").isin(sig_terms)), True
        else:
            block = lists.where(F.col("band") == b)
            if read_sig:
                block = block.where(~F.col("term").isin(sig_terms))
        tau = thresholds(meta, u_rows, c, b if kind == "band" else -1)
        if read_sig:
            for h in set(sigs.values()):
                tau[h] = sum(w * (0.0 if t in sig_terms else meta.get((t, b + 1 if kind == "band" else 0), 0.0)) for hh, t, w in u_rows if hh == h)
        tau_col = F.array(*[F.lit(float(t)) for t in tau])
        met = block.join(ctx, "term").select("doc_id", "concept").distinct().crossJoin(query_table().select("qid", "sig", "q_sig", "floor"))
        gone = state.where("status = 'out'").select("qid", "doc_id")
        kept = met.join(gone, ["qid", "doc_id"], "left_anti") if exclude else met
        if read_sig:
            # Once the floor is above what a document without the significant concept can reach, none can enter.
            live = state.where("status <> 'out'").select("qid", "doc_id", F.lit(True).alias("live"))
            kept = kept.join(live, ["qid", "doc_id"], "left").where(F.col("live") | (F.col("floor") <= F.sqrt(F.lit(1.0) - F.col("q_sig") * F.col("q_sig")))).drop("live")
        seen = Observation()
        reads = materialise(kept.observe(seen, F.count(F.lit(1)).alias("n")).select("qid", "doc_id", "concept", "sig"), "reads")
        keys = reads.select("qid", "doc_id", "concept").union(reads.select("qid", "doc_id", F.col("sig").alias("concept"))).distinct()
        known = state.select("qid", "doc_id", F.posexplode("v").alias("concept", "x")).where("x is not null").select("qid", "doc_id", "concept")
        keys = materialise(keys.join(known, ["qid", "doc_id", "concept"], "left_anti"), "keys")
        found = keys.join(I.lookup(mine, keys, u), ["doc_id", "concept"], "left").select("qid", "doc_id", "concept", F.coalesce("weight", F.lit(0.0)).alias("weight"))
        fresh = found.groupBy("qid", "doc_id").agg(F.map_from_entries(F.collect_list(F.struct("concept", "weight"))).alias("m"))
        state = state.join(fresh, ["qid", "doc_id"], "full_outer")
        stale = [t for t in (reads, keys) if t is not None]
        old = F.coalesce("v", F.array_repeat(F.lit(None).cast("double"), c))
        ended = F.array(*[F.lit(t <= 0.0) for t in tau])
        v = F.transform(F.arrays_zip(old.alias("v"), ended.alias("e")), lambda z, h: F.coalesce(z["v"], F.try_element_at("m", h), F.when(z["e"], F.lit(0.0))))
        state = materialise(state.select("qid", "doc_id", v.alias("v"), F.coalesce("status", F.lit("live")).alias("status")), "merged")
        # Floors: the k-th best certain score of documents that are not out.
        joined = state.where("status <> 'out'").join(query_table(), "qid")
        complete = F.forall("v", lambda x: x.isNotNull())
        if floor == "corner":
            sure = joined.select("qid", cone.corner(F.col("v"), tau_col, F.col("qhat")).alias("s"))
        else:
            inside = complete
            if floor in ("safe", "printed"):
                inside = complete | cone.promotable(F.col("v"), tau_col, F.element_at("v", F.col("sig") + 1), F.col("qhat"), F.col("q_sig"), F.col("floor"), floor if floor == "printed" else near)
            chosen = joined.where(inside)
            promoted = materialise(chosen.where(~complete).select("qid", "doc_id", F.posexplode("v").alias("concept", "x")).where("x is null").select("qid", "doc_id", "concept"), "promoted") if floor != "exact" else None
            exact = chosen.where(complete).select("qid", (S.dot(F.col("v"), F.col("qhat")) / F.sqrt(S.dot(F.col("v"), F.col("v")))).alias("s"))
            if promoted is not None:
                extra = promoted.join(I.lookup(mine, promoted, u), ["doc_id", "concept"]).groupBy("qid", "doc_id").agg(F.map_from_entries(F.collect_list(F.struct("concept", "weight"))).alias("m"))
                full = chosen.where(~complete).join(extra, ["qid", "doc_id"], "left").withColumn("v", F.transform("v", lambda x, h: F.coalesce(x, F.try_element_at("m", h), F.lit(0.0))))
                exact = exact.unionByName(full.select("qid", (S.dot(F.col("v"), F.col("qhat")) / F.sqrt(S.dot(F.col("v"), F.col("v")))).alias("s")))
                costs["random"] += promoted.count()
            sure = exact
        nth = sure.where("s > 0").withColumn("n", F.row_number().over(Window.partitionBy("qid").orderBy(F.desc("s")))).where(F.col("n") == k)
        for r in nth.select("qid", "s").collect():
            floors[r.qid] = max(floors[r.qid], r.s - 1e-12)
        # Tests of the partly known.
        tested = state.join(query_table(), "qid")
        w = F.element_at("v", F.col("sig") + 1)
        partly = (F.col("status") == "live") & ~complete
        if bound == "box":
            ceiling = cone.box_bound_udf(F.col("v"), tau_col, F.col("qhat"))
            tested = tested.withColumn("ceiling", F.when(partly & (F.col("floor") > 0), ceiling))
            drop = F.col("ceiling") < F.col("floor") - cone.EPS
        else:
            drop = w.isNotNull() & cone.droppable(F.col("v"), tau_col, w, F.col("qhat"), F.col("q_sig"), F.col("floor"))
        state = materialise(tested.select("qid", "doc_id", "v", F.when(partly & F.coalesce(drop, F.lit(False)), "out").otherwise(F.col("status")).alias("status")), "state")
        random_reads = keys.count()
        for table in stale + ([merged_before] if (merged_before := previous.get("state")) is not None else []):
            discard(table)
        previous["state"] = state
        n_out, n_live = state.agg(F.count_if(F.col("status") == "out"), F.count_if(partly)).first()
        costs["sorted"] += seen.get["n"]
        costs["random"] += random_reads
        rounds.append({"band": b, "sorted": seen.get["n"], "excluded": n_out, "live": n_live, "floor": max(floors.values())})
    final = state.where("status <> 'out'").join(query_table(), "qid").withColumn("n", F.sqrt(S.dot(F.col("v"), F.col("v")))).where("n > 0")
    scored = final.select("qid", "doc_id", (S.dot(F.col("v"), F.col("qhat")) / F.col("n")).alias("score")).where("score > 0")
    costs |= {"rounds": float(len(rounds)), "excluded": float(state.where("status = 'out'").count()), "states": float(state.count())}
    return Result(S.ranked(scored, k), costs, rounds)


def snapshot(postings: DataFrame, q: DataFrame, u: DataFrame, c: int, k: int, depth: int, near: str = "safe") -> DataFrame:
    """One stateless round at a depth for the first query (V5): doc_id, known, gap, r_far, r_near, droppable, promotable.

    The floor is the k-th best score of documents that are complete at that depth, 0 when there are fewer.
    """
    lists = I.build_lists(postings)
    curve = I.threshold_curve(lists, u).where(F.col("depth") == depth)
    tau = [0.0] * c
    for r in curve.collect():
        tau[r.concept] = r.tau
    qhat = min(S.query_vectors(q, u, c).items())[1]
    sig = cone.significant(qhat)
    full = S.dense(S.project(postings, u), c)
    met = I.first_seen(lists, u).where(F.col("depth") <= depth).groupBy("doc_id").agg(F.collect_set("concept").alias("met"))
    tau_col, q_col = F.array(*[F.lit(t) for t in tau]), F.array(*[F.lit(x) for x in qhat])
    known = F.transform("v", lambda x, h: F.when(F.array_contains("met", h) | (h == sig) | (F.element_at(tau_col, h + 1) <= 0), x))
    rows = full.join(met, "doc_id").select("doc_id", F.col("v").alias("full"), known.alias("v"))
    rows = rows.withColumn("known", F.size(F.filter("v", lambda x: x.isNotNull())))
    exact = S.dot(F.col("full"), q_col) / F.sqrt(S.dot(F.col("full"), F.col("full")))
    best = rows.where(F.col("known") == c).select(exact.alias("s")).orderBy(F.desc("s")).limit(k).collect()
    floor = F.lit(float(best[-1].s) if len(best) == k else 0.0)
    w, q_sig = F.element_at("v", sig + 1), F.lit(qhat[sig])
    p = cone.project_point(w, q_col, q_sig)
    return rows.select(
        "doc_id", "known", F.round(cone.gap(cone.closest(F.col("v"), tau_col, p), p), 6).alias("gap"),
        F.round(F.when(cone.r_far(w, q_sig, floor) < float("inf"), cone.r_far(w, q_sig, floor)), 6).alias("r_far"), F.round(cone.r_near(w, q_sig, floor, near), 6).alias("r_near"),
        ((F.col("known") < c) & cone.droppable(F.col("v"), tau_col, w, q_col, q_sig, floor)).alias("droppable"),
        ((F.col("known") < c) & cone.promotable(F.col("v"), tau_col, w, q_col, q_sig, floor, near)).alias("promotable"))
