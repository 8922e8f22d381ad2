"""Exact top-k inner-product search with a pivot-distance index.

Inner products become distances: with M the largest norm of an indexed vector, v is lifted to (v, sqrt(M^2 - |v|^2))
and a query q to (q, 0); then |q - v|^2 = |q|^2 + M^2 - 2 q.v, so the nearest lifted vectors are those of greatest
inner product. Every vector is keyed by its nearest pivot and its distance to it; the vectors of a pivot are cut into
annuli (pages) of bounded size, whose distance bounds form a small directory.

Search runs in two rounds. The first visits, for every query, the annulus of its nearest pivot that lies at its own
distance, which gives a k-th score to beat. The second visits, of all other annuli, those whose distance bounds do not
exclude, by the triangle inequality, a distance as small as that score asks for. Within a page the annulus is expanded
outwards per query and entries beyond the bound are not considered. Queries are handled in blocks against pages; a
(page, block) pair is one row, so no task holds more than one page and one block at a time.

Equal vectors are stored once with their k + 1 least ids (no others can be among the k best), so a hot vector is one
entry. Vectors are integers (floor(scale * x)), and scores are exact integers: products are taken in doubles while no
score can reach 2^53, in 64-bit integers up to 2^63, and in Python's integers beyond; a score outside a long is given as
the nearest long. Bounds have room for the rounding of distances.

Cases: vectors that are null or hold null or non-finite components take no part, neither as query nor as candidate;
null ids neither; vectors of another length than the most frequent one (the greatest of equally frequent) neither, as they
have no inner product with it; fewer than k candidates give all; ties
go to the smaller id; rows that repeat id and vector count once; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialise, small

SCALE = 64
FIT_ROWS = 4096  # vectors on which pivots are fitted at most, by hash order
PIVOTS = 32
PAGE_ROWS = 2048  # distinct vectors per page, about
BLOCK_QUERIES = 512
K = 20


def usable(rows: DataFrame, scale: int = SCALE) -> DataFrame:
    """(vec_id, v array<long>) of the vectors that take part."""
    x = F.col("embedding")
    finite = F.forall(x, lambda e: e.isNotNull() & ~F.isnan(e.cast("double")) & (F.abs(e.cast("double")) < float("inf")))
    good = rows.where(F.col("vec_id").isNotNull() & x.isNotNull() & (F.size(x) > 0) & finite)
    ints = good.select("vec_id", F.transform(x, lambda e: F.floor(e.cast("double") * scale)).alias("v"))
    sizes = ints.groupBy(F.size("v").alias("n")).count().orderBy(F.desc("count"), F.desc("n")).limit(1).select("n")
    return ints.join(F.broadcast(sizes), F.size("v") == F.col("n"), "left_semi")


def distinct_vectors(vectors: DataFrame, k: int) -> DataFrame:
    """(v, ids): each distinct vector with its k + 1 least ids; heavy vectors are reduced before they are shuffled."""
    w = Window.partitionBy("v").orderBy("vec_id")
    least = vectors.distinct().withColumn("__n", F.row_number().over(w)).where(F.col("__n") <= k + 1)
    return least.groupBy("v").agg(F.array_sort(F.collect_list("vec_id")).alias("ids"))


def fit_pivots(vectors: DataFrame, n: int = PIVOTS, rows: int = FIT_ROWS) -> np.ndarray:
    """k-means centres of a bounded sample of distinct vectors; any pivots give right results."""
    sample = np.array([r[0] for r in vectors.select("v").orderBy(F.xxhash64("v"), "v").limit(rows).collect()], dtype=np.float64)
    rng = np.random.default_rng(1)
    centres = sample[rng.choice(len(sample), min(n, len(sample)), replace=False)]
    for _ in range(10):
        near = np.argmin((centres**2).sum(1) - 2 * sample @ centres.T, axis=1)
        centres = np.array([sample[near == i].mean(axis=0) if (near == i).any() else centres[i] for i in range(len(centres))])
    return centres


class Lift:
    """Distances in the lifted space, whose extra coordinate is 0 for pivots and queries."""

    def __init__(self, pivots: np.ndarray, reach: float):
        self.pivots, self.reach = pivots, reach

    def to_pivots(self, m: np.ndarray, lifted: bool) -> np.ndarray:
        norms = np.full(len(m), self.reach**2) if lifted else (m**2).sum(1)
        return np.sqrt(np.maximum(norms[:, None] + (self.pivots**2).sum(1) - 2 * m @ self.pivots.T, 0))


def _matrix(column: pa.Array) -> np.ndarray:
    flat = column.flatten().to_numpy(zero_copy_only=False)
    return flat.reshape(len(column), -1).astype(np.float64) if len(column) else np.zeros((0, 1))


def keyed(distinct: DataFrame, lift: Lift) -> DataFrame:
    """(pivot, dist, v, ids)."""
    id_type = distinct.schema["ids"].dataType.simpleString()

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                d = lift.to_pivots(_matrix(b.column("v")), True)
                near = np.argmin(d, axis=1)
                yield pa.RecordBatch.from_arrays([pa.array(near, pa.int32()), pa.array(d[np.arange(len(near)), near]), b.column("v"), b.column("ids")], ["pivot", "dist", "v", "ids"])

    return distinct.mapInArrow(run, f"pivot int, dist double, v array<long>, ids {id_type}")


def build_pages(index: DataFrame) -> DataFrame:
    """One row per page: pivot, lo, hi, n, and the page's vectors and ids as arrays.

    The annulus of a vector is the quantile bin of its distance within its pivot; bins are made for pages of about
    PAGE_ROWS, and a bin that is fuller, through equal distances, is dealt out by hash.
    """
    shape = index.groupBy("pivot").agg(F.count(F.lit(1)).alias("n"), F.percentile_approx("dist", [i / 64 for i in range(1, 64)], 2000).alias("cuts"))
    rows = index.join(F.broadcast(shape), "pivot")
    # Of 64 quantile bins as many are joined as make a page.
    bin64 = F.size(F.filter("cuts", lambda c: F.col("dist") > c))
    per_page = F.greatest(F.lit(1), (F.lit(64 * PAGE_ROWS) / F.col("n")).cast("int"))
    spread = F.greatest(F.lit(1), F.ceil(F.col("n") / (64.0 * PAGE_ROWS)).cast("int"))
    placed = rows.select("pivot", "dist", "v", "ids", (bin64 / per_page).cast("int").alias("ring"), F.pmod(F.xxhash64("v"), spread).alias("part"))
    members = F.array_sort(F.collect_list(F.struct("dist", "v", "ids")))
    pages = placed.groupBy("pivot", "ring", "part").agg(members.alias("m"))
    pages = pages.select("pivot", F.monotonically_increasing_id().alias("page"), F.element_at("m", 1)["dist"].alias("lo"), F.element_at("m", -1)["dist"].alias("hi"), F.col("m.dist").alias("dists"), F.flatten("m.v").alias("flat"), F.col("m.ids").alias("ids"))
    return materialise(pages, "pages")


def search_pairs(pairs: DataFrame, k: int, lift: Lift) -> DataFrame:
    """(query_id, vec_id, score): of each (page, block) row, each query's k best that its bound doesn't exclude."""
    kind = np.float64 if lift.reach**2 < 2.0**52 else np.int64 if lift.reach**2 < 2.0**62 else object

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in range(b.num_rows):
                row = {name: b.column(name)[r] for name in b.schema.names}
                q_ids = np.array(row["q_ids"].as_py())
                bound, q_dist = (np.array(row[c].as_py(), dtype=np.float64) for c in ("q_bound", "q_dist"))
                dists = row["dists"].values.to_numpy(zero_copy_only=False)
                first = np.searchsorted(dists, q_dist - bound, "left")
                last = np.searchsorted(dists, q_dist + bound, "right")
                asked = np.flatnonzero(last > first)
                if not len(asked):
                    continue
                # Only entries in the annulus of some query of the block are read.
                lo, hi = int(first[asked].min()), int(last[asked].max())
                q = row["q_flat"].values.to_numpy(zero_copy_only=False).reshape(len(q_ids), -1)[asked].astype(kind)
                width = q.shape[1]
                v = row["flat"].values.to_numpy(zero_copy_only=False)[lo * width : hi * width].reshape(-1, width).astype(kind)
                ids = row["ids"].as_py()
                scores = q @ v.T
                out_q, out_v, out_s = [], [], []
                for n, i in enumerate(asked.tolist()):
                    s = scores[n, first[i] - lo : last[i] - lo]
                    if len(s) > k + 1:
                        least = np.partition(s, len(s) - k - 1)[len(s) - k - 1]
                        take = np.flatnonzero(s >= least)
                    else:
                        take = np.arange(len(s))
                    found = sorted((-int(s[j]), x) for j in take for x in ids[first[i] + j] if x != q_ids[i])[:k]
                    out_q += [q_ids[i]] * len(found)
                    out_v += [x for _, x in found]
                    out_s += [max(-(2**63), min(2**63 - 1, -x)) for x, _ in found]
                yield pa.RecordBatch.from_arrays([pa.array(out_q, pa.int64()), pa.array(out_v, pa.int64()), pa.array(out_s, pa.int64())], ["query_id", "vec_id", "score"])

    return pairs.mapInArrow(run, "query_id long, vec_id long, score long")


def best(found: DataFrame, k: int) -> DataFrame:
    w = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", F.col("rank").cast("int"), "vec_id", "score")


def top_k(rows: DataFrame, is_query: Column, k: int = K) -> DataFrame:
    """query_id, rank, vec_id, score: the ``k`` greatest integer inner products of every row that ``is_query`` names."""
    spark = rows.sparkSession
    vectors = materialise(usable(rows).select(F.col("vec_id").cast("long").alias("vec_id"), "v"), "vectors")
    empty = spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    if vectors.isEmpty():
        return empty
    distinct = materialise(distinct_vectors(vectors, k), "distinct")
    square = F.aggregate("v", F.lit(0.0), lambda a, x: a + x.cast("double") * x.cast("double"))
    reach = float(np.sqrt(distinct.agg(F.max(square)).first()[0])) * (1 + 1e-12) + 1e-9
    lift = Lift(fit_pivots(distinct), reach)
    pages = build_pages(keyed(distinct, lift))
    queries = vectors.where(is_query).distinct()
    directory = pages.select("page", "pivot", "lo", "hi")

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            if b.num_rows:
                m = _matrix(b.column("v"))
                d = lift.to_pivots(m, False)
                yield pa.RecordBatch.from_arrays([b.column("vec_id"), b.column("v"), pa.array(list(d), pa.list_(pa.float64())), pa.array(np.argmin(d, axis=1), pa.int32()), pa.array((m**2).sum(1))], ["query_id", "v", "d", "near", "norm2"])

    placed = materialise(queries.mapInArrow(place, "query_id long, v array<long>, d array<double>, near int, norm2 double"), "queries")
    # Round 1: the ring of the nearest non-empty pivot whose bounds lie closest to the query's distance.
    rings = small(directory.groupBy("pivot").agg(F.array_sort(F.collect_list(F.struct("lo", "hi", "page"))).alias("rings")), pages.count())
    nearest = F.array_sort(F.transform("d", lambda x, i: F.struct(x.alias("x"), i.alias("i"))))
    homes = placed.withColumn("near", F.element_at(F.filter(nearest, lambda z: F.array_contains(F.lit(sorted(r[0] for r in directory.select("pivot").distinct().collect())), z["i"])), 1)["i"])
    homes = homes.join(rings, F.col("near") == F.col("pivot")).withColumn("dq", F.element_at("d", F.col("near") + 1))
    gap = lambda z: F.greatest(z["lo"] - F.col("dq"), F.col("dq") - z["hi"], F.lit(0.0))
    homes = homes.withColumn("home", F.element_at(F.array_sort(F.transform("rings", lambda z: F.struct(gap(z).alias("g"), z["page"].alias("p")))), 1)["p"])
    first = materialise(search_pairs(paired(homes.select("query_id", "v", F.col("home").alias("page"), F.lit(float("inf")).alias("bound"), "dq"), pages), k, lift), "first")
    beat = best(first, k).groupBy("query_id").agg(F.count(F.lit(1)).alias("n"), F.min("score").alias("least")).where(F.col("n") == k).select("query_id", "least")
    # Round 2: a candidate must be at least as good as the k-th score, so no further than this from the query.
    bound = F.when(F.col("least").isNull(), float("inf")).otherwise(F.sqrt(F.greatest(F.col("norm2") + reach**2 - 2 * F.col("least").cast("double"), F.lit(0.0))) + 1e-6 + 1e-7 * (F.sqrt("norm2") + reach))
    asking = homes.select("query_id", "v", "d", "norm2", "home").join(beat, "query_id", "left").withColumn("bound", bound)
    visits = asking.withColumn("z", F.explode(F.transform("d", lambda x, i: F.struct(i.alias("i"), x.alias("x")))))
    visits = visits.join(small(directory, pages.count()), F.col("z.i") == F.col("pivot")).where((F.col("page") != F.col("home")) & (F.greatest(F.col("lo") - F.col("z.x"), F.col("z.x") - F.col("hi"), F.lit(0.0)) <= F.col("bound")))
    second = search_pairs(paired(visits.select("query_id", "v", "page", "bound", F.col("z.x").alias("dq")), pages), k, lift)
    return best(first.unionByName(second), k)


def paired(visits: DataFrame, pages: DataFrame) -> DataFrame:
    """(page's arrays, block of its queries' arrays), one row per page and block of at most about BLOCK_QUERIES."""
    sizes = visits.groupBy("page").count().select("page", F.ceil(F.col("count") / BLOCK_QUERIES).alias("blocks"))
    dealt = visits.join(sizes, "page").withColumn("block", F.pmod(F.xxhash64("query_id"), F.col("blocks")))
    blocks = dealt.groupBy("page", "block").agg(F.collect_list(F.struct("query_id", "v", "bound", "dq")).alias("m"))
    blocks = blocks.select("page", F.col("m.query_id").alias("q_ids"), F.flatten("m.v").alias("q_flat"), F.col("m.bound").alias("q_bound"), F.col("m.dq").alias("q_dist"))
    return blocks.join(pages.select("page", "dists", "flat", "ids"), "page").drop("page")
