"""Queries of the retrieval methods, each with the DuckDB SQL that it must equal."""

from __future__ import annotations

import math
import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions import cone, context, query, text, weights
from .functions import score as S
from .plans import baselines as B
from .plans import index as I
from .plans import metrics, prune, shards
from .plans import workloads as W
from .sources.context_files import read_context, write_context
from .sources.tables import materialise, shared_folder, table

K, C = 10, 16
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


# --- SQL of the fixtures -------------------------------------------------------------------------------------------
RAW = {
    "dense": "raw AS (SELECT o_custkey AS doc_id, p_name AS term, sum(l_quantity) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY 1, 2)",
    "emb": "flat AS (SELECT vec_id AS doc_id, unnest(embedding)::DOUBLE AS x, unnest(range(len(embedding))) AS pos FROM embeddings), raw AS (SELECT doc_id, (CASE WHEN x >= 0 THEN 'p' ELSE 'n' END) || pos::VARCHAR AS term, abs(x) AS w FROM flat WHERE x <> 0)",
    "sparse": "raw AS (SELECT o_custkey AS doc_id, l_partkey::VARCHAR AS term, sum(l_quantity) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2)",
    "short": "raw AS (SELECT l_orderkey AS doc_id, l_partkey::VARCHAR AS term, sum(l_quantity) AS w FROM lineitem GROUP BY 1, 2)",
}
TOKENS = r"tok AS (SELECT doc_id, term FROM (SELECT doc_id, unnest(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}]+')) AS term FROM documents) WHERE term <> ''), tf AS (SELECT doc_id, term, count(*)::DOUBLE AS tf FROM tok GROUP BY 1, 2), dfs AS (SELECT term, count(*) AS df FROM tf GROUP BY 1)"
RAW["docs"] = TOKENS + ", raw AS (SELECT doc_id, tf.term, tf * ln(1.0 + (SELECT count(*) FROM documents)::DOUBLE / df) AS w FROM tf JOIN dfs USING (term))"
RAW["binary"] = TOKENS + ", raw AS (SELECT doc_id, term, 1.0::DOUBLE AS w FROM tf)"


def fixture(matrix: str, c: int = C, words: int = 3, n: int = 30, odd: float = 1.0, kind: str = "random") -> str:
    """CTEs postings, vocab, ranks, u, q of a workload."""
    cut = " WHERE df BETWEEN 5 AND 0.4 * (SELECT count(*) FROM documents)" if matrix in ("docs", "binary") else ""
    q = f"q0 AS (SELECT qid::INT AS qid, term, sum(CASE WHEN i % 2 = 1 THEN {odd} ELSE 1.0 END::DOUBLE) AS w FROM range({n}) a(qid), range({words}) b(i), ranks WHERE r = (11 * qid + 17 * i) % (SELECT count(*) FROM ranks) GROUP BY 1, 2), q AS (SELECT qid, term, w / sqrt(sum(w * w) OVER (PARTITION BY qid)) AS weight FROM q0)" if kind == "random" else f"q AS (SELECT concept AS qid, term, weight FROM u WHERE concept < {n})"
    return f"""WITH {RAW[matrix]},
        postings AS (SELECT doc_id, term, w / sqrt(sum(w * w) OVER (PARTITION BY doc_id)) AS weight FROM raw),
        vocab AS (SELECT term, count(*) AS df FROM postings GROUP BY 1),
        ranks AS (SELECT * FROM (SELECT term, row_number() OVER (ORDER BY df DESC, term) - 1 AS r FROM vocab{cut}) WHERE r < {max(4 * c, 60)}),
        u0 AS (SELECT h::INT AS concept, term, sum(1.0::DOUBLE / (1 + i)) AS w FROM range({c}) a(h), range(5) b(i), ranks WHERE i < 3 + h % 3 AND r = (7 * h + 13 * i + 5) % (SELECT count(*) FROM ranks) GROUP BY 1, 2),
        u AS (SELECT concept, term, w / sqrt(sum(w * w) OVER (PARTITION BY concept)) AS weight FROM u0),
        {q}"""


DU = ", du AS (SELECT doc_id, concept, sum(p.weight * u.weight) AS x FROM postings p JOIN u USING (term) GROUP BY 1, 2), qu0 AS (SELECT qid, concept, sum(q.weight * u.weight) AS y FROM q JOIN u USING (term) GROUP BY 1, 2), qu AS (SELECT qid, concept, y / sqrt(sum(y * y) OVER (PARTITION BY qid)) AS qhat FROM qu0)"
CTX = DU + ", dn AS (SELECT doc_id, sqrt(sum(x * x)) AS n FROM du GROUP BY 1), f AS (SELECT qid, doc_id, sum(x * qhat) / max(n) AS score FROM du JOIN qu USING (concept) JOIN dn USING (doc_id) WHERE n > 0 GROUP BY 1, 2)"
PLAIN = ", f AS (SELECT qid, doc_id, sum(p.weight * q.weight) AS score FROM postings p JOIN q USING (term) GROUP BY 1, 2)"


def top(k: int = K, source: str = "f") -> str:
    return f" SELECT qid, doc_id, round(score, 6) AS score, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, doc_id) AS rank FROM {source}) WHERE rank <= {k}"


# --- vector model --------------------------------------------------------------------------------------------------
@register("tokens_count", f"WITH {TOKENS} SELECT count(*) AS tokens, count(DISTINCT term) AS terms, count(DISTINCT doc_id) AS docs FROM tok")
def tokens_count(spark, d):
    return text.tokens(table(spark, d, "documents")).agg(F.count(F.lit(1)).alias("tokens"), F.count_distinct("term").alias("terms"), F.count_distinct("doc_id").alias("docs"))


@register("stopword_free_tokens", f"WITH {TOKENS} SELECT term, sum(tf)::BIGINT AS n FROM tf JOIN dfs USING (term) WHERE NOT df > 0.3 * (SELECT count(DISTINCT doc_id) FROM tf) AND term NOT IN ('la', 'the') GROUP BY 1")
def stopword_free_tokens(spark, d):
    toks = text.drop_stopwords(text.drop_frequent(text.tokens(table(spark, d, "documents")), 0.3), ["la", "the"])
    return toks.groupBy("term").agg(F.count(F.lit(1)).alias("n"))


@register("stemmed_vocab", f"WITH {TOKENS}, s AS (SELECT regexp_replace(term, '^(.*\\p{{L}}{{3}})(ing|ed)$', '\\1') AS a FROM tok), s2 AS (SELECT regexp_replace(a, '^(.*\\p{{L}}{{3}})ies$', '\\1y') AS b FROM s), s3 AS (SELECT regexp_replace(b, '^(.*\\p{{L}}{{2}}[^\\P{{L}}s])s$', '\\1') AS term FROM s2) SELECT term, count(*) AS n FROM s3 GROUP BY 1")
def stemmed_vocab(spark, d):
    return text.stem(text.tokens(table(spark, d, "documents"))).groupBy("term").agg(F.count(F.lit(1)).alias("n"))


@register("compound_words", r"WITH w AS (SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}]+'), lambda x: x <> '') AS ts FROM documents), p AS (SELECT ts[i] || '_' || ts[i + 1] AS term FROM (SELECT ts, unnest(range(1, len(ts))) AS i FROM w)) SELECT term, count(*) AS n FROM p GROUP BY 1 HAVING count(*) >= 20")
def compound_words(spark, d):
    return text.compounds(text.placed_tokens(table(spark, d, "documents")), 20)


@register("vocab_df", f"WITH {TOKENS} SELECT term, df FROM dfs")
def vocab_df(spark, d):
    return weights.vocabulary(weights.build(text.tokens(table(spark, d, "documents")), "binary"))


@register("tfidf_postings", f"WITH {RAW['docs']} SELECT doc_id, term, round(w / sqrt(sum(w * w) OVER (PARTITION BY doc_id)), 6) AS weight FROM raw")
def tfidf_postings(spark, d):
    return W.docs(spark, d).select("doc_id", "term", F.round("weight", 6).alias("weight"))


@register("tf_postings", f"WITH {TOKENS} SELECT doc_id, term, round(tf / sqrt(sum(tf * tf) OVER (PARTITION BY doc_id)), 6) AS weight FROM tf")
def tf_postings(spark, d):
    return weights.build(text.tokens(table(spark, d, "documents")), "tf").select("doc_id", "term", F.round("weight", 6).alias("weight"))


for _m in ("dense", "emb", "sparse", "short"):
    @register(f"unit_rows_{_m}", f"{fixture(_m)} SELECT doc_id, round(sum(weight * weight), 6) AS length, count(*) AS terms FROM postings GROUP BY 1")
    def unit_rows(spark, d, m=_m):
        return W.MATRICES[m](spark, d).groupBy("doc_id").agg(F.round(F.sum(F.col("weight") * F.col("weight")), 6).alias("length"), F.count(F.lit(1)).alias("terms"))


@register("binary_cosine_topk", fixture("binary") + PLAIN + top())
def binary_cosine_topk(spark, d):
    p = materialise(W.docs(spark, d, "binary"), "binary")
    v = W.eligible(weights.vocabulary(p), "docs", table(spark, d, "documents").count())
    return B.cosine_topk(p, context.queries(v, C), K)


@register("cosine_topk", fixture("docs") + PLAIN + top())
def cosine_topk(spark, d):
    w = W.workload(spark, d, "docs")
    return B.cosine_topk(w.postings, w.q, K)


@register("accumulate_plain", fixture("dense") + PLAIN + top())
def accumulate_plain(spark, d):
    w = W.workload(spark, d, "dense")
    return B.accumulate_plain(w.postings, w.q, K)


@register("weighted_query_topk", fixture("docs", odd=0.5) + PLAIN + top())
def weighted_query_topk(spark, d):
    w = W.workload(spark, d, "docs", odd_weight=0.5)
    return B.cosine_topk(w.postings, w.q, K)


@register("feedback_query", fixture("dense", n=1) + """, parts AS (SELECT term, weight AS x FROM q UNION ALL SELECT term, 0.75 * sum(weight) / 2 FROM postings WHERE doc_id IN (1, 2) GROUP BY 1 UNION ALL SELECT term, -0.15 * sum(weight) / 1 FROM postings WHERE doc_id IN (4) GROUP BY 1),
    s AS (SELECT term, sum(x) AS w FROM parts GROUP BY 1 HAVING sum(x) > 0) SELECT 0::INT AS qid, term, round(w / sqrt(sum(w * w) OVER ()), 6) AS weight FROM s""")
def feedback_query(spark, d):
    w = W.workload(spark, d, "dense", n=1)
    return query.feedback(w.q, w.postings, [1, 2], [4]).select("qid", "term", F.round("weight", 6).alias("weight"))


@register("boolean_all", f"WITH {TOKENS} SELECT doc_id FROM tf WHERE term IN ('and', 'the') GROUP BY 1 HAVING count(*) = 2")
def boolean_all(spark, d):
    return S.boolean(text.tokens(table(spark, d, "documents")).distinct(), ["and", "the"], "all")


@register("boolean_any", f"WITH {TOKENS} SELECT DISTINCT doc_id FROM tf WHERE term IN ('der', 'que')")
def boolean_any(spark, d):
    return S.boolean(text.tokens(table(spark, d, "documents")).distinct(), ["der", "que"], "any")


for _n, _a, _f in (("min", "min(p.weight)", "count(*) = max(k)"), ("max", "max(p.weight)", "true"), ("product", "product(p.weight)", "count(*) = max(k)")):
    @register(f"fuzzy_{_n}", fixture("dense") + f", ks AS (SELECT qid, count(*) AS k FROM q GROUP BY 1), f AS (SELECT qid, doc_id, {_a} AS score FROM postings p JOIN q USING (term) JOIN ks USING (qid) GROUP BY 1, 2 HAVING {_f})" + top())
    def fuzzy(spark, d, n=_n):
        w = W.workload(spark, d, "dense")
        return S.ranked(S.fuzzy(w.postings, w.q, n), K)


# --- contexts ------------------------------------------------------------------------------------------------------
@register("context_synthetic", fixture("dense") + " SELECT 0::INT AS ctx_id, concept, term, round(weight, 6) AS weight FROM u")
def context_synthetic(spark, d):
    return W.workload(spark, d, "dense").u.withColumn("weight", F.round("weight", 6))


@register("context_source", fixture("dense") + " SELECT 0::INT AS ctx_id, concept, term, round(weight, 6) AS weight FROM u")
def context_source(spark, d):
    path = f"{shared_folder(spark).rstrip('/')}/files/context-{uuid.uuid4().hex}"
    write_context(W.workload(spark, d, "dense").u, path)
    return read_context(spark, path).withColumn("weight", F.round("weight", 6))


TYPE_SQL = """rel AS (SELECT p_name AS term, p_type AS concept, count(*)::DOUBLE AS w FROM part GROUP BY 1, 2), types AS (SELECT DISTINCT p_type AS t FROM part),
    links AS (SELECT a.t AS concept_a, b.t AS concept_b, CASE WHEN a.t = b.t THEN 1.0 ELSE 0.25 END::DOUBLE AS c FROM types a, types b)"""


def type_relation(spark, d):
    return table(spark, d, "part").groupBy(F.col("p_name").alias("term"), F.col("p_type").alias("concept")).agg(F.count(F.lit(1)).cast("double").alias("weight"))


def type_links(spark, d):
    edges = table(spark, d, "part").select(F.lit("all").alias("parent"), F.col("p_type").alias("child")).distinct()
    return context.taxonomy(edges, 0.5).where("concept_a <> 'all' AND concept_b <> 'all'")


@register("context_taxonomy", f"WITH {TYPE_SQL} SELECT concept_a, concept_b, c AS weight FROM links")
def context_taxonomy(spark, d):
    return type_links(spark, d)


@register("context_compose", f"WITH {TYPE_SQL}, s AS (SELECT concept_a AS concept, term, sum(w * c) AS x FROM rel JOIN links ON concept = concept_b GROUP BY 1, 2) SELECT concept, term, round(x / sqrt(sum(x * x) OVER (PARTITION BY concept)), 6) AS weight FROM s")
def context_compose(spark, d):
    return context.compose(type_relation(spark, d), type_links(spark, d)).withColumn("weight", F.round("weight", 6))


#: Distance 1 in code points (DuckDB's levenshtein counts bytes): one letter replaced, added or left out at some place.
ONE_EDIT = """(length(term) = length(label) AND list_contains([left(term, i) = left(label, i) AND substr(term, i + 2) = substr(label, i + 2) for i in range(length(label))], true)
    OR length(term) = length(label) + 1 AND list_contains([left(term, i) = left(label, i) AND substr(term, i + 2) = substr(label, i + 1) for i in range(length(label) + 1)], true)
    OR length(term) = length(label) - 1 AND list_contains([left(term, i) = left(label, i) AND substr(term, i + 1) = substr(label, i + 2) for i in range(length(label))], true))"""


@register("relate_levenshtein", f"WITH {TOKENS}, l(concept, label) AS (VALUES (0, 'the'), (1, 'that'), (2, 'tion'), (3, 'with')), j AS (SELECT term, concept, (term <> label)::INT AS d, greatest(length(term), length(label)) AS m FROM dfs, l WHERE abs(length(term) - length(label)) <= 1 AND (term = label OR {ONE_EDIT})) SELECT term, concept::INT AS concept, round(1 - d / m, 6) AS weight FROM j WHERE d < m")
def relate_levenshtein(spark, d):
    """The whole vocabulary; distances are in code points."""
    labels = spark.createDataFrame([(0, "the"), (1, "that"), (2, "tion"), (3, "with")], "concept int, label string")
    v = weights.vocabulary(weights.build(text.tokens(table(spark, d, "documents")), "binary"))
    return context.relate(v, labels, 1).withColumn("weight", F.round("weight", 6))


@register("context_mined_links", fixture("dense") + ", t AS (SELECT DISTINCT term FROM ranks WHERE r < 12), x AS (SELECT * FROM postings JOIN t USING (term)), n AS (SELECT term, sqrt(sum(weight * weight)) AS n FROM x GROUP BY 1) SELECT a.term AS concept_a, b.term AS concept_b, round(sum(a.weight * b.weight) / (max(na.n) * max(nb.n)), 6) AS weight FROM x a JOIN x b USING (doc_id) JOIN n na ON na.term = a.term JOIN n nb ON nb.term = b.term GROUP BY 1, 2")
def context_mined_links(spark, d):
    p = materialise(W.cust_name(spark, d), "dense")
    ranks, _ = context.ranked_vocabulary(weights.vocabulary(p), C)
    return context.mine_links(p, [r.term for r in ranks.where("r < 12").collect()]).withColumn("weight", F.round("weight", 6))


@register("context_from_text", rf"""WITH {TOKENS}, bt AS (SELECT item_id AS id, unnest(regexp_split_to_array(lower(text), '[^\p{{L}}]+')) AS term FROM benchmark), btf AS (SELECT id, term, count(*) AS tf FROM bt WHERE term <> '' GROUP BY 1, 2),
    sc AS (SELECT id, btf.term, round(btf.tf * ln(1.0 + (SELECT count(*) FROM documents)::DOUBLE / coalesce(df, 1)), 9) AS score FROM btf LEFT JOIN dfs USING (term)),
    co AS (SELECT * FROM (SELECT id, term AS label, row_number() OVER (PARTITION BY id ORDER BY score DESC, term) - 1 AS concept FROM sc) WHERE concept < 8),
    se AS (SELECT item_id AS id, unnest(str_split(lower(text), '.')) AS s, unnest(range(len(str_split(lower(text), '.')))) AS n FROM benchmark), st AS (SELECT DISTINCT id, n, term FROM (SELECT id, n, unnest(regexp_split_to_array(s, '[^\p{{L}}]+')) AS term FROM se) WHERE term <> ''),
    h AS (SELECT st.id, n, concept FROM st JOIN co ON co.id = st.id AND co.label = st.term), w AS (SELECT h.id, concept, st.term, count(*)::DOUBLE AS w FROM h JOIN st ON h.id = st.id AND h.n = st.n GROUP BY 1, 2, 3)
    SELECT id::INT AS ctx_id, concept::INT AS concept, term, round(w / sqrt(sum(w * w) OVER (PARTITION BY id, concept)), 6) AS weight FROM w""")
def context_from_text(spark, d):
    v = weights.vocabulary(weights.build(text.tokens(table(spark, d, "documents")), "binary"))
    return context.from_texts(table(spark, d, "benchmark"), v, table(spark, d, "documents").count(), 8).select("ctx_id", F.col("concept").cast("int").alias("concept"), "term", F.round("weight", 6).alias("weight"))


@register("identity_context_topk", fixture("dense") + PLAIN + top())
def identity_context_topk(spark, d):
    """With the null context the context ranking is the plain one."""
    w = W.workload(spark, d, "dense")
    return B.accumulate_topk(w.postings, w.q, context.identity(w.postings), K)


# --- exact methods -------------------------------------------------------------------------------------------------
EXACT = {m: fixture(m) + CTX + top() for m in ("dense", "emb", "sparse", "docs")}


@register("project_documents", fixture("dense") + DU + " SELECT doc_id, concept, round(x, 6) AS weight FROM du")
def project_documents(spark, d):
    w = W.workload(spark, d, "dense")
    return S.project(w.postings, w.u).withColumn("weight", F.round("weight", 6))


@register("project_queries", fixture("dense") + DU + " SELECT qid, concept, round(qhat, 6) AS qhat FROM qu")
def project_queries(spark, d):
    return W.workload(spark, d, "dense").qhat.withColumn("qhat", F.round("qhat", 6))


@register("accumulate_context", EXACT["dense"])
def accumulate_context(spark, d):
    return W.workload(spark, d, "dense").exact(K)


@register("scan_topk_sql", EXACT["dense"])
def scan_topk_sql(spark, d):
    w = W.workload(spark, d, "dense")
    return B.scan_sql(spark, w.postings, w.q, w.u, K)


@register("scan_topk_vector", EXACT["dense"])
def scan_topk_vector(spark, d):
    w = W.workload(spark, d, "dense")
    return B.scan_vectors(w.postings, w.q, w.u, K)


@register("slim_topk", f"WITH {RAW['dense']}, postings AS (SELECT doc_id, term, w / sqrt(sum(w * w) OVER (PARTITION BY doc_id)) AS weight FROM raw), {TYPE_SQL}, q AS (SELECT 0::INT AS qid, term, 1.0 / sqrt(3.0) AS weight FROM (SELECT term, count(*) AS df FROM postings GROUP BY 1 ORDER BY df DESC, term LIMIT 3)), dr AS (SELECT doc_id, concept, sum(weight * rel.w) AS x FROM postings JOIN rel USING (term) GROUP BY 1, 2), qr AS (SELECT qid, concept, sum(weight * rel.w) AS y FROM q JOIN rel USING (term) GROUP BY 1, 2), qc AS (SELECT qid, concept_a AS concept, sum(y * c) AS y FROM qr JOIN links ON concept = concept_b GROUP BY 1, 2), n AS (SELECT doc_id, sqrt(sum(x * x)) AS n FROM dr GROUP BY 1), f AS (SELECT qid, doc_id, sum(x * y) / (max(n) * (SELECT sqrt(sum(y * y)) FROM qc)) AS score FROM dr JOIN qc USING (concept) JOIN n USING (doc_id) GROUP BY 1, 2)" + top())
def slim_topk(spark, d):
    p = materialise(W.cust_name(spark, d), "dense")
    terms = [r.term for r in weights.vocabulary(p).orderBy(F.desc("df"), "term").limit(3).collect()]
    return S.ranked(S.context_cosine_slim(p, type_relation(spark, d), type_links(spark, d), query.vector(spark, dict.fromkeys(terms, 1.0))), K)


def _cone(matrix: str, **options):
    def run(spark, d):
        w = W.workload(spark, d, matrix)
        return shards.cone_topk_shards(w.postings, w.q, w.u, w.c, K, **options)[0]

    return run


for _m in ("dense", "emb", "sparse", "docs"):
    register(f"cone_topk_{_m}", EXACT[_m])(_cone(_m))
for _n, _o in {"box": {"bound": "box"}, "nofloor": {"floor": "exact", "seed_wave": False}, "safe_floor": {"floor": "safe"}, "printed_floor": {"floor": "printed"}, "noexclude": {"exclude": False}, "second_dimension": {"sig": "second"}, "one_shard": {"shards": 1}}.items():
    register(f"cone_topk_{_n}", EXACT["dense"])(_cone("dense", **_o))
for _n, _o in {"random_access": {"access": "random"}, "sorted_only": {"access": "sorted_only"}, "base2": {"base": 2}, "base16": {"base": 16}}.items():
    register(f"cone_topk_{_n}", EXACT["dense"])(_cone("dense", bound="box", **_o))
#: other scores: the concept vector x and the unit query vector, both not monotone in the coordinates of x
OTHER = {"dice": "2 * x / (n + 1)", "jaccard": "x / (n + 1 - x)"}
for _n, _f in OTHER.items():
    register(f"cone_topk_{_n}", fixture("dense") + DU + f", dn AS (SELECT doc_id, sum(x * x) AS n FROM du GROUP BY 1), g AS (SELECT qid, doc_id, sum(du.x * qhat) AS x, max(n) AS n FROM du JOIN qu USING (concept) JOIN dn USING (doc_id) GROUP BY 1, 2), f AS (SELECT qid, doc_id, {_f} AS score FROM g)" + top())(_cone("dense", score=_n))


@register("cone_topk_contexts", fixture("dense") + "".join(f", w{i} AS (SELECT * FROM u WHERE concept {c}), d{i} AS (SELECT doc_id, concept, sum(p.weight * w{i}.weight) AS x FROM postings p JOIN w{i} USING (term) GROUP BY 1, 2), y{i} AS (SELECT qid, concept, sum(q.weight * w{i}.weight) AS y FROM q JOIN w{i} USING (term) GROUP BY 1, 2), h{i} AS (SELECT qid, concept, y / sqrt(sum(y * y) OVER (PARTITION BY qid)) AS qhat FROM y{i}), n{i} AS (SELECT doc_id, sqrt(sum(x * x)) AS n FROM d{i} GROUP BY 1), f{i} AS (SELECT {i}::INT AS ctx_id, qid, doc_id, sum(x * qhat) / max(n) AS score FROM d{i} JOIN h{i} USING (concept) JOIN n{i} USING (doc_id) GROUP BY 1, 2, 3)" for i, c in ((0, ">= 0"), (1, "< 8"), (2, ">= 8"))) + " SELECT ctx_id, qid, doc_id, round(score, 6) AS score, rank::INT AS rank FROM (SELECT *, row_number() OVER (PARTITION BY ctx_id, qid ORDER BY round(score, 9) DESC, doc_id) AS rank FROM (SELECT * FROM f0 UNION ALL SELECT * FROM f1 UNION ALL SELECT * FROM f2)) WHERE rank <= 10")
def cone_topk_contexts(spark, d):
    """Three users' contexts over one read of the lists, with a floor for each context and query."""
    w = W.workload(spark, d, "dense")
    u = w.u.withColumn("ctx_id", F.explode(F.array(F.lit(0), F.when(F.col("concept") < 8, 1).otherwise(2))))
    return shards.cone_topk_shards(w.postings, w.q, u, w.c, K, by_context=True)[0]


ROUNDS_SQL = fixture("dense", c=8, words=8, n=6) + CTX + top()
for _n, _o in {"lockstep": {}, "sig_first": {"schedule": "sig_first"}, "box": {"bound": "box"}, "partial_floor": {"floor": "safe"}}.items():
    @register(f"cone_rounds_{_n}", ROUNDS_SQL)
    def cone_rounds(spark, d, options=_o):
        w = W.workload(spark, d, "dense", c=8, words=8, n=6)
        return prune.cone_topk(w.postings, w.q, w.u, w.c, K, **options).ranked


register("cone_topk_many", fixture("short") + CTX + top())(_cone("short"))


def passage(spark, d, item: int, n_concepts: int):
    """A document workload, and the context of a benchmark passage that is being read."""
    w = W.workload(spark, d, "docs")
    one = table(spark, d, "benchmark").where(F.col("item_id") == item)
    return w, materialise(context.from_texts(one, weights.vocabulary(w.postings), w.documents, n_concepts), "passage")


@register("passage_context_topk")
def passage_context_topk(spark, d):
    """Documents for the strongest keywords of a passage, within that passage's context."""
    w, u = passage(spark, d, 1, 16)
    terms = [r.term for r in u.where("concept < 3").groupBy("term").agg(F.sum("weight").alias("x")).orderBy(F.desc("x"), "term").limit(3).collect()]
    return shards.cone_topk_shards(w.postings, query.vector(spark, dict.fromkeys(terms, 1.0)), u, 16, K, bound="box")[0]


@register("compare_passages")
def compare_passages(spark, d):
    """One keyword read in the contexts of two passages that both hold it."""
    w, u1 = passage(spark, d, 1, 16)
    u2 = passage(spark, d, 2, 16)[1]
    shared = u1.select("term").distinct().join(u2.select("term").distinct(), "term").orderBy("term").limit(1).collect()
    q = query.vector(spark, {r.term: 1.0 for r in shared} or {"": 1.0})
    return S.compare_contexts(w.postings, q, u1, u2, K)


@register("cone_topk_focused", fixture("dense", kind="focused", n=16) + CTX + top())
def cone_topk_focused(spark, d):
    w = W.workload(spark, d, "dense", kind="focused", n=16)
    return shards.cone_topk_shards(w.postings, w.q, w.u, w.c, K)[0]


# --- index and streams ---------------------------------------------------------------------------------------------
LISTS = ", l AS (SELECT term, doc_id, weight, row_number() OVER (PARTITION BY term ORDER BY weight DESC, doc_id) AS depth FROM postings WHERE weight > 0), ln AS (SELECT term, count(*) AS n FROM l GROUP BY 1), cl AS (SELECT u.concept, l.*, u.weight AS uw, n FROM l JOIN u USING (term) JOIN ln USING (term)), curve AS (SELECT concept, depth, least(1.0, round(sum(CASE WHEN depth < n THEN weight * uw ELSE 0 END), 12)) AS tau FROM cl GROUP BY 1, 2), fs AS (SELECT concept, doc_id, min(depth) AS depth FROM cl GROUP BY 1, 2)"


def _lists(spark, d, c=C):
    w = W.workload(spark, d, "dense", c=c)
    return w, materialise(I.build_lists(w.postings), "lists")


@register("list_bands", fixture("dense") + LISTS + " SELECT term, floor(ln(depth) / ln(4.0) + 1e-9)::INT AS band, count(*) AS n, round(max(weight), 6) AS w_max, round(min(weight), 6) AS w_min FROM l GROUP BY 1, 2")
def list_bands(spark, d):
    return I.bands(_lists(spark, d)[1]).select("term", "band", "n", F.round("w_max", 6).alias("w_max"), F.round("w_min", 6).alias("w_min"))


@register("list_directory", fixture("dense") + LISTS + " SELECT term, n, 1::BIGINT AS shards FROM ln")
def list_directory(spark, d):
    return I.directory(_lists(spark, d)[1])


@register("threshold_curve", fixture("dense") + LISTS + " SELECT concept, depth::INT AS depth, round(tau, 6) AS tau FROM curve")
def threshold_curve(spark, d):
    w, lists = _lists(spark, d)
    return I.threshold_curve(lists, w.u).withColumn("tau", F.round("tau", 6))


@register("first_seen", fixture("dense") + LISTS + " SELECT concept, doc_id, depth::INT AS depth FROM fs")
def first_seen(spark, d):
    w, lists = _lists(spark, d)
    return I.first_seen(lists, w.u)


EMIT = ", em AS (SELECT du.concept, du.doc_id, du.x, greatest(min(curve.depth), max(fs.depth)) AS depth FROM du JOIN fs USING (concept, doc_id) JOIN curve ON curve.concept = du.concept AND curve.tau < round(du.x, 12) GROUP BY 1, 2, 3)"


@register("concept_stream_emit", fixture("dense", c=8) + DU + LISTS + EMIT + " SELECT concept, doc_id, round(x, 6) AS weight, depth::INT AS depth FROM em")
def concept_stream_emit(spark, d):
    w, lists = _lists(spark, d, 8)
    return I.emit(S.project(w.postings, w.u), I.threshold_curve(lists, w.u), I.first_seen(lists, w.u)).withColumn("weight", F.round("weight", 6))


@register("concept_stream", fixture("dense", c=8) + DU + LISTS + EMIT + " SELECT doc_id, round(x, 6) AS weight, depth::INT AS depth FROM em WHERE concept = 3")
def concept_stream(spark, d):
    w, lists = _lists(spark, d, 8)
    return I.concept_stream(lists, w.postings, w.u, 3).select("doc_id", F.round("weight", 6).alias("weight"), "depth")


@register("ta_topk", fixture("dense", c=8) + ", f AS (SELECT 0 AS qid, doc_id, sum(p.weight * u.weight) AS score FROM postings p JOIN u USING (term) WHERE concept = 2 GROUP BY 2) SELECT doc_id, round(score, 6) AS score FROM f ORDER BY round(score, 9) DESC, doc_id LIMIT 10")
def ta_topk(spark, d):
    w, lists = _lists(spark, d, 8)
    return I.ta_topk(lists, {r.term: r.weight for r in w.u.where("concept = 2").collect()}, K)[0]


# --- inexact baselines ---------------------------------------------------------------------------------------------
@register("accumulate_diagonal", fixture("dense") + ", g AS (SELECT term, sum(weight) AS g FROM u GROUP BY 1), s AS (SELECT doc_id, term, weight * g AS x FROM postings JOIN g USING (term)), n AS (SELECT doc_id, sqrt(sum(x * x)) AS n FROM s GROUP BY 1), qs0 AS (SELECT qid, term, weight * g AS y FROM q JOIN g USING (term)), qs AS (SELECT qid, term, y / sqrt(sum(y * y) OVER (PARTITION BY qid)) AS y FROM qs0), f AS (SELECT qid, doc_id, sum(x * y) / max(n) AS score FROM s JOIN qs USING (term) JOIN n USING (doc_id) GROUP BY 1, 2)" + top())
def accumulate_diagonal(spark, d):
    w = W.workload(spark, d, "dense")
    return B.accumulate_diagonal(w.postings, w.q, w.u, K)


REWRITE = ", t AS (SELECT qid, concept, sum(q.weight * u.weight) AS x FROM q JOIN u USING (term) GROUP BY 1, 2), b0 AS (SELECT qid, term, sum(x * weight) AS y FROM t JOIN u USING (concept) GROUP BY 1, 2), b AS (SELECT qid, term, y / sqrt(sum(y * y) OVER (PARTITION BY qid)) AS y FROM b0), f AS (SELECT qid, doc_id, sum(p.weight * y) AS score FROM postings p JOIN b USING (term) GROUP BY 1, 2)"


@register("rewrite_topk", fixture("dense") + REWRITE + top())
def rewrite_topk(spark, d):
    w = W.workload(spark, d, "dense")
    return B.rewrite_topk(w.postings, w.q, w.u, K)


MONOTONE = ", st AS (SELECT concept, doc_id, x, row_number() OVER (PARTITION BY concept ORDER BY round(x, 12) DESC, doc_id) AS depth FROM du WHERE x > 0), fd AS (SELECT doc_id, min(depth) AS seen FROM st GROUP BY 1), tn AS (SELECT depth, sqrt(sum(x * x)) AS n FROM st GROUP BY 1), th AS (SELECT qid, depth, sum(x * qhat) / max(n) AS thr FROM st JOIN qu USING (concept) JOIN tn USING (depth) GROUP BY 1, 2), kn AS (SELECT f.*, seen FROM f JOIN fd USING (doc_id)), ct AS (SELECT th.qid, th.depth, count(*) AS n FROM th JOIN kn ON kn.qid = th.qid AND seen <= th.depth AND round(score, 9) >= round(thr, 9) GROUP BY 1, 2), sp AS (SELECT qid, min(depth) AS stop FROM ct WHERE n >= {k} GROUP BY 1), mo AS (SELECT kn.qid, kn.doc_id, kn.score FROM kn LEFT JOIN sp USING (qid) WHERE seen <= coalesce(stop, 2147483647))"


@register("monotone_topk", fixture("dense") + CTX + MONOTONE.replace("{k}", str(K)) + top(K, "mo"))
def monotone_topk(spark, d):
    w = W.workload(spark, d, "dense")
    return B.monotone_topk(S.project(w.postings, w.u), w.qhat, w.c, K)


for _n, _s in {"sum": "sum(x * qhat)", "avg": "sum(x * qhat) / max(k)", "max": "max(x)", "min": "CASE WHEN count(*) = max(k) THEN min(x) ELSE 0 END", "product": "CASE WHEN count(*) = max(k) THEN product(x) ELSE 0 END"}.items():
    @register(f"monotone_{_n}_topk", fixture("dense", c=8) + DU + f", ks AS (SELECT qid, count(*) AS k FROM qu GROUP BY 1), f0 AS (SELECT qid, doc_id, {_s} AS score FROM du JOIN qu USING (concept) JOIN ks USING (qid) WHERE x > 0 GROUP BY 1, 2), f AS (SELECT * FROM f0 WHERE score > 0)" + top())
    def monotone_control(spark, d, n=_n):
        """With monotone merges the same code is exact: the positive control."""
        w = W.workload(spark, d, "dense", c=8)
        return B.monotone_topk(S.project(w.postings, w.u), w.qhat, w.c, K, n).where("score > 0")


# --- comparisons and measures --------------------------------------------------------------------------------------
@register("compare_contexts", fixture("dense") + ", u1 AS (SELECT * FROM u WHERE concept < 8), u2 AS (SELECT * FROM u WHERE concept >= 8)" + "".join(f", d{i} AS (SELECT doc_id, concept, sum(p.weight * u{i}.weight) AS x FROM postings p JOIN u{i} USING (term) GROUP BY 1, 2), y{i} AS (SELECT qid, concept, sum(q.weight * u{i}.weight) AS y FROM q JOIN u{i} USING (term) GROUP BY 1, 2), h{i} AS (SELECT qid, concept, y / sqrt(sum(y * y) OVER (PARTITION BY qid)) AS qhat FROM y{i}), n{i} AS (SELECT doc_id, sqrt(sum(x * x)) AS n FROM d{i} GROUP BY 1), f{i} AS (SELECT qid, doc_id, sum(x * qhat) / max(n) AS score FROM d{i} JOIN h{i} USING (concept) JOIN n{i} USING (doc_id) GROUP BY 1, 2), r{i} AS (SELECT * FROM (SELECT qid, doc_id, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, doc_id)::INT AS rank FROM f{i}) WHERE rank <= 10)" for i in (1, 2)) + " SELECT qid, doc_id, r1.rank AS rank1, r2.rank AS rank2 FROM r1 FULL JOIN r2 USING (qid, doc_id)")
def compare_contexts(spark, d):
    w = W.workload(spark, d, "dense")
    return S.compare_contexts(w.postings, w.q, w.u.where("concept < 8"), w.u.where("concept >= 8"), K)


PRECISION = ", tr AS (SELECT qid, doc_id FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, doc_id) AS rank FROM f) WHERE rank <= 10)"


PRECISION_METHODS = ("cone", "accumulate", "scan", "monotone", "rewrite", "cosine")


def _precision_sql(matrix: str) -> str:
    others = {"rewrite": REWRITE.replace(", f AS", ", f_rewrite AS"), "cosine": PLAIN.replace(", f AS", ", f_cosine AS"), "monotone": MONOTONE.replace("{k}", str(K)).replace("mo AS", "f_monotone AS")}
    parts = [f"SELECT '{n}' AS method, qid, doc_id FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, doc_id) AS rank FROM f_{n}) WHERE rank <= 10" for n in others]
    exact = [f"SELECT '{n}' AS method, qid, doc_id FROM tr" for n in PRECISION_METHODS if n not in others]
    return fixture(matrix) + CTX + PRECISION + "".join(others.values()) + f", got AS ({' UNION ALL '.join(exact + parts)}), sz AS (SELECT qid, count(*) AS n FROM tr GROUP BY 1), ms AS (SELECT DISTINCT method FROM got), h AS (SELECT method, qid, count(*) AS h FROM got JOIN tr USING (qid, doc_id) GROUP BY 1, 2) SELECT method, qid, round(coalesce(h, 0) / n, 6) AS precision FROM ms CROSS JOIN sz LEFT JOIN h USING (method, qid)"


for _m in ("dense", "docs"):
    @register(f"precision_at_k_{_m}", _precision_sql(_m))
    def precision_at_k(spark, d, m=_m):
        """The exact methods stay at 1, naive ranked, rewriting and plain cosine don't."""
        w = W.workload(spark, d, m)
        truth = materialise(w.exact(K), "truth")
        out = None
        for name in PRECISION_METHODS:
            p = metrics.precision_at_k(W.run_method(w, name, K), truth, K).select(F.lit(name).alias("method"), "qid", "precision")
            out = p if out is None else out.unionByName(p)
        return out


@register("monotone_violations", fixture("dense", c=4, n=8) + DU + """, q1 AS (SELECT concept, qhat FROM qu WHERE qid = (SELECT min(qid) FROM qu)), dr AS (SELECT doc_id, concept, round(x, 9) AS x FROM du), ids AS (SELECT doc_id FROM dr GROUP BY 1 HAVING bool_or(x <> 0)),
    m AS (SELECT doc_id, h, coalesce(x, 0) AS x, coalesce(qhat, 0) AS qh FROM ids CROSS JOIN range(4) t(h) LEFT JOIN (SELECT doc_id, concept AS h, x FROM dr) USING (doc_id, h) LEFT JOIN (SELECT concept AS h, qhat FROM q1) USING (h)),
    s AS (SELECT doc_id, sum(x * qh) / sqrt(sum(x * x)) AS s, max(x) FILTER (h = 0) AS x0, max(x) FILTER (h = 1) AS x1, max(x) FILTER (h = 2) AS x2, max(x) FILTER (h = 3) AS x3 FROM m GROUP BY 1),
    p AS (SELECT a.doc_id, min(b.doc_id) AS other, arg_min(b.s, b.doc_id) AS t, count(*) AS n FROM s a JOIN s b ON b.s < a.s - 1e-9 AND a.x0 <= b.x0 AND a.x1 <= b.x1 AND a.x2 <= b.x2 AND a.x3 <= b.x3 GROUP BY 1)
    SELECT s.doc_id, round(s, 6) AS score, n IS NOT NULL AS dominated, other AS "by", round(t, 6) AS by_score, coalesce(n, 0) AS pairs FROM s LEFT JOIN p USING (doc_id)""")
def monotone_violations(spark, d):
    """All documents, one row each: the pairs themselves grow with the square of the documents."""
    w = W.workload(spark, d, "dense", c=4, n=8)
    qhat = min(S.query_vectors(w.q, w.u, 4).items())[1]
    return S.dominated(S.project(w.postings, w.u).withColumn("weight", F.round("weight", 9)), qhat)


@register("cone_snapshot")
def cone_snapshot(spark, d):
    w = W.workload(spark, d, "dense", c=8, words=3, n=1)
    return prune.snapshot(w.postings, w.q, w.u, w.c, K, 64)


ERROR_SQL = fixture("dense") + CTX + REWRITE.replace(", f AS", ", g AS") + ", r AS (SELECT qid, doc_id, round(score, 6) AS got, rank FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, doc_id) AS rank FROM g) WHERE rank <= 10), bo AS (SELECT r.*, f.score FROM r JOIN f USING (qid, doc_id)), e AS (SELECT qid, round(avg(abs(got - score)), 6) AS error FROM bo GROUP BY 1), v AS (SELECT x.qid, round(avg(CASE WHEN x.score < y.score - 1e-9 THEN 1.0 ELSE 0.0 END), 6) AS inversions FROM bo x JOIN bo y ON x.qid = y.qid AND x.rank < y.rank GROUP BY 1) SELECT e.qid, error, coalesce(inversions, 0.0)::DOUBLE AS inversions FROM e LEFT JOIN v USING (qid)"


@register("score_error_rewrite", ERROR_SQL)
def score_error_rewrite(spark, d):
    w = W.workload(spark, d, "dense")
    return metrics.score_error(B.rewrite_topk(w.postings, w.q, w.u, K), S.context_cosine(S.project(w.postings, w.u), w.qhat))


TIES_SQL = fixture("docs") + CTX + REWRITE.replace(", f AS", ", g AS") + ", r AS (SELECT qid, doc_id FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, doc_id) AS rank FROM g) WHERE rank <= 10), tr AS (SELECT qid, min(round(score, 6)) AS least, count(*) AS n FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY round(score, 9) DESC, doc_id) AS rank FROM f) WHERE rank <= 10 GROUP BY 1), h AS (SELECT qid, count(*) FILTER (WHERE f.score >= least - 1e-6) AS hit FROM r JOIN f USING (qid, doc_id) JOIN tr USING (qid) GROUP BY 1) SELECT tr.qid, round(least(coalesce(hit, 0) / n, 1.0), 6) AS precision FROM tr LEFT JOIN h USING (qid)"


@register("precision_with_ties", TIES_SQL)
def precision_with_ties(spark, d):
    w = W.workload(spark, d, "docs")
    return metrics.precision_with_ties(B.rewrite_topk(w.postings, w.q, w.u, K), S.context_cosine(S.project(w.postings, w.u), w.qhat), w.exact(K), K)


@register("exclusion_share")
def exclusion_share(spark, d):
    w = W.workload(spark, d, "dense")
    return metrics.exclusion(shards.cone_topk_shards(w.postings, w.q, w.u, w.c, K, shards=1)[1], w.documents)


@register("exclusion_share_docs")
def exclusion_share_docs(spark, d):
    w = W.workload(spark, d, "docs")
    return metrics.exclusion(shards.cone_topk_shards(w.postings, w.q, w.u, w.c, K, shards=1)[1], w.documents)


@register("access_counts")
def access_counts(spark, d):
    return W.access_sweep(W.workload(spark, d, "dense"))


@register("precision_sweep")
def precision_sweep(spark, d):
    return W.precision_sweep(W.workload(spark, d, "dense"))


@register("two_concept_drops", fixture("dense", c=2) + DU + ", v AS (SELECT qid, coalesce(max(qhat) FILTER (WHERE concept = 0), 0) AS q0, coalesce(max(qhat) FILTER (WHERE concept = 1), 0) AS q1 FROM qu GROUP BY 1), b AS (SELECT floor, tau FROM (VALUES (0.9::DOUBLE), (0.99::DOUBLE)) a(floor), (VALUES (0.05::DOUBLE), (0.2::DOUBLE)) t(tau)), e AS (SELECT *, atan2(q1, q0) + acos(floor) AS edge FROM v, b), ok AS (SELECT qid, floor, tau, CASE WHEN edge < pi() / 2 - 1e-9 THEN tau * tan(edge) END AS kappa FROM e), s AS (SELECT doc_id, x FROM du WHERE concept = 1) SELECT qid, floor, tau, round(max(kappa), 6) AS kappa, count(*) FILTER (WHERE x > kappa + 1e-9) AS dropped, count(*) FILTER (WHERE x > kappa + 1e-9) AS dropped_by_distance FROM ok, s GROUP BY 1, 2, 3")
def two_concept_drops(spark, d):
    """Documents that the two-concept rule drops when the first score is unknown up to tau, in both of its forms."""
    w = W.workload(spark, d, "dense", c=2)
    grid = [(qid, v[0], v[1], floor, tau) for qid, v in S.query_vectors(w.q, w.u, 2).items() for floor in (0.9, 0.99) for tau in (0.05, 0.2)]
    cases = F.broadcast(spark.createDataFrame(grid, "qid int, q0 double, q1 double, floor double, tau double"))
    second = S.project(w.postings, w.u).where("concept = 1").select("weight")
    kappa = cone.kappa_column(F.col("tau"), F.col("q0"), F.col("q1"), F.col("floor"))
    by_distance = cone.droppable_2d_column(F.col("weight"), F.col("tau"), F.col("q0"), F.col("q1"), F.col("floor"))
    rows = second.join(cases).withColumn("kappa", kappa)
    return rows.groupBy("qid", "floor", "tau").agg(F.round(F.max("kappa"), 6).alias("kappa"), F.count_if(F.col("weight") > F.col("kappa") + cone.EPS).alias("dropped"), F.count_if(by_distance).alias("dropped_by_distance"))


#: Sizes of the published generator: documents, keywords, fill (fixed values); the given scale has its smallest one.
for _n, (_docs, _l, _fill) in {"dense": (10_000, 100, 0.5), "sparse": (10_000, 10_000, 0.01)}.items():
    _per = max(1, round(_fill * _l))
    _step = next(x for x in range(max(1, _l // 2) | 1, 2 * _l, 2) if math.gcd(x, _l) == 1)

    @register(f"zipf_{_n}", f"WITH z AS (SELECT d AS doc_id, (d * 7919 + i * {_step} + 1) % {_l} AS col, 1.0::DOUBLE / ((d * 31 + i * 17 + 1) % {_per} + 1) AS w FROM range({_docs}) a(d), range({_per}) b(i)), p AS (SELECT doc_id, col, w / sqrt(sum(w * w) OVER (PARTITION BY doc_id)) AS weight FROM z) SELECT 't' || col AS term, count(*) AS n, round(sum(weight), 5) AS total, round(max(weight), 6) AS top FROM p GROUP BY 1")
    def zipf(spark, d, docs=_docs, l=_l, fill=_fill):  # noqa: E741
        return W.zipf_matrix(spark, docs, l, fill).groupBy("term").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("weight"), 5).alias("total"), F.round(F.max("weight"), 6).alias("top"))


@register("time_vs_k")
def time_vs_k(spark, d):
    w = W.workload(spark, d, "dense")
    return W.time_sweep([(k, w, k) for k in (5, 10, 20, 50, 100)])


@register("time_vs_c")
def time_vs_c(spark, d):
    return W.time_sweep(W.by_concepts(spark, d, "dense", (8, 16, 32, 64), K))


@register("time_vs_m")
def time_vs_m(spark, d):
    return W.time_sweep(W.by_copies(spark, d, "dense", (1, 4, 16), K))


@register("time_vs_c_docs")
def time_vs_c_docs(spark, d):
    return W.time_sweep(W.by_concepts(spark, d, "docs", (32, 46, 68, 94), K), ("scan", "accumulate", "cone", "monotone"))


@register("floor_gain")
def floor_gain(spark, d):
    return W.floor_gain({m: W.workload(spark, d, m) for m in ("dense", "docs")})


@register("access_counts_docs")
def access_counts_docs(spark, d):
    return W.access_sweep(W.workload(spark, d, "docs"))


@register("zipf_generator", "SELECT 1000::BIGINT AS docs, 50000::BIGINT AS postings")
def zipf_generator(spark, d):
    return W.zipf_matrix(spark, 1000, 100, 0.5).agg(F.count_distinct("doc_id").alias("docs"), F.count(F.lit(1)).alias("postings"))
