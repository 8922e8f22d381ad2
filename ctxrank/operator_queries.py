"""Queries of the operators around the methods, each with the DuckDB SQL that it must equal."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import cone, text
from .operators import joins as J
from .sources import tables as T
from .sources.tables import table
from .streaming import events as E

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


def register(name: str, sql: str | None = None):
    def add(fn):
        QUERIES[name] = fn
        if sql:
            ORACLES[name] = sql
        return fn

    return add


def _sql(name: str, spark_text: str, names: tuple[str, ...], duck: str | None = None) -> None:
    """``spark_text`` names its tables as {table}; the DuckDB text is the same unless given."""
    @register(name, duck or spark_text.format(**{n: n for n in names}))
    def run(spark: SparkSession, d: str) -> DataFrame:
        return spark.sql(spark_text, **{n: table(spark, d, n) for n in names})


def _folder(spark: SparkSession, label: str) -> str:
    return f"{T.shared_folder(spark).rstrip('/')}/files/{label}-{uuid.uuid4().hex}"


# --- sources, sinks, projection, filters ---------------------------------------------------------------------------
@register("scan_parquet", "SELECT count(*) AS n, sum(l_quantity) AS q FROM lineitem WHERE l_quantity < 10")
def scan_parquet(spark, d):
    return table(spark, d, "lineitem").where("l_quantity < 10").agg(F.count(F.lit(1)).alias("n"), F.sum("l_quantity").alias("q"))


for _fmt in ("csv", "json", "orc"):
    @register(f"{_fmt}_roundtrip", "SELECT n_nationkey, n_name, n_regionkey FROM nation")
    def roundtrip(spark, d, fmt=_fmt):
        path = _folder(spark, fmt)
        T.save(table(spark, d, "nation"), path, fmt)
        return T.read_as(spark, path, fmt, "n_nationkey int, n_name string, n_regionkey int")


@register("text_roundtrip", "SELECT n_name AS value FROM nation")
def text_roundtrip(spark, d):
    path = _folder(spark, "text")
    T.save(table(spark, d, "nation").select("n_name"), path, "text")
    return T.read_as(spark, path, "text", "value string")


@register("partitioned_write_read", "SELECT l_returnflag, count(*) AS n FROM lineitem WHERE l_returnflag = 'R' GROUP BY 1")
def partitioned_write_read(spark, d):
    path = _folder(spark, "parts")
    T.save(table(spark, d, "lineitem").select("l_orderkey", "l_quantity", "l_returnflag"), path, partition=["l_returnflag"], sort=["l_orderkey"])
    return spark.read.schema("l_orderkey long, l_quantity double, l_returnflag string").parquet(path).where("l_returnflag = 'R'").groupBy("l_returnflag").agg(F.count(F.lit(1)).alias("n"))


_sql("project_exprs", "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 4) AS net, l_quantity > 25 AS big FROM {lineitem}", ("lineitem",))
_sql("filter_docs_lang", "SELECT doc_id, n_chars FROM {documents} WHERE lang = 'de' AND n_chars BETWEEN 100 AND 5000", ("documents",))
_sql("filter_in_like", "SELECT p_partkey, p_name FROM {part} WHERE p_brand IN ('Brand#12', 'Brand#23') OR p_name LIKE '%a%e%'", ("part",))
_sql("case_buckets", "SELECT CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS bucket, count(*) AS n FROM {part} GROUP BY 1", ("part",))
_sql("null_safe_filter", "SELECT d.doc_id FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id WHERE l.quality IS NOT DISTINCT FROM NULL", ("documents", "labels"))


# --- joins ---------------------------------------------------------------------------------------------------------
@register("join_broadcast", "SELECT n_name, count(*) AS n FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY 1")
def join_broadcast(spark, d):
    n = table(spark, d, "nation").select(F.col("n_nationkey").alias("c_nationkey"), "n_name")
    return J.small(table(spark, d, "customer").select("c_nationkey"), n, ["c_nationkey"]).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))


@register("join_shuffle_hash", "SELECT p_brand, sum(l_quantity) AS q FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY 1")
def join_shuffle_hash(spark, d):
    p = table(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_brand")
    return J.hashed(table(spark, d, "lineitem").select("l_partkey", "l_quantity"), p, ["l_partkey"]).groupBy("p_brand").agg(F.sum("l_quantity").alias("q"))


@register("join_sortmerge_orders", "SELECT o_orderpriority, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def join_sortmerge_orders(spark, d):
    o = table(spark, d, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_orderpriority")
    return J.merged(table(spark, d, "lineitem").select("l_orderkey"), o, ["l_orderkey"]).groupBy("o_orderpriority").agg(F.count(F.lit(1)).alias("n"))


@register("join_theta_sizes", "SELECT a.r_regionkey AS a, b.r_regionkey AS b FROM region a JOIN region b ON a.r_regionkey < b.r_regionkey AND length(a.r_name) <= length(b.r_name)")
def join_theta_sizes(spark, d):
    r = table(spark, d, "region")
    a, b = r.select(F.col("r_regionkey").alias("a"), F.length("r_name").alias("la")), r.select(F.col("r_regionkey").alias("b"), F.length("r_name").alias("lb"))
    return J.theta(a, b, (F.col("a") < F.col("b")) & (F.col("la") <= F.col("lb"))).select("a", "b")


@register("join_range_bands", "SELECT s_suppkey, lo FROM supplier JOIN (SELECT i * 1000.0::DOUBLE AS lo, i * 1000.0::DOUBLE + 1500 AS hi FROM range(-1, 11) t(i)) ON s_acctbal >= lo AND s_acctbal < hi")
def join_range_bands(spark, d):
    bands = spark.range(-1, 11).select((F.col("id") * 1000.0).alias("lo"), (F.col("id") * 1000.0 + 1500).alias("hi"))
    return J.in_range(table(spark, d, "supplier").select("s_suppkey", "s_acctbal"), bands, "s_acctbal", "lo", "hi", 1000.0).select("s_suppkey", "lo")


@register("asof_events", "SELECT a.event_id, a.user_id, (SELECT b.value FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'view' AND b.ts <= a.ts ORDER BY b.ts DESC, b.event_id DESC LIMIT 1) AS seen FROM events a WHERE a.event_type = 'purchase'")
def asof_events(spark, d):
    e = table(spark, d, "events")
    views = e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max_by("value", "event_id").alias("seen"))
    return J.as_of(e.where("event_type = 'purchase'").select("user_id", "ts", "event_id"), views, "ts", ["user_id"], "seen").select("event_id", "user_id", "seen")


@register("semi_labeled_docs", "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels WHERE quality = 1)")
def semi_labeled_docs(spark, d):
    return J.only(table(spark, d, "documents").select("doc_id", "lang"), table(spark, d, "labels").where("quality = 1"), ["doc_id"])


@register("anti_unlabeled_docs", "SELECT doc_id FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def anti_unlabeled_docs(spark, d):
    return J.without(table(spark, d, "documents").select("doc_id"), table(spark, d, "labels"), ["doc_id"])


@register("full_outer_state", "SELECT coalesce(a.k, b.k) AS k, x, y FROM (SELECT c_nationkey AS k, count(*) AS x FROM customer GROUP BY 1) a FULL JOIN (SELECT s_nationkey AS k, count(*) AS y FROM supplier GROUP BY 1) b ON a.k = b.k")
def full_outer_state(spark, d):
    a = table(spark, d, "customer").groupBy(F.col("c_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("x"))
    b = table(spark, d, "supplier").groupBy(F.col("s_nationkey").alias("k")).agg(F.count(F.lit(1)).alias("y"))
    return J.outer(a, b, ["k"])


_sql("left_outer_labels", "SELECT d.doc_id, coalesce(l.toxic, -1) AS toxic FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id", ("documents", "labels"))
_sql("lateral_terms", "SELECT r.r_regionkey, t.w FROM {region} r, LATERAL (SELECT explode(split(r.r_name, '')) AS w) t WHERE t.w <> ''", ("region",), "SELECT r_regionkey, unnest(str_split(r_name, '')) AS w FROM region")
_sql("self_join_nations", "SELECT a.n_name AS a, b.n_name AS b FROM {nation} a JOIN {nation} b ON a.n_regionkey = b.n_regionkey AND a.n_nationkey < b.n_nationkey", ("nation",))

# --- aggregation ---------------------------------------------------------------------------------------------------
_sql("agg_basic", "SELECT l_returnflag, l_linestatus, sum(l_quantity) AS q, min(l_discount) AS lo, max(l_tax) AS hi, round(avg(l_extendedprice), 4) AS mean, count(*) AS n FROM {lineitem} GROUP BY 1, 2", ("lineitem",))
_sql("agg_stats", "SELECT p_brand, round(var_samp(p_size), 4) AS v, round(stddev_pop(p_size), 4) AS s, round(corr(p_size, p_retailprice), 4) AS c FROM {part} GROUP BY 1", ("part",))
_sql("agg_distinct", "SELECT p_brand, count(DISTINCT p_type) AS types, count(DISTINCT p_size) AS sizes FROM {part} GROUP BY 1", ("part",))
_sql("agg_argmax", "SELECT c_nationkey, max_by(c_custkey, c_acctbal) AS richest FROM {customer} GROUP BY 1", ("customer",))
_sql("agg_listagg", "SELECT n_regionkey, listagg(n_name, ',') WITHIN GROUP (ORDER BY n_name) AS names FROM {nation} GROUP BY 1", ("nation",), "SELECT n_regionkey, string_agg(n_name, ',' ORDER BY n_name) AS names FROM nation GROUP BY 1")
_sql("agg_collect", "SELECT n_regionkey, array_sort(collect_set(n_nationkey)) AS keys FROM {nation} GROUP BY 1", ("nation",), "SELECT n_regionkey, list_sort(list(DISTINCT n_nationkey)) AS keys FROM nation GROUP BY 1")
_sql("agg_filtered", "SELECT l_shipdate > TIMESTAMP_NTZ '1997-01-01 00:00:00' AS late, count(*) FILTER (WHERE l_quantity > 20) AS n FROM {lineitem} GROUP BY 1 HAVING count(*) > 1", ("lineitem",), "SELECT l_shipdate > TIMESTAMP '1997-01-01 00:00:00' AS late, count(*) FILTER (WHERE l_quantity > 20) AS n FROM lineitem GROUP BY 1 HAVING count(*) > 1")
_sql("rollup_lang_source", "SELECT lang, source, grouping(source) AS g, count(*) AS n FROM {documents} GROUP BY ROLLUP (lang, source)", ("documents",))
_sql("cube_lang_source", "SELECT lang, source, count(*) AS n, sum(n_chars) AS chars FROM {documents} GROUP BY CUBE (lang, source)", ("documents",), "SELECT lang, source, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY CUBE (lang, source)")
_sql("grouping_sets_part", "SELECT p_brand, p_type, count(*) AS n FROM {part} GROUP BY GROUPING SETS ((p_brand), (p_type), ())", ("part",))


@register("approx_vocab")
def approx_vocab(spark, d):
    return text.tokens(table(spark, d, "documents")).agg(F.approx_count_distinct("term", 0.02).alias("terms"))


@register("approx_weight_quantiles")
def approx_weight_quantiles(spark, d):
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.percentile_approx("l_extendedprice", [0.5, 0.9, 0.99], 1000).alias("qs"))


@register("approx_frequent_terms")
def approx_frequent_terms(spark, d):
    return text.tokens(table(spark, d, "documents")).agg(F.expr("approx_top_k(term, 20, 1000)").alias("top")).select(F.explode("top").alias("x")).select("x.item", "x.count")


# --- reshape, windows, sort, sets, sub-queries ---------------------------------------------------------------------
@register("pivot_concepts", "SELECT n_regionkey, count(*) FILTER (WHERE n_nationkey % 3 = 0) AS c0, count(*) FILTER (WHERE n_nationkey % 3 = 1) AS c1, count(*) FILTER (WHERE n_nationkey % 3 = 2) AS c2 FROM nation GROUP BY 1")
def pivot_concepts(spark, d):
    n = table(spark, d, "nation").select("n_regionkey", F.concat(F.lit("c"), (F.col("n_nationkey") % 3).cast("string")).alias("c"))
    return n.groupBy("n_regionkey").pivot("c", ["c0", "c1", "c2"]).count().na.fill(0)


@register("unpivot_concepts", "SELECT s_suppkey, 'nation' AS k, s_nationkey::DOUBLE AS v FROM supplier UNION ALL SELECT s_suppkey, 'balance', s_acctbal FROM supplier")
def unpivot_concepts(spark, d):
    s = table(spark, d, "supplier").select("s_suppkey", F.col("s_nationkey").cast("double").alias("nation"), F.col("s_acctbal").alias("balance"))
    return s.unpivot("s_suppkey", ["nation", "balance"], "k", "v")


_sql("window_ranks", "SELECT c_custkey, rank() OVER w AS r, dense_rank() OVER w AS dr, round(percent_rank() OVER w, 6) AS pr, round(cume_dist() OVER w, 6) AS cd FROM {customer} WINDOW w AS (PARTITION BY c_nationkey ORDER BY c_mktsegment)", ("customer",))
_sql("ntile_bands", "SELECT p_partkey, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_retailprice, p_partkey) AS band FROM {part}", ("part",))
_sql("lag_turns", "SELECT conv_id, turn, lag(role) OVER w AS before, lead(role) OVER w AS after, first_value(role) OVER w AS opened FROM {conversations} WINDOW w AS (PARTITION BY conv_id ORDER BY turn)", ("conversations",))
_sql("nth_value_turns", "SELECT conv_id, turn, nth_value(role, 2) OVER (PARTITION BY conv_id ORDER BY turn ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS second FROM {conversations}", ("conversations",))
_sql("running_weight", "SELECT l_orderkey, l_linenumber, sum(l_quantity) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber RANGE UNBOUNDED PRECEDING) AS run FROM {lineitem}", ("lineitem",))
_sql("moving_avg_events", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS m FROM {events}", ("events",))
_sql("range_frame_events", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL '1' DAY PRECEDING AND CURRENT ROW) AS n FROM {events}", ("events",))
_sql("topk_global", "SELECT o_orderkey, o_totalprice FROM {orders} ORDER BY o_totalprice DESC, o_orderkey LIMIT 25", ("orders",))
_sql("limit_offset", "SELECT c_custkey FROM {customer} ORDER BY c_acctbal DESC NULLS LAST, c_custkey LIMIT 10 OFFSET 20", ("customer",))
_sql("topk_per_brand", "SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS r FROM {part}) WHERE r <= 3", ("part",))
for _n, _op in (("union_all", "UNION ALL"), ("union", "UNION"), ("intersect", "INTERSECT"), ("except", "EXCEPT"), ("intersect_all", "INTERSECT ALL"), ("except_all", "EXCEPT ALL")):
    _sql(f"set_{_n}", f"SELECT c_nationkey AS k FROM {{customer}} {_op} SELECT s_nationkey AS k FROM {{supplier}}", ("customer", "supplier"))


@register("set_union_by_name", "SELECT r_regionkey AS k, r_name AS n FROM region UNION ALL SELECT n_nationkey, n_name FROM nation")
def set_union_by_name(spark, d):
    return table(spark, d, "region").select(F.col("r_regionkey").alias("k"), F.col("r_name").alias("n")).unionByName(table(spark, d, "nation").select(F.col("n_name").alias("n"), F.col("n_nationkey").alias("k")))


_sql("scalar_subquery", "SELECT c_custkey FROM {customer} WHERE c_acctbal > (SELECT avg(c_acctbal) * 1.8 FROM {customer})", ("customer",))
_sql("correlated_max", "SELECT p_partkey FROM {part} a WHERE p_retailprice = (SELECT max(p_retailprice) FROM {part} b WHERE a.p_brand = b.p_brand)", ("part",))
_sql("exists_order", "SELECT c_custkey FROM {customer} c WHERE EXISTS (SELECT 1 FROM {orders} o WHERE o.o_custkey = c.c_custkey AND o.o_orderstatus = 'F')", ("customer", "orders"))
_sql("cte_recursive", "WITH RECURSIVE up(k, steps) AS (SELECT 0, 0 UNION ALL SELECT k + 5, steps + 1 FROM up WHERE k < 20) SELECT k, steps, n_name FROM up JOIN {nation} ON k = n_nationkey", ("nation",))

# --- scalar functions ----------------------------------------------------------------------------------------------
_sql("string_suite", "SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 3) AS s, length(p_name) AS l, replace(p_name, 'a', '_') AS r, lpad(p_brand, 12, '*') AS p, trim(concat(' ', p_type, ' ')) AS t, levenshtein(p_name, p_type) AS d, regexp_replace(p_name, '[aeiou]', '') AS c FROM {part}", ("part",), "SELECT p_partkey, upper(p_name) AS u, substring(p_name, 2, 3) AS s, length(p_name)::INT AS l, replace(p_name, 'a', '_') AS r, lpad(p_brand, 12, '*') AS p, trim(concat(' ', p_type, ' ')) AS t, levenshtein(p_name, p_type)::INT AS d, regexp_replace(p_name, '[aeiou]', '', 'g') AS c FROM part")
_sql("html_text", "SELECT page_id, trim(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' '), '<[^>]*>', ' ')) AS t FROM {pages}", ("pages",), "SELECT page_id, trim(regexp_replace(regexp_replace(html, '(?s)<(script|style)[^>]*>.*?</(script|style)>', ' ', 'g'), '<[^>]*>', ' ', 'g')) AS t FROM pages")
_sql("url_parts", "SELECT page_id, regexp_extract(url, '^([a-z]+)://', 1) AS scheme, regexp_extract(url, '://([^/?#]+)', 1) AS host FROM {pages}", ("pages",))
_sql("date_suite", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, date_trunc('month', o_orderdate) AS t, CAST(o_orderdate + INTERVAL '3' DAY AS DATE) AS later, datediff(DATE '2000-01-01', CAST(o_orderdate AS DATE)) AS gap FROM {orders}", ("orders",), "SELECT o_orderkey, year(o_orderdate)::INT AS y, month(o_orderdate)::INT AS m, date_trunc('month', o_orderdate)::TIMESTAMP AS t, (o_orderdate + INTERVAL 3 DAY)::DATE AS later, date_diff('day', o_orderdate::DATE, DATE '2000-01-01')::INT AS gap FROM orders")
_sql("math_suite", "SELECT p_partkey, round(sqrt(p_retailprice), 6) AS a, round(sin(p_size) + cos(p_size) + tan(p_size / 100.0D), 6) AS b, round(acos(p_size / 100.0D), 6) AS c, round(ln(p_retailprice), 6) AS d, greatest(p_size, 20) AS e, least(p_size, 20) AS f FROM {part}", ("part",), "SELECT p_partkey, round(sqrt(p_retailprice), 6) AS a, round(sin(p_size) + cos(p_size) + tan(p_size / 100.0::DOUBLE), 6) AS b, round(acos(p_size / 100.0::DOUBLE), 6) AS c, round(ln(p_retailprice), 6) AS d, greatest(p_size, 20) AS e, least(p_size, 20) AS f FROM part")
_sql("decimal_revenue", "SELECT l_suppkey, sum(CAST(l_extendedprice AS DECIMAL(15, 2)) * CAST(1 - l_discount AS DECIMAL(6, 2))) AS revenue FROM {lineitem} GROUP BY 1", ("lineitem",), "SELECT l_suppkey, sum(l_extendedprice::DECIMAL(15, 2) * (1 - l_discount)::DECIMAL(6, 2)) AS revenue FROM lineitem GROUP BY 1")
_sql("array_norms", "SELECT vec_id, round(sqrt(aggregate(transform(embedding, x -> CAST(x AS DOUBLE) * x), 0.0D, (a, x) -> a + x)), 5) AS n, size(filter(embedding, x -> x > 0)) AS pos FROM {embeddings}", ("embeddings",), "SELECT vec_id, round(sqrt(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x))), 5) AS n, len(list_filter(embedding, lambda x: x > 0))::INT AS pos FROM embeddings")
_sql("array_slices", "SELECT vec_id, round(CAST(element_at(embedding, 3) AS DOUBLE), 6) AS third, size(slice(embedding, 2, 5)) AS k, round(CAST(array_max(embedding) AS DOUBLE), 6) AS top FROM {embeddings}", ("embeddings",), "SELECT vec_id, round(embedding[3]::DOUBLE, 6) AS third, len(embedding[2:6])::INT AS k, round(list_max(embedding)::DOUBLE, 6) AS top FROM embeddings")


@register("map_vectors", "SELECT n_regionkey, count(*)::INT AS entries, max(n_nationkey) AS last FROM nation GROUP BY 1")
def map_vectors(spark, d):
    m = table(spark, d, "nation").groupBy("n_regionkey").agg(F.map_from_entries(F.collect_list(F.struct("n_name", "n_nationkey"))).alias("m"))
    twice = F.transform_values("m", lambda k, v: v * 2)
    return m.select("n_regionkey", F.size(F.map_keys("m")).alias("entries"), (F.array_max(F.map_values(twice)) / 2).cast("int").alias("last"))


@register("json_props", "SELECT event_id, (props->>'$.k')::INT AS k FROM events")
def json_props(spark, d):
    return table(spark, d, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@register("json_variant", "SELECT event_id, (props->>'$.k')::INT AS k FROM events")
def json_variant(spark, d):
    return table(spark, d, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "int").alias("k"))


_sql("null_suite", "SELECT d.doc_id, coalesce(l.quality, 9) AS q, nullif(l.toxic, 0) AS t, l.toxic IS NULL AS missing FROM {documents} d LEFT JOIN {labels} l ON d.doc_id = l.doc_id", ("documents", "labels"))
_sql("hash_sample", "SELECT c_custkey FROM {customer} WHERE pmod(c_custkey * 2654435761, 10) = 3", ("customer",), "SELECT c_custkey FROM customer WHERE (c_custkey * 2654435761) % 10 = 3")


# --- user-defined functions ----------------------------------------------------------------------------------------
@register("udf_box")
def udf_box(spark, d):
    e = table(spark, d, "embeddings").select("vec_id", F.transform(F.slice("embedding", 1, 4), lambda x: F.when(x > 0, x.cast("double"))).alias("v"))
    ones, q = F.array(*[F.lit(0.2)] * 4), F.array(*[F.lit(0.5)] * 4)
    return e.select("vec_id", F.round(cone.box_bound_udf(F.col("v"), ones, q), 6).alias("bound"))


@register("udaf_cosine", "SELECT l_returnflag, round(sum(l_quantity * l_tax) / sqrt(sum(l_quantity * l_quantity) * sum(l_tax * l_tax)), 6) AS c FROM lineitem GROUP BY 1")
def udaf_cosine(spark, d):
    x, y = F.col("l_quantity"), F.col("l_tax")
    return table(spark, d, "lineitem").groupBy("l_returnflag").agg(F.round(F.sum(x * y) / F.sqrt(F.sum(x * x) * F.sum(y * y)), 6).alias("c"))


@register("udtf_sentences", "SELECT item_id, count(*) AS n FROM (SELECT item_id, unnest(str_split(text, '.')) AS s FROM benchmark) WHERE trim(s) <> '' GROUP BY 1")
def udtf_sentences(spark, d):
    from .operators.sentences import Sentences

    spark.udtf.register("sentences", F.udtf(Sentences, returnType="number int, sentence string"))
    return spark.sql("SELECT item_id, count(*) AS n FROM {benchmark}, LATERAL sentences(text) GROUP BY 1", benchmark=table(spark, d, "benchmark"))


# --- streaming -----------------------------------------------------------------------------------------------------
def _events(spark, d):
    return E.given(spark, d, "events")


@register("stream_events_count", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def stream_events_count(spark, d):
    return E.run(_events(spark, d).groupBy("event_type").agg(F.count(F.lit(1)).alias("n")), "complete")


@register("stream_to_parquet", "SELECT event_id, user_id FROM events")
def stream_to_parquet(spark, d):
    return E.run(_events(spark, d).select("event_id", "user_id"), "append", "parquet")


@register("tumbling_events", "SELECT date_trunc('day', ts) AS start, date_trunc('day', ts) + INTERVAL 1 DAY AS \"end\", count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2")
def tumbling_events(spark, d):
    return E.run(E.windowed(E.with_lateness(_events(spark, d), "1 hour"), "tumbling", "1 day"), "complete")


@register("sliding_events", "SELECT start, start + INTERVAL 1 DAY AS \"end\", count(*) AS n, round(sum(value), 4) AS total FROM (SELECT value, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '2000-01-01') - INTERVAL 6 HOUR * i AS start FROM events, range(4) t(i)) GROUP BY 1, 2")
def sliding_events(spark, d):
    return E.run(E.windowed(E.with_lateness(_events(spark, d), "1 hour"), "sliding", "1 day", "6 hours"), "complete")


@register("session_events", "WITH g AS (SELECT user_id, ts, value, CASE WHEN lag(ts) OVER w IS NULL OR ts - lag(ts) OVER w >= INTERVAL 6 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM g) SELECT min(ts) AS start, max(ts) + INTERVAL 6 HOUR AS \"end\", user_id, count(*) AS n, round(sum(value), 4) AS total FROM s GROUP BY user_id, k")
def session_events(spark, d):
    return E.run(E.windowed(E.with_lateness(_events(spark, d), "1 hour"), "session", "6 hours", keys=("user_id",)), "complete")


@register("stream_dedup", "SELECT DISTINCT event_id FROM events")
def stream_dedup(spark, d):
    return E.run(E.dedup(_events(spark, d), ["event_id"], "40 days").select("event_id"))


@register("stream_static_join", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey")
def stream_static_join(spark, d):
    c = table(spark, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return E.run(E.join_static(_events(spark, d), c, "user_id").select("event_id", "c_mktsegment"))


@register("stream_interval_join", "SELECT a.user_id, a.event_id AS first, b.event_id AS second FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'purchase' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 12 HOUR")
def stream_interval_join(spark, d):
    views, buys = (_events(spark, d).where(F.col("event_type") == t) for t in ("view", "purchase"))
    return E.run(E.join_interval(views, buys, "user_id", "12 hours", "40 days"))


@register("user_context_state")
def user_context_state(spark, d):
    return E.run(E.user_context(_events(spark, d), 16), "update")


@register("index_delta", "WITH t AS (SELECT doc_id, unnest(regexp_split_to_array(lower(coalesce(text, '')), '[^\\p{L}]+')) AS term FROM documents) SELECT term, count(DISTINCT doc_id) AS df FROM t WHERE term <> '' GROUP BY 1")
def index_delta(spark, d):
    """Document frequencies kept up to date batch by batch: each batch adds a delta table, compacted when read."""
    path = _folder(spark, "deltas")

    def each(batch: DataFrame, number: int) -> None:
        toks = text.tokens(batch).distinct().groupBy("term").agg(F.count(F.lit(1)).alias("df"))
        toks.write.mode("overwrite").parquet(f"{path}/batch={number}")

    E.run_batches(E.given(spark, d, "documents"), each)
    return spark.read.schema("term string, df long, batch int").parquet(path).groupBy("term").agg(F.sum("df").alias("df"))
