"""DuckDB SQL for the queries that SQL can express on whole tables."""

ORACLES: dict[str, str] = {
    "op3_vector_search": """
        WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(x::DOUBLE * 64)::DOUBLE) AS e FROM embeddings
                   WHERE embedding IS NOT NULL AND list_count(list_filter(embedding, lambda x: isfinite(x))) = len(embedding)),
             s AS (SELECT q.vec_id AS query_id, c.vec_id, list_inner_product(q.e, c.e)::BIGINT AS score FROM v q JOIN v c ON q.vec_id % 20 = 0 AND q.vec_id <> c.vec_id),
             r AS (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank FROM s)
        SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 20""",
    "op7_exact_dedup": """
        WITH n AS (SELECT doc_id, sha256(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS h FROM documents),
             g AS (SELECT h, max(doc_id) AS keep_id, count(*) AS group_size FROM n GROUP BY h)
        SELECT n.doc_id, g.keep_id, g.group_size, n.doc_id = g.keep_id AS kept, n.h AS text_sha256 FROM n JOIN g USING (h)""",
    "op10_url_filter": r"""
        WITH p AS (SELECT page_id, url,
                 translate(regexp_extract(coalesce(url, ''), '^(?s:.*?)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
                 regexp_extract(coalesce(url, ''), '^(?s:.*?)://[^/?#]*([^?#]*)', 1) AS path FROM pages),
             r(rule, h, q, v) AS (VALUES ('com/en/', 'com', '/en/', 'block'), ('example.com/en/7', 'example.com', '/en/7', 'allow'), ('net/de/', 'net', '/de/', 'allow'),
                 ('example.net/de/8', 'example.net', '/de/8', 'block'), ('org/es/', 'org', '/es/', 'block')),
             m AS (SELECT page_id, max_by(rule, length(rule)) AS rule, max_by(v, length(rule)) AS v FROM p JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, q) GROUP BY page_id)
        SELECT p.page_id, host, path, m.rule, coalesce(m.v, 'allow') AS verdict, CASE WHEN m.rule IS NULL THEN 'default' ELSE 'rule' END AS reason FROM p LEFT JOIN m USING (page_id)""",
    "url_aliases": r"""
        WITH RECURSIVE p AS (SELECT page_id, url, CASE WHEN contains(url, '://') THEN
                 translate(regexp_extract(url, '^(?s:.*?)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') || regexp_extract(url, '^(?s:.*?)://[^/?#]*([^#]*)', 1) END AS node FROM pages),
             e AS (SELECT DISTINCT a.node AS u, b.node AS v FROM p a JOIN p b ON b.page_id = a.page_id + 1 WHERE a.page_id % 5 <> 4 AND a.node IS NOT NULL AND b.node IS NOT NULL),
             s AS (SELECT u, v FROM e UNION SELECT v, u FROM e),
             reach AS (SELECT u AS node, u AS other FROM s UNION SELECT r.node, s.v FROM reach r JOIN s ON s.u = r.other),
             r(rule, h, q, v) AS (VALUES ('com/en/', 'com', '/en/', 'block'), ('example.com/en/7', 'example.com', '/en/7', 'allow'), ('net/de/', 'net', '/de/', 'allow'),
                 ('example.net/de/8', 'example.net', '/de/8', 'block'), ('org/es/', 'org', '/es/', 'block')),
             n AS (SELECT DISTINCT node, regexp_extract(node, '^([^/?#]*)', 1) AS host, regexp_extract(node, '^[^/?#]*([^?#]*)', 1) AS path FROM p WHERE node IS NOT NULL),
             m AS (SELECT node, max_by(v, length(rule)) AS v FROM n JOIN r ON (host = h OR ends_with(host, '.' || h)) AND starts_with(path, q) GROUP BY node),
             c AS (SELECT reach.node, bool_or(m.v = 'allow') AS a, bool_or(m.v = 'block') AS b FROM reach JOIN m ON m.node = reach.other GROUP BY reach.node)
        SELECT page_id, coalesce(m.v, CASE WHEN c.a THEN 'allow' WHEN c.b THEN 'block' END, 'allow') AS verdict,
               CASE WHEN m.v IS NOT NULL THEN 'rule' WHEN c.a OR c.b THEN 'alias' ELSE 'default' END AS reason FROM p LEFT JOIN m USING (node) LEFT JOIN c USING (node)""",
}
