"""DuckDB SQL for the operators that SQL can express, written from their definitions.

None for: op1 (the answer depends on hashing; recall is measured), op2 and op10 (DuckDB's expressions have no look-around), op5
(a trained model), op6 and op9 (tokenizers), op7 (its hashes). Tests hold those against brute force.
"""

from __future__ import annotations

OP3 = r"""
WITH u AS (
  SELECT page_id, coalesce(url, '') AS url, strpos(coalesce(url, ''), '://') AS p FROM pages
), h AS (
  SELECT page_id, CASE WHEN p = 0 THEN '' ELSE regexp_extract(substr(url, p + 3), '^[^/?#]*') END AS host0,
         CASE WHEN p = 0 THEN '' ELSE substr(url, p + 3) END AS rest FROM u
), s AS (
  SELECT page_id, translate(host0, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(substr(rest, length(host0) + 1), '^[^?#]*') AS path FROM h
), r(rhost, rpath, verdict) AS (
  VALUES ('org', '/', 'allow'), ('example.org', '/es/', 'block'), ('example.org', '/en/1', 'block'), ('com', '/fr/', 'allow'), ('com', '/de/', 'block')
), m AS (
  SELECT s.*, r.rhost || r.rpath AS rule, r.verdict AS v,
         row_number() OVER (PARTITION BY s.page_id ORDER BY length(r.rhost || r.rpath) DESC, r.verdict DESC) AS n
  FROM s LEFT JOIN r ON (s.host = r.rhost OR s.host LIKE '%.' || r.rhost) AND starts_with(s.path, r.rpath)
)
SELECT page_id, host, path, rule, coalesce(v, 'allow') AS verdict FROM m WHERE n = 1
"""

OP4 = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(lower(coalesce(text, '')), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
), g AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) >= 5 THEN list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i+4], ' ')) WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END) AS s FROM w
), k AS (
  SELECT w.doc_id, coalesce(md5(string_agg(g.s, chr(10) ORDER BY g.s)), 'none') AS key, count(g.s) AS n FROM w LEFT JOIN g USING (doc_id) GROUP BY 1
), c AS (
  SELECT key, min(doc_id) AS rep, count(*) AS n_docs, any_value(n) AS n FROM k GROUP BY 1
), x AS (
  SELECT c.rep, c.n, c.n_docs, g.s FROM c JOIN g ON g.doc_id = c.rep
), l AS (
  SELECT a.rep AS a, b.rep AS b, any_value(b.n_docs) AS docs
  FROM x a JOIN x b ON a.s = b.s AND a.rep <> b.rep GROUP BY 1, 2, a.n, b.n HAVING count(*) * 9 >= 4 * (a.n + b.n)
), reach AS (
  SELECT rep AS a, rep AS b FROM c UNION SELECT reach.a, l.b FROM reach JOIN l ON l.a = reach.b
), head AS (
  SELECT a, min(b) AS class_id FROM reach GROUP BY 1
), n AS (
  SELECT a, count(*) AS texts, sum(docs) AS links FROM l GROUP BY 1
)
SELECT k.doc_id, head.class_id, CAST(coalesce(n.links, 0) + c.n_docs - 1 AS BIGINT) AS n_links, CAST(coalesce(n.texts, 0) AS BIGINT) AS n_texts
FROM k JOIN c USING (key) JOIN head ON head.a = c.rep LEFT JOIN n ON n.a = c.rep
"""

OP8 = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, source, CASE WHEN source IS NULL THEN 'n' ELSE 's' || source END AS src, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS size,
         md5('mix-1|' || coalesce(CAST(doc_id AS VARCHAR), 'null')) AS name FROM documents
), s AS (
  SELECT src, source, sum(size) AS source_size, row_number() OVER (ORDER BY source NULLS LAST) - 1 AS i FROM d GROUP BY 1, 2
), p AS (
  SELECT src, CAST(source_size AS BIGINT) AS source_size, [3.0, 1.0, 2.0][1 + i % 3]::DOUBLE AS weight, 2.0::DOUBLE * source_size AS cap,
         1.5::DOUBLE * (SELECT sum(source_size) FROM s) AS whole FROM s
), fill AS (
  SELECT 0 AS turn, src, weight, cap, whole, 0.0::DOUBLE AS fixed, false AS done FROM p
  UNION ALL
  SELECT turn + 1, src, weight, cap, whole, CASE WHEN full_now THEN cap ELSE fixed END, done OR full_now FROM (
    SELECT *, NOT done AND cap <= weight * (whole - sum(fixed) OVER ()) / nullif(sum(CASE WHEN done THEN 0 ELSE weight END) OVER (), 0) AS full_now FROM fill
  ) WHERE turn < 40
), t AS (
  SELECT src, CASE WHEN done THEN cap ELSE weight * (whole - sum(fixed) OVER ()) / sum(CASE WHEN done THEN 0 ELSE weight END) OVER () END AS target FROM fill WHERE turn = 40
), o AS (
  SELECT d.*, p.source_size, t.target, CASE WHEN p.source_size > 0 THEN t.target / p.source_size ELSE 0 END AS f,
         row_number() OVER (PARTITION BY d.src ORDER BY d.size DESC, substr(d.name, 1, 3), d.name, d.doc_id) AS place
  FROM d JOIN p USING (src) JOIN t USING (src)
), u AS (
  SELECT src, CAST('0x' || substr(md5('mix-1|' || src), 1, 8) AS BIGINT) / 4294967296.0 AS offs FROM p
)
SELECT doc_id, size, source_size, target, CAST((floor(place * f + offs) - floor((place - 1) * f + offs)) * size AS BIGINT) AS taken FROM o JOIN u USING (src)
"""


def oracles() -> dict[str, str]:
    return {"op3_url_rules": OP3, "op4_ngram_forest": OP4, "op8_systematic_mix": OP8}
