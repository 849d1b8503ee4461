"""DuckDB SQL for the training-data queries that SQL can express."""

from __future__ import annotations

from rulemill.llm import quality

ORACLE: dict[str, str] = {"op3_quality": quality.expected_sql()}

ORACLE["op2_warc"] = """
WITH p AS (
  SELECT page_id, sha256(coalesce(html, '')) AS payload_digest, octet_length(encode(coalesce(html, '')))::BIGINT AS payload_bytes FROM pages
), f AS (
  SELECT payload_digest, min(page_id) AS first_id FROM p WHERE payload_bytes >= 100 GROUP BY 1
)
SELECT page_id, payload_bytes, payload_digest,
       CASE WHEN first_id IS NOT NULL AND first_id <> page_id THEN 'revisit' ELSE 'response' END AS record_type,
       CASE WHEN first_id <> page_id THEN first_id END AS refers_to
FROM p LEFT JOIN f USING (payload_digest)
"""

ORACLE["op8_url_filter"] = """
WITH u AS (
  SELECT page_id,
         translate(regexp_extract(coalesce(url, ''), '^.*?://([^/?#]*)', 1, 's'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         regexp_extract(coalesce(url, ''), '^.*?://[^/?#]*([^?#]*)', 1, 's') AS path
  FROM pages
), c AS (
  SELECT *, regexp_replace(host, '^(?:www|m)\\.', '') || regexp_replace(path, '(?:/|\\.html)$', '') AS canonical_url,
         list_has_any(string_split(host, '.'), ['casino-win', 'free-bets', 'cheap-pills']) AS spam
  FROM u
), listed AS (
  SELECT DISTINCT canonical_url FROM c WHERE canonical_url <> '' AND (spam OR starts_with(md5(canonical_url), '0'))
), r(rhost, rpath, verdict) AS (
  VALUES ('com', '/en/', 'block'), ('example.com', '/en/7', 'allow'), ('net', '/de/', 'block'),
         ('example.net', '/de/8', 'allow'), ('org', '/es/', 'block')
), fit AS (
  SELECT page_id, host, path, max_by(rhost || rpath, length(rhost || rpath)) AS rule, max_by(verdict, length(rhost || rpath)) AS rv
  FROM u JOIN r ON (host = rhost OR ends_with(host, '.' || rhost)) AND starts_with(path, rpath)
  GROUP BY ALL
)
SELECT c.page_id, c.host, c.path, rule,
       coalesce(rv, CASE WHEN canonical_url IN (SELECT canonical_url FROM listed) THEN 'block' ELSE 'allow' END) AS verdict
FROM c LEFT JOIN fit ON c.page_id = fit.page_id AND c.host = fit.host AND c.path = fit.path
"""

ORACLE["op10_chat"] = """
WITH t AS (
  SELECT conv_id, coalesce(role, '') AS role, coalesce(text, '') AS text,
         row_number() OVER (PARTITION BY conv_id ORDER BY turn NULLS FIRST, role NULLS FIRST, text NULLS FIRST) AS n
  FROM conversations WHERE conv_id IS NOT NULL
), w AS (
  SELECT conv_id, count(*) AS n, list({'r': role, 't': text} ORDER BY n) AS turns FROM t GROUP BY 1
), firsts AS (
  SELECT turns, n, min(conv_id) AS conv_id FROM w GROUP BY 1, 2
), prefixes AS (
  SELECT DISTINCT turns[1:k] AS turns FROM (SELECT turns, unnest(range(1, n)) AS k FROM firsts)
), kept AS (
  SELECT f.* FROM firsts f ANTI JOIN prefixes p ON f.turns = p.turns
)
SELECT conv_id, ((t.n - 1) // 256)::BIGINT AS part, count(*)::BIGINT AS n_turns,
       string_agg('<|' || t.role || '|>' || chr(10) || t.text || '<|end|>', chr(10) ORDER BY t.n) AS rendered
FROM t SEMI JOIN kept USING (conv_id) GROUP BY 1, 2
"""

#: The window rule of the decontamination contract, shared with the pipeline; {docs} and {bench} are relations.
HITS = r"""
  d_words AS (
    SELECT *, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w
    FROM (SELECT row_number() OVER () AS k, * FROM {docs})
  ), i_words AS (
    SELECT DISTINCT item_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS w FROM benchmark
  ), i_win AS (
    SELECT DISTINCT item_id, least(13, len(w)) AS n, array_to_string(w[s : s + least(13, len(w)) - 1], ' ') AS g
    FROM i_words, LATERAL (SELECT unnest(range(1, greatest(1, len(w) - 12) + 1)) AS s) WHERE len(w) > 0
  ), lengths AS (SELECT DISTINCT n FROM i_win
  ), d_win AS (
    SELECT k, n, s, array_to_string(w[s : s + n - 1], ' ') AS g
    FROM d_words, lengths, LATERAL (SELECT unnest(range(1, len(w) - n + 2)) AS s) WHERE len(w) >= n
  ), m AS (SELECT k, s, n, item_id FROM d_win JOIN i_win USING (n, g)
  ), hit AS (
    SELECT k, count(DISTINCT p)::BIGINT AS n_hit FROM m, LATERAL (SELECT unnest(range(s, s + n)) AS p) GROUP BY 1
  ), ids AS (
    SELECT k, count(DISTINCT item_id)::BIGINT AS n_items, array_to_string(list_sort(list(DISTINCT item_id::VARCHAR)), ',') AS items FROM m GROUP BY 1
  )
"""

ORACLE["op6_decontaminate"] = f"""
WITH {HITS.format(docs="documents")}
, places AS (SELECT k, unnest(w) AS word, generate_subscripts(w, 1) AS pos FROM d_words
), frequency AS (SELECT word, count(*) AS c FROM places GROUP BY 1
), rare AS (
  SELECT item_id, w, word, row_number() OVER (PARTITION BY item_id, w ORDER BY coalesce(c, 0), word) AS r, coalesce(c, 0) AS c
  FROM (SELECT DISTINCT item_id, w, unnest(w) AS word FROM i_words) LEFT JOIN frequency USING (word)
), pairs AS (
  SELECT a.item_id, a.word AS first, b.word AS second FROM rare a JOIN rare b ON a.item_id IS NOT DISTINCT FROM b.item_id AND a.w = b.w AND a.r = 1 AND b.r = 2 WHERE a.c > 0
), close AS (
  SELECT a.k, count(DISTINCT coalesce(item_id::VARCHAR, ''))::BIGINT AS n_near
  FROM places a JOIN pairs ON a.word = first JOIN places b ON b.k = a.k AND b.word = second AND abs(a.pos - b.pos) <= 5 GROUP BY 1
)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated, coalesce(n_near, 0) AS n_near
FROM d_words LEFT JOIN hit USING (k) LEFT JOIN ids USING (k) LEFT JOIN close USING (k)
"""

ORACLE["op7_near_dedup"] = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), s AS (
  SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) = 1 THEN w
         ELSE list_distinct(list_transform(range(1, len(w)), lambda i: w[i] || ' ' || w[i + 1])) END AS g FROM w
), e AS (SELECT doc_id, len(g) AS n, unnest(g) AS g FROM s
), links AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM e a JOIN e b ON a.g = b.g AND a.doc_id <> b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)
  GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))
), reach(doc_id, r) AS (
  SELECT doc_id, doc_id FROM s UNION SELECT reach.doc_id, links.b FROM reach JOIN links ON reach.r = links.a
), c AS (SELECT doc_id, min(r) AS component_id FROM reach GROUP BY 1)
SELECT doc_id, len(g)::BIGINT AS n_shingles, component_id, doc_id = component_id AS kept FROM s JOIN c USING (doc_id)
"""
