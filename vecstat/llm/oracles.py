"""DuckDB SQL for the operators' queries that SQL can express."""

WHITE = r"[\x20\x09-\x0D]+"

OP8 = rf"""
WITH d AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), '{WHITE}', ' ', 'g')) AS text_sha256 FROM documents)
SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size,
       doc_id = min(doc_id) OVER w AS kept, text_sha256
FROM d WINDOW w AS (PARTITION BY text_sha256)
"""

INDEX_UPDATE = rf"""
WITH live AS (
  SELECT doc_id, text FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels WHERE quality = 0 AND doc_id IS NOT NULL)
  UNION ALL SELECT -1 - item_id, text FROM benchmark
)
SELECT sha256(regexp_replace(coalesce(text, ''), '{WHITE}', ' ', 'g')) AS text_sha256, min(doc_id) AS keep_id, count(*) AS group_size FROM live GROUP BY 1
"""

OP1 = r"""
WITH dw AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents
), bw AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark
), bi AS (
  SELECT item_id, w, len(w) AS n, unnest(range(1, greatest(len(w) - 9, 1) + 1)) AS i FROM bw WHERE len(w) > 0
), win AS (
  SELECT DISTINCT item_id, least(n, 10) AS l, array_to_string(w[i : i + least(n, 10) - 1], ' ') AS s FROM bi
), lens AS (SELECT DISTINCT l FROM win
), di AS (
  SELECT doc_id, w, l, unnest(range(1, len(w) - l + 2)) AS i FROM dw, lens WHERE len(w) >= l
), hit AS (
  SELECT d.doc_id, d.i, d.l, k.item_id FROM (SELECT doc_id, i, l, array_to_string(w[i : i + l - 1], ' ') AS s FROM di) d JOIN win k ON d.l = k.l AND d.s = k.s
), pos AS (
  SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + l)) AS p FROM hit) GROUP BY doc_id
), its AS (
  SELECT doc_id, count(*) AS n_items, sha256(string_agg(item_id, ',' ORDER BY item_id)) AS items_sha256
  FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item_id FROM hit) GROUP BY doc_id
)
SELECT dw.doc_id, len(dw.w)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       coalesce(items_sha256, sha256('')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM dw LEFT JOIN pos USING (doc_id) LEFT JOIN its USING (doc_id)
"""

OP6 = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS w FROM documents
), sh AS (
  SELECT DISTINCT doc_id, array_to_string(w[i : i + least(len(w), 5) - 1], ' ') AS s
  FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM w WHERE len(w) > 0)
), n AS (SELECT doc_id, count(*) AS n FROM sh GROUP BY doc_id
), e AS (
  SELECT p.a, p.b FROM (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS i FROM sh x JOIN sh y ON x.s = y.s AND x.doc_id <> y.doc_id GROUP BY ALL) p
  JOIN n na ON na.doc_id = p.a JOIN n nb ON nb.doc_id = p.b WHERE 100 * p.i >= 75 * (na.n + nb.n - p.i)
), r(a, b) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.a, e.b FROM r JOIN e ON r.b = e.a
)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, c.component_id, c.component_id = d.doc_id AS kept
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT a AS doc_id, min(b) AS component_id FROM r GROUP BY a) c USING (doc_id)
"""

OP2 = r"""
WITH b AS (SELECT doc_id, encode(coalesce(text, '')) AS b FROM documents),
d AS (SELECT doc_id, b, octet_length(b)::BIGINT AS n FROM b),
w AS (SELECT doc_id, i, md5(array_slice(b, i + 1, i + 100)) AS h FROM (SELECT doc_id, b, unnest(range(0, n - 99)) AS i FROM d WHERE n >= 100)),
late AS (SELECT doc_id, i FROM (SELECT doc_id, i, row_number() OVER (PARTITION BY h ORDER BY doc_id, i) AS k FROM w) WHERE k > 1),
starts AS (SELECT doc_id, i, CASE WHEN i <= max(i) OVER (PARTITION BY doc_id ORDER BY i ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) + 100 THEN 0 ELSE 1 END AS new FROM late),
spans AS (SELECT doc_id, min(i) AS s, max(i) + 100 AS e FROM (SELECT doc_id, i, sum(new) OVER (PARTITION BY doc_id ORDER BY i) AS g FROM starts) GROUP BY doc_id, g),
gaps AS (
  SELECT doc_id, coalesce(lag(e) OVER (PARTITION BY doc_id ORDER BY s), 0) AS a, s AS z FROM spans
  UNION ALL SELECT doc_id, max(e), NULL FROM spans GROUP BY doc_id
), kept AS (
  SELECT doc_id, sha256(from_hex(string_agg(hex(array_slice(b, a + 1, coalesce(z, n))), '' ORDER BY a))) AS sha FROM gaps JOIN d USING (doc_id) GROUP BY doc_id
), sums AS (SELECT doc_id, sum(e - s)::BIGINT AS removed, count(*) AS n FROM spans GROUP BY doc_id)
SELECT d.doc_id, d.n AS n_bytes, coalesce(sums.removed, 0)::BIGINT AS n_removed, coalesce(sums.n, 0)::BIGINT AS n_spans, coalesce(kept.sha, sha256(d.b)) AS kept_sha256
FROM d LEFT JOIN sums USING (doc_id) LEFT JOIN kept USING (doc_id)
"""

ORACLES = {"op2_suffix_dedup": OP2, "op6_minhash": OP6, "op1_decontaminate": OP1, "op8_exact_dedup": OP8, "index_update": INDEX_UPDATE}
