"""DuckDB twins of the text queries that SQL can express."""

OP1 = r"""
WITH rows AS (
  SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS h, octet_length(encode(coalesce(text, '')))::BIGINT AS n FROM documents
), lengths AS (SELECT unnest([300, 400]) AS size
), windows AS (
  SELECT r, size, p, md5_number(substr(h, 2 * p + 1, 2 * size)) AS w FROM (SELECT r, h, size, unnest(range(n - size + 1)) AS p FROM rows CROSS JOIN lengths WHERE n >= size)
), repeated AS (
  SELECT r, size, p FROM (SELECT r, size, p, count(*) OVER (PARTITION BY size, w) AS seen FROM windows) WHERE seen > 1
), spans AS (
  SELECT r, size, min(p) AS a, max(p) + size AS b
  FROM (SELECT *, sum(fresh) OVER (PARTITION BY r, size ORDER BY p) AS span
        FROM (SELECT r, size, p, CASE WHEN p - lag(p) OVER (PARTITION BY r, size ORDER BY p) <= size THEN 0 ELSE 1 END AS fresh FROM repeated))
  GROUP BY r, size, span
), gaps AS (
  SELECT r, coalesce(lag(b) OVER (PARTITION BY r ORDER BY a), 0) AS x, a AS y FROM spans WHERE size = 400
  UNION ALL SELECT r, max(b), NULL FROM spans WHERE size = 400 GROUP BY r
), kept AS (
  SELECT rows.r, string_agg(CASE WHEN y IS NULL THEN substr(h, 2 * x + 1) ELSE substr(h, 2 * x + 1, 2 * (y - x)) END, '' ORDER BY x) AS h FROM gaps JOIN rows USING (r) GROUP BY rows.r
), sums AS (
  SELECT r, sum(b - a) FILTER (WHERE size = 400) AS n_removed, count(*) FILTER (WHERE size = 400) AS n_spans, sum(b - a) FILTER (WHERE size = 300) AS n_passage FROM spans GROUP BY r
)
SELECT doc_id, n AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans, coalesce(n_passage, 0)::BIGINT AS n_passage,
       sha256(unhex(coalesce(kept.h, rows.h))) AS kept_sha256
FROM rows LEFT JOIN sums USING (r) LEFT JOIN kept USING (r)
"""

OP4 = r"""
WITH sized AS (
  SELECT doc_id, source, coalesce(doc_id::VARCHAR, 'null:' || md5(coalesce(text, ''))) AS name, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size FROM documents
), sources AS (
  SELECT source, sum(size)::BIGINT AS source_size FROM sized GROUP BY source
), weighed AS (
  SELECT source, source_size, 3 * source_size AS cap,
         [1, 2, 3][((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1)::INT]::BIGINT AS weight
  FROM sources
), levels AS (
  SELECT *, (sum(source_size) OVER (ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)
             - coalesce(sum(cap) OVER before, 0))::DOUBLE
            / (sum(weight) OVER (ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)
             - coalesce(sum(weight) OVER before, 0))::DOUBLE AS level,
         row_number() OVER (ORDER BY cap::DOUBLE / weight::DOUBLE, source NULLS LAST) AS place
  FROM weighed
  WINDOW before AS (ORDER BY cap::DOUBLE / weight::DOUBLE, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), water AS (
  SELECT arg_min(level, place) AS water FROM levels WHERE level * weight <= cap
), targets AS (
  SELECT source, source_size,
         CASE WHEN water IS NULL OR water * weight > cap THEN cap::DOUBLE ELSE water * weight END AS target
  FROM levels CROSS JOIN water
), rated AS (
  SELECT source, source_size, target, CASE WHEN source_size > 0 THEN target / source_size::DOUBLE ELSE 0.0 END AS rate FROM targets
), copied AS (
  SELECT d.doc_id, d.size, r.source_size, r.target,
         (floor(r.rate) + CASE WHEN ('0x' || substr(md5(d.name || ':mix-1'), 1, 8))::BIGINT::DOUBLE / 4294967296.0
                                    < r.rate - floor(r.rate) THEN 1 ELSE 0 END)::BIGINT AS copies
  FROM sized d JOIN rated r ON d.source IS NOT DISTINCT FROM r.source
)
SELECT doc_id, size, source_size, target, copies, size * copies AS taken FROM copied
"""

OP6 = r"""
WITH rows AS (
  SELECT doc_id, length(coalesce(text, '')) AS n_points,
         sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', '', 'g')) AS text_sha256
  FROM documents
), ranked AS (
  SELECT *, first_value(doc_id) OVER best AS keep_id, row_number() OVER best AS place, count(*) OVER (PARTITION BY text_sha256) AS group_size
  FROM rows WINDOW best AS (PARTITION BY text_sha256 ORDER BY n_points DESC, doc_id NULLS LAST)
)
SELECT doc_id, keep_id, group_size::BIGINT AS group_size, place = 1 AS kept, text_sha256, FALSE AS known FROM ranked
"""

OP7 = r"""
WITH doubled AS (
  SELECT vec_id, list_transform(embedding, lambda x: x::DOUBLE) AS e FROM embeddings WHERE vec_id IS NOT NULL AND embedding IS NOT NULL
), whole AS (
  SELECT vec_id, list_transform(e, lambda x: floor(256 * x)::BIGINT) AS v FROM doubled
  WHERE len(list_filter(e, lambda x: x IS NULL OR NOT isfinite(x))) = 0
), pairs AS (
  SELECT q.vec_id AS query_id, c.vec_id,
         coalesce(list_sum(list_transform(list_zip(q.v, c.v), lambda z: z[1] * z[2])), 0)::BIGINT AS score
  FROM whole q JOIN whole c ON q.vec_id <> c.vec_id AND len(q.v) = len(c.v)
  WHERE q.vec_id % 50 = 0
), ranked AS (
  SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS rank FROM pairs
)
SELECT query_id, rank::INT AS rank, vec_id, score FROM ranked WHERE rank <= 5
"""

OP10 = r"""
WITH RECURSIVE rows AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), sets AS (
  SELECT doc_id, CASE WHEN len(w) >= 5 THEN list_distinct(list_transform(range(1, len(w) - 3), lambda i: array_to_string(w[i:i + 4], ' ')))
                      WHEN len(w) > 0 THEN [array_to_string(w, ' ')] ELSE [] END AS s
  FROM rows
), shingles AS (SELECT doc_id, len(s) AS size, unnest(s) AS g FROM sets
), links AS (
  SELECT a.doc_id AS x, b.doc_id AS y FROM shingles a JOIN shingles b ON a.g = b.g AND a.doc_id < b.doc_id
  GROUP BY a.doc_id, b.doc_id, a.size, b.size HAVING 100 * count(*) >= 75 * (a.size + b.size - count(*))
), arcs AS (SELECT x, y FROM links UNION ALL SELECT y, x FROM links
), reach AS (
  SELECT doc_id, doc_id AS root FROM rows UNION SELECT y, root FROM reach JOIN arcs ON x = doc_id
), components AS (SELECT doc_id, min(root) AS component_id FROM reach GROUP BY doc_id)
SELECT doc_id, len(s) AS n_shingles, component_id, doc_id = component_id AS kept FROM sets JOIN components USING (doc_id)
"""

AUDITS = {
    "pieces_decoded": "SELECT doc_id, length(coalesce(text, '')) AS n_points, sha256(coalesce(text, '')) AS text_sha256 FROM documents",
    "packed_documents": "SELECT doc_id, octet_length(encode(text))::BIGINT AS n_bytes, sha256(text) AS text_sha256 FROM documents WHERE text <> ''",
    "section_lines": "SELECT doc_id, CASE WHEN coalesce(text, '') = '' THEN 0 ELSE len(string_split(text, chr(10))) - CASE WHEN ends_with(text, chr(10)) THEN 1 ELSE 0 END END::BIGINT AS n_sections, TRUE AS adds_up, TRUE AS crossing_fits FROM documents",
}

ORACLE = AUDITS | {"op10_minhash_near_dedup": OP10, "op1_suffix_array_dedup": OP1, "op4_source_mixing": OP4, "op6_exact_dedup": OP6, "op7_exact_topk": OP7}
