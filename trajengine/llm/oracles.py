"""SQL on the given tables for the corpus queries that SQL can express; DuckDB runs it over every row."""

#: Links are confirmed on full sets of four-word shingles, and components are all that can be reached.
NEAR_DUPLICATES = r"""WITH RECURSIVE words AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
    tokens AS (SELECT doc_id, len(w) AS m, unnest(w) AS t, generate_subscripts(w, 1) AS i FROM words),
    grams AS (SELECT doc_id, m, i, concat_ws(' ', t, lead(t, 1) OVER d, lead(t, 2) OVER d, lead(t, 3) OVER d) AS shingle FROM tokens WINDOW d AS (PARTITION BY doc_id ORDER BY i)),
    sets AS (SELECT DISTINCT doc_id, shingle FROM grams WHERE i = 1 OR i <= m - 3),
    sizes AS (SELECT doc_id, count(*) AS n FROM sets GROUP BY doc_id),
    shingles AS (SELECT doc_id, n, shingle FROM sets JOIN sizes USING (doc_id)),
    links AS (SELECT a.doc_id AS p, b.doc_id AS q FROM shingles a JOIN shingles b ON a.shingle = b.shingle AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)
        GROUP BY a.doc_id, b.doc_id, a.n, b.n HAVING 100 * count(*) >= 80 * (a.n + b.n - count(*))),
    edges AS (SELECT p, q FROM links UNION ALL SELECT q, p FROM links),
    reach AS (SELECT doc_id, doc_id AS other FROM documents UNION SELECT r.doc_id, e.q FROM reach r JOIN edges e ON e.p = r.other),
    least_of AS (SELECT doc_id, min(other) AS component_id FROM reach GROUP BY doc_id)
SELECT d.doc_id, coalesce(n, 0) AS n_shingles, component_id, d.doc_id = component_id AS kept FROM documents d JOIN least_of c ON c.doc_id = d.doc_id LEFT JOIN sizes z ON z.doc_id = d.doc_id"""

#: Spans are runs of 100-byte strings that have started before; texts are cut to blocks of 512 starts, so that each string is taken from a short one.
REPEATS = """WITH bytes AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, CAST(strlen(coalesce(text, '')) AS BIGINT) AS n FROM documents),
    blocks AS (SELECT doc_id, n, 512 * b AS base, substr(h, 1024 * b + 1, 1222) AS part FROM (SELECT doc_id, n, h, unnest(range(0, (n + 411) // 512)) AS b FROM bytes)),
    windows AS (SELECT doc_id, base + pos AS pos, md5_number(substr(part, 2 * pos + 1, 200)) AS digest FROM (SELECT doc_id, base, part, unnest(range(0, least(512, n - 99 - base))) AS pos FROM blocks)),
    again AS (SELECT doc_id, pos FROM windows QUALIFY row_number() OVER (PARTITION BY digest ORDER BY doc_id, pos) > 1),
    runs AS (SELECT doc_id, pos, sum(fresh) OVER (PARTITION BY doc_id ORDER BY pos) AS run
        FROM (SELECT doc_id, pos, CASE WHEN pos <= lag(pos) OVER (PARTITION BY doc_id ORDER BY pos) + 100 THEN 0 ELSE 1 END AS fresh FROM again)),
    spans AS (SELECT doc_id, min(pos) AS start, max(pos) + 100 AS stop FROM runs GROUP BY doc_id, run),
    pieces AS (SELECT doc_id, coalesce(lag(stop) OVER (PARTITION BY doc_id ORDER BY start), 0) AS lo, start AS hi FROM (SELECT doc_id, start, stop FROM spans UNION ALL SELECT doc_id, n, n FROM bytes)),
    kept AS (SELECT doc_id, string_agg(substr(h, 2 * lo + 1, 2 * (hi - lo)), '' ORDER BY lo) AS k FROM pieces JOIN bytes USING (doc_id) GROUP BY doc_id),
    gone AS (SELECT doc_id, count(*) AS n_spans, CAST(sum(stop - start) AS BIGINT) AS n_removed FROM spans GROUP BY doc_id)
SELECT doc_id, n AS n_bytes, coalesce(n_removed, 0) AS n_removed, coalesce(n_spans, 0) AS n_spans, sha256(unhex(k)) AS kept_sha256 FROM bytes JOIN kept USING (doc_id) LEFT JOIN gone USING (doc_id)"""
