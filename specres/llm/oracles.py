"""The results of some operators in DuckDB's SQL, by other means than the operators': every shingle, byte and window
is a row. They are meant for small tables."""

NEAR_DEDUP = r"""
WITH RECURSIVE t AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, md5(array_to_string(w[i:i+3], ' ')) AS k FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 2, 2))) AS i FROM t WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
p AS (SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS c FROM s a JOIN s b ON a.k = b.k AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS (SELECT x, y FROM p JOIN n a ON a.doc_id = x JOIN n b ON b.doc_id = y WHERE 100*c >= 80*(a.n + b.n - c)),
e AS (SELECT x, y FROM l UNION SELECT y, x FROM l),
r(doc_id, other) AS (SELECT doc_id, doc_id FROM t UNION SELECT r.doc_id, e.y FROM r JOIN e ON e.x = r.other)
SELECT t.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, c.component_id, t.doc_id = c.component_id AS kept
FROM t LEFT JOIN n USING (doc_id) JOIN (SELECT doc_id, min(other) AS component_id FROM r GROUP BY 1) c USING (doc_id)
"""

PASSAGE_DEDUP = r"""
WITH t AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (SELECT doc_id, i, md5(array_to_string(w[i:i+49], ' ')) AS k FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) AS i FROM t WHERE len(w) >= 50)),
m AS (SELECT k, min(doc_id) AS least FROM s GROUP BY 1),
c AS (SELECT DISTINCT doc_id, i + o AS p FROM s JOIN m USING (k), range(50) r(o) WHERE least < doc_id),
u AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS p FROM t),
g AS (SELECT u.doc_id, count(c.p) AS n_removed, string_agg(word, ' ' ORDER BY u.p) FILTER (c.p IS NULL) AS kept FROM u LEFT JOIN c ON c.doc_id = u.doc_id AND c.p = u.p GROUP BY 1)
SELECT t.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM t LEFT JOIN g USING (doc_id)
"""

BYTE_DEDUP = r"""
WITH t AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS h, strlen(coalesce(text, '')) AS n FROM documents),
s AS (SELECT doc_id, i, md5(substr(h, CAST(2*i + 1 AS INTEGER), 100)) AS k FROM (SELECT doc_id, h, unnest(range(0, n - 49)) AS i FROM t WHERE n >= 50)),
m AS (SELECT k, min(doc_id) AS least FROM s GROUP BY 1),
d AS (SELECT doc_id, i, i - coalesce(lag(i) OVER (PARTITION BY doc_id ORDER BY i), -1000) AS gap FROM s JOIN m USING (k) WHERE least < doc_id),
q AS (SELECT doc_id, i, sum(CASE WHEN gap > 50 THEN 1 ELSE 0 END) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM d),
b AS (SELECT doc_id, run, min(i) AS lo, max(i) + 50 AS hi FROM q GROUP BY 1, 2),
z AS (SELECT doc_id, run, lo, hi, coalesce(lag(hi) OVER (PARTITION BY doc_id ORDER BY lo), 0) AS before FROM b),
g AS (SELECT z.doc_id, count(*) AS n_spans, sum(hi - lo) AS n_removed, string_agg(substr(h, CAST(2*before + 1 AS INTEGER), CAST(2*(lo - before) AS INTEGER)), '' ORDER BY lo) AS kept, max(hi) AS ending FROM z JOIN t USING (doc_id) GROUP BY 1)
SELECT t.doc_id, CAST(n AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, CAST(coalesce(n_spans, 0) AS BIGINT) AS n_spans,
sha256(unhex(coalesce(kept, '') || substr(h, CAST(2*coalesce(ending, 0) + 1 AS INTEGER)))) AS kept_sha256 FROM t LEFT JOIN g USING (doc_id)
"""
