"""SQL of the operators whose result SQL can express, over whole tables."""

OP2 = """
WITH RECURSIVE v AS (SELECT vec_id, label, embedding::DOUBLE[] x FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL),
l AS MATERIALIZED (SELECT a.vec_id a, b.vec_id b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id
  AND list_dot_product(a.x, b.x) / sqrt(list_dot_product(a.x, a.x) * list_dot_product(b.x, b.x)) >= 0.98),
r AS (SELECT a node, b reach FROM l UNION SELECT r.node, l.b FROM r JOIN l ON r.reach = l.a),
c AS (SELECT node, min(reach) m FROM r GROUP BY node), n AS (SELECT a, count(*) k FROM l GROUP BY a)
SELECT vec_id, coalesce(k, 0)::BIGINT n_links, least(vec_id, coalesce(m, vec_id)) component_id, vec_id <= coalesce(m, vec_id) kept
FROM embeddings LEFT JOIN c ON c.node = vec_id LEFT JOIN n ON n.a = vec_id
"""

OP4 = r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, CASE WHEN len(w) = 1 THEN w[1] ELSE w[i] || ' ' || w[i + 1] END s FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w), 2))) i FROM w WHERE len(w) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id a, b.doc_id b, count(*) c FROM s a JOIN s b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY a.doc_id, b.doc_id),
l AS MATERIALIZED (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 80 * (x.n + y.n - c)),
r AS (SELECT a node, b reach FROM l UNION SELECT r.node, l.b FROM r JOIN l ON r.reach = l.a),
c AS (SELECT node, min(reach) m FROM r GROUP BY node)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT n_shingles, least(d.doc_id, coalesce(m, d.doc_id)) component_id, d.doc_id <= coalesce(m, d.doc_id) kept
FROM documents d LEFT JOIN n ON n.doc_id = d.doc_id LEFT JOIN c ON c.node = d.doc_id
"""

OP9 = r"""
WITH w AS MATERIALIZED (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') w FROM documents),
g AS MATERIALIZED (SELECT doc_id, i, md5(array_to_string(w[i:i + 49], ' ')) h FROM (SELECT doc_id, w, unnest(range(1, len(w) - 48)) i FROM w WHERE len(w) >= 50)),
f AS (SELECT h, min(doc_id) first FROM g GROUP BY h),
x AS MATERIALIZED (SELECT DISTINCT doc_id, k FROM (SELECT g.doc_id, unnest(range(g.i, g.i + 50)) k FROM g JOIN f ON g.h = f.h WHERE g.doc_id > f.first)),
t AS (SELECT doc_id, unnest(w) word, unnest(range(1, len(w) + 1)) k FROM w),
k AS (SELECT t.doc_id, string_agg(word, ' ' ORDER BY t.k) kept FROM t LEFT JOIN x ON x.doc_id = t.doc_id AND x.k = t.k WHERE x.k IS NULL GROUP BY t.doc_id)
SELECT w.doc_id, len(w)::BIGINT n_words, coalesce(r, 0)::BIGINT n_removed, sha256(coalesce(kept, '')) kept_sha256
FROM w LEFT JOIN (SELECT doc_id, count(*) r FROM x GROUP BY doc_id) USING (doc_id) LEFT JOIN k USING (doc_id)
"""
