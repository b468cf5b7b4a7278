"""Queries of this subpackage, each over its whole table, and their SQL where there is one."""

from __future__ import annotations

from pyspark.sql import functions as F

from sigsieve.llm.common import cut, table
from sigsieve.llm.embedding_dedup import near_duplicates
from sigsieve.llm import language_id, minhash_dedup, mixing, piece_lattice, quality, secret_scan, url_filter, warc
from sigsieve.llm.topk_search import exact_top_k


def op1_embedding_dedup(spark, sf_dir):
    return near_duplicates(table(spark, sf_dir, "embeddings"))


def op2_topk_search(spark, sf_dir):
    rows = table(spark, sf_dir, "embeddings")
    return exact_top_k(rows, rows.where(F.col("vec_id") % 20 == 0))


def op3_minhash_dedup(spark, sf_dir):
    return minhash_dedup.near_duplicates(table(spark, sf_dir, "documents"))


def op4_quality(spark, sf_dir):
    return quality.score_quality(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op5_warc_derivatives(spark, sf_dir):
    return warc.page_derivatives(table(spark, sf_dir, "pages"))


def op6_secret_scan(spark, sf_dir):
    """Two runs over all documents: one with the base rules writes the ledger, the second has more rules,
    scans what the ledger lacks and takes the rest from it."""
    docs, rules = table(spark, sf_dir, "documents"), secret_scan.RuleSet()
    return secret_scan.find_secrets(docs, rules=rules, ledger=cut(secret_scan.scan(docs, rules=rules.base())))


def op7_source_mix(spark, sf_dir):
    return mixing.mix_report(table(spark, sf_dir, "documents"))


def op8_url_filter(spark, sf_dir):
    return url_filter.judge_urls(table(spark, sf_dir, "pages")).select("page_id", "host", "path", "rule", "verdict")


def op9_piece_lattice(spark, sf_dir):
    return piece_lattice.tokenise(table(spark, sf_dir, "documents"))


def op10_language_id(spark, sf_dir):
    return language_id.identify(table(spark, sf_dir, "documents"))


QUERIES = {
    f.__name__: f
    for f in (
        op1_embedding_dedup, op2_topk_search, op3_minhash_dedup, op4_quality, op5_warc_derivatives,
        op6_secret_scan, op7_source_mix, op8_url_filter, op9_piece_lattice, op10_language_id,
    )
}

ORACLE = {
    "op1_embedding_dedup": """
WITH RECURSIVE v AS (
  SELECT vec_id, list_transform(embedding, lambda x: CAST(x AS DOUBLE)) e FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0
    AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
l AS (SELECT a.vec_id a, b.vec_id b FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_inner_product(a.e, b.e) >= 0.9 * sqrt(list_inner_product(a.e, a.e)) * sqrt(list_inner_product(b.e, b.e))),
r AS (SELECT vec_id a, vec_id b FROM embeddings UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT vec_id, (SELECT count(*) FROM l WHERE l.a = e.vec_id)::BIGINT n_links, c component_id, c = vec_id kept
FROM embeddings e JOIN (SELECT a, min(b) c FROM r GROUP BY a) m ON m.a = e.vec_id""",
    "op2_topk_search": """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS DOUBLE)) w FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR isnan(x) OR isinf(x))) = 0),
s AS (SELECT q.vec_id query_id, v.vec_id, CAST(list_inner_product(q.w, v.w) AS BIGINT) score
  FROM v q JOIN v ON q.vec_id <> v.vec_id AND len(q.w) = len(v.w) WHERE q.vec_id % 20 = 0)
SELECT query_id, rank, vec_id, score FROM (
  SELECT *, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) rank FROM s) WHERE rank <= 20""",
    "op3_minhash_dedup": r"""
WITH RECURSIVE w AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(CASE WHEN len(w) < 5 THEN w ELSE w[i:i + 4] END, ' ') g
  FROM (SELECT doc_id, w, unnest(range(1, CASE WHEN len(w) = 0 THEN 1 WHEN len(w) < 5 THEN 2 ELSE len(w) - 2 - 1 END)) i FROM w)),
n AS (SELECT doc_id, count(*) n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id a, b.doc_id b, count(*) c FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * c >= 75 * (x.n + y.n - c)),
r AS (SELECT doc_id a, doc_id b FROM documents UNION SELECT r.a, l.b FROM r JOIN l ON r.b = l.a)
SELECT d.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) n_shingles, m.c component_id, m.c = d.doc_id kept
FROM documents d LEFT JOIN n USING (doc_id) JOIN (SELECT a, min(b) c FROM r GROUP BY a) m ON m.a = d.doc_id""",
    "op6_secret_scan": r"""
WITH d AS (SELECT doc_id, row_number() OVER () rid, coalesce(text, '') t FROM documents),
x AS (
  SELECT rid, 0 k, 'assign' kind, true base, p[1] m, p[2] s, list_transform(p[3], lambda v: length(v) >= 8) ok FROM (SELECT rid, [regexp_extract_all(t, q, 0), string_split_regex(t, q), regexp_extract_all(t, q, 2)] p FROM (SELECT *, '(?i:(password|passwd|secret|token|api_?key))["'']?\x20*[:=]\x20*["'']?([A-Za-z0-9+/_.=-]+)' q FROM d))
  UNION ALL SELECT rid, 1, 'access', true, p[1], p[2], list_transform(p[1], lambda v: length(v) >= 16) FROM (SELECT rid, [regexp_extract_all(t, q, 0), string_split_regex(t, q)] p FROM (SELECT *, 'AKIA[A-Z0-9]+' q FROM d))
  UNION ALL SELECT rid, 2, 'hex', true, p[1], p[2], list_transform(p[1], lambda v: true) FROM (SELECT rid, [regexp_extract_all(t, q, 0), string_split_regex(t, q)] p FROM (SELECT *, '[0-9a-f]{32,}' q FROM d))
  UNION ALL SELECT rid, 3, 'pem', false, p[1], p[2], list_transform(p[1], lambda v: true) FROM (SELECT rid, [regexp_extract_all(t, q, 0), string_split_regex(t, q)] p FROM (SELECT *, '-----BEGIN (?:[A-Z]+ )*PRIVATE KEY-----' q FROM d))
  UNION ALL SELECT rid, 4, 'jwt', false, p[1], p[2], list_transform(p[1], lambda v: true) FROM (SELECT rid, [regexp_extract_all(t, q, 0), string_split_regex(t, q)] p FROM (SELECT *, 'eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}' q FROM d))
  UNION ALL SELECT rid, 5, 'login', false, p[1], p[2], list_transform(p[1], lambda v: true) FROM (SELECT rid, [regexp_extract_all(t, q, 0), string_split_regex(t, q)] p FROM (SELECT *, '[a-z][a-z0-9+]*://[^\x20\x09-\x0D/:@]+:[^\x20\x09-\x0D/:@]+@' q FROM d))),
y AS (SELECT *, unnest(range(1, len(m) + 1)) i FROM x),
z AS (SELECT rid, k, kind, base, length(m[i]) n, list_sum(list_transform(s[1:i], lambda v: length(v))) + coalesce(list_sum(list_transform(m[1:i - 1], lambda v: length(v))), 0) a FROM y WHERE ok[i]),
g AS (SELECT rid, count(*) FILTER (kind = 'assign') n1, count(*) FILTER (kind = 'access') n2, count(*) FILTER (kind = 'hex') n3,
  string_agg(kind || ':' || CAST(a AS BIGINT) || ':' || CAST(a + n AS BIGINT), ',' ORDER BY a, k) FILTER (base) b,
  string_agg(kind || ':' || CAST(a AS BIGINT) || ':' || CAST(a + n AS BIGINT), ',' ORDER BY a, k) spans FROM z GROUP BY rid)
SELECT doc_id, coalesce(n1, 0)::BIGINT n_assign, coalesce(n2, 0)::BIGINT n_access, coalesce(n3, 0)::BIGINT n_hex, sha256(coalesce(b, '')) base_sha256, coalesce(spans, '') spans
FROM d LEFT JOIN g USING (rid)""",
    "op7_source_mix": r"""
WITH d AS (SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) size FROM documents),
u AS (SELECT doc_id, source, size, count(*) rows, length(bin(size)) * 8 + (size // CAST(2 ** greatest(length(bin(size)) - 4, 0) AS BIGINT)) % 8 cls,
  CAST('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '')), 1, 4) AS INTEGER) % 256 salt FROM d GROUP BY doc_id, source, size),
s AS (SELECT source, CAST(sum(size * rows) AS BIGINT) source_size, [5.0, 2.0, 1.0][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3]::DOUBLE w FROM u GROUP BY source),
t AS (SELECT *, source_size * 2.0::DOUBLE lim, CAST(sum(source_size) OVER () AS BIGINT) * 1.5::DOUBLE budget, sum(w) OVER () total FROM s),
f AS (SELECT *, (budget - coalesce(sum(lim) OVER b, 0)) / (total - coalesce(sum(w) OVER b, 0)) >= lim / w cut FROM t
  WINDOW b AS (ORDER BY lim / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
g AS (SELECT source, source_size, CASE WHEN cut THEN lim ELSE (budget - sum(CASE WHEN cut THEN lim ELSE 0 END) OVER ()) / nullif(sum(CASE WHEN cut THEN 0 ELSE w END) OVER (), 0) * w END target FROM f),
r AS (SELECT u.*, source_size, target, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END rate,
  CAST('0x' || substr(md5('mix:' || coalesce(u.source, '')), 1, 8) AS BIGINT) / 4294967296.0::DOUBLE off,
  row_number() OVER (PARTITION BY u.source ORDER BY cls, salt, size, doc_id NULLS FIRST) k
  FROM u JOIN g ON u.source IS NOT DISTINCT FROM g.source),
c AS (SELECT *, least(CAST(floor(rate * k + off) - floor(rate * (k - 1) + off) AS BIGINT), 2) copies FROM r)
SELECT doc_id, size, source_size, target, CAST(size * copies AS BIGINT) taken, CAST(copies AS BIGINT) copies FROM (SELECT *, unnest(range(rows)) FROM c)""",
}
