"""The queries of the training-data operators, and their SQL where SQL can say the same."""

from __future__ import annotations

from . import bitslice, langid, minhash, quality, substring, wrappers
from .common import table
from .decontam import contamination
from .packing import pack
from .secrets import scan_secrets
from .tokens import count_tokens


def op1_near_duplicates(spark, sf_dir):
    return minhash.near_duplicates(table(spark, sf_dir, "documents"))


def op2_language_id(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return langid.identify(docs, langid.learned(docs))


def op3_token_counts(spark, sf_dir):
    return count_tokens(table(spark, sf_dir, "documents"))


def op4_main_text(spark, sf_dir):
    return wrappers.main_text(table(spark, sf_dir, "pages"))


def op5_substring_dedup(spark, sf_dir):
    return substring.deduplicate(table(spark, sf_dir, "documents"))


def op6_packing(spark, sf_dir):
    return pack(table(spark, sf_dir, "documents"))


def op7_decontamination(spark, sf_dir):
    return contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op8_quality(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    return quality.score(docs, quality.fit(docs, table(spark, sf_dir, "labels")))


def op9_exact_top_k(spark, sf_dir):
    return bitslice.search(table(spark, sf_dir, "embeddings"))


def op10_secret_scan(spark, sf_dir):
    return scan_secrets(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_near_duplicates, op2_language_id, op3_token_counts, op4_main_text, op5_substring_dedup, op6_packing, op7_decontamination, op8_quality, op9_exact_top_k, op10_secret_scan)}

SQL = {}

SQL["op7_decontamination"] = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(10, len(w)) AS k, list_slice(w, i, i + least(10, len(w)) - 1) AS win FROM b, unnest(range(1, greatest(1, len(w) - 9) + 1)) AS t(i) WHERE len(w) > 0),
dw AS (SELECT doc_id, k, i, list_slice(w, i, i + k - 1) AS win FROM d, (SELECT DISTINCT k FROM bw) AS ks, unnest(range(1, len(w) - k + 2)) AS t(i)),
h AS (SELECT doc_id, i, dw.k, item_id FROM dw JOIN bw ON dw.k = bw.k AND dw.win = bw.win),
c AS (SELECT doc_id, count(DISTINCT j) AS n_hit FROM h, unnest(range(i, i + k)) AS t(j) GROUP BY doc_id),
it AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT CAST(item_id AS VARCHAR), ',' ORDER BY CAST(item_id AS VARCHAR)) AS items FROM h GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN it USING (doc_id)
"""

SQL["op9_exact_top_k"] = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: CAST(floor(64 * CAST(x AS DOUBLE)) AS BIGINT)) AS q FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (SELECT a.vec_id AS query_id, b.vec_id, CAST(list_inner_product(CAST(a.q AS DOUBLE[]), CAST(b.q AS DOUBLE[])) AS BIGINT) AS score FROM v a JOIN v b ON a.vec_id <> b.vec_id AND len(a.q) = len(b.q) WHERE a.vec_id % 20 = 0),
r AS (SELECT query_id, CAST(row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS INTEGER) AS rank, vec_id, score FROM s)
SELECT * FROM r WHERE rank <= 20
"""

SQL["op5_substring_dedup"] = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
w AS (SELECT doc_id, i, list_slice(w, i, i + 19) AS win FROM d, unnest(range(1, len(w) - 18)) AS t(i)),
k AS (SELECT doc_id, i, row_number() OVER (PARTITION BY win ORDER BY doc_id, i) AS n FROM w),
gone AS (SELECT doc_id, list(DISTINCT j) AS js FROM k, unnest(range(i, i + 20)) AS t(j) WHERE n > 1 GROUP BY doc_id),
kept AS (SELECT d.doc_id, len(w) AS n, coalesce(len(js), 0) AS g, w, coalesce(js, []) AS js FROM d LEFT JOIN gone USING (doc_id)),
words AS (SELECT doc_id, string_agg(w[j], ' ' ORDER BY j) AS t FROM (SELECT kept.doc_id, w, j FROM kept, unnest(range(1, len(w) + 1)) AS t(j) ANTI JOIN (SELECT doc_id, unnest(js) AS j FROM gone) x ON x.doc_id = kept.doc_id AND x.j = t.j) GROUP BY doc_id)
SELECT kept.doc_id, CAST(n AS BIGINT) AS n_words, CAST(g AS BIGINT) AS n_removed, sha256(coalesce(t, '')) AS kept_sha256 FROM kept LEFT JOIN words USING (doc_id)
"""

SQL["op1_near_duplicates"] = r"""
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, list_slice(w, i, i + least(2, len(w)) - 1) AS e FROM d, unnest(range(1, greatest(1, len(w) - 1) + 1)) AS t(i) WHERE len(w) > 0),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
i AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b ON a.e = b.e AND a.doc_id < b.doc_id GROUP BY 1, 2),
l AS MATERIALIZED (SELECT a, b FROM i JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 80 * (x.n + y.n - k)),
both_ways AS MATERIALIZED (SELECT a, b FROM l UNION ALL SELECT b, a FROM l),
reach(doc_id, r) AS (SELECT doc_id, doc_id FROM documents UNION SELECT b, r FROM reach JOIN both_ways ON a = doc_id WHERE r < b),
c AS (SELECT doc_id, min(r) AS component_id FROM reach GROUP BY doc_id)
SELECT d.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, component_id, d.doc_id = component_id AS kept FROM d LEFT JOIN n USING (doc_id) JOIN c USING (doc_id)
"""
