"""DuckDB SQL of the operators that SQL can express, written from the contracts."""

from __future__ import annotations

from semcloak.llm.license_cosine import LEAST, TEMPLATES

_LOWER = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

TOPK = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * CAST(x AS DOUBLE))) AS e FROM embeddings
 WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(embedding) > 0),
p AS (SELECT q.vec_id AS query_id, c.vec_id, CAST(list_inner_product(q.e, c.e) AS BIGINT) AS score FROM v q JOIN v c ON c.vec_id <> q.vec_id WHERE q.vec_id % 20 = 0)
SELECT query_id, CAST(r AS INTEGER) AS rank, vec_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id) AS r FROM p) WHERE r <= 20"""

_ALNUM = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
DECONTAMINATION = f"""
WITH d AS MATERIALIZED (SELECT doc_id, regexp_extract_all({_LOWER.format("coalesce(text, '')")}, '{_ALNUM}') AS w FROM documents),
i AS MATERIALIZED (SELECT item_id, regexp_extract_all({_LOWER.format("coalesce(text, '')")}, '{_ALNUM}') AS w FROM benchmark),
win AS MATERIALIZED (SELECT DISTINCT item_id, m, array_to_string(w[k:k + m - 1], ' ') AS s FROM (SELECT item_id, w, least(13, len(w)) AS m, unnest(range(1, len(w) - least(13, len(w)) + 2)) AS k FROM i WHERE len(w) > 0)),
lens AS (SELECT DISTINCT m FROM win),
dw AS MATERIALIZED (SELECT doc_id, m, k, array_to_string(w[k:k + m - 1], ' ') AS s FROM (SELECT doc_id, m, w, unnest(range(1, len(w) - m + 2)) AS k FROM d, lens WHERE len(w) >= m)),
met AS MATERIALIZED (SELECT DISTINCT doc_id, item_id, k, dw.m FROM dw JOIN win USING (m, s)),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(k, k + m)) AS p FROM met) GROUP BY 1),
its AS (SELECT doc_id, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item_id FROM met) GROUP BY 1)
SELECT d.doc_id, len(w) AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(w) AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN its USING (doc_id)"""

_SPACED = r"[^\x20\x09-\x0D]+"
NEAR_DUPLICATES = f"""
WITH RECURSIVE d AS MATERIALIZED (SELECT doc_id, regexp_extract_all({_LOWER.format("coalesce(text, '')")}, '{_SPACED}') AS w FROM documents),
s AS MATERIALIZED (SELECT DISTINCT doc_id, CASE WHEN len(w) = 1 THEN w[1] ELSE w[k] || ' ' || w[k + 1] END AS g FROM (SELECT doc_id, w, unnest(range(1, greatest(2, len(w)))) AS k FROM d WHERE len(w) > 0)),
n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY 1),
f AS MATERIALIZED (SELECT s.doc_id, g, n, row_number() OVER (PARTITION BY s.doc_id ORDER BY c, g) AS r FROM s JOIN n USING (doc_id) JOIN (SELECT g, count(*) AS c FROM s GROUP BY 1) USING (g)),
-- two sets at the threshold share one of their rarest fifth of shingles
cand AS MATERIALIZED (SELECT DISTINCT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb FROM f a JOIN f b ON a.g = b.g AND a.doc_id < b.doc_id WHERE a.r <= a.n - (80 * a.n + 99) // 100 + 1 AND b.r <= b.n - (80 * b.n + 99) // 100 + 1 AND 100 * least(a.n, b.n) >= 80 * greatest(a.n, b.n)),
e AS MATERIALIZED (SELECT a, b FROM (SELECT a, b, na, nb, count(*) AS inter FROM cand JOIN s x ON x.doc_id = a JOIN s y ON y.doc_id = b AND y.g = x.g GROUP BY ALL) WHERE 100 * inter >= 80 * (na + nb - inter)),
l AS MATERIALIZED (SELECT a, b FROM e UNION SELECT b, a FROM e),
reach AS (SELECT doc_id AS v, doc_id AS u FROM n UNION SELECT v, l.b FROM reach JOIN l ON l.a = u)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, coalesce(c.component_id, d.doc_id) AS component_id, coalesce(c.component_id, d.doc_id) = d.doc_id AS kept
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN (SELECT v AS doc_id, min(u) AS component_id FROM reach GROUP BY 1) c USING (doc_id)"""


def _terms(text: str) -> str:
    spaced = f"regexp_replace(regexp_replace(lower({text}), '\\.+(\\.[0-9])', ' \\1', 'g'), '\\.+([^0-9.]|$)', ' \\1', 'g')"
    return f"list_filter(string_split_regex({spaced}, '[^a-z0-9.]+'), lambda x: x <> '')"


_VALUES = ", ".join(f"({k}, '{name}', '{text}')" for k, (name, text) in enumerate(TEMPLATES))
LICENSES = f"""
WITH d AS MATERIALIZED (SELECT doc_id, coalesce(text, '') AS text, CASE WHEN source IS NOT NULL THEN concat_ws('/', source, lang, CAST(doc_id AS VARCHAR)) END AS path, CASE WHEN source IS NOT NULL THEN concat_ws('/', source, lang) END AS dir FROM documents),
t AS (SELECT * FROM (VALUES {_VALUES}) v(t, name, text)),
tt AS MATERIALIZED (SELECT t, name, term, count(*) AS tf FROM (SELECT t, name, unnest({_terms("text")}) AS term FROM t) GROUP BY ALL),
words AS MATERIALIZED (SELECT doc_id, {_terms("text")} AS w FROM d),
df AS MATERIALIZED (SELECT term, count(*) AS df FROM (SELECT DISTINCT doc_id, term FROM (SELECT doc_id, unnest(w) AS term FROM words) WHERE term IN (SELECT term FROM tt)) GROUP BY 1),
idf AS MATERIALIZED (SELECT term, ln(((SELECT count(*) FROM d) + 1.0) / (coalesce(df, 0) + 1.0)) + 1.0 AS idf FROM (SELECT DISTINCT term FROM tt) LEFT JOIN df USING (term)),
tw AS MATERIALIZED (SELECT t, name, term, tf * idf / sqrt(sum(tf * idf * tf * idf) OVER (PARTITION BY t)) AS tw FROM tt JOIN idf USING (term)),
lines AS MATERIALIZED (SELECT doc_id, k, {_terms("line")} AS w FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, unnest(range(len(string_split(text, chr(10))))) AS k FROM d)),
lt AS MATERIALIZED (SELECT doc_id, k, len(w) AS length, term, count(*) * coalesce(any_value(idf), ln((SELECT count(*) FROM d) + 1.0) + 1.0) AS x FROM (SELECT doc_id, k, w, unnest(w) AS term FROM lines) LEFT JOIN idf USING (term) GROUP BY doc_id, k, w, term),
ln_ AS (SELECT *, sqrt(sum(x * x) OVER (PARTITION BY doc_id, k)) AS norm FROM lt),
sc AS MATERIALIZED (SELECT doc_id, k, length, t, name, sum(x * tw) / any_value(norm) AS score FROM ln_ JOIN tw USING (term) GROUP BY ALL HAVING sum(x * tw) / any_value(norm) >= {LEAST}),
bl AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY doc_id, k ORDER BY score DESC, t) AS r FROM sc) WHERE r = 1),
own AS MATERIALIZED (SELECT doc_id, arg_max(name, score) AS own_license, round(max(score), 6) AS own_score, 2 * sum(length) >= any_value(len(w)) AS is_file FROM bl JOIN words USING (doc_id) GROUP BY 1),
speak AS MATERIALIZED (SELECT up, given FROM (SELECT dir AS up, own_license AS given, row_number() OVER (PARTITION BY dir ORDER BY count(*) DESC, own_license) AS r FROM d JOIN own USING (doc_id) WHERE is_file AND dir IS NOT NULL GROUP BY dir, own_license) WHERE r = 1),
near AS (SELECT doc_id, arg_max(given, length(up)) AS given FROM d JOIN speak ON dir = up OR starts_with(dir, up || '/') GROUP BY 1)
SELECT d.doc_id, own_license, own_score, coalesce(own_license, given) AS license, CASE WHEN own_license IS NOT NULL THEN 'own' WHEN given IS NOT NULL THEN 'inherited' ELSE 'none' END AS origin
FROM d LEFT JOIN own USING (doc_id) LEFT JOIN near USING (doc_id)"""

ORACLES: dict[str, str] = {"op2_vertical_topk": TOPK, "op5_winnowing": DECONTAMINATION, "op6_fast_dedup": NEAR_DUPLICATES, "op10_license_cosine": LICENSES}
