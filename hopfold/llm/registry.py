"""The queries of the ten operators, and SQL for those that SQL can express."""

from __future__ import annotations

from hopfold.llm import decontaminate, html_extract, line_dedup, mixing, near_dedup, pii, quality, simple8b, token_counts, toxicity
from hopfold.llm.common import table

#: Key of the surrogates of the registered query; users set their own.
PII_KEY = "hopfold-demo-key"

QUERIES = {
    "op1_token_counts": lambda spark, d: token_counts.token_counts(table(spark, d, "documents")),
    "op2_decontaminate": lambda spark, d: decontaminate.contamination(table(spark, d, "documents"), table(spark, d, "benchmark")),
    "op3_line_dedup": lambda spark, d: line_dedup.dedup_lines(table(spark, d, "documents")),
    "op4_quality_rules": lambda spark, d: quality.judge(table(spark, d, "documents")),
    "op5_pii_surrogates": lambda spark, d: pii.with_surrogates(table(spark, d, "documents"), PII_KEY),
    "op6_html_main_text": lambda spark, d: html_extract.main_text(table(spark, d, "pages")),
    "op7_near_duplicates": lambda spark, d: near_dedup.near_duplicates(table(spark, d, "documents")),
    "op8_toxicity": lambda spark, d: toxicity.toxicity(table(spark, d, "documents"), table(spark, d, "labels")),
    "op9_token_ids": lambda spark, d: simple8b.encode_and_read(table(spark, d, "documents")),
    "op10_mix_order": lambda spark, d: mixing.mix_order(table(spark, d, "documents")),
}

_AZ, _az = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_W13 = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
_WS = r"[^\x20\x09-\x0D]+"


def _rule_sql() -> str:
    out = []
    for r in quality.RULES:
        value = f"(CASE WHEN {r.over} > 0 THEN CAST({r.measure} AS DOUBLE) / {r.over} ELSE 0 END)" if r.over else r.measure
        out += [f"{value} >= {r.low}"] * (r.low is not None) + [f"{value} <= {r.high}"] * (r.high is not None)
    return " AND ".join(out)


_STOP = ", ".join("'" + w + "'" for w in dict.fromkeys(quality.STOP_WORDS))

QUALITY_MEASURES_SQL = rf"""
docs_ AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents),
w_ AS (SELECT rid, doc_id, text, regexp_extract_all(text, '{_WS}') AS w, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '{_WS}')) AS l FROM docs_),
runs_ AS (SELECT rid, i, array_to_string(w[i:i+7], ' ') AS k FROM (SELECT rid, w, unnest(range(1, len(w) - 6)) AS i FROM w_ WHERE len(w) >= 8)),
twice_ AS (SELECT rid, i FROM (SELECT rid, i, count(*) OVER (PARTITION BY rid, k) AS n FROM runs_) WHERE n > 1),
cover_ AS (SELECT rid, CAST(sum(least(8, coalesce(nxt - i, 8))) AS BIGINT) AS n FROM (SELECT rid, i, lead(i) OVER (PARTITION BY rid ORDER BY i) AS nxt FROM twice_) GROUP BY rid),
m_ AS (
  SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(length(array_to_string(w, '')) AS BIGINT) AS word_chars,
    CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols, CAST(len(l) AS BIGINT) AS n_lines,
    CAST(len(l) - len(list_distinct(l)) AS BIGINT) AS n_dup_lines, coalesce(c.n, 0) AS n_repeat_words,
    CAST(len(list_filter(w, lambda x: lower(x) IN ({_STOP}))) AS BIGINT) AS n_stop_words,
    CAST(len(list_filter(w, lambda x: upper(x) = x AND lower(x) <> x)) AS BIGINT) AS n_upper_words
  FROM w_ LEFT JOIN cover_ c USING (rid))
"""

ORACLES = {
    "op2_decontaminate": rf"""
WITH i_ AS (SELECT CAST(item_id AS VARCHAR) AS item, regexp_extract_all(translate(text, '{_AZ}', '{_az}'), '{_W13}') AS w FROM benchmark WHERE text IS NOT NULL),
win_ AS (SELECT DISTINCT item, k, len(string_split(k, ' ')) AS n FROM (
  SELECT item, array_to_string(w[s:s+12], ' ') AS k FROM (SELECT item, w, unnest(range(1, greatest(1, len(w) - 12) + 1)) AS s FROM i_ WHERE len(w) > 0))),
d_ AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(regexp_extract_all(translate(text, '{_AZ}', '{_az}'), '{_W13}'), []) AS w FROM documents),
at_ AS (SELECT rid, w, unnest(range(1, len(w) + 1)) AS p FROM d_),
hit_ AS (SELECT a.rid, a.p, v.n, v.item FROM at_ a, (SELECT DISTINCT n FROM win_) z, win_ v WHERE a.p + z.n - 1 <= len(a.w) AND v.n = z.n AND v.k = array_to_string(a.w[a.p:a.p+z.n-1], ' ')),
words_ AS (SELECT rid, count(DISTINCT q) AS n FROM (SELECT rid, unnest(range(p, p + n)) AS q FROM hit_) GROUP BY rid),
items_ AS (SELECT rid, count(DISTINCT item) AS n, string_agg(DISTINCT item, ',' ORDER BY item) AS s FROM hit_ GROUP BY rid)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(a.n, 0) AS BIGINT) AS n_hit, CAST(coalesce(b.n, 0) AS BIGINT) AS n_items, sha256(coalesce(b.s, '')) AS items_sha256,
  coalesce(a.n, 0) > 0 AND 20 * coalesce(a.n, 0) >= len(w) AS contaminated
FROM d_ LEFT JOIN words_ a USING (rid) LEFT JOIN items_ b USING (rid)
""",
    "op3_line_dedup": r"""
WITH d_ AS (SELECT row_number() OVER () AS rid, doc_id, text, string_split(text, chr(10)) AS l FROM documents),
win_ AS (SELECT rid, doc_id, i, l[i] AS x, l[i+1] AS y, l[i+2] AS z FROM (SELECT rid, doc_id, l, unnest(range(1, len(l) - 1)) AS i FROM d_ WHERE len(l) >= 3)
  WHERE NOT (trim(translate(l[i] || l[i+1] || l[i+2], chr(9) || chr(13) || chr(11) || chr(12), '    ')) = '')),
norm_ AS (SELECT rid, doc_id, i, CASE WHEN trim(translate(x, chr(9) || chr(13) || chr(11) || chr(12), '    ')) = '' THEN NULL ELSE x END AS x, CASE WHEN trim(translate(y, chr(9) || chr(13) || chr(11) || chr(12), '    ')) = '' THEN NULL ELSE y END AS y, CASE WHEN trim(translate(z, chr(9) || chr(13) || chr(11) || chr(12), '    ')) = '' THEN NULL ELSE z END AS z FROM win_),
later_ AS (SELECT rid, i FROM (SELECT rid, i, row_number() OVER (PARTITION BY x, y, z ORDER BY doc_id, i) AS r FROM norm_) WHERE r > 1),
gone_ AS (SELECT DISTINCT rid, i + k AS p FROM later_, (SELECT unnest([0, 1, 2]) AS k)),
lines_ AS (SELECT rid, l[p] AS line, p FROM (SELECT rid, l, unnest(range(1, len(l) + 1)) AS p FROM d_)),
kept_ AS (SELECT rid, string_agg(line, chr(10) ORDER BY p) AS t FROM lines_ ANTI JOIN gone_ USING (rid, p) GROUP BY rid),
cnt_ AS (SELECT rid, count(*) AS n FROM gone_ GROUP BY rid)
SELECT doc_id, CAST(coalesce(len(l), 0) AS BIGINT) AS n_lines, CAST(coalesce(n, 0) AS BIGINT) AS n_removed, CASE WHEN text IS NULL THEN NULL ELSE coalesce(t, '') END AS text
FROM d_ LEFT JOIN kept_ USING (rid) LEFT JOIN cnt_ USING (rid)
""",
    "op4_quality_rules": f"""
WITH {QUALITY_MEASURES_SQL}
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AS base_failed,
  NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words) AND {_rule_sql()} AS kept
FROM m_
""",
    "op7_near_duplicates": rf"""
WITH RECURSIVE d_ AS (SELECT doc_id, coalesce(regexp_extract_all(translate(text, '{_AZ}', '{_az}'), '{_WS}'), []) AS w FROM documents),
s_ AS (SELECT DISTINCT doc_id, array_to_string(w[i:i+4], ' ') AS k FROM (SELECT doc_id, w, unnest(range(1, greatest(1, len(w) - 4) + 1)) AS i FROM d_ WHERE len(w) > 0)),
n_ AS (SELECT doc_id, count(*) AS n FROM s_ GROUP BY doc_id),
p_ AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS c FROM s_ a JOIN s_ b ON a.k = b.k AND a.doc_id < b.doc_id GROUP BY 1, 2),
e_ AS (SELECT a, b FROM p_ JOIN n_ x ON x.doc_id = a JOIN n_ y ON y.doc_id = b WHERE 100 * c >= 85 * (x.n + y.n - c)),
both_ AS (SELECT a, b FROM e_ UNION ALL SELECT b, a FROM e_),
r_ AS (SELECT doc_id AS node, doc_id AS seen FROM d_ UNION SELECT r_.node, both_.b FROM r_ JOIN both_ ON both_.a = r_.seen),
c_ AS (SELECT node, min(seen) AS c FROM r_ GROUP BY node)
SELECT doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, c AS component_id, doc_id = c AS kept FROM d_ LEFT JOIN n_ USING (doc_id) JOIN c_ ON node = doc_id
""",
}
