"""DuckDB SQL for the text queries."""

from __future__ import annotations

WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

OP3 = rf"""
WITH d AS (
  SELECT doc_id, source, coalesce(cast(doc_id AS VARCHAR), 'null') AS id, len({WORDS}) AS size,
         md5(coalesce(cast(doc_id AS VARCHAR), 'null')) AS place FROM documents),
s AS (SELECT source, cast(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
r AS (SELECT *, CAST([3, 1, 2][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3] AS DOUBLE) AS w,
             CAST(2 * source_size AS DOUBLE) AS top FROM s),
f AS (SELECT *, sum(source_size) OVER () * 150 / 100.0 AS budget,
             coalesce(sum(top) OVER (ORDER BY top / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS below,
             sum(w) OVER (ORDER BY top / w, source NULLS LAST ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS wsum FROM r),
l AS (SELECT *, first_value(CASE WHEN (budget - below) / wsum <= top / w THEN (budget - below) / wsum END IGNORE NULLS) OVER (ORDER BY top / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS level FROM f),
t AS (SELECT source, source_size, CASE WHEN level IS NULL THEN top ELSE least(top, w * level) END AS target FROM l),
b AS (SELECT sum(target) AS budget FROM t),
c AS (SELECT d.doc_id, d.source, d.id, d.size, d.place, t.source_size, t.target, e.epoch,
             (e.epoch * t.source_size + sum(d.size) OVER (PARTITION BY d.source, e.epoch ORDER BY place, id, size ROWS UNBOUNDED PRECEDING)) / t.target AS finish
      FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source CROSS JOIN (SELECT unnest([0, 1]) AS epoch) e),
g AS (SELECT *, sum(size) OVER (ORDER BY finish, source NULLS LAST, epoch, place, id, size ROWS UNBOUNDED PRECEDING) AS total FROM c WHERE target > 0),
k AS (SELECT doc_id, id, source, size, source_size, target, CASE WHEN total <= (SELECT budget FROM b) THEN size ELSE 0 END AS took FROM g
      UNION ALL SELECT d.doc_id, d.id, d.source, d.size, t.source_size, t.target, 0 FROM d JOIN t ON d.source IS NOT DISTINCT FROM t.source WHERE NOT t.target > 0)
SELECT doc_id, CAST(size AS BIGINT) AS size, source_size, target, CAST(sum(took) AS BIGINT) AS taken
FROM k GROUP BY doc_id, id, source, size, source_size, target
"""

_SHARES = ("symbol", "dup_line", "repeat", "upper")
_BUCKET = lambda part, whole: f"CASE WHEN {part} > 0 THEN CAST(ceil(ln(CAST({part} AS DOUBLE) / {whole}) / ln(1.02)) AS BIGINT) ELSE -1000000 END"

QUALITY_CTE = rf"""
q_words AS (
  SELECT *, {WORDS} AS ws, list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM q_in),
q_w3 AS (SELECT rid, i AS p, ws[i] AS a, ws[i + 1] AS b, ws[i + 2] AS c FROM (SELECT rid, ws, unnest(range(1, len(ws) - 1)) AS i FROM q_words)),
q_rep AS (SELECT rid, count(DISTINCT pp) AS n FROM (
            SELECT rid, unnest([p, p + 1, p + 2]) AS pp FROM (SELECT rid, p, count(*) OVER (PARTITION BY rid, a, b, c) AS m FROM q_w3) WHERE m > 1) GROUP BY rid),
q_counts AS (
  SELECT w.* EXCLUDE (ws, ls), len(ws) AS n_words, length(coalesce(text, '')) - len(regexp_extract_all(coalesce(text, ''), '[\x20\x09-\x0D]')) AS word_chars,
         len(regexp_extract_all(coalesce(text, ''), '[#*$%&|<>]')) AS n_symbols, len(ls) AS n_lines, len(ls) - len(list_distinct(ls)) AS n_dup_lines,
         coalesce(r.n, 0) AS n_repeat_words, len(regexp_extract_all(coalesce(text, ''), '\p{{Lu}}')) AS n_upper
  FROM q_words w LEFT JOIN q_rep r USING (rid)),
q_shares AS (
  SELECT *, {_BUCKET("n_symbols", "word_chars")} AS symbol, {_BUCKET("n_dup_lines", "n_lines")} AS dup_line,
            {_BUCKET("n_repeat_words", "n_words")} AS repeat, {_BUCKET("n_upper", "word_chars")} AS upper,
            n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed FROM q_counts),
q_long AS ({" UNION ALL ".join(f"SELECT lang, source, '{s}' AS share, {s} AS bin FROM q_shares" for s in _SHARES)}),
q_own AS (SELECT lang, source, share, count(*) AS docs, quantile_disc(bin, 0.96) AS top FROM q_long GROUP BY ALL),
q_lang AS (SELECT lang, share, count(*) AS docs, quantile_disc(bin, 0.96) AS top FROM q_long GROUP BY ALL),
q_all AS (SELECT share, quantile_disc(bin, 0.96) AS top FROM q_long GROUP BY ALL),
q_fence AS (
  SELECT o.lang, o.source, o.share, CASE WHEN o.docs >= 50 THEN o.top WHEN l.docs >= 50 THEN l.top ELSE a.top END AS fence
  FROM q_own o JOIN q_lang l ON o.lang IS NOT DISTINCT FROM l.lang AND o.share = l.share JOIN q_all a ON o.share = a.share),
q_cut AS (SELECT lang, source, {", ".join(f"max(CASE WHEN share = '{s}' THEN fence END) AS f_{s}" for s in _SHARES)} FROM q_fence GROUP BY ALL),
q_out AS (SELECT s.*, NOT base_failed AND {" AND ".join(f"{s} <= f_{s}" for s in _SHARES)} AS kept
          FROM q_shares s JOIN q_cut c ON s.lang IS NOT DISTINCT FROM c.lang AND s.source IS NOT DISTINCT FROM c.source)
"""

OP5 = f"""
WITH q_in AS (SELECT *, row_number() OVER () AS rid FROM documents), {QUALITY_CTE}
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept FROM q_out
"""

OP7 = r"""
WITH d AS (SELECT *, row_number() OVER () AS rid, string_split(coalesce(text, ''), chr(10)) AS ls FROM documents),
w AS (SELECT rid, doc_id, sha256(coalesce(text, '')) AS th, p, [ls[p], ls[p + 1], ls[p + 2]] AS win
      FROM (SELECT *, unnest(range(1, len(ls) - 1)) AS p FROM d)),
v AS (SELECT * FROM w WHERE len(list_filter(win, lambda x: regexp_matches(x, '[^\x20\x09-\x0D]'))) > 0),
o AS (SELECT *, rank() OVER (PARTITION BY win ORDER BY doc_id NULLS LAST, th, p) AS k FROM v),
g AS (SELECT rid, list_distinct(flatten(list([p, p + 1, p + 2]))) AS gone FROM o WHERE k > 1 GROUP BY rid),
r AS (SELECT d.doc_id, d.text, ls, gone, CASE WHEN gone IS NULL THEN coalesce(text, '')
             ELSE array_to_string(list_transform(list_filter(range(1, len(ls) + 1), lambda i: NOT list_contains(gone, i)), lambda i: ls[i]), chr(10)) END AS kept
      FROM d LEFT JOIN g USING (rid))
SELECT doc_id, len(ls) AS n_lines, coalesce(len(gone), 0) AS n_removed, sha256(kept) AS kept_sha256 FROM r
"""

OP2 = """
SELECT doc_id, max(doc_id) OVER t AS keep_id, count(*) OVER t AS group_size, row_number() OVER (t ORDER BY doc_id DESC NULLS LAST) = 1 AS kept,
       sha256(coalesce(text, '')) AS text_sha256
FROM documents WINDOW t AS (PARTITION BY coalesce(text, ''))
"""

OP1 = rf"""
WITH d AS (SELECT doc_id, row_number() OVER () AS rid, {WORDS} AS ws FROM documents),
t AS (SELECT rid, i, ws[i] AS w, CASE WHEN i > 1 THEN ws[i - 1] END AS p, CASE WHEN i > 2 THEN ws[i - 2] END AS q
      FROM (SELECT rid, ws, unnest(range(1, len(ws) + 1)) AS i FROM d)),
n0 AS (SELECT count(*) AS n FROM t), o0 AS (SELECT rid, count(*) AS n FROM t GROUP BY rid),
n1 AS (SELECT w, count(*) AS n FROM t GROUP BY w), o1 AS (SELECT rid, w, count(*) AS n FROM t GROUP BY ALL),
n2 AS (SELECT p, w, count(*) AS n FROM t WHERE i > 1 GROUP BY ALL), o2 AS (SELECT rid, p, w, count(*) AS n FROM t WHERE i > 1 GROUP BY ALL),
n3 AS (SELECT q, p, w, count(*) AS n FROM t WHERE i > 2 GROUP BY ALL), o3 AS (SELECT rid, q, p, w, count(*) AS n FROM t WHERE i > 2 GROUP BY ALL),
c AS (
  SELECT t.rid, t.i, n0.n - o0.n AS c0, n1.n - o1.n AS c1, n2.n - o2.n AS c2, n3.n - o3.n AS c3, np.n - op.n AS ctx1, nq.n - oq.n AS ctx2
  FROM t CROSS JOIN n0 JOIN o0 USING (rid) JOIN n1 ON n1.w = t.w JOIN o1 ON o1.rid = t.rid AND o1.w = t.w
  LEFT JOIN n2 ON n2.p = t.p AND n2.w = t.w LEFT JOIN o2 ON o2.rid = t.rid AND o2.p = t.p AND o2.w = t.w
  LEFT JOIN n3 ON n3.q = t.q AND n3.p = t.p AND n3.w = t.w LEFT JOIN o3 ON o3.rid = t.rid AND o3.q = t.q AND o3.p = t.p AND o3.w = t.w
  LEFT JOIN n1 np ON np.w = t.p LEFT JOIN o1 op ON op.rid = t.rid AND op.w = t.p
  LEFT JOIN n2 nq ON nq.p = t.q AND nq.w = t.p LEFT JOIN o2 oq ON oq.rid = t.rid AND oq.p = t.q AND oq.w = t.p),
s AS (
  SELECT rid, CASE WHEN i > 2 AND c3 > 0 THEN 0 WHEN i > 1 AND c2 > 0 THEN least(i, 3) - 2 WHEN c1 > 0 THEN least(i, 3) - 1 ELSE least(i, 3) END AS steps,
         CASE WHEN i > 2 AND c3 > 0 THEN ln(c3 / ctx2) WHEN i > 1 AND c2 > 0 THEN ln(c2 / ctx1) WHEN c1 > 0 THEN ln(c1 / c0) ELSE -ln(greatest(c0, 1)) END AS l FROM c),
r AS (SELECT rid, sum(l + steps * ln(0.4)) AS score, count(*) FILTER (WHERE steps > 0) AS backed FROM s GROUP BY rid)
SELECT doc_id, len(ws) AS n_tokens, coalesce(backed, 0) AS n_backed_off, round(coalesce(score, 0.0), 4) + 0.0 AS log_score,
       CASE WHEN len(ws) > 0 THEN round(score / len(ws), 6) + 0.0 END AS mean_log_score
FROM d LEFT JOIN r USING (rid)
"""

ORACLE: dict[str, str] = {"op1_lm_scoring": OP1, "op2_exact_dedup": OP2, "op3_mix_sources": OP3, "op5_quality_rules": OP5, "op7_line_dedup": OP7}
