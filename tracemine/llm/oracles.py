"""DuckDB SQL for the operators that SQL can express."""

from __future__ import annotations

WORD = r"'[^\x20\x09-\x0D]+'"


def quality_rules() -> str:
    from tracemine.llm.quality_rules import STOP_WORDS, THRESHOLDS, WINDOW

    stops = ", ".join(f"'{w}'" for w in sorted(set(STOP_WORDS)))
    out = " OR ".join(
        f"(n_words >= {b.min_words} AND {b.measure} {op} {bound})" for b in THRESHOLDS for op, bound in (("<", b.low), (">", b.high)) if bound is not None
    )
    return f"""
WITH t AS (SELECT doc_id, coalesce(text, '') AS x FROM documents),
w AS (SELECT doc_id, x, regexp_extract_all(x, {WORD}) AS w,
        list_filter(string_split(x, chr(10)), lambda l: regexp_matches(l, '[^\\x20\\x09-\\x0D]')) AS ls FROM t),
win AS (SELECT doc_id, i, count(*) OVER (PARTITION BY doc_id, g) AS c
        FROM (SELECT doc_id, i, list_slice(w, i, i + {WINDOW - 1}) AS g
              FROM (SELECT doc_id, w, unnest(range(1, len(w) - {WINDOW - 2})) AS i FROM w WHERE len(w) >= {WINDOW}))),
rep AS (SELECT doc_id, count(DISTINCT i + j) AS r FROM win, (SELECT unnest(range({WINDOW})) AS j) WHERE c > 1 GROUP BY doc_id),
m AS (SELECT w.doc_id, len(w)::BIGINT AS n_words, length(regexp_replace(x, '[\\x20\\x09-\\x0D]+', '', 'g'))::BIGINT AS word_chars,
        (length(x) - length(translate(x, '#*$%&|<>', '')))::BIGINT AS n_symbols, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
        coalesce(r, 0)::BIGINT AS n_repeat_words,
        len(list_filter(w, lambda a: lower(a) IN ({stops}))) / greatest(len(w), 1) AS stop_ratio,
        len(list_filter(range(1, len(w)), lambda i: w[i] = w[i + 1])) / greatest(len(w), 1) AS adjacent_repeat_ratio,
        length(regexp_replace(x, '[^\\p{{Lu}}]+', '', 'g')) / greatest(length(regexp_replace(x, '[^\\p{{L}}]+', '', 'g')), 1) AS upper_ratio,
        (length(x) - length(translate(x, '!', ''))) / greatest(len(w), 1) AS exclaimed_ratio,
        (len(ls) - len(list_distinct(ls))) / greatest(len(ls), 1) AS dup_line_ratio
      FROM w LEFT JOIN rep USING (doc_id)),
v AS (SELECT *, n_symbols / greatest(n_words, 1) AS symbol_ratio, word_chars / greatest(n_words, 1) AS mean_word_chars,
        n_words < 10 OR 100 * n_repeat_words > 20 * n_words AS base_failed FROM m)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
  NOT base_failed AND NOT ({out}) AS kept FROM v"""


def substring_dedup() -> str:
    return f"""
WITH w AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), {WORD}) AS w FROM documents),
win AS (SELECT doc_id, i, array_to_string(list_slice(w, i, i + 19), ' ') AS g
        FROM (SELECT doc_id, w, unnest(range(1, len(w) - 18)) AS i FROM w WHERE len(w) >= 20)),
dup AS (SELECT doc_id, i FROM win QUALIFY row_number() OVER (PARTITION BY g ORDER BY doc_id, i) > 1),
gone AS (SELECT DISTINCT doc_id, i + j AS p FROM dup, (SELECT unnest(range(20)) AS j)),
word AS (SELECT doc_id, unnest(w) AS x, unnest(range(1, len(w) + 1)) AS p FROM w),
kept AS (SELECT word.doc_id, string_agg(x, ' ' ORDER BY word.p) AS kept
         FROM word LEFT JOIN gone ON word.doc_id = gone.doc_id AND word.p = gone.p WHERE gone.p IS NULL GROUP BY word.doc_id),
n AS (SELECT doc_id, count(*) AS n FROM gone GROUP BY doc_id)
SELECT w.doc_id, len(w)::BIGINT AS n_words, coalesce(n, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
FROM w LEFT JOIN kept ON w.doc_id = kept.doc_id LEFT JOIN n ON w.doc_id = n.doc_id"""


def ngram_join() -> str:
    return f"""
WITH RECURSIVE w AS (SELECT doc_id, list_transform(regexp_extract_all(coalesce(text, ''), {WORD}), lambda x: translate(x, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')) AS w FROM documents),
s AS MATERIALIZED (SELECT doc_id, CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [hash(array_to_string(w, ' '))]
        ELSE list_distinct(list_transform(range(1, len(w) - 1), lambda i: hash(array_to_string(list_slice(w, i, i + 2), ' ')))) END AS s FROM w),
t AS (SELECT doc_id, len(s) AS n, unnest(s) AS g FROM s),
rare AS MATERIALIZED (SELECT t.* FROM t JOIN (SELECT g, count(*) AS c FROM t GROUP BY g HAVING count(*) > 1) USING (g)),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, a.n AS na, b.n AS nb, count(*) AS c FROM rare a JOIN rare b ON a.g = b.g AND a.doc_id <> b.doc_id
      AND 100 * least(a.n, b.n) >= 90 * greatest(a.n, b.n) GROUP BY ALL),
link AS MATERIALIZED (SELECT a, b FROM p WHERE 100 * c >= 90 * (na + nb - c)),
reach(a, b) AS (SELECT a, b FROM link UNION SELECT r.a, l.b FROM reach r JOIN link l ON r.b = l.a)
SELECT s.doc_id, len(s)::BIGINT AS n_shingles, least(s.doc_id, coalesce(m, s.doc_id)) AS component_id
FROM s LEFT JOIN (SELECT a, min(b) AS m FROM reach GROUP BY a) r ON s.doc_id = r.a"""


def preference_format() -> str:
    head = "'<|' || t.role || '|>' || chr(10)"
    render = lambda x: f"array_to_string(list_transform({x}, lambda t: {head} || t.text || '<|end|>' || chr(10)), '')"
    size = f"length({head} || t.text || '<|end|>' || chr(10))"
    start = lambda x: f"coalesce(list_sum(list_transform(list_slice({x}, 1, i - 1), lambda t: {size})), 0) + length('<|' || {x}[i].role || '|>' || chr(10))"
    mask = lambda x: (
        f"array_to_string(list_transform(list_filter(range(1, len({x}) + 1), lambda i: {x}[i].role = 'assistant'), "
        f"lambda i: ({start(x)})::BIGINT::VARCHAR || ':' || ({start(x)} + length({x}[i].text) + 7)::BIGINT::VARCHAR), ',')"
    )
    return f"""
WITH t AS (SELECT DISTINCT conv_id AS pair_id, turn, coalesce(role, 'unknown') AS role, replace(coalesce(text, ''), '<|', '< |') AS text
           FROM conversations WHERE conv_id IS NOT NULL),
o AS (SELECT *, row_number() OVER (PARTITION BY pair_id ORDER BY turn, role, text) AS i FROM t),
b AS (SELECT *, max(i) FILTER (WHERE role = 'assistant') OVER (PARTITION BY pair_id) AS last FROM o),
g AS (SELECT pair_id, list({{'role': role, 'text': text}} ORDER BY i) AS c,
             coalesce(list({{'role': role, 'text': CASE WHEN i = last THEN left(text, length(text) // 2) ELSE text END}} ORDER BY i) FILTER (WHERE last IS NULL OR i <= last), []) AS r FROM b GROUP BY pair_id),
n AS (SELECT *, coalesce(list_min(list_filter(range(1, greatest(len(c), len(r)) + 1), lambda i: c[i] IS DISTINCT FROM r[i])) - 1, len(c)) AS n FROM g),
p AS (SELECT pair_id, n, list_slice(c, 1, n) AS p, list_slice(c, n + 1, len(c)) AS c, list_slice(r, n + 1, len(r)) AS r FROM n)
SELECT pair_id, n::BIGINT AS n_common, {render('p')} AS prompt, {render('c')} AS chosen, {mask('c')} AS chosen_mask,
  {render('r')} AS rejected, {mask('r')} AS rejected_mask,
  len(list_filter(c, lambda t: t.role = 'assistant')) > 0 AND len(list_filter(r, lambda t: t.role = 'assistant')) > 0 AS usable FROM p"""
