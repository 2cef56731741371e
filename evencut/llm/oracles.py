"""DuckDB texts that return what the corpus queries return."""

SQL: dict[str, str] = {}

SQL["op1_suffix_repetition"] = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT r, doc_id, t, regexp_extract_all(t, '[^\x20\x09-\x0D]+') AS ws FROM d),
grams AS (SELECT r, unnest(range(1, len(ws) + 1)) AS i, ws FROM w),
g AS (SELECT r, i, CASE WHEN i + 2 <= len(ws) THEN ws[i:i+2] END AS g3, CASE WHEN i + 9 <= len(ws) THEN ws[i:i+9] END AS g10 FROM grams),
c AS (SELECT r, i, g3 IS NOT NULL AND count(*) OVER (PARTITION BY r, g3) > 1 AS in3,
             g10 IS NOT NULL AND count(*) OVER (PARTITION BY r, g10) > 1 AS in10 FROM g),
cov AS (SELECT r, i, bool_or(in3) OVER (PARTITION BY r ORDER BY i ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS c3,
               bool_or(in10) OVER (PARTITION BY r ORDER BY i ROWS BETWEEN 9 PRECEDING AND CURRENT ROW) AS c10 FROM c),
n AS (SELECT r, count(*) FILTER (WHERE c3) AS n3, count(*) FILTER (WHERE c10) AS n10 FROM cov GROUP BY r),
far AS (SELECT c.r, w.ws[c.i:c.i+200] AS g FROM c JOIN w USING (r) WHERE c.in10 AND c.i + 200 <= len(w.ws)),
too AS (SELECT DISTINCT r FROM (SELECT r FROM far GROUP BY r, g HAVING count(*) > 1)),
l AS (SELECT r, list_filter(str_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls FROM d),
m AS (SELECT w.r, w.doc_id, len(ws)::BIGINT AS n_words, length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g'))::BIGINT AS word_chars,
             length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols, (len(ls) - len(list_distinct(ls)))::BIGINT AS n_dup_lines,
             coalesce(n3, 0)::BIGINT AS n_repeat_words, coalesce(n10, 0)::BIGINT AS n_covered_words, too.r IS NOT NULL AS too_long
      FROM w JOIN l USING (r) LEFT JOIN n USING (r) LEFT JOIN too USING (r))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed,
       NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND n_covered_words <= 0.3 * n_words AND NOT too_long AS kept,
       n_covered_words
FROM m
"""

SQL["op5_fair_queue_mix"] = r"""
WITH d AS (SELECT doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+'))::BIGINT AS size,
                  ('0x' || substr(md5('mix' || coalesce(doc_id::VARCHAR, '') || ':' || md5(coalesce(text, ''))), 1, 15))::BIGINT AS key FROM documents),
s AS (SELECT source, sum(size)::BIGINT AS source_size FROM d GROUP BY source),
r AS (SELECT *, row_number() OVER (ORDER BY source NULLS LAST) AS rk FROM s),
w AS (SELECT *, [5, 2, 1][(rk - 1) % 3 + 1] AS weight, source_size * 3 AS most FROM r),
v AS (SELECT *, (sum(source_size) OVER ()
                 - coalesce(sum(most) OVER (ORDER BY most / weight, rk ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))::DOUBLE
                / (sum(weight) OVER (ORDER BY most / weight, rk ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))::DOUBLE AS level FROM w),
f AS (SELECT *, most <= level * weight AS full_ FROM v),
o AS (SELECT arg_min(level, (most / weight, rk)) AS level FROM f WHERE NOT full_),
t AS (SELECT f.source, f.rk, f.source_size, CASE WHEN full_ OR o.level IS NULL THEN most::DOUBLE ELSE least(most::DOUBLE, o.level * weight) END AS target FROM f, o),
q AS (SELECT d.doc_id, d.size, t.rk, t.source_size, t.target,
             sum(d.size) OVER (PARTITION BY t.rk ORDER BY d.key, d.doc_id, d.size ROWS UNBOUNDED PRECEDING)::BIGINT AS reached
      FROM d JOIN t ON t.source IS NOT DISTINCT FROM d.source),
p AS (SELECT q.*, turn, (reached + source_size * turn)::DOUBLE / target AS fin FROM q, range(3) AS x(turn) WHERE size > 0 AND target > 0),
z AS (SELECT *, sum(size) OVER (ORDER BY fin, rk, reached, turn ROWS UNBOUNDED PRECEDING) AS run FROM p),
k AS (SELECT rk, reached, count(*) FILTER (WHERE run <= (SELECT sum(size) FROM d)) AS copies FROM z GROUP BY rk, reached)
SELECT q.doc_id, q.size, q.source_size, q.target, (q.size * CASE WHEN q.size > 0 THEN coalesce(k.copies, 0) ELSE 0 END)::BIGINT AS taken,
       (CASE WHEN q.size > 0 THEN coalesce(k.copies, 0) ELSE 0 END)::INT AS copies,
       CASE WHEN q.size > 0 AND q.target > 0 THEN q.reached::DOUBLE / q.target END AS finish
FROM q LEFT JOIN k ON q.rk = k.rk AND q.reached = k.reached AND q.size > 0
"""

_FOLD = "translate({}, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"
_ALNUM = r"regexp_extract_all({}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"


def _folded_words(text: str) -> str:
    return _ALNUM.format(_FOLD.format(f"coalesce({text}, '')"))


SQL["op4_ngram_decontamination"] = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, {_folded_words('text')} AS ws FROM documents),
b AS (SELECT item_id::VARCHAR AS item_id, {_folded_words('text')} AS ws FROM benchmark),
bw AS (SELECT item_id, least(13, len(ws)) AS n, unnest(list_transform(range(1, len(ws) - least(13, len(ws)) + 2), lambda i: array_to_string(ws[i:i + least(13, len(ws)) - 1], ' '))) AS g
       FROM b WHERE len(ws) > 0),
ns AS (SELECT DISTINCT n FROM bw),
p AS (SELECT r, n, unnest(range(1, len(ws) - n + 2)) AS i, ws FROM d, ns WHERE len(ws) >= n),
w AS (SELECT r, n, i, array_to_string(ws[i:i + n - 1], ' ') AS g FROM p),
h AS (SELECT w.r, w.n, w.i, bw.item_id FROM w JOIN bw USING (n, g)),
c AS (SELECT r, count(DISTINCT x) AS n_hit FROM (SELECT r, unnest(range(i, i + n)) AS x FROM h) GROUP BY r),
t AS (SELECT r, count(*) AS n_items, string_agg(item_id, ',' ORDER BY item_id) AS ids FROM (SELECT DISTINCT r, item_id FROM h) GROUP BY r)
SELECT d.doc_id, len(ws)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
       sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AND 20 * coalesce(n_hit, 0) >= len(ws) AS contaminated
FROM d LEFT JOIN c USING (r) LEFT JOIN t USING (r)
"""

SQL["op9_fm_index_passages"] = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS ws FROM documents),
w AS (SELECT r, doc_id, unnest(ws) AS word, unnest(range(1, len(ws) + 1)) AS k FROM d),
g AS (SELECT r, doc_id, k, string_agg(word, ' ') OVER (PARTITION BY r ORDER BY k ROWS BETWEEN CURRENT ROW AND 12 FOLLOWING) AS g,
             count(*) OVER (PARTITION BY r ORDER BY k ROWS BETWEEN CURRENT ROW AND 12 FOLLOWING) AS n FROM w),
m AS (SELECT g, min(doc_id) AS least FROM g WHERE n = 13 GROUP BY g),
x AS (SELECT DISTINCT r, unnest(range(k, k + 13)) AS k FROM g JOIN m USING (g) WHERE n = 13 AND least < doc_id),
kept AS (SELECT w.r, count(*) AS n, string_agg(word, ' ' ORDER BY w.k) AS t FROM w ANTI JOIN x ON x.r = w.r AND x.k = w.k GROUP BY w.r)
SELECT doc_id, len(ws)::BIGINT AS n_words, (len(ws) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(t, '')) AS kept_sha256 FROM d LEFT JOIN kept USING (r)
"""
