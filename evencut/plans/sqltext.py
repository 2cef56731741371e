"""DuckDB building blocks: the splitter search, part numbers and the pair search as SQL."""

from __future__ import annotations


def chosen(source: str, k: int, min_bound: int = 0, name: str = "s", bound: int | None = None) -> str:
    """CTEs (after WITH RECURSIVE) that end in ``name``(ordinal, key, open_cnt, eq_cnt, bound): every bound is walked, the least feasible one is told."""
    p = f"{name}_"
    most = f"greatest({min_bound}, n // ({k} + 1))"
    bounds = f"SELECT {bound}::BIGINT AS b" if bound is not None else f"SELECT unnest(range({min_bound}, {most} + 1)) AS b FROM {p}t"
    return f"""{p}src AS ({source}),
{p}f AS (SELECT key, count(*)::BIGINT AS cnt FROM {p}src WHERE key IS NOT NULL GROUP BY key),
{p}c AS MATERIALIZED (SELECT key, cnt, (sum(cnt) OVER (ORDER BY key))::BIGINT AS hi, (sum(cnt) OVER (ORDER BY key))::BIGINT - cnt AS lo FROM {p}f),
{p}t AS (SELECT coalesce(sum(cnt), 0)::BIGINT AS n FROM {p}f),
{p}b AS ({bounds}),
{p}w AS (SELECT b, 0 AS step, 0::BIGINT AS start, NULL::BIGINT AS cnt, NULL::BIGINT AS gap, (SELECT min(key) FROM {p}c) AS key FROM {p}b
  UNION ALL SELECT w.b, w.step + 1, c.hi, c.cnt, c.lo - w.start, c.key FROM {p}w w JOIN {p}c c ON c.lo <= w.start + w.b AND c.hi > w.start + w.b WHERE w.step <= {k}),
{p}best AS (SELECT min(b) AS b FROM (SELECT b FROM {p}w GROUP BY b HAVING max(step) <= {k})),
{name} AS (SELECT step AS ordinal, key, gap AS open_cnt, cnt AS eq_cnt, w.b::BIGINT AS bound FROM {p}w w JOIN {p}best ON w.b = {p}best.b WHERE step > 0),
{name}_a AS (SELECT coalesce(list(key ORDER BY key), []) AS keys, count(*) AS m FROM {name})"""


def splitters(source: str, k: int, min_bound: int = 0, bound: int | None = None) -> str:
    return f"WITH RECURSIVE {chosen(source, k, min_bound, bound=bound)} SELECT * FROM s"


def pid(value: str, name: str = "s") -> str:
    """Part number of a value; ``name``_a must be joined in."""
    keys = f"{name}_a.keys"
    return f"(CASE WHEN {value} IS NULL THEN -1 ELSE 2 * len(list_filter({keys}, lambda e: e <= {value})) - CASE WHEN list_contains({keys}, {value}) THEN 1 ELSE 0 END END)::INT"


def parts(name: str = "s") -> str:
    """CTE ``name``_p(pid, kind, lower, upper, cnt, offset) from the chosen set."""
    return f"""{name}_n AS (SELECT pid, count(*)::BIGINT AS cnt FROM (SELECT {pid('key', name)} AS pid FROM {name}_src, {name}_a WHERE key IS NOT NULL) GROUP BY pid),
{name}_p AS (SELECT r.pid::INT AS pid, CASE WHEN r.pid % 2 = 1 THEN 'eq' ELSE 'open' END AS kind, CASE WHEN r.pid > 0 THEN keys[(r.pid + 1) // 2] END AS lower,
  keys[r.pid // 2 + 1] AS upper, coalesce(cnt, 0)::BIGINT AS cnt, (sum(coalesce(cnt, 0)) OVER (ORDER BY r.pid) - coalesce(cnt, 0))::BIGINT AS "offset"
  FROM (SELECT unnest(range(0, 2 * m + 1)) AS pid FROM {name}_a) r LEFT JOIN {name}_n n ON n.pid = r.pid, {name}_a)"""


def with_parts(source: str, k: int, tail: str, more: str = "", min_bound: int = 0) -> str:
    return f"WITH RECURSIVE {chosen(source, k, min_bound)}, {parts()}{', ' + more if more else ''} {tail}"


def pair_keys(left: str, right: str) -> str:
    """CTE pk(i, key, n1, n2, lo1, hi1, lo2, hi2) and pt(n1, n2)."""
    return f"""pl AS ({left}), pr AS ({right}),
pk AS MATERIALIZED (SELECT row_number() OVER (ORDER BY key) AS i, key, n1, n2, (sum(n1) OVER (ORDER BY key) - n1)::BIGINT AS lo1, (sum(n1) OVER (ORDER BY key))::BIGINT AS hi1,
  (sum(n2) OVER (ORDER BY key) - n2)::BIGINT AS lo2, (sum(n2) OVER (ORDER BY key))::BIGINT AS hi2
  FROM (SELECT coalesce(a.key, b.key) AS key, coalesce(a.n, 0)::BIGINT AS n1, coalesce(b.n, 0)::BIGINT AS n2
        FROM (SELECT key, count(*) AS n FROM pl WHERE key IS NOT NULL GROUP BY key) a FULL JOIN (SELECT key, count(*) AS n FROM pr WHERE key IS NOT NULL GROUP BY key) b ON a.key = b.key)),
pt AS (SELECT max(hi1) AS n1, max(hi2) AS n2 FROM pk)"""


#: Costs of two counts as SQL text.
COSTS = {
    "total": "({a} + {b})", "largest": "greatest({a}, {b})", "left_only": "({a})", "right_only": "({b})", "hash_join": "(3 * least({a}, {b}) + greatest({a}, {b}))",
    "cached": "(3 * least({a}, {b}) + greatest({a}, {b}) * CASE WHEN least({a}, {b}) <= 500 THEN 1 ELSE 4 END)", "product": "({a} * {b})",
}


def pair_splitters(left: str, right: str, k: int, cost: str, low: int = 0, high: str | None = None) -> str:
    """CTEs that end in ps(ordinal, key, bound) and pp(pid, kind, n1, n2, cost)."""
    c = lambda a, b: COSTS[cost].format(a=f"({a})", b=f"({b})")
    high = high or f"(SELECT {c('n1', 'n2')} FROM pt)"
    return f"""{pair_keys(left, right)},
pb AS (SELECT unnest(range({low}, {high} + 1)) AS b),
pw AS (SELECT b, 0 AS step, 0::BIGINT AS i, 0::BIGINT AS s1, 0::BIGINT AS s2 FROM pb
  UNION ALL SELECT b, step + 1, q, x1, x2 FROM (
    SELECT w.b, w.step, max(k.i) AS q, max(k.hi1) AS x1, max(k.hi2) AS x2 FROM pw w, pt JOIN pk k ON k.i > w.i AND {c('k.lo1 - w.s1', 'k.lo2 - w.s2')} <= w.b
    WHERE w.step <= {k} AND {c('pt.n1 - w.s1', 'pt.n2 - w.s2')} > w.b GROUP BY w.b, w.step)),
pbest AS (SELECT min(b) AS b FROM (SELECT b FROM pw GROUP BY b HAVING max(step) <= {k})),
ps AS (SELECT step::INT AS ordinal, key, pw.b::BIGINT AS bound FROM pw JOIN pbest ON pw.b = pbest.b JOIN pk ON pk.i = pw.i WHERE step > 0),
s_a AS (SELECT coalesce(list(key ORDER BY key), []) AS keys, count(*) AS m FROM ps),
pp AS (SELECT pid, kind, n1, n2, {c('n1', 'n2')}::BIGINT AS cost FROM (
  SELECT r.pid::INT AS pid, CASE WHEN r.pid % 2 = 1 THEN 'eq' ELSE 'open' END AS kind, coalesce(sum(x.n1), 0)::BIGINT AS n1, coalesce(sum(x.n2), 0)::BIGINT AS n2
  FROM (SELECT unnest(range(0, 2 * m + 1)) AS pid FROM s_a) r LEFT JOIN (SELECT {pid('key')} AS pid, n1, n2 FROM pk, s_a) x ON x.pid = r.pid GROUP BY r.pid))"""
