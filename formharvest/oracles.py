"""DuckDB SQL of the registered queries, built from the workloads' definitions.

Written to another design than the Spark side wherever that is possible (records grouped by text instead of
hash, "any" as an OR condition, runs by the last success), so that agreement means something.
"""

from __future__ import annotations

from formharvest.plans.space import Walk
from formharvest.workloads import Workload


def plan_sql(sizes: list[int], count: int | None = None, seed: int | None = 7) -> str:
    """SELECT query_idx, cycle, c0.. of the (randomised) diagonal walk."""
    walk = Walk.of(sizes)
    n, batch = 1, 1
    for s in sizes:
        n *= s
    batch = max([1, *sizes, (n - 1).bit_length()])
    count = n if count is None else min(n, count)
    columns, block = [], f"(k // {walk.period})"
    for j, size in enumerate(sizes):
        digit = f"({block} % {walk.radices[j]})"
        block = f"({block} // {walk.radices[j]})"
        if seed is not None:
            digit = f"(SELECT list(v ORDER BY md5('{seed}:s:{j}:' || v)) FROM range({walk.radices[j]}) t(v))[{digit} + 1]"
        place = f"((k + {digit}) % {size})"
        if seed is not None:
            place = f"(SELECT list(v ORDER BY md5('{seed}:{j}:' || v)) FROM range({size}) t(v))[{place} + 1]"
        columns.append(f"CAST({place} AS INT) AS c{j}")
    return f"SELECT k + 1 AS query_idx, CAST((k + {batch}) // {batch} AS INT) AS cycle, {', '.join(columns)} FROM range({count}) r(k)"


def match(w: Workload) -> str:
    return " AND ".join(f"(p.c{j} = 0 OR p.c{j} = s.c{j})" if f.blank else f"p.c{j} = s.c{j}" for j, f in enumerate(w.factors))


def default_sql(w: Workload) -> str:
    if w.default == "all":
        return "SELECT rec, ord FROM src"
    if w.default == "capped":
        return f"SELECT rec, ord FROM src ORDER BY ord LIMIT {w.cap}"
    if w.default == "restricted":
        return "SELECT rec, ord FROM src WHERE " + " AND ".join(f"c{j} = {1 if f.blank else 0}" for j, f in enumerate(w.factors))
    return "SELECT rec, ord FROM src WHERE false"


def simulate_sql(w: Workload, count: int | None = None, plan: str | None = None) -> str:
    """CTEs up to q: the plan's rows with u, returned, rows."""
    return f"""src AS ({w.rows_sql()}),
plan AS ({plan or plan_sql(w.sizes, count)}),
ans AS (SELECT p.query_idx, s.rec, s.ord FROM plan p JOIN src s ON {match(w)}),
ansd AS (SELECT query_idx, rec, ord FROM ans UNION ALL SELECT 0, rec, ord FROM ({default_sql(w)})),
fst AS (SELECT rec, min(query_idx) AS query_idx FROM ansd GROUP BY rec),
uq AS (SELECT query_idx, CAST(sum(strlen(rec)) AS BIGINT) AS u FROM fst GROUP BY query_idx),
ret AS (SELECT query_idx, CAST(sum(strlen(rec)) AS BIGINT) AS returned, count(*) AS nrows FROM ansd GROUP BY query_idx),
q AS (SELECT p.*, coalesce(uq.u, 0) AS u, coalesce(ret.returned, 0) AS returned, coalesce(ret.nrows, 0) AS nrows
      FROM plan p LEFT JOIN uq ON p.query_idx = uq.query_idx LEFT JOIN ret ON p.query_idx = ret.query_idx)"""


RULES = {
    "combined": "u >= 1000 OR u > m",
    "size": "u >= 1000",
    "order": "u > m",
    "returned": "u > mr",
    "share": "coalesce(u / nullif(returned, 0) >= 0.05, false)",
    "naive": "u > 0",
}


def trajectory_sql(w: Workload, rule: str = "combined", count: int | None = None, n: int | None = None, z: float = 1.645, plan: str | None = None) -> str:
    """CTEs up to t: the trajectory."""
    c, n = w.batch, n or w.n
    last = f"OVER (ORDER BY query_idx ROWS BETWEEN {2 * c - 1} PRECEDING AND CURRENT ROW)"
    return f"""{simulate_sql(w, count, plan)},
t1 AS (SELECT *, coalesce(min(u) OVER (ORDER BY query_idx ROWS BETWEEN {c} PRECEDING AND 1 PRECEDING), 0) AS m,
       coalesce(min(returned) OVER (ORDER BY query_idx ROWS BETWEEN {c} PRECEDING AND 1 PRECEDING), 0) AS mr FROM q),
t2 AS (SELECT *, ({RULES[rule]}) AS is_new FROM t1),
t3 AS (SELECT *, CAST(sum(u) OVER (ORDER BY query_idx) AS BIGINT) AS o, CAST(sum(is_new::INT) OVER (ORDER BY query_idx) AS BIGINT) AS hits,
       avg(is_new::INT) {last} AS p_win,
       query_idx - coalesce(max(CASE WHEN is_new THEN query_idx END) OVER (ORDER BY query_idx), 0) AS empty_run FROM t2),
t4 AS (SELECT *, hits / query_idx AS p FROM t3),
t5 AS (SELECT *, coalesce(stddev_samp(p) {last}, 0) AS sigma FROM t4),
t6 AS (SELECT *, o * (1 + ({n} - query_idx) / query_idx * p) AS d, o * (1 + ({n} - query_idx) / query_idx * (p + {z} * sigma)) AS d_limit,
       o * (1 + ({n} - query_idx) / query_idx * p_win) AS d_win FROM t5),
t AS (SELECT *, CASE WHEN o > 0 THEN o / d WHEN query_idx >= {n} THEN 1.0 ELSE 0.0 END AS ratio,
      CASE WHEN o > 0 THEN o / d_limit WHEN query_idx >= {n} THEN 1.0 ELSE 0.0 END AS ratio_limit,
      CASE WHEN o > 0 THEN o / d_win WHEN query_idx >= {n} THEN 1.0 ELSE 0.0 END AS ratio_win FROM t6)"""


def on_t(w: Workload, select: str, **options: object) -> str:
    return f"WITH {trajectory_sql(w, **options)} {select}"


def ends(w: Workload) -> str:
    return f"(query_idx % {w.batch} = 0 OR query_idx = {w.n})"


#: Text without tags, and record pieces, of a column of HTML.
RECORD_END = r"</tr\s*>|<hr(\s[^>]*)?/?>|<p(\s[^>]*)?/?>|</table\s*>|</blockquote\s*>|</html\s*>"


def strip_sql(column: str) -> str:
    return f"trim(regexp_replace(regexp_replace({column}, '<[^>]*>', ' ', 'g'), '\\s+', ' ', 'g'))"


def segment_sql(source: str, columns: str, html: str = "html") -> str:
    """SELECT columns, rec_no, text of all non-empty records."""
    return f"""SELECT {columns}, rec_no, text FROM (
  SELECT {columns}, i - 1 AS rec_no, {strip_sql("parts[i]")} AS text FROM (
    SELECT {columns}, parts, unnest(range(1, len(parts) + 1)) AS i FROM (
      SELECT {columns}, string_split(regexp_replace({html}, '{RECORD_END}', chr(1), 'gi'), chr(1)) AS parts FROM {source}))) WHERE text <> ''"""
