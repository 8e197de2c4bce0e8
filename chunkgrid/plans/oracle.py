"""Pieces of DuckDB SQL that the queries' oracles are put together from."""

from __future__ import annotations

from chunkgrid.config import BLOOM_A, BLOOM_B, BLOOM_BITS

EVENT_KEYS = {
    "user": "user_id",
    "user_x_k": "user_id * 100 + CAST(json_extract_string(props, '$.k') AS BIGINT)",
    "valbucket": "CAST(floor(value) AS BIGINT)",
    "drift": "(event_id // (20 * b)) * 50 + user_id % 50",
    "vec": "user_id % (SELECT count(*) FROM embeddings)",
}
MONTH_KEYS = {"part": "l_partkey", "supp": "l_suppkey", "order": "l_orderkey", "cust": "o_custkey"}


def log(*features: str) -> str:
    """CTEs ending in touch(table_id, iteration, key, val, ord)."""
    return "ev AS (SELECT *, (SELECT greatest(1, count(*) // 625) FROM events) AS b FROM events), touch AS (" + " UNION ALL ".join(
        f"SELECT '{f}' AS table_id, event_id // b AS iteration, {EVENT_KEYS[f]} AS key, CAST(round(value * 100) AS BIGINT) AS val, event_id AS ord FROM ev" for f in features) + ")"


def deltas(*features: str, every: str = "10") -> str:
    """CTEs ending in d(table_id, col, key, val)."""
    return log(*features) + f", d AS (SELECT table_id, iteration // {every} AS col, key, max_by(val, ord) AS val FROM touch GROUP BY ALL)"


def months(*features: str) -> str:
    source = "lineitem LEFT JOIN orders ON l_orderkey = o_orderkey" if "cust" in features else "lineitem"
    return f"li AS (SELECT *, CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS BIGINT) AS m FROM {source}), d AS (" + " UNION ALL ".join(
        f"SELECT '{f}' AS table_id, m AS col, {MONTH_KEYS[f]} AS key, CAST(sum(CAST(round(l_quantity) AS BIGINT)) AS BIGINT) AS val FROM li WHERE {MONTH_KEYS[f]} IS NOT NULL GROUP BY ALL" for f in features) + ")"


#: v: the thorough layout; tt: intervals of each table; ax: all checkpoints.
LAYOUT = ", v AS (SELECT table_id, key, col, lead(col) OVER (PARTITION BY table_id, key ORDER BY col) AS died, val FROM d)"
AXIS = ", tt AS (SELECT table_id, max(col) + 1 AS t FROM d GROUP BY 1), ax AS (SELECT table_id, t, unnest(range(t)) AS c FROM tt)"
#: Of layout v: sizes of chunks, and of extractions.
CHUNKS = ", ch AS (SELECT table_id, col, died, count(*) AS n FROM v GROUP BY ALL)"
PARTS = CHUNKS + ", pt AS (SELECT a.table_id, a.died AS j, a.col, a.n AS moved, CAST(coalesce((SELECT sum(b.n) FROM ch b WHERE b.table_id = a.table_id AND b.col = a.col AND (b.died IS NULL OR b.died > a.died)), 0) AS BIGINT) AS \"left\" FROM ch a WHERE a.died IS NOT NULL)"
MEMBERS = PARTS + ", mb AS (SELECT * FROM (SELECT *, lead(j) OVER (PARTITION BY table_id, col ORDER BY j) AS invalid_from FROM pt) WHERE \"left\" > 0)"
#: Of members mb: when their bundle is removed.
LIVES = ", ev2 AS (SELECT *, CASE WHEN count(*) FILTER (invalid_from IS NULL) OVER (PARTITION BY table_id, j) = 0 THEN max(invalid_from) OVER (PARTITION BY table_id, j) END AS gone FROM mb)"
PROFILE = ", pf AS (SELECT ax.table_id, c, count(v.key) AS rows FROM ax LEFT JOIN v ON v.table_id = ax.table_id AND col <= c AND (died IS NULL OR died > c) GROUP BY ALL)"
INCREMENTAL = ", inc AS (SELECT ax.table_id, c, count(d.key) AS rows FROM ax LEFT JOIN d ON d.table_id = ax.table_id AND col <= c GROUP BY ALL)"
DIFFERENTIAL = ", dif AS (SELECT ax.table_id, c, count(DISTINCT d.key) AS rows FROM ax LEFT JOIN d ON d.table_id = ax.table_id AND col <= c GROUP BY ALL)"
FILES = CHUNKS + """, hm AS (SELECT table_id, col, coalesce(max(died), -col - 1) AS home FROM ch GROUP BY table_id, col HAVING count(*) FILTER (died IS NULL) > 0),
 fl AS (SELECT ax.table_id, c, (c + 1) + (t - c - 1) * (c + 1) AS nominal_plain, t AS nominal_bundled,
   (SELECT count(*) FROM ch WHERE ch.table_id = ax.table_id AND col <= c AND (died IS NULL OR died > c)) AS plain,
   (SELECT count(DISTINCT died) FROM ch WHERE ch.table_id = ax.table_id AND col <= c AND died > c) + (SELECT count(DISTINCT home) FROM hm WHERE hm.table_id = ax.table_id AND col <= c) AS bundled FROM ax)"""
#: For chunks ch and members' lives ev2: what the layout takes after its last interval.
STORED = """, sto AS (SELECT table_id, CAST(sum(n) AS BIGINT) AS rows, CAST(coalesce((SELECT sum("left") FROM ev2 WHERE ev2.table_id = ch.table_id AND invalid_from IS NOT NULL AND gone IS NULL), 0) AS BIGINT) AS dead_rows,
  count(*) AS chunks, count(*) FILTER (died IS NULL) AS live FROM ch GROUP BY table_id)"""
#: For the layout v of the exact gate alone, or of none: rows that cross to the host and to storage for each checkpoint.
WRITES = """, nn2 AS (SELECT table_id, col AS c, count(*) AS n FROM d GROUP BY ALL),
 ld AS (SELECT x.table_id, x.c, coalesce(sum(ch.n), 0) AS loaded FROM nn2 x LEFT JOIN ch ON ch.table_id = x.table_id AND ch.col < x.c AND (ch.died IS NULL OR ch.died >= x.c) GROUP BY ALL),
 mv AS (SELECT table_id, j AS c, sum(moved + "left") AS more FROM pt GROUP BY ALL),
 wr AS (SELECT 'incremental' AS strategy, table_id, c, n AS g2c, n AS c2s FROM nn2 UNION ALL SELECT 'differential', table_id, c, rows, rows FROM dif
  UNION ALL SELECT 'grid', table_id, c, n, CAST(n + loaded + coalesce(more, 0) AS BIGINT) FROM nn2 JOIN ld USING (table_id, c) LEFT JOIN mv USING (table_id, c))"""


def without(sql: str, head: str) -> str:
    """sql without the CTEs that it begins with."""
    return sql.replace(head, "", 1)


def selective(r_bp: int, name: str = "v", base: str = "d") -> str:
    """A recursive CTE st and layout ``name`` under the exact gate, which the other gates before it don't change."""
    return f""", nn AS (SELECT table_id, col AS j, count(*) AS n FROM {base} GROUP BY ALL),
 st_{name} AS (SELECT 0::BIGINT AS j, table_id, key, col, NULL::BIGINT AS died, val FROM {base}
  UNION ALL
  SELECT j + 1, table_id, key, col, CASE WHEN hit AND dups * 10000 > {r_bp} * n THEN j + 1 ELSE died END, val FROM (
   SELECT s.j, s.table_id, s.key, s.col, s.died, s.val, nn.n, (x.key IS NOT NULL AND s.died IS NULL AND s.col <= s.j) AS hit,
     sum(CASE WHEN x.key IS NOT NULL AND s.died IS NULL AND s.col <= s.j THEN 1 ELSE 0 END) OVER (PARTITION BY s.table_id, s.col) AS dups
   FROM st_{name} s JOIN nn ON nn.table_id = s.table_id AND nn.j = s.j + 1 LEFT JOIN {base} x ON x.table_id = s.table_id AND x.key = s.key AND x.col = s.j + 1)),
 {name} AS (SELECT table_id, key, col, died, val FROM st_{name} WHERE j = (SELECT max(col) FROM {base}))"""


def hashes(key: str, bits: int = BLOOM_BITS) -> str:
    return "[" + ", ".join(f"({a} * ({key} % 1000003) + {b}) % 2147483647 % {bits}" for a, b in zip(BLOOM_A, BLOOM_B, strict=True)) + "]"


def summary(label: str) -> str:
    """One row a table for layout v: what extraction has moved and what recoveries load."""
    return f"""SELECT '{label}' AS config, tt.table_id,
  (SELECT count(*) FROM pt WHERE pt.table_id = tt.table_id) AS extractions,
  CAST(coalesce((SELECT sum(moved + "left") FROM pt WHERE pt.table_id = tt.table_id), 0) AS BIGINT) AS rewritten,
  CAST((SELECT sum(rows) FROM pf WHERE pf.table_id = tt.table_id) AS BIGINT) AS recovery_rows,
  CAST((SELECT sum(plain) FROM fl WHERE fl.table_id = tt.table_id) AS BIGINT) AS plain_files,
  CAST((SELECT sum(bundled) FROM fl WHERE fl.table_id = tt.table_id) AS BIGINT) AS bundled_files FROM tt"""


def resets(rule: str) -> str:
    """Recursive CTE r with one row for each checkpoint; rule over n, full_, share, c, start, forecast."""
    return f""", ag AS (SELECT table_id, col AS c, coalesce(lag(col) OVER (PARTITION BY table_id, key ORDER BY col), -1) AS prev FROM d),
 ap AS (SELECT table_id, c, prev, count(*) AS n FROM ag GROUP BY ALL),
 fk AS (SELECT DISTINCT table_id, 0::BIGINT AS full_ FROM d),
 r AS (SELECT table_id, -1::BIGINT AS c, 0::BIGINT AS epoch, 0::BIGINT AS start, 0::BIGINT AS n, 0::BIGINT AS loaded, 0::BIGINT AS forecast, full_, false AS reset,
    0::BIGINT AS nepoch, 0::BIGINT AS nstart, 0::BIGINT AS one, 0::BIGINT AS two, 0::BIGINT AS share FROM fk
  UNION ALL
  SELECT table_id, c, epoch, start, n, CASE WHEN now THEN 0 ELSE loaded END, forecast, full_, now,
    CASE WHEN now THEN epoch + 1 ELSE epoch END, CASE WHEN now THEN c + 1 ELSE start END, CASE WHEN now THEN 0 ELSE loaded END, CASE WHEN now THEN 0 ELSE one END, CASE WHEN now THEN 0 ELSE share END
  FROM (SELECT *, ({rule}) AS now FROM (
    SELECT table_id, c, epoch, start, n, one + fresh AS loaded, CASE WHEN c = start THEN n ELSE 2 * one - two END AS forecast, full_, one, share + n AS share
    FROM (SELECT r.table_id, r.c + 1 AS c, nepoch AS epoch, nstart AS start, CAST(sum(ap.n) AS BIGINT) AS n, CAST(coalesce(sum(ap.n) FILTER (ap.prev < nstart), 0) AS BIGINT) AS fresh, CAST(r.full_ + coalesce(sum(ap.n) FILTER (ap.prev < 0), 0) AS BIGINT) AS full_, one, two, share
      FROM r JOIN ap ON ap.table_id = r.table_id AND ap.c = r.c + 1 GROUP BY r.table_id, r.c, nepoch, nstart, r.full_, one, two, share))))"""
