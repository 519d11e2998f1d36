"""SQL (DuckDB) for the registered queries: plain self-joins over the same series, no operators of ours."""

from __future__ import annotations

SERIES = {
    "walk_user": """
        SELECT user_id AS key, row_number() OVER w - 1 AS i, ts AS t,
               250000 + CAST(sum(CAST(round(value * 100) AS BIGINT) - 4963) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) AS v
        FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)""",
    "walk_supp": """
        SELECT key, row_number() OVER w - 1 AS i, t, 2000 + CAST(sum(x) OVER (w ROWS UNBOUNDED PRECEDING) AS BIGINT) AS v
        FROM (SELECT l_suppkey AS key, CAST(date_trunc('week', l_shipdate) AS TIMESTAMP) AS t, CAST(sum(2 * l_quantity - 51) AS BIGINT) AS x
              FROM lineitem GROUP BY 1, 2) WINDOW w AS (PARTITION BY key ORDER BY t)""",
    "smooth_nation": """
        SELECT key, row_number() OVER w - 1 AS i, t, CAST(sum(q) OVER (w ROWS 6 PRECEDING) AS BIGINT) AS v
        FROM (SELECT n_nationkey AS key, cal.t, coalesce(q, 0) AS q
              FROM nation CROSS JOIN (SELECT CAST(unnest(generate_series(DATE '1995-01-02', DATE '2001-11-04', INTERVAL 1 DAY)) AS DATE) AS t) AS cal
              LEFT JOIN (SELECT s_nationkey AS key, CAST(l_shipdate AS DATE) AS t, CAST(sum(l_quantity) AS BIGINT) AS q
                         FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY 1, 2) AS x ON x.key = n_nationkey AND x.t = cal.t)
        WINDOW w AS (PARTITION BY key ORDER BY t)""",
    "smooth_global": """
        SELECT CAST(0 AS BIGINT) AS key, row_number() OVER w - 1 AS i, t, CAST(sum(coalesce(n, 0)) OVER (w ROWS 11 PRECEDING) AS BIGINT) + 1 AS v
        FROM (SELECT unnest(generate_series(TIMESTAMP '2024-01-01', TIMESTAMP '2024-01-30 23:55:00', INTERVAL 5 MINUTE)) AS t)
        LEFT JOIN (SELECT time_bucket(INTERVAL 5 MINUTE, ts) AS t, count(*) AS n FROM events GROUP BY 1) USING (t) WINDOW w AS (ORDER BY t)""",
    "stream_global": """
        SELECT CAST(0 AS BIGINT) AS key, row_number() OVER (ORDER BY ts, event_id) - 1 AS i, ts AS t, user_id AS ticker, CAST(round(value * 100) AS BIGINT) AS v
        FROM events""",
    "vec": """
        SELECT vec_id AS key, CAST(p AS BIGINT) AS i, CAST(p AS BIGINT) AS t, CAST(round(CAST(embedding[p + 1] AS DOUBLE) * 1000000) AS BIGINT) AS v
        FROM (SELECT vec_id, embedding, unnest(range(0, len(embedding))) AS p FROM embeddings)""",
    "orders_nation": """
        SELECT key, row_number() OVER w - 1 AS i, t, CAST(sum(x) OVER (w ROWS 6 PRECEDING) AS BIGINT) AS v
        FROM (SELECT n_nationkey AS key, cal.t, coalesce(x, 0) AS x
              FROM nation CROSS JOIN (SELECT CAST(unnest(generate_series(DATE '1995-01-01', DATE '2001-08-01', INTERVAL 1 DAY)) AS DATE) AS t) AS cal
              LEFT JOIN (SELECT c_nationkey AS key, CAST(o_orderdate AS DATE) AS t, count(*) AS x
                         FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1, 2) AS y ON y.key = n_nationkey AND y.t = cal.t)
        WINDOW w AS (PARTITION BY key ORDER BY t)""",
    "conv_len": """
        SELECT conv_id AS key, row_number() OVER (PARTITION BY conv_id ORDER BY turn) - 1 AS i, turn AS t, CAST(length(text) AS BIGINT) AS v
        FROM conversations""",
    "doc_len": """
        SELECT source AS key, row_number() OVER (PARTITION BY source ORDER BY doc_id) - 1 AS i, doc_id AS t, n_chars AS v FROM documents""",
}
SERIES["walk_supp_ref"] = f"SELECT w.*, r.ref FROM ({SERIES['walk_supp']}) AS w JOIN (SELECT i, CAST(round(avg(v)) AS BIGINT) AS ref FROM ({SERIES['walk_supp']}) GROUP BY i) AS r ON r.i = w.i"


def sums(series: str, where: str = "true", y: str = "v", x: str = "i") -> str:
    """CTEs s (the series) and p (running sums)."""
    return f"""s AS (SELECT * FROM ({SERIES[series]}) WHERE {where}),
    p AS (SELECT key, i, v, CAST({x} AS HUGEINT) AS a, CAST({y} AS HUGEINT) AS b, sum(CAST({x} AS HUGEINT)) OVER w AS sx, sum(CAST({y} AS HUGEINT)) OVER w AS sy,
                 sum(CAST({x} AS HUGEINT) * {x}) OVER w AS sxx, sum(CAST({y} AS HUGEINT) * {y}) OVER w AS syy, sum(CAST({x} AS HUGEINT) * {y}) OVER w AS sxy
          FROM s WINDOW w AS (PARTITION BY key ORDER BY i ROWS UNBOUNDED PRECEDING))"""


def segs(name: str, lo: int, hi: int) -> str:
    """CTE of all segments of lo..hi steps with first and last values, signed line fit and correlation."""
    return f"""{name}_0 AS (
        SELECT p.key, p.i, q.i AS j, p.v AS v0, q.v AS v1, q.i - p.i + 1 AS n, q.sx - p.sx + p.a AS sx, q.sy - p.sy + p.b AS sy,
               q.sxx - p.sxx + p.a * p.a AS sxx, q.syy - p.syy + p.b * p.b AS syy, q.sxy - p.sxy + p.a * p.b AS sxy
        FROM p JOIN p AS q ON p.key = q.key AND q.i BETWEEN p.i + {lo} AND p.i + {hi}
    ), {name}_1 AS (
        SELECT key, i, j, v0, v1, CAST(n * sxy - sx * sy AS DOUBLE) AS c, CAST(n * sxx - sx * sx AS DOUBLE) AS vx, CAST(n * syy - sy * sy AS DOUBLE) AS vy FROM {name}_0
    ), {name} AS (
        SELECT key, i, j, v0, v1, CASE WHEN vx > 0 AND vy > 0 THEN c * c / (vx * vy) * sign(c) END AS r2,
               CASE WHEN vx > 0 AND vy > 0 THEN c / sqrt(vx * vy) END AS corr FROM {name}_1
    )"""


def vee(where: str = "true", rise: float = 0.7, span: int = 30) -> str:
    return f"""WITH {sums('walk_supp', where)}, {segs('g', 10, span - 10)}
    SELECT DISTINCT d.key, d.i, u.j FROM g AS d JOIN g AS u ON d.key = u.key AND d.j = u.i
    WHERE d.r2 <= -0.7 AND u.r2 >= {rise} AND u.j - d.i <= {span}"""


HEAD_SHOULDERS = f"""WITH {sums('walk_supp')}, {segs('g', 2, 9)},
    u AS (SELECT * FROM g WHERE r2 >= 0.7), d AS (SELECT * FROM g WHERE r2 <= -0.7),
    rising AS (SELECT d.key, d.i, u.j FROM d JOIN u ON d.key = u.key AND d.j = u.i
               WHERE u.v0 > 0 AND u.v1 / u.v0 > 1.1 AND d.v0 > 0 AND u.v1 / d.v0 > 1.0),
    falling AS (SELECT d.key, d.i, u.j FROM d JOIN u ON d.key = u.key AND d.j = u.i
                WHERE d.v1 > 0 AND d.v0 / d.v1 > 1.1 AND u.v1 > 0 AND d.v0 / u.v1 > 1.0)
    SELECT DISTINCT u.key, u.i, d.j FROM u JOIN rising AS r ON u.key = r.key AND u.j = r.i
    JOIN falling AS f ON f.key = r.key AND f.i = r.j JOIN d ON d.key = f.key AND d.i = f.j WHERE d.j - u.i <= 40"""

OUTLIER_RISE = f"""WITH {sums('walk_user')}, {segs('g', 1, 15)},
    z AS (SELECT key, i, v - first_value(v) OVER (PARTITION BY key ORDER BY i) AS v FROM s),
    o AS (SELECT key, i, v, count(*) OVER c AS n, CAST(sum(v) OVER c AS BIGINT) AS t, CAST(sum(v * v) OVER c AS BIGINT) AS q
          FROM z WINDOW c AS (PARTITION BY key ORDER BY i ROWS BETWEEN 5 PRECEDING AND 5 FOLLOWING)),
    k AS (SELECT key, i FROM o WHERE n * q - t * t > 0 AND abs(n * v - t) / sqrt(CAST(n * q - t * t AS DOUBLE)) > 1.8)
    SELECT DISTINCT a.key, a.i, b.j FROM g AS a JOIN k ON a.key = k.key AND a.j = k.i JOIN g AS b ON b.key = k.key AND b.i = k.i
    WHERE a.r2 >= 0.7 AND b.r2 >= 0.7"""

REBOUND = f"""WITH {sums('walk_user')}, {segs('g', 1, 20)},
    u AS (SELECT * FROM g WHERE r2 >= 0.7),
    inner_ AS (SELECT d.key, d.i, u.j FROM g AS d JOIN u ON d.key = u.key AND d.j = u.i
               WHERE d.r2 <= -0.7 AND d.v0 > 0 AND d.v1 / d.v0 < 0.9 AND u.v1 / d.v0 > 1.1)
    SELECT DISTINCT u.key, u.i, n.j FROM u JOIN inner_ AS n ON u.key = n.key AND u.j = n.i WHERE n.j - u.i <= 20"""


def trend(series: str, lo: int, hi: int, where: str = "true") -> str:
    """CTE warm: segments of lo..hi steps with a trend score of at least 3."""
    return f"""c AS (
        SELECT p.key, p.i, q.i AS j, sum(sign(q.v - p.v)) OVER (PARTITION BY p.key, q.i ORDER BY p.i DESC ROWS UNBOUNDED PRECEDING) AS c
        FROM s AS p JOIN s AS q ON p.key = q.key AND q.i BETWEEN p.i + 1 AND p.i + {hi}
    ), sc AS (
        SELECT key, i, j, sum(c) OVER (PARTITION BY key, i ORDER BY j ROWS UNBOUNDED PRECEDING) AS s, CAST(j - i + 1 AS DOUBLE) AS n FROM c
    ), warm AS (
        SELECT key, i, j FROM sc WHERE j - i >= {lo} AND (s - sign(s)) / sqrt(n * (n - 1) * (2 * n + 5) / 18) >= 3.0
    )"""


def cold_snap(kind: str = "JOIN", where: str = "true") -> str:
    """kind: JOIN for warm-ups with a fall inside, ANTI for those without."""
    falls = f"WITH {sums('smooth_nation', where)}, {segs('g', 1, 5)}, f AS (SELECT key, i, j FROM g WHERE r2 <= -0.85 AND v1 - v0 < -100), {trend('smooth_nation', 25, 30)}, "
    cover = "hit AS (SELECT DISTINCT w.key, w.i, w.j FROM warm AS w JOIN f ON f.key = w.key AND f.i BETWEEN w.i AND w.i + 30 AND f.i >= w.i AND f.j <= w.j) "
    if kind == "JOIN":
        return falls + cover + "SELECT key, i, j FROM hit"
    return falls + cover + "SELECT key, i, j FROM warm EXCEPT SELECT key, i, j FROM hit"


def repeat_cycle(k: int) -> str:
    body = f"""WITH {sums('smooth_global')}, {segs('g', 12, 12)},
    u AS (SELECT * FROM g WHERE r2 >= 0.7 AND v0 > 0 AND v1 / v0 > 1.2), d AS (SELECT * FROM g WHERE r2 <= -0.7 AND v0 > 0 AND v1 / v0 < {1 / 1.2!r}),
    core AS (SELECT u.key, u.i, d.j FROM u JOIN d ON u.key = d.key AND d.i = u.j + 2),
    cyc AS (SELECT DISTINCT a.key, a.i, a.i + 30 AS j FROM s AS a JOIN s AS b ON a.key = b.key AND b.i = a.i + 30
            JOIN core ON core.key = a.key AND core.i >= a.i AND core.j <= a.i + 30) """
    if k == 1:
        return body + "SELECT key, i, j FROM cyc"
    joins = " ".join(f"JOIN cyc AS c{x} ON c{x}.key = c{x - 1}.key AND c{x}.i = c{x - 1}.j" for x in range(2, k + 1))
    return body + f"SELECT DISTINCT c1.key, c1.i, c{k}.j FROM cyc AS c1 {joins}"


def limit_sell(where: str = "true") -> str:
    return f"""WITH s AS (SELECT * FROM ({SERIES['walk_supp']}) WHERE {where}),
    g AS (SELECT a.key, a.i, b.i AS j FROM s AS a JOIN s AS b ON a.key = b.key AND b.i BETWEEN a.i AND a.i + 20 WHERE a.v > 0 AND b.v / a.v > 1.3)
    SELECT key, i, j FROM g WHERE NOT EXISTS (
        SELECT 1 FROM s AS a JOIN s AS c ON a.key = c.key WHERE a.key = g.key AND a.i = g.i AND c.i BETWEEN g.i AND g.j AND a.v > 0 AND c.v / a.v < 0.9)"""


THREE_RISES = f"""WITH s AS (SELECT * FROM ({SERIES['stream_global']}) WHERE ticker = 7)
    SELECT DISTINCT a.key, a.i, c.i AS j FROM s AS a JOIN s AS b ON b.i > a.i AND b.v > a.v JOIN s AS c ON c.i > b.i AND c.v > b.v
    WHERE c.t - a.t <= INTERVAL 24 HOUR"""
THREE_RISES_BOUND = f"""WITH s AS (SELECT * FROM ({SERIES['stream_global']}) WHERE ticker = 7)
    SELECT a.key, a.i, c.i AS j, b.i AS middle FROM s AS a JOIN s AS b ON b.i > a.i AND b.v > a.v JOIN s AS c ON c.i > b.i AND c.v > b.v
    WHERE c.t - a.t <= INTERVAL 24 HOUR"""
FALL_CHAIN = f"""WITH RECURSIVE s AS (SELECT * FROM ({SERIES['stream_global']}) WHERE ticker = 7),
    f AS (SELECT a.key, a.i, b.i AS j, a.t AS t0, b.t AS t1 FROM s AS a JOIN s AS b ON b.i >= a.i AND b.v < a.v WHERE b.t - a.t <= INTERVAL 24 HOUR),
    r AS (SELECT * FROM f UNION SELECT r.key, r.i, f.j, r.t0, f.t1 FROM r JOIN f ON f.i = r.j WHERE f.t1 - r.t0 <= INTERVAL 24 HOUR)
    SELECT DISTINCT key, i, j FROM r"""


def _zigzag(where: str) -> str:
    return f"""WITH RECURSIVE s AS (SELECT * FROM ({SERIES['walk_supp']}) WHERE {where}),
    st AS (SELECT a.key, a.i, a.v AS v0, b.v AS v1, sign(b.v - a.v) AS d FROM s AS a JOIN s AS b ON a.key = b.key AND b.i = a.i + 1),
    fl AS (SELECT key, i, i + 1 AS j FROM st WHERE d < 0 UNION ALL SELECT fl.key, fl.i, st.i + 1 FROM fl JOIN st ON st.key = fl.key AND st.i = fl.j AND st.d < 0 WHERE st.i + 1 - fl.i <= 30),
    rs AS (SELECT key, i, i + 1 AS j FROM st WHERE d > 0 UNION ALL SELECT rs.key, rs.i, st.i + 1 FROM rs JOIN st ON st.key = rs.key AND st.i = rs.j AND st.d > 0 WHERE st.i + 1 - rs.i <= 30),
    gr AS (SELECT DISTINCT fl.key, fl.i, rs.j FROM fl JOIN rs ON fl.key = rs.key AND fl.j = rs.i WHERE rs.j - fl.i <= 30),
    big AS (SELECT key, i, v0 FROM st WHERE v0 > 0 AND v1 / v0 < 0.925)"""


def zigzag_equal(k: int, where: str = "true") -> str:
    joins = " ".join(f"JOIN gr AS g{x} ON g{x}.key = g{x - 1}.key AND g{x}.i = g{x - 1}.j" for x in range(2, k + 1))
    return _zigzag(where) + f"""
    SELECT DISTINCT b.key, b.i, g{k}.j FROM big AS b JOIN gr AS g1 ON g1.key = b.key AND g1.i = b.i + 1 {joins}
    WHERE g{k}.j - b.i <= 30 AND (SELECT sum(d) FROM st WHERE st.key = b.key AND st.i >= g1.i AND st.i < g{k}.j) = 0"""


def zigzag_recover(where: str = "true") -> str:
    return _zigzag(where) + """,
    cl AS (SELECT b.key, b.i, g.j FROM big AS b JOIN gr AS g ON g.key = b.key AND g.i = b.i + 1 WHERE g.j - b.i <= 30
           UNION SELECT cl.key, cl.i, g.j FROM cl JOIN gr AS g ON g.key = cl.key AND g.i = cl.j WHERE g.j - cl.i <= 30)
    SELECT cl.key, cl.i, cl.j FROM cl JOIN s AS a ON a.key = cl.key AND a.i = cl.i JOIN s AS b ON b.key = cl.key AND b.i = cl.j WHERE b.v >= a.v"""


INDEX_CORR = f"""WITH {sums('walk_supp_ref', y='ref', x='v')}, {segs('g', 9, 14)} SELECT key, i, j FROM g WHERE corr >= 0.95"""

REF_CORR = f"""WITH {sums('walk_user')}, {segs('g', 2, 5)},
    m AS (SELECT u.key, u.i, u.j, d.j AS k, w.j AS l FROM g AS u JOIN g AS d ON u.key = d.key AND u.j = d.i JOIN g AS w ON w.key = d.key AND w.i = d.j
          WHERE u.r2 >= 0.7 AND d.r2 <= -0.7 AND w.j - w.i = u.j - u.i),
    pts AS (SELECT m.key, m.i, m.j, m.k, m.l, a.v - a0.v AS x, b.v - b0.v AS y FROM m
            JOIN s AS a ON a.key = m.key AND a.i BETWEEN m.i AND m.j JOIN s AS b ON b.key = m.key AND b.i = m.k + a.i - m.i
            JOIN s AS a0 ON a0.key = m.key AND a0.i = m.i JOIN s AS b0 ON b0.key = m.key AND b0.i = m.k),
    t AS (SELECT key, i, j, k, l, CAST(count(*) * sum(x * y) - sum(x) * sum(y) AS DOUBLE) AS c, CAST(count(*) * sum(x * x) - sum(x) * sum(x) AS DOUBLE) AS vx,
                 CAST(count(*) * sum(y * y) - sum(y) * sum(y) AS DOUBLE) AS vy FROM pts GROUP BY ALL)
    SELECT DISTINCT key, i, l AS j FROM t WHERE vx > 0 AND vy > 0 AND c / sqrt(vx * vy) >= 0.95"""

WORKLOADS = {
    "w_vee": vee(),
    "w_head_shoulders": HEAD_SHOULDERS,
    "w_outlier_rise": OUTLIER_RISE,
    "w_rebound": REBOUND,
    "w_cold_snap": cold_snap(),
    "w_cold_snap_fused": cold_snap(),
    "w_no_cold_snap": cold_snap("ANTI"),
    "w_repeat_cycle": repeat_cycle(1),
    "w_repeat_cycle_2": repeat_cycle(2),
    "w_repeat_cycle_3": repeat_cycle(3),
    "w_limit_sell": limit_sell(),
    "w_three_rises": THREE_RISES,
    "w_fall_chain": FALL_CHAIN,
    "w_zigzag_equal": zigzag_equal(2),
    "w_zigzag_equal_1": zigzag_equal(1),
    "w_zigzag_equal_3": zigzag_equal(3),
    "w_zigzag_recover": zigzag_recover(),
    "w_index_corr": INDEX_CORR,
    "w_ref_corr": REF_CORR,
}
