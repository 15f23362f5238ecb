"""DuckDB statements of the workload queries, built from shared parts."""

from __future__ import annotations

from .operators.series import CATALOG_SQL

AREA = "abs((l.u - n.u) * (b.v - l.v) - (l.u - b.u) * (n.v - l.v))"


def bucket_case(m: int, edge: str = "right") -> str:
    inner = f"((t - t0) * {m - 2} + (tn - t0) - 1) // (tn - t0) + 1" if edge == "right" else f"((t - t0) * {m - 2}) // (tn - t0) + 2"
    return f"cast(CASE WHEN t = t0 THEN 1 WHEN t = tn THEN {m} ELSE {inner} END AS INTEGER)"


def points(key_or_sql: str) -> str:
    body = CATALOG_SQL.get(key_or_sql, key_or_sql)
    return f"pts AS MATERIALIZED ({body}), st AS MATERIALIZED (SELECT series_id, min(t) AS t0, max(t) AS tn, min(v) AS v_min, max(v) AS v_max, count(*) AS n FROM pts GROUP BY series_id)"


def interval_case(start: int, end: int, width: int) -> str:
    return f"cast(CASE WHEN t = t0 THEN 1 WHEN t = tn THEN {-(-(end - start) // width) + 2} ELSE (t - {start}) // {width} + 2 END AS INTEGER)"


def bucketed(key: str, m: int, edge: str = "right", case: str | None = None) -> str:
    return (
        f"{points(key)}, b0 AS MATERIALIZED (SELECT series_id, t, v, cast(t - t0 AS DOUBLE) AS u, {case or bucket_case(m, edge)} AS bucket FROM pts JOIN st USING (series_id)), "
        "b AS MATERIALIZED (SELECT *, dense_rank() OVER (PARTITION BY series_id ORDER BY bucket) AS g FROM b0)"
    )


def passes(key: str, m: int, k: int, init: str = "avg", scale: int = 100, seed: int = 1, edge: str = "right", case: str | None = None) -> str:
    """CTEs up to q0..qk: the picks after each pass."""
    if init == "avg":
        start = f"SELECT series_id, g, NULL::BIGINT AS t, sum(t - t0)::DOUBLE / count(*) AS u, sum(cast(round(v * {scale}) AS BIGINT))::DOUBLE / {scale}::DOUBLE / count(*) AS v FROM b JOIN st USING (series_id) GROUP BY series_id, g"
    else:
        start = (
            "SELECT series_id, g, t, u, v FROM (SELECT *, row_number() OVER (PARTITION BY series_id, g ORDER BY "
            f"(u::BIGINT * 1103515 + {seed * 12345}) % 2147483647, t) AS rn FROM b) WHERE rn = 1"
        )
    parts = [
        bucketed(key, m, edge, case), "gn AS MATERIALIZED (SELECT series_id, max(g) AS top FROM b GROUP BY series_id)",
        f"s0 AS MATERIALIZED ({start})",
        "ends AS MATERIALIZED (SELECT b.series_id, b.g, b.t, b.u, b.v FROM b JOIN gn USING (series_id) WHERE g = 1 OR g = top)",
        "q0 AS MATERIALIZED (SELECT * FROM ends UNION ALL SELECT s.series_id, s.g, s.t, s.u, s.v FROM s0 s JOIN gn USING (series_id) WHERE g > 1 AND g < top)",
    ]
    for i in range(1, k + 1):
        parts.append(
            f"r{i} AS (SELECT series_id, g, t, u, v FROM ends WHERE g = 1 UNION ALL SELECT series_id, g, t, u, v FROM ("
            f"SELECT b.series_id, b.g, b.t, b.u, b.v, row_number() OVER (PARTITION BY b.series_id ORDER BY {AREA} DESC, b.t) AS rn "
            f"FROM r{i} l JOIN b ON b.series_id = l.series_id AND b.g = l.g + 1 JOIN q{i - 1} n ON n.series_id = l.series_id AND n.g = l.g + 2) WHERE rn = 1)"
        )
        parts.append(f"q{i} AS MATERIALIZED (SELECT * FROM r{i} UNION ALL SELECT e.series_id, e.g, e.t, e.u, e.v FROM ends e JOIN gn USING (series_id) WHERE g = top AND top > 1)")
    return "WITH RECURSIVE " + ", ".join(parts)


def sample(key: str, m: int, k: int, **options) -> str:
    return f"{passes(key, m, k, **options)} SELECT q.series_id, b.bucket, q.t, q.v FROM q{k} q JOIN b ON b.series_id = q.series_id AND b.t = q.t"


def area_of(picks: str) -> str:
    """Total area over rows (series_id, u, v) of a relation, by series."""
    return (
        f"SELECT series_id, round(coalesce(sum(abs((lu - ru) * (v - lv) - (lu - u) * (rv - lv)) / 2), 0), 3) AS area FROM (SELECT series_id, u, v, "
        "lag(u) OVER w AS lu, lag(v) OVER w AS lv, lead(u) OVER w AS ru, lead(v) OVER w AS rv "
        f"FROM {picks} WINDOW w AS (PARTITION BY series_id ORDER BY u)) GROUP BY series_id"
    )


def even(key: str, count: int) -> str:
    return f"{points(key)}, e AS MATERIALIZED (SELECT series_id, t, v, cast(least((t - t0) * {count} // greatest(tn - t0, 1), {count - 1}) AS INTEGER) AS bucket FROM pts JOIN st USING (series_id))"


EXTREMES = {"low": "v, t", "high": "v DESC, t", "first": "t", "last": "t DESC"}


def picks(key: str, count: int, kinds: list[str]) -> str:
    """CTEs ending in ``p``: distinct points that are first in any of the orders."""
    tests = ", ".join(f"row_number() OVER (PARTITION BY series_id, bucket ORDER BY {EXTREMES[k]}) AS r{i}" for i, k in enumerate(kinds))
    any_ = " OR ".join(f"r{i} = 1" for i in range(len(kinds)))
    return f"{even(key, count)}, p AS MATERIALIZED (SELECT DISTINCT series_id, bucket, t, v FROM (SELECT *, {tests} FROM e) WHERE {any_})"


def pixels(name: str, rows: str, w: int, h: int) -> str:
    """CTE ``name`` (series_id, x, y): the chart through relation ``rows`` in the frame of ``st``."""
    at = lambda e: f"v + (v2 - v) * (({e} * span / {w} - u) / (u2 - u))"
    row = lambda x: f"CASE WHEN v_max > v_min THEN greatest(least(floor(({x} - v_min) / (v_max - v_min) * {h}), {h - 1}), 0) ELSE 0 END"
    return (
        f"{name}0 AS (SELECT r.series_id, v, cast(t - t0 AS DOUBLE) AS u, cast(greatest(tn - t0, 1) AS DOUBLE) AS span, v_min, v_max FROM (SELECT DISTINCT series_id, t, v FROM {rows}) r JOIN st USING (series_id)), "
        f"{name}1 AS (SELECT *, cast(least(floor(u * {w} / span), {w - 1}) AS BIGINT) AS c FROM {name}0), "
        f"{name}2 AS (SELECT *, coalesce(lead(u) OVER w, u) AS u2, coalesce(lead(v) OVER w, v) AS v2, coalesce(lead(c) OVER w, c) AS c2 FROM {name}1 WINDOW w AS (PARTITION BY series_id ORDER BY u, v)), "
        f"{name}3 AS (SELECT *, unnest(range(c, c2 + 1)) AS x FROM {name}2), "
        f"{name}4 AS (SELECT series_id, x, {row(f'CASE WHEN x = c THEN v ELSE {at("x::DOUBLE")} END')} AS a, {row(f'CASE WHEN x = c2 THEN v2 ELSE {at("(x + 1)::DOUBLE")} END')} AS b FROM {name}3), "
        f"{name} AS MATERIALIZED (SELECT DISTINCT series_id, cast(x AS INTEGER) AS x, cast(y AS INTEGER) AS y FROM (SELECT series_id, x, unnest(range(cast(least(a, b) AS BIGINT), cast(greatest(a, b) AS BIGINT) + 1)) AS y FROM {name}4))"
    )


def similarity(a: str, b: str, w: int, h: int, window: int = 7) -> str:
    """SELECT series_id, similarity over pixel relations a and b."""
    n = window * window
    return f"""SELECT series_id, round(avg((2 * ma * mb + 0.0001) * (2 * (sab / {n}.0 - ma * mb) + 0.0009) / ((ma * ma + mb * mb + 0.0001) * (ma - ma * ma + mb - mb * mb + 0.0009))), 6) AS similarity
    FROM (SELECT series_id, x, y, sa / {n}.0::DOUBLE AS ma, sb / {n}.0::DOUBLE AS mb, sab::DOUBLE AS sab FROM (
      SELECT series_id, x, y, sum(sa) OVER w AS sa, sum(sb) OVER w AS sb, sum(sab) OVER w AS sab FROM (
        SELECT series_id, x, y, sum(pa) OVER w AS sa, sum(pb) OVER w AS sb, sum(pa * pb) OVER w AS sab FROM (
          SELECT s.series_id, gx.x, gy.y, (a.x IS NOT NULL)::INTEGER AS pa, (b.x IS NOT NULL)::INTEGER AS pb
          FROM (SELECT series_id FROM {a} UNION SELECT series_id FROM {b}) s, (SELECT unnest(range({w}))::INTEGER AS x) gx, (SELECT unnest(range({h}))::INTEGER AS y) gy
          LEFT JOIN {a} a ON a.series_id = s.series_id AND a.x = gx.x AND a.y = gy.y LEFT JOIN {b} b ON b.series_id = s.series_id AND b.x = gx.x AND b.y = gy.y)
        WINDOW w AS (PARTITION BY series_id, y ORDER BY x ROWS {window - 1} PRECEDING))
      WINDOW w AS (PARTITION BY series_id, x ORDER BY y ROWS {window - 1} PRECEDING)) WHERE x >= {window - 1} AND y >= {window - 1})
    GROUP BY series_id"""
