"""Brute-force SQL for the same inputs, for a second engine to run on the same tables."""

from __future__ import annotations

from ..sources.series import FORMULAS, GROUP_FORMULAS

POINTS = "(SELECT row_number() OVER (ORDER BY ts, event_id) AS p, value AS e FROM events)"


def series(name: str) -> str:
    """SELECT sid, pos, value of a series."""
    if name in FORMULAS:
        return f"SELECT '{name}' AS sid, p AS pos, CAST({FORMULAS[name]} AS DOUBLE) AS value FROM {POINTS}"
    if name in GROUP_FORMULAS:
        return (
            f"SELECT CAST(g AS VARCHAR) AS sid, p AS pos, CAST({GROUP_FORMULAS[name]} AS DOUBLE) AS value FROM "
            "(SELECT user_id % 10 AS g, row_number() OVER (PARTITION BY user_id % 10 ORDER BY event_id) AS p, value AS e FROM events)")
    daily = "row_number() OVER (ORDER BY d) AS pos, CAST(v AS DOUBLE) AS value FROM"
    return {
        "S2": f"SELECT 'S2' AS sid, {daily} (SELECT date_trunc('hour', ts) AS d, sum(value) AS v FROM events GROUP BY 1)",
        "S2n": f"SELECT 'S2' AS sid, {daily} (SELECT date_trunc('hour', ts) AS d, count(*) AS v FROM events GROUP BY 1)",
        "S3": f"SELECT 'S3' AS sid, {daily} (SELECT o_orderdate AS d, count(*) AS v FROM orders GROUP BY 1)",
        "S4": f"SELECT 'S4' AS sid, {daily} (SELECT l_shipdate AS d, sum(l_quantity) AS v FROM lineitem GROUP BY 1)",
        "S4p": f"SELECT 'S4' AS sid, {daily} (SELECT l_shipdate AS d, sum(l_extendedprice) AS v FROM lineitem GROUP BY 1)",
        "S7": f"SELECT 'S7' AS sid, p AS pos, sum(e - 50.0) OVER (ORDER BY p) AS value FROM {POINTS}",
        "S13": "SELECT CAST(n_nationkey AS VARCHAR) AS sid, row_number() OVER (PARTITION BY n_nationkey ORDER BY l_shipdate) AS pos, value FROM "
        "(SELECT n_nationkey, l_shipdate, sum(l_quantity) AS value FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY 1, 2)",
        "S19": "SELECT CAST(l_suppkey AS VARCHAR) AS sid, row_number() OVER (PARTITION BY l_suppkey ORDER BY l_shipdate) AS pos, value FROM "
        "(SELECT l_suppkey, l_shipdate, sum(l_quantity) AS value FROM lineitem GROUP BY 1, 2)",
        "S14": "SELECT 'S14' AS sid, (k - 1) * 64 + o AS pos, CAST(embedding[o] AS DOUBLE) AS value FROM (SELECT CASE WHEN r >= 20 THEN r + 1 ELSE r END AS k, embedding FROM "
        "(SELECT row_number() OVER (ORDER BY vec_id) AS r, embedding FROM embeddings WHERE label = 0) UNION ALL "
        "SELECT 20 AS k, embedding FROM (SELECT embedding FROM embeddings WHERE label = 1 ORDER BY vec_id LIMIT 1)), (SELECT unnest(range(1, 65)) AS o)",
    }[name]


def sharpened(sql: str) -> str:
    return f"SELECT sid, pos - 1 AS pos, value - before AS value FROM (SELECT *, lag(value) OVER (PARTITION BY sid ORDER BY pos) AS before FROM ({sql})) WHERE before IS NOT NULL"


def windows(sql: str, m: int, tag: str = "") -> str:
    """CTEs w and z (normalised windows) over a series."""
    return (
        f"s{tag} AS ({sql}), w{tag} AS (SELECT sid, pos, list(value) OVER r AS v, avg(value) OVER r AS mu, stddev_pop(value) OVER r AS sd FROM s{tag} "
        f"WINDOW r AS (PARTITION BY sid ORDER BY pos ROWS BETWEEN CURRENT ROW AND {m - 1} FOLLOWING)), "
        f"z{tag} AS (SELECT sid, pos, CAST(list_transform(v, lambda x: (x - mu) / sd) AS DOUBLE[{m}]) AS z FROM w{tag} WHERE len(v) = {m} AND sd > 1e-10)")


def profile(sql: str, m: int, split: int = 1, side: str = "left", lag: int | None = None) -> str:
    """CTEs up to prof(sid, pos, score)."""
    gap = {"left": f"c.pos <= q.pos - {m}", "full": f"abs(c.pos - q.pos) >= {m}"}[side] + (f" AND c.pos >= q.pos - {lag}" if lag else "")
    return f"WITH {windows(sql, m)}, prof AS (SELECT q.sid, q.pos, min(array_distance(q.z, c.z)) AS score FROM z q JOIN z c ON q.sid = c.sid AND {gap} WHERE q.pos >= {split} GROUP BY q.sid, q.pos)"


def summed_profile(a: str, b: str, m: int, split: int = 1, both: str = "{} + {}") -> str:
    """CTEs up to prof for two dimensions: distances are added, or put together otherwise."""
    dist = both.format("array_distance(q.x, c.x)", "array_distance(q.y, c.y)")
    return (
        f"WITH {windows(a, m, 'a')}, {windows(b, m, 'b')}, zz AS (SELECT za.sid, za.pos, za.z AS x, zb.z AS y FROM za JOIN zb ON za.pos = zb.pos), "
        f"prof AS (SELECT q.sid, q.pos, min({dist}) AS score FROM zz q JOIN zz c ON c.pos <= q.pos - {m} WHERE q.pos >= {split} GROUP BY q.sid, q.pos)")


def reference_profile(sql: str, m: int, size: int = 128, count: int = 19, concat: bool = False, split: int = 1) -> str:
    """CTEs up to prof: neighbours are the windows of the first patterns, within each or across joints."""
    ref = f"SELECT {'0' if concat else f'(pos - 1) // {size}'} AS sid, pos, value FROM ({sql}) WHERE pos <= {size * count}"
    return (
        f"WITH {windows(sql, m)}, {windows(ref, m, 'r')}, prof AS (SELECT q.sid, q.pos, min(array_distance(q.z, c.z)) AS score FROM z q CROSS JOIN zr c WHERE q.pos >= {split} GROUP BY q.sid, q.pos)")


def partial_profile(sql: str, m: int, split: int, fraction: float, scatter: int) -> str:
    """CTEs up to prof of the full profile over the first part of the diagonals in scattered order."""
    return (
        f"WITH {windows(sql, m)}, gaps AS (SELECT unnest(range({m}, (SELECT max(pos) FROM z))) AS lag), "
        f"used AS (SELECT lag FROM gaps ORDER BY (lag * {scatter}) % 4294967296, lag LIMIT (SELECT CAST(ceil({fraction} * count(*)) AS BIGINT) FROM gaps)), "
        f"prof AS (SELECT q.sid, q.pos, min(array_distance(q.z, c.z)) AS score FROM z q JOIN z c ON q.sid = c.sid JOIN used ON used.lag = abs(c.pos - q.pos) WHERE q.pos >= {split} GROUP BY q.sid, q.pos)")


def flat_profile(sql: str, m: int, split: int) -> str:
    """CTEs up to prof where two flat windows are at distance 0, and a flat and another one at sqrt(m)."""
    return (
        f"WITH {windows(sql, m)}, y AS (SELECT w.sid, w.pos, w.sd <= 1e-10 AS flat, z.z FROM w LEFT JOIN z ON z.sid = w.sid AND z.pos = w.pos WHERE len(w.v) = {m}), "
        f"prof AS (SELECT q.sid, q.pos, min(CASE WHEN q.flat AND c.flat THEN 0 WHEN q.flat OR c.flat THEN sqrt({m}) ELSE array_distance(q.z, c.z) END) AS score "
        f"FROM y q JOIN y c ON q.sid = c.sid AND c.pos <= q.pos - {m} WHERE q.pos >= {split} GROUP BY q.sid, q.pos)")


def own_window_profile(sql: str, estimates: str, split: int, side: str = "left", most: int = 200) -> str:
    """CTEs up to prof where each series has its own window length; estimates are CTEs up to est(sid, m)."""
    gap = "c.pos <= q.pos - q.m" if side == "left" else "abs(c.pos - q.pos) >= q.m"
    return (
        f"{estimates}, s0 AS ({sql}), l AS (SELECT s0.sid, pos, m, list(value) OVER (PARTITION BY s0.sid ORDER BY pos ROWS BETWEEN CURRENT ROW AND {most - 1} FOLLOWING)[1:m] AS v FROM s0 JOIN est ON est.sid = s0.sid), "
        "u AS (SELECT *, list_avg(v) AS mu, list_stddev_pop(v) AS sd FROM l WHERE len(v) = m), "
        "z0 AS (SELECT sid, pos, m, list_transform(v, lambda x: (x - mu) / sd) AS z FROM u WHERE sd > 1e-10), "
        f"prof AS (SELECT q.sid, q.pos, min(list_distance(q.z, c.z)) AS score FROM z0 q JOIN z0 c ON q.sid = c.sid AND {gap} WHERE q.pos >= {split} GROUP BY q.sid, q.pos)")


def top1(prof: str) -> str:
    return (
        f"{prof} SELECT sid AS series_id, pos, round(score, 4) AS score FROM (SELECT *, row_number() OVER (PARTITION BY sid ORDER BY round(score, 9) DESC, pos) AS k FROM prof) WHERE k = 1")


def records(prof: str) -> str:
    return (
        f"{prof} SELECT sid AS series_id, pos, round(score, 4) AS score FROM (SELECT *, max(score) OVER (PARTITION BY sid ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS best FROM prof) "
        "WHERE best IS NULL OR score > best")


def values(prof: str) -> str:
    return f"{prof} SELECT sid AS series_id, pos, round(score, 4) AS score FROM prof"


def zero(name: str) -> str:
    return f"SELECT CAST(0 AS BIGINT) AS {name}"
