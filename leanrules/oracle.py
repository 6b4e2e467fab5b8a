"""DuckDB texts: the power set of a small fixture, from which every exact result follows."""

from __future__ import annotations

from .fixtures import Fixture


def power_set(fx: Fixture, rows: str | None = None) -> str:
    """CTEs w (masks), tot (n, npos), ps (s, pos, neg, conf) and imp (s, best, best_sub)."""
    m = len(fx.items)
    return f"""WITH r AS ({rows or fx.duck_rows()}),
w AS (SELECT mask, CAST(sum(CASE WHEN t THEN 1 ELSE 0 END) AS BIGINT) AS w_pos, CAST(sum(CASE WHEN t THEN 0 ELSE 1 END) AS BIGINT) AS w_neg FROM r GROUP BY mask),
tot AS (SELECT CAST(sum(w_pos + w_neg) AS BIGINT) AS n, CAST(sum(w_pos) AS BIGINT) AS npos FROM w),
ps AS (SELECT s, CAST(sum(w_pos) AS BIGINT) AS pos, CAST(sum(w_neg) AS BIGINT) AS neg, CAST(sum(w_pos) AS DOUBLE) / CAST(sum(w_pos + w_neg) AS DOUBLE) AS conf
  FROM (SELECT CAST(range AS BIGINT) AS s FROM range({1 << m})) q JOIN w ON (mask & s) = s GROUP BY s)"""


def improvements(fx: Fixture, rows: str | None = None) -> str:
    return power_set(fx, rows) + """,
pr AS (SELECT a.s, b.s AS t, b.conf AS c FROM ps a JOIN ps b ON (a.s & b.s) = b.s AND a.s <> b.s),
mx AS (SELECT s, max(c) AS best FROM pr GROUP BY s),
imp AS (SELECT ps.s, pos, neg, conf, best, conf - best AS improvement FROM ps JOIN mx ON ps.s = mx.s)"""


def minsup(mincov: float | None = None, count: int | None = None) -> str:
    """A scalar over tot."""
    return f"(SELECT greatest(1, CAST(ceil(CAST({mincov} AS DECIMAL(12,6)) * CAST(npos AS DECIMAL(18,0))) AS BIGINT)) FROM tot)" if mincov is not None else str(count)


def lean(fx: Fixture, mincov: float, minconf: str = "0", minimp: float | None = None, extra: str = "true", columns: str = "s, pos, neg, conf AS confidence, improvement") -> str:
    """Rules that pass all thresholds. minconf: an SQL scalar."""
    gain = f"improvement >= {minimp}" if minimp is not None else "true"
    return improvements(fx) + f"\nSELECT {columns} FROM imp WHERE s > 0 AND pos >= {minsup(mincov)} AND conf >= {minconf} AND {gain} AND {extra}"


def frequent(fx: Fixture, mincov: float, columns: str = "s, pos, neg", extra: str = "true") -> str:
    return power_set(fx) + f"\nSELECT {columns} FROM ps WHERE s > 0 AND pos >= {minsup(mincov)} AND {extra}"
