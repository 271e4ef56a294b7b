"""SQL for the oracle: series, windows, planted queries and regression matches."""

from __future__ import annotations

from .workloads import AMP

EVENT_USER = "p AS (SELECT user_id AS series_id, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) - 1 AS pos, value FROM events)"
_DAYS = "d AS (SELECT l_suppkey AS series_id, l_shipdate AS day, max(CAST(round(l_extendedprice * 100) AS BIGINT)) AS c FROM lineitem GROUP BY ALL)"
SUPPLIER_HIGH = _DAYS + ", p AS (SELECT series_id, row_number() OVER (PARTITION BY series_id ORDER BY day) - 1 AS pos, c / 100.0::DOUBLE AS value FROM d)"
_WALK = """m AS (SELECT *, (sum(c) OVER (PARTITION BY series_id))::BIGINT // (count(*) OVER (PARTITION BY series_id)) AS mean FROM d),
p AS (SELECT series_id, row_number() OVER (PARTITION BY series_id ORDER BY {o}) - 1 AS pos,
  CAST(sum(c - mean) OVER (PARTITION BY series_id ORDER BY {o} ROWS UNBOUNDED PRECEDING) AS DOUBLE) / 100.0::DOUBLE AS value FROM m)"""
SUPPLIER_WALK = _DAYS + ", " + _WALK.format(o="day")
EVENT_WALK = "d AS (SELECT user_id AS series_id, ts, event_id, CAST(round(value * 100) AS BIGINT) AS c FROM events), " + _WALK.format(o="ts, event_id")
EVENT_HOURLY = """e AS (SELECT event_type, date_trunc('hour', ts) AS hour, CAST(round(value * 100) AS BIGINT) AS c FROM events),
span AS (SELECT min(hour) AS lo, max(hour) AS hi FROM e),
types AS (SELECT event_type, row_number() OVER (ORDER BY event_type) - 1 AS series_id FROM (SELECT DISTINCT event_type FROM e)),
hours AS (SELECT unnest(generate_series(lo, hi, INTERVAL 1 HOUR)) AS hour, lo FROM span),
p AS (SELECT series_id, CAST(date_diff('hour', lo, hours.hour) AS INT) AS pos, coalesce(s.c, 0) / 100.0::DOUBLE AS value FROM types CROSS JOIN hours
  LEFT JOIN (SELECT event_type, hour, CAST(sum(c) AS BIGINT) AS c FROM e GROUP BY ALL) s ON s.event_type = types.event_type AND s.hour = hours.hour)"""


def windows(n: int) -> str:
    return f"w AS (SELECT series_id, pos, v FROM (SELECT series_id, pos, list(value) OVER (PARTITION BY series_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND {n - 1} FOLLOWING) AS v FROM p) WHERE len(v) = {n})"


def planted(n: int, ids, amp: float = AMP) -> str:
    """qs(query_id, j, u)."""
    rows = ", ".join(f"({i})" for i in ids)
    return f"""lens AS (SELECT series_id, count(*) AS len, row_number() OVER (ORDER BY series_id) - 1 AS ordinal FROM p GROUP BY series_id HAVING count(*) >= {n}),
ids AS (SELECT i::INT AS i FROM (VALUES {rows}) t(i)),
place AS (SELECT i, series_id, (i * 37) % (len - {n} + 1) AS start FROM ids JOIN lens ON ordinal = i % (SELECT count(*) FROM lens)),
qs AS (SELECT i AS query_id, p.pos - start AS j, ([0.5, 2.0, -1.0, 3.0])[i % 4 + 1]::DOUBLE * value + (i % 7 - 3) * 1000.0::DOUBLE
  + CASE WHEN i >= 50 THEN (((p.pos - start) * 31 + i * 17) % 11 - 5) * {amp}::DOUBLE ELSE 0.0::DOUBLE END AS u
  FROM p JOIN place ON p.series_id = place.series_id AND p.pos BETWEEN start AND start + {n - 1})"""


def matches(n: int, eps, where: str = "true") -> str:
    """mt(query_id, series_id, pos, a, b, dist): regression chooses, residuals measure."""
    return f"""g AS (SELECT query_id, series_id, p.pos - j AS pos, coalesce(regr_slope(value, u), 0) AS a, regr_syy(value, u) AS syy, regr_sxx(value, u) AS sxx, regr_sxy(value, u) AS sxy,
  avg(value) AS mv, avg(u) AS mu FROM p JOIN qs ON p.pos >= j GROUP BY ALL HAVING count(*) = {n}),
h AS (SELECT query_id, series_id, pos, a, mv - a * mu AS b, syy FROM g WHERE syy - CASE WHEN sxx > 0 THEN sxy * sxy / sxx ELSE 0 END <= ({eps} + 1.0) * ({eps} + 1.0) + 1e-9 * syy),
mt AS (SELECT query_id, h.series_id, h.pos, a, b, sqrt(sum((value - a * u - b) * (value - a * u - b))) AS dist FROM h JOIN qs USING (query_id)
  JOIN p ON p.series_id = h.series_id AND p.pos = h.pos + j WHERE {where} GROUP BY query_id, h.series_id, h.pos, a, b, syy
  HAVING sqrt(sum((value - a * u - b) * (value - a * u - b))) <= {eps} + 1e-9 * greatest(1.0, sqrt(syy)))"""


def r(x: str, k: int = 3, name: str | None = None) -> str:
    """Rounding that every engine does alike."""
    return f"(floor(({x}) * {10**k} + 0.5) / {10**k} + 0.0)::DOUBLE AS {name or x}"
