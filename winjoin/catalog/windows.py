"""Arrival numbers and windows."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import arrival
from ..sources import tables
from ..spec import LogicalWindow, PhysicalWindow, WindowPair
from .base import DAY, HOUR, _stamped_sql, add, event_rows_sql, events, events_sql

W1, LOGICAL, MIXED = PhysicalWindow(500, 200), LogicalWindow(6 * HOUR, 3 * HOUR), WindowPair(PhysicalWindow(500, 500), LogicalWindow(HOUR, 6 * HOUR))
STAMP = ["side", "id", "key", "t", "seq", "na", "nb"]
_STAMP_SQL = f"WITH {events_sql()} SELECT {', '.join(STAMP)} FROM s"
add("arrival_stamp", lambda s, d: arrival.stamp(tables.event_streams(s, d)).select(*STAMP), _STAMP_SQL)
add("arrival_stamp_distributed", lambda s, d: events(s, d).select(*STAMP), _STAMP_SQL)
add("window_phys_snapshot", lambda s, d: arrival.window_at(events(s, d), "B", 300, n=50).select("id", "seq"), f"WITH {events_sql()} SELECT id, seq FROM b WHERE seq <= 300 ORDER BY seq DESC LIMIT 50")
add("window_logical_snapshot", lambda s, d: arrival.window_at(events(s, d), "B", 300, t=DAY).select("id", "seq"), f"WITH {events_sql()} SELECT id, seq FROM b WHERE seq <= 300 AND t > (SELECT t FROM s WHERE seq = 300) - {DAY}")
add(
    "window_flow_physical",
    lambda s, d: arrival.window_flow_physical(events(s, d), 100, 500, 200),
    f"WITH {events_sql()} SELECT (seq - 1) // 100 AS tick, side, count(*) AS inserted, cast(sum((CASE side WHEN 'A' THEN na > 500 ELSE nb > 200 END)::int) AS bigint) AS expired FROM s GROUP BY 1, 2",
)
add(
    "window_flow_logical",
    lambda s, d: arrival.window_flow_logical(events(s, d), DAY, 6 * HOUR, 3 * HOUR),
    f"WITH {events_sql()}, f AS (SELECT side, t // {DAY} AS tick, 1 AS i, 0 AS x FROM s UNION ALL SELECT side, (t + CASE side WHEN 'A' THEN {6 * HOUR} ELSE {3 * HOUR} END) // {DAY}, 0, 1 FROM s) SELECT tick, side, cast(sum(i) AS bigint) AS inserted, cast(sum(x) AS bigint) AS expired FROM f GROUP BY 1, 2",
)
add(
    "expiry_dispersion",
    lambda s, d: arrival.expiry_dispersion(events(s, d), 6 * HOUR),
    f"WITH {events_sql()}, n AS (SELECT side, t // {6 * HOUR} AS tick, count(*) AS c FROM s GROUP BY 1, 2) SELECT side, round(avg(c), 6) AS mean_n, round(var_samp(c), 6) AS var_n, round(var_samp(c) / avg(c), 6) AS dispersion FROM n GROUP BY 1",
)

# rows come in the order of a hash of their id; what a watermark of ten days admits is numbered by its clock
_LATE = 10 * DAY
_NEWEST = "max(t) OVER (ORDER BY md5(id::varchar), id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)"
_ADMITTED = f"SELECT side, id, key, t, value FROM (SELECT *, {_NEWEST} AS newest FROM ({event_rows_sql()})) WHERE newest IS NULL OR t >= newest - {_LATE}"


def generated(s, d) -> DataFrame:
    rows = tables.event_streams(s, d).withColumn("accepted", F.md5(F.col("id").cast("string")))
    return arrival.stamp_generated(rows, ("accepted", "id"), _LATE).select(*STAMP)


add("arrival_stamp_generated", generated, f"WITH {_stamped_sql(_ADMITTED)} SELECT {', '.join(STAMP)} FROM s")
