"""Registry of named queries, stream fixtures and the DuckDB SQL of their parts."""

from __future__ import annotations

from collections.abc import Callable
from pyspark.sql import DataFrame
from pyspark.sql import SparkSession

from ..operators import arrival
from ..sources import tables
from ..spec import LogicalWindow, PhysicalWindow, WindowPair, WithinTime

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}
HOUR = 3_600_000_000
DAY = 24 * HOUR


def add(name: str, make: Callable[[SparkSession, str], DataFrame], sql: str | None = None) -> None:
    QUERIES[name] = make
    if sql:
        ORACLES[name] = sql


def events(spark, sf_dir, a="view", b="purchase", key=None) -> DataFrame:
    return arrival.stamp_distributed(tables.event_streams(spark, sf_dir, a, b, key))


def slots(spark, sf_dir, unit, la, two_keys=False) -> DataFrame:
    return arrival.stamp_distributed(tables.slot_split(spark, sf_dir, unit, la, two_keys))


def _stamped_sql(inner: str, order: str = "t, id") -> str:
    return f"""e AS ({inner}),
s AS (SELECT *, row_number() OVER (ORDER BY {order}) AS seq,
        cast(sum((side = 'A')::int) OVER (ORDER BY {order} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS bigint) AS na,
        cast(sum((side = 'B')::int) OVER (ORDER BY {order} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS bigint) AS nb FROM e),
a AS (SELECT * FROM s WHERE side = 'A'), b AS (SELECT * FROM s WHERE side = 'B')"""


def event_rows_sql(a="view", b="purchase", key="user_id") -> str:
    side = f"CASE WHEN event_type = '{a}' THEN 'A' ELSE 'B' END AS side"
    return f"SELECT {side}, event_id AS id, {key} AS key, epoch_us(ts) AS t, value FROM events WHERE event_type IN ('{a}', '{b}')"


def events_sql(a="view", b="purchase", key="user_id") -> str:
    return _stamped_sql(event_rows_sql(a, b, key))


K_SQL = "cast(json_extract_string(props, '$.k') AS bigint)"


def slots_sql(unit: int, la: int, two_keys: bool = False) -> str:
    side = f"CASE WHEN (event_id * 7919) % {unit} < {la} THEN 'A' ELSE 'B' END"
    key = f"CASE WHEN {side} = 'A' THEN {K_SQL} + 100 * ((event_id // 7) % 2) ELSE {K_SQL} END" if two_keys else K_SQL
    return _stamped_sql(f"SELECT {side} AS side, event_id AS id, {key} AS key, epoch_us(ts) AS t, value FROM events")


def inside_sql(window, direction: str) -> str:
    new, old, n = ("a", "b", "nb") if direction == "AB" else ("b", "a", "na")
    earlier = f"{old}.seq < {new}.seq AND "
    if isinstance(window, WindowPair):
        return inside_sql(window.b if direction == "AB" else window.a, direction)
    if isinstance(window, PhysicalWindow):
        size = window.n_b if direction == "AB" else window.n_a
        return earlier + f"{old}.{n} > {new}.{n} - {size}"
    if isinstance(window, LogicalWindow):
        return earlier + f"{old}.t > {new}.t - {window.t_b if direction == 'AB' else window.t_a}"
    if isinstance(window, WithinTime):
        return earlier + f"{new}.t - {old}.t <= {window.t}"
    return earlier + f"{new}.seq - {old}.seq <= {window.n}"


PAIR_COLUMNS = ["a_id", "b_id", "a_key", "a_seq", "b_seq", "direction", "delay_us"]


def pairs_sql(streams: str, window, on: str = "a.key = b.key", directions=("AB", "BA")) -> str:
    parts = [f"SELECT a.id AS a_id, b.id AS b_id, a.key AS a_key, a.seq AS a_seq, b.seq AS b_seq, '{d}' AS direction, b.t - a.t AS delay_us, a.value AS a_value, b.value AS b_value, {'a' if d == 'AB' else 'b'}.seq AS p_seq FROM a JOIN b ON {on} AND {inside_sql(window, d)}" for d in directions]
    return f"WITH {streams}, pairs AS ({' UNION ALL '.join(parts)})"


def ticks_sql(unit: int, warm: int) -> str:
    """CTEs after pairs: t (full units of the stream and those after warm-up) and the pairs of full units with their tick."""
    return f""", t AS (SELECT coalesce(max(seq), 0) // {unit} AS ticks, greatest(coalesce(max(seq), 0) // {unit} - {warm}, 0) AS units FROM s),
counted AS (SELECT (p_seq - 1) // {unit} AS tick, units FROM t LEFT JOIN pairs ON (p_seq - 1) // {unit} < ticks)"""


def union(frames: list[DataFrame]) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out
