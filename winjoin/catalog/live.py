"""Live streams."""

from __future__ import annotations

import uuid
from contextlib import contextmanager

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import arrival, shed
from ..scratch import scratch_dir, write_out
from ..sources import tables
from ..spec import PhysicalWindow, WithinTime
from ..streaming import joins as live
from .base import HOUR, add, events_sql, pairs_sql
from .windows import W1


def event_files(s, d, parts: int = 3, shuffled: bool = False, a="view", b="purchase") -> str:
    """Events written as a growing folder, one file a step: in arrival order, or mixed by a hash of the id."""
    rows = tables.event_streams(s, d, a, b).withColumn("ts", F.timestamp_micros("t"))
    path = f"{scratch_dir(s)}/stream-{uuid.uuid4().hex}"
    if shuffled:
        tagged = write_out(rows.withColumn("step", F.expr(f"({shed.UNIT_HASH} * {parts}) >> 32")), "steps")
    else:
        stamped = arrival.stamp_distributed(rows)
        total = stamped.agg(F.max("seq").alias("total"))
        step = F.expr(f"((seq - 1) * {parts}) div total")
        tagged = stamped.join(F.broadcast(total)).withColumn("step", step).drop("seq", "na", "nb", "total")
    for i in range(parts):
        tagged.where(F.col("step") == i).drop("step").coalesce(1).write.mode("append").parquet(path)
    return path


STREAM_SCHEMA = "side string, id long, key long, t long, value double, ts timestamp"


def _stream(s, path: str) -> DataFrame:
    return tables.file_stream(s, path, STREAM_SCHEMA)


def _run(s, df: DataFrame, mode: str = "append", progress: list | None = None) -> DataFrame:
    return live.run_available(df, f"{scratch_dir(s)}/live-{uuid.uuid4().hex}", mode, progress)


@contextmanager
def rocks(s):
    """The state store that map state needs, for the time of a query."""
    key = "spark.sql.streaming.stateStore.providerClass"
    old = s.conf.get(key)
    s.conf.set(key, live.ROCKS)
    try:
        yield
    finally:
        s.conf.set(key, old)


def stream_join_logical(s, d) -> DataFrame:
    path = event_files(s, d)
    a, b = (_stream(s, path).where(F.col("side") == x) for x in "AB")
    return _run(s, live.stream_window_join(a, b))


def number_files(s, path: str, out: str) -> None:
    """Number the files of a folder that no batch has numbered yet."""
    q = _stream(s, path).writeStream.foreachBatch(live.sequencer(out)).option("checkpointLocation", out + "-check").trigger(availableNow=True).start()
    q.awaitTermination()


def stream_join_physical(s, d, parts: int = 3) -> DataFrame:
    path, out = event_files(s, d, parts), f"{scratch_dir(s)}/numbered-{uuid.uuid4().hex}"
    number_files(s, path, out)
    with rocks(s):
        return _run(s, live.stream_count_window_join(tables.file_stream(s, f"{out}/rows", live.NUMBERED).drop("batch"), 500, 200))


def stream_join_partitioned(s, d) -> DataFrame:
    with rocks(s):
        return _run(s, live.stream_join_by_partition(_stream(s, event_files(s, d)), 500, 200, 4))


_PART = events_sql().replace("OVER (ORDER BY", "OVER (PARTITION BY key % 4 ORDER BY")
add("stream_join_per_partition", stream_join_partitioned, pairs_sql(_PART.replace("row_number() OVER (PARTITION BY key % 4 ORDER BY", "row_number() OVER (ORDER BY"), PhysicalWindow(125, 50), "a.key = b.key") + " SELECT a_id, b_id, direction FROM pairs")
add("stream_join_logical", stream_join_logical, pairs_sql(events_sql(), WithinTime(HOUR)) + " SELECT a_id, b_id, a_key FROM pairs")
add("stream_join_physical", stream_join_physical, pairs_sql(events_sql(), W1) + " SELECT a_id, b_id, direction FROM pairs")
add("stream_rate_tumbling", lambda s, d: _run(s, live.tumbling_rates(_stream(s, event_files(s, d)), "6 hours"), "complete"), f"WITH {events_sql()} SELECT t // {6 * HOUR} * {6 * HOUR} AS start_us, side, count(*) AS count FROM s GROUP BY 1, 2")
add("stream_rate_sliding", lambda s, d: _run(s, live.tumbling_rates(_stream(s, event_files(s, d)), "6 hours", slide="3 hours"), "complete"), f"WITH {events_sql()}, w AS (SELECT side, unnest([t // {3 * HOUR}, t // {3 * HOUR} - 1]) * {3 * HOUR} AS start_us FROM s) SELECT start_us, side, count(*) AS count FROM w GROUP BY 1, 2")
add("stream_sessions", lambda s, d: _run(s, live.sessions(_stream(s, event_files(s, d)), "12 hours"), "complete"), f"WITH {events_sql()}, g AS (SELECT *, coalesce(t - lag(t) OVER (PARTITION BY key ORDER BY t) > {12 * HOUR}, true)::int AS new FROM s), r AS (SELECT *, sum(new) OVER (PARTITION BY key ORDER BY t) AS run FROM g) SELECT min(t) AS start_us, key, count(*) AS count FROM r GROUP BY key, run")
# what a watermark drops depends on how batches fall: tests count the dropped rows by the query's own reports
add("stream_late_drop", lambda s, d: _run(s, live.tumbling_rates(_stream(s, event_files(s, d, shuffled=True)), "6 hours")))
add("stream_dedup", lambda s, d: _run(s, live.deduplicated(_stream(s, event_files(s, d))).select("id", "side")), f"WITH {events_sql()} SELECT id, side FROM s")
