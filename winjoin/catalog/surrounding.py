"""Sources, sinks, aggregations and other operators around the joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
import uuid

from ..operators import arrival, join
from ..scratch import scratch_dir
from ..sources import tables
from ..spec import LogicalWindow, PhysicalWindow, WithinArrivals, WithinTime
from .applications import _SHIP, _TICKED
from .base import DAY, HOUR, add, events, events_sql, pairs_sql, slots, slots_sql, union
from .joins import _P
from .windows import W1

def per_partition_join(s, d) -> DataFrame:
    """Count windows split over four groups of keys, without a global order (approximate by design)."""
    st = arrival.stamp_by_partition(tables.event_streams(s, d), 4)
    pairs = join.window_join(st, PhysicalWindow(125, 50))
    return pairs.select("a_id", "b_id", "direction")


_PART = events_sql().replace("OVER (ORDER BY", "OVER (PARTITION BY key % 4 ORDER BY")
add("join_physical_per_partition", per_partition_join, pairs_sql(_PART, PhysicalWindow(125, 50)) + " SELECT a_id, b_id, direction FROM pairs")
add("sliding_aggregates", lambda s, d: arrival.sliding_aggregates(events(s, d), 5, DAY), f"WITH {events_sql()} SELECT id, count(value) OVER r AS n_rows, round(sum(value) OVER r, 4) AS sum_rows, count(value) OVER t AS n_time, round(sum(value) OVER t, 4) AS sum_time FROM s WINDOW r AS (PARTITION BY side, key ORDER BY seq ROWS 4 PRECEDING), t AS (PARTITION BY side, key ORDER BY t RANGE BETWEEN {DAY - 1} PRECEDING AND CURRENT ROW)")
add("pairs_grouping_sets", lambda s, d: _TICKED(s, d).groupingSets([["direction"], ["tick"], []], "direction", "tick").agg(F.count(F.lit(1)).alias("n")).select("direction", "tick", "n"), _P + " SELECT direction, (p_seq - 1) // 500 AS tick, count(*) AS n FROM pairs GROUP BY GROUPING SETS ((direction), (tick), ())")
add("delay_percentiles", lambda s, d: join.window_join(events(s, d), WithinTime(6 * HOUR)).groupBy("direction").agg(*[F.round(F.expr(f"percentile(delay_us, {q})"), 3).alias(f"p{int(q * 100)}") for q in (0.25, 0.5, 0.9)]), pairs_sql(events_sql(), WithinTime(6 * HOUR)) + " SELECT direction, " + ", ".join(f"round(quantile_cont(delay_us::double, {q}), 3) AS p{int(q * 100)}" for q in (0.25, 0.5, 0.9)) + " FROM pairs GROUP BY direction")


def same_answers(s, d) -> DataFrame:
    """Intersection of three structure pairs' answers: equal to each of them."""
    st = events(s, d)
    of = lambda p: join.window_join(st, W1, p).select("a_id", "b_id", "direction")
    return of("HH").intersectAll(of("TN")).intersectAll(of("BT"))


add("intersect_algorithms", same_answers, _P + " SELECT a_id, b_id, direction FROM pairs")


def completeness(s, d) -> DataFrame:
    """Exact tracking: pairs found by the join over pairs due, which sliding counts of equal keys give without a join."""
    st = events(s, d)
    found = join.window_join(st, W1).agg(F.count(F.lit(1)).alias("found"))
    return found.join(join.pairs_due(st, W1)).select("found", "due", (F.col("found") / F.col("due")).alias("completeness"))


add("exact_completeness", completeness, _P + ", n AS (SELECT count(*) AS found FROM pairs) SELECT found, found AS due, found / found AS completeness FROM n")
add(
    "chunk_metrics",
    lambda s, d: union([join.chunk_metrics(events(s, d), p, W1).withColumn("probe", F.lit(p)) for p in "AB"]),
    f"WITH {events_sql()} "
    + " UNION ALL ".join(
        f"SELECT count(*) AS probes, cast(sum(1 + {n} // {w} - greatest({n} - {w - 1}, 0) // {w}) AS bigint) AS probe_copies, (SELECT count(*) FROM {o}) AS window_rows, (SELECT max(c) FROM (SELECT count(*) AS c FROM {o} GROUP BY key, {n} // {w})) AS fullest, '{p}' AS probe FROM {t}"
        for p, t, o, n, w in (("A", "a", "b", "nb", 200), ("B", "b", "a", "na", 500))
    ),
)


def speed_skew(s, d) -> DataFrame:
    """Logical windows on streams of unequal speed: pairs by direction as the split of rates moves."""
    out = []
    for la in (100, 500, 900):
        pairs = join.window_join(slots(s, d, 1000, la), LogicalWindow(6 * HOUR, 6 * HOUR))
        out.append(pairs.groupBy("direction").agg(F.count(F.lit(1)).alias("n")).withColumn("la", F.lit(la)))
    return union(out)


add("speed_skew", speed_skew, " UNION ALL ".join(f"SELECT * FROM ({pairs_sql(slots_sql(1000, la), LogicalWindow(6 * HOUR, 6 * HOUR))} SELECT direction, count(*) AS n, {la} AS la FROM pairs GROUP BY direction)" for la in (100, 500, 900)))


def round_trip(fmt: str):
    def make(s, d):
        rows = tables.event_streams(s, d)
        path = f"{scratch_dir(s)}/{fmt}-{uuid.uuid4().hex}"
        rows.write.format(fmt).option("header", "true").save(path)
        return s.read.format(fmt).schema(rows.schema).option("header", "true").load(path)

    return make


for _fmt in ("json", "csv", "orc"):
    add(f"source_{_fmt}_round_trip", round_trip(_fmt), f"WITH {events_sql()} SELECT side, id, key, t, value FROM s")


def sink_by_tick(s, d) -> DataFrame:
    path = f"{scratch_dir(s)}/ticks-{uuid.uuid4().hex}"
    tables.write_by_tick(_TICKED(s, d).select("a_id", "b_id", "tick"), path)
    return s.read.schema("a_id long, b_id long, tick long").parquet(path).where("tick = 2")


add("sink_partitioned_by_tick", sink_by_tick, _P + " SELECT a_id, b_id, (p_seq - 1) // 500 AS tick FROM pairs WHERE (p_seq - 1) // 500 = 2")
add("pairs_by_dimension", lambda s, d: join.window_join(arrival.stamp_distributed(tables.order_ship(s, d), ("t", "side", "id", "value")), WithinTime(30 * DAY)).select("a_id").join(tables.load(s, d, "orders").select(F.col("o_orderkey").alias("a_id"), F.col("o_custkey").alias("c_custkey")), "a_id").join(tables.load(s, d, "customer").select("c_custkey", F.col("c_nationkey").alias("n_nationkey")), "c_custkey").join(F.broadcast(tables.load(s, d, "nation").select("n_nationkey", "n_name")), "n_nationkey").groupBy("n_name").agg(F.count(F.lit(1)).alias("n")), pairs_sql(_SHIP, WithinTime(30 * DAY)) + " SELECT n_name, count(*) AS n FROM pairs JOIN orders ON a_id = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY n_name")
