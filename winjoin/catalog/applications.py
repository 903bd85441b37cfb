"""Applications of window joins."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import arrival, join
from ..sources import tables
from ..spec import PhysicalWindow, WithinTime
from .base import DAY, HOUR, _stamped_sql, add, events, events_sql, pairs_sql
from .joins import _P
from .windows import W1

_AVG = ", n AS (SELECT count(*) AS n_pairs, round(avg(delay_us), 3) AS avg_delay FROM pairs) SELECT * FROM n"
add("delay_exact", lambda s, d: join.window_join(events(s, d), WithinTime(6 * HOUR)).agg(F.count(F.lit(1)).alias("n_pairs"), F.round(F.avg("delay_us"), 3).alias("avg_delay")), pairs_sql(events_sql(), WithinTime(6 * HOUR)) + _AVG)
_SHIP = _stamped_sql("SELECT 'A' AS side, o_orderkey AS id, o_orderkey AS key, epoch_us(o_orderdate) AS t, o_totalprice AS value FROM orders UNION ALL SELECT 'B', l_orderkey * 10 + l_linenumber, l_orderkey, epoch_us(l_shipdate), l_extendedprice FROM lineitem", "t, side, id, value")
add("delay_orders_ship", lambda s, d: join.window_join(arrival.stamp_distributed(tables.order_ship(s, d), ("t", "side", "id", "value")), WithinTime(90 * DAY)).agg(F.count(F.lit(1)).alias("n_pairs"), F.round(F.avg("delay_us"), 3).alias("avg_delay")), pairs_sql(_SHIP, WithinTime(90 * DAY)) + _AVG)
add("entity_correlation", lambda s, d: join.window_join(events(s, d, "error", "signup"), WithinTime(6 * HOUR)).groupBy("a_key").agg(F.count(F.lit(1)).alias("n")), pairs_sql(events_sql("error", "signup"), WithinTime(6 * HOUR)) + " SELECT a_key, count(*) AS n FROM pairs GROUP BY a_key")


def clickstream(s, d) -> DataFrame:
    """Click, then view, then purchase of one user, each within six hours of the step before."""
    first = join.one_way(events(s, d, "click", "view"), "B", WithinTime(6 * HOUR)).select(F.col("w_id").alias("click"), F.col("p_id").alias("view"))
    second = join.one_way(events(s, d, "view", "purchase"), "B", WithinTime(6 * HOUR)).select(F.col("w_id").alias("view"), F.col("p_id").alias("purchase"))
    return first.join(second, "view").select("click", "view", "purchase")


add("clickstream_three_way", clickstream, f"SELECT c.event_id AS click, v.event_id AS view, p.event_id AS purchase FROM events c JOIN events v ON c.user_id = v.user_id JOIN events p ON p.user_id = v.user_id WHERE c.event_type = 'click' AND v.event_type = 'view' AND p.event_type = 'purchase' AND c.ts < v.ts AND epoch_us(v.ts) - epoch_us(c.ts) <= {6 * HOUR} AND v.ts < p.ts AND epoch_us(p.ts) - epoch_us(v.ts) <= {6 * HOUR}")


def dialogue(s, d) -> DataFrame:
    """Turns of two roles in one conversation inside count windows: a stream without a clock."""
    c = tables.load(s, d, "conversations").where("role in ('user', 'assistant')")
    rows = c.select(F.when(F.col("role") == "user", "A").otherwise("B").alias("side"), (F.col("conv_id") * 1000 + F.col("turn")).alias("id"), F.col("conv_id").alias("key"), F.col("turn").alias("t"), F.lit(0.0).alias("value"))
    return join.window_join(arrival.stamp_distributed(rows, ("t", "id", "side")), PhysicalWindow(300, 300)).groupBy("a_id", "b_id", "direction").count()


add("dialogue_count_window", dialogue, pairs_sql(_stamped_sql("SELECT CASE role WHEN 'user' THEN 'A' ELSE 'B' END AS side, conv_id * 1000 + turn AS id, conv_id AS key, turn AS t, 0.0 AS value FROM conversations WHERE role IN ('user', 'assistant')", "t, id, side"), PhysicalWindow(300, 300)) + " SELECT a_id, b_id, direction, count(*) AS count FROM pairs GROUP BY ALL")
_TICKED = lambda s, d: join.window_join(events(s, d), W1).withColumn("tick", F.expr("(p_seq - 1) div 500"))
for _name, _how in (("rollup", "rollup"), ("cube", "cube")):
    add(f"pairs_{_name}", lambda s, d, how=_how: getattr(_TICKED(s, d), how)("direction", "tick").agg(F.count(F.lit(1)).alias("n")), _P + f" SELECT direction, (p_seq - 1) // 500 AS tick, count(*) AS n FROM pairs GROUP BY {_how.upper()}(direction, tick)")
add("topk_keys", lambda s, d: join.window_join(events(s, d), W1).groupBy("a_key").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "a_key").limit(10), _P + " SELECT a_key, count(*) AS n FROM pairs GROUP BY a_key ORDER BY n DESC, a_key LIMIT 10")
