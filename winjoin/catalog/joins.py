"""Window joins."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import join
from ..spec import Band, LogicalWindow, PhysicalWindow, Theta, WithinArrivals, WithinTime
from .base import DAY, HOUR, PAIR_COLUMNS, add, events, events_sql, pairs_sql
from .windows import LOGICAL, MIXED, W1

def _join(window, pair="HH", **options):
    return lambda s, d: join.window_join(events(s, d), window, pair, **options).select(*PAIR_COLUMNS)


def _pairs_of(window, streams=None, on="a.key = b.key", directions=("AB", "BA")) -> str:
    return pairs_sql(streams or events_sql(), window, on, directions) + f" SELECT {', '.join(PAIR_COLUMNS)} FROM pairs"


for _name, _window in (("physical_explicit", W1), ("logical_explicit", LOGICAL), ("logical_implicit", WithinTime(HOUR)), ("arrival_implicit", WithinArrivals(300)), ("mixed_window", MIXED)):
    add(f"join_{_name}", _join(_window), _pairs_of(_window))
for _x in "NHBT":
    for _y in "NHBT":
        add(f"join_pair_{(_x + _y).lower()}", _join(W1, _x + _y), _pairs_of(W1))
for _name, _code in (("nlj", "N"), ("hash", "H"), ("btree", "B"), ("ttree", "T")):
    add(f"join_algo_{_name}", _join(LogicalWindow(DAY, DAY), _code * 2), _pairs_of(LogicalWindow(DAY, DAY)))
add("join_small_window", _join(PhysicalWindow(50, 50), "NN", small=True), _pairs_of(PhysicalWindow(50, 50)))
for _d in ("AB", "BA"):
    add(f"one_way_{_d.lower()}", lambda s, d, p=_d[0]: join.as_pairs(join.one_way(events(s, d), p, W1), p).select(*PAIR_COLUMNS), _pairs_of(W1, directions=(_d,)))
_VALUE = lambda: F.col("value")
add("join_band", lambda s, d: join.window_join(events(s, d, key=_VALUE()), PhysicalWindow(200, 200), "BT", Band(2.0)).select("a_id", "b_id", "direction"), pairs_sql(events_sql(key="value"), PhysicalWindow(200, 200), "abs(a.key - b.key) <= 2.0") + " SELECT a_id, b_id, direction FROM pairs")
add("join_theta_lt", lambda s, d: join.window_join(events(s, d, key=_VALUE()), WithinArrivals(20), "BB", Theta("<")).select("a_id", "b_id", "direction"), pairs_sql(events_sql(key="value"), WithinArrivals(20), "a.key < b.key") + " SELECT a_id, b_id, direction FROM pairs")
_P = pairs_sql(events_sql(), W1)
add("join_semi", lambda s, d: join.matched(events(s, d), W1, "semi"), _P + " SELECT DISTINCT a_id FROM pairs")
add("join_anti", lambda s, d: join.matched(events(s, d), W1, "anti"), _P + " SELECT id AS a_id FROM a WHERE id NOT IN (SELECT a_id FROM pairs)")
add("join_left_outer", lambda s, d: join.matched(events(s, d), W1, "left"), _P + " SELECT a.id AS a_id, b_id FROM a LEFT JOIN pairs ON a.id = a_id")
add("join_full_outer", lambda s, d: join.matched(events(s, d), W1, "full"), _P + " SELECT a.id AS a_id, b_id FROM a LEFT JOIN pairs ON a.id = a_id UNION ALL SELECT NULL, id FROM b WHERE id NOT IN (SELECT b_id FROM pairs)")
add("asof_latest", lambda s, d: join.asof_latest(events(s, d)), f"WITH {events_sql()} SELECT a.id AS a_id, max_by(b.id, b.seq) AS b_id FROM a LEFT JOIN b ON a.key = b.key AND b.seq < a.seq GROUP BY a.id")
