"""Structures replayed tuple by tuple."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import cost, udfs
from ..operators import join, replay
from ..plans import planner
from ..spec import PhysicalWindow, Workload
from .base import add, events, events_sql, pairs_sql, slots, slots_sql
from .costs import SCENARIOS, _crossover_sql, params
from .windows import W1

for _p in ("NN", "HH", "BB", "TT", "TN", "HT"):
    add(
        f"replay_pair_{_p.lower()}",
        lambda s, d, p=_p: replay.replay_join(events(s, d), p, 500, 200, node_size=16),
        pairs_sql(events_sql(), W1) + " SELECT a_id, b_id, direction FROM pairs",
    )


PAIRS = [a + b for a in "NHBT" for b in "NHBT"]


def workload_pairs(s, d, scenario) -> DataFrame:
    """Pairs found in one of the three workloads, windows at a tenth, by the structures that the planner picks."""
    _, la, lb, win_a, win_b = scenario
    pair = planner.choose_pair(Workload(la, lb, win_a // 10, win_b // 10))[0]
    found = join.window_join(slots(s, d, 1000, int(la)), PhysicalWindow(win_a // 10, win_b // 10), pair)
    return found.groupBy("direction").agg(F.count(F.lit(1)).alias("n"))


for _sc in SCENARIOS:
    add(
        f"workload_{_sc[0]}_pairs",
        lambda s, d, sc=_sc: workload_pairs(s, d, sc),
        pairs_sql(slots_sql(1000, int(_sc[1])), PhysicalWindow(_sc[3] // 10, _sc[4] // 10)) + " SELECT direction, count(*) AS n FROM pairs GROUP BY direction",
    )
# wall-clock and slots of replayed structures have no SQL: tests compare them with brute force and known bounds
add("pair_timing", lambda s, d: replay.replay_costs(slots(s, d, 1000, 800), PAIRS, 700, 300, repeat=3))
add("calibration", lambda s, d: replay.calibrate(events(s, d), window=300))
add("memory_measured", lambda s, d: replay.structure_slots(slots(s, d, 1000, 800), "A", 5000))


def model_agreement(s, d) -> DataFrame:
    """Costs by weights fitted on this machine against replayed time, for the second published workload at a tenth."""
    st = slots(s, d, 1000, 800)
    fitted = {(r["structure"], r["op"]): r["weight"] for r in replay.calibrate(st, window=500).collect()}
    weights = {c: (fitted[c, "search"], fitted[c, "update"]) for c in "NHBT"}
    model = cost.pair_costs(params(s, [("b", 800.0, 200.0, 700, 300)]), weights=weights).where(F.col("pair").isin(*cost.PUBLISHED_PAIRS))
    return replay.agreement(model, replay.replay_costs(st, list(cost.PUBLISHED_PAIRS), 700, 300))


add("model_agreement", model_agreement)


def udtf_crossovers(s, d) -> DataFrame:
    udfs.register(s)
    return s.sql("SELECT first, second, round(ratio, 6) AS ratio FROM winjoin_crossovers(5000, 5000, 10, 100)")


add("udtf_crossovers", udtf_crossovers, f"SELECT first, second, ratio FROM ({_crossover_sql()}) WHERE win_a = 5000")
