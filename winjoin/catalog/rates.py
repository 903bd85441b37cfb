"""Rates and selectivity."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions import rates
from ..operators import arrival, join
from ..spec import PhysicalWindow
from .base import HOUR, add, events, events_sql, pairs_sql, slots, slots_sql, ticks_sql

add("arrival_rates", lambda s, d: rates.arrival_rates(arrival.with_tick(slots(s, d, 1000, 800), 1000)), f"WITH {slots_sql(1000, 800)}, n AS (SELECT (seq - 1) // 1000 AS tick, side, count(*) AS c FROM s GROUP BY 1, 2) SELECT side, round(avg(c), 6) AS rate, count(*) AS ticks FROM n GROUP BY side")
add("selectivity", lambda s, d: rates.key_selectivity(slots(s, d, 1000, 800), 500), f"WITH {slots_sql(1000, 800)}, n AS (SELECT side, key, CASE side WHEN 'A' THEN na ELSE nb END AS n FROM s), l AS (SELECT side, max(n) AS m FROM n GROUP BY 1) SELECT side, count(DISTINCT key) AS n_keys, round(1 / count(DISTINCT key), 9) AS sigma FROM n JOIN l USING (side) WHERE n > m - 500 GROUP BY side")
add("distinct_in_window", lambda s, d: rates.distinct_in_window(slots(s, d, 1000, 800), "A", 200), f"WITH {slots_sql(1000, 800)}, g AS (SELECT least(coalesce(lead(na) OVER (PARTITION BY key ORDER BY na) - na, 200), 200) AS g FROM a) SELECT round(sum(g) / count(*), 6) AS avg_distinct FROM g")
add("match_probability", lambda s, d: rates.match_probability(slots(s, d, 1000, 800)), f"WITH {slots_sql(1000, 800)} SELECT round((SELECT count(*) FROM a JOIN b USING (key)) / ((SELECT count(*) FROM a)::double * (SELECT count(*) FROM b)), 9) AS probability")
RATE_CASES = [("cpu", 0.01, 800.0, 200.0, 100.0, 200.0), ("mem", 0.005, 10.0, 50.0, 500.0, 500.0), ("table_b", 0.01, 800.0, 200.0, 7000.0, 3000.0)]
add("output_rate_predicted", lambda s, d: s.createDataFrame(RATE_CASES, "scenario string, sigma double, la double, lb double, win_a double, win_b double").select("scenario", F.round(F.expr("sigma * (la * win_b + lb * win_a)"), 6).alias("rate")), "SELECT scenario, round(sigma * la * win_b + sigma * lb * win_a, 6) AS rate FROM (VALUES " + ", ".join(f"('{c[0]}', " + ", ".join(f"{v}::double" for v in c[1:]) + ")" for c in RATE_CASES) + ") t(scenario, sigma, la, lb, win_a, win_b)")
_FIG = PhysicalWindow(100, 200)
_MEASURED = pairs_sql(slots_sql(1000, 800), _FIG) + ticks_sql(1000, 1) + ", m AS (SELECT round(count(*) FILTER (tick >= 1) / nullif(max(units), 0), 6) AS rate, max(units) AS units FROM counted)"


def fig_output(s, d):
    """Pairs a unit of time under the windows of the CPU-limited experiment, without shedding."""
    stamped = slots(s, d, 1000, 800)
    return rates.measured_output(join.window_join(stamped, _FIG), stamped, 1000, 1)


add("output_rate_measured", fig_output, _MEASURED + " SELECT rate, units FROM m")


def rate_error(s, d):
    predicted = rates.output_rate(0.01, 800, 200, 100, 200)
    return fig_output(s, d).select("rate", F.lit(predicted).alias("predicted"), F.round(F.col("rate") / predicted - 1, 6).alias("rel_error"))


add("rate_error", rate_error, _MEASURED + " SELECT rate, 1800.0::double AS predicted, round(rate / 1800.0 - 1, 6) AS rel_error FROM m")


def rate_from_data(s, d):
    """Output rate predicted from measured arrival rates and the smaller measured selectivity, beside the measured one."""
    stamped = slots(s, d, 1000, 800)
    per = rates.arrival_rates(arrival.with_tick(stamped, 1000)).groupBy().pivot("side", ["A", "B"]).agg(F.first("rate"))
    sigma = rates.join_selectivity(stamped, 100, 200)
    out = sigma.join(per).select("sigma_a", "sigma_b", "sigma", F.round(F.expr("sigma * (A * 200 + B * 100)"), 4).alias("predicted"))
    return out.join(rates.measured_output(join.window_join(stamped, _FIG), stamped, 1000, 1).select("rate"))


_GAPS = "(SELECT sum(least(coalesce(g, {n}), {n})) / count(*) FROM (SELECT lead({c}) OVER (PARTITION BY key ORDER BY {c}) - {c} AS g FROM {t}))"
add(
    "output_rate_from_data",
    rate_from_data,
    _MEASURED + f", g AS (SELECT 1 / round({_GAPS.format(n=100, c='na', t='a')}, 6) AS x, 1 / round({_GAPS.format(n=200, c='nb', t='b')}, 6) AS y), "
    "n AS (SELECT (seq - 1) // 1000 AS tick, side, count(*) AS c FROM s GROUP BY 1, 2), r AS (SELECT round(avg(c) FILTER (side = 'A'), 6) AS la, round(avg(c) FILTER (side = 'B'), 6) AS lb FROM n) "
    "SELECT round(x, 9) AS sigma_a, round(y, 9) AS sigma_b, round(least(x, y), 9) AS sigma, round(round(least(x, y), 9) * (la * 200 + lb * 100), 4) AS predicted, rate FROM g, r, m",
)


def approx_keys(s, d):
    """Whether the sketched number of distinct keys by side is within a tenth of the exact one."""
    n = slots(s, d, 1000, 800).groupBy("side").agg(F.approx_count_distinct("key", 0.02).alias("sketch"), F.countDistinct("key").alias("n_keys"))
    return n.select("side", "n_keys", (F.abs(F.col("sketch") / F.col("n_keys") - 1) < 0.1).alias("near"))


add("approx_distinct_keys", approx_keys, f"WITH {slots_sql(1000, 800)} SELECT side, count(DISTINCT key) AS n_keys, true AS near FROM s GROUP BY side")
add(
    "steady_size",
    lambda s, d: arrival.live_sizes(events(s, d), 6 * HOUR),
    f"WITH {events_sql()}, n AS (SELECT side, t, count(*) OVER (PARTITION BY side ORDER BY t RANGE BETWEEN {6 * HOUR - 1} PRECEDING AND CURRENT ROW) AS live FROM s) "
    f"SELECT side, round(avg(live), 6) AS live, round((count(*) - 1) / (max(t) - min(t)) * {6 * HOUR}, 6) AS steady FROM n GROUP BY side",
)
