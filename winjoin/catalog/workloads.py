"""The published cost experiments on the event stream: measured curves, three workloads, model against measurement."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import cost
from ..operators import replay, workloads
from ..sources import tables
from .base import add, union
from .costs import SCENARIOS, _steps_sql, costs_sql

UNIT = 1000
SHARES = (2, 100, 200, 300, 400, 500, 600, 700, 800, 900, 998)


def _rows(s, d, rates: tuple[int, ...], win_a: int, win_b: int) -> tuple[DataFrame, int, int]:
    a, b = workloads.scaled(tables.load(s, d, "events").count(), win_a, win_b)
    return workloads.warmed(s, d, rates, UNIT, a, b), a, b


def measured_costs(s, d, rates: tuple[int, ...], win_a: int, win_b: int) -> DataFrame:
    return workloads.pair_costs_by_tick(workloads.touches_by_tick(*_rows(s, d, rates, win_a, win_b)))


def measured_sql(rates: tuple[int, ...], win_a: int, win_b: int) -> str:
    """CTEs up to m(la, tick, pair, cost), with chains counted by a join of probes and window tuples in one bucket."""
    scaled = ", ".join(f"cast(greatest(1, {w} * least({workloads.FULL_STREAM}, count(*)) // {workloads.FULL_STREAM}) AS bigint) AS {n}" for w, n in ((win_a, "win_a"), (win_b, "win_b")))
    parts = []
    for direction, p, o, n, w in (("AB", "A", "B", "nb", "win_b"), ("BA", "B", "A", "na", "win_a")):
        steps = _steps_sql(w)
        chain = f"(SELECT p.la, p.tick, count(*) AS chain FROM s p JOIN s o ON p.la = o.la AND p.side = '{p}' AND o.side = '{o}' AND p.key % greatest(1, p.{w} // 10) = o.key % greatest(1, o.{w} // 10) AND o.seq < p.seq AND o.{n} > p.{n} - p.{w} WHERE p.tick IS NOT NULL GROUP BY 1, 2)"
        per = f"(SELECT la, tick, any_value({w}) AS {w}, 10 AS bucket_size, 100 AS node_size, count(*) FILTER (side = '{p}') AS probes, count(*) FILTER (side = '{o}') AS updates FROM s WHERE tick IS NOT NULL GROUP BY 1, 2)"
        for c in "NHBT":
            search = "coalesce(chain, 0)" if c == "H" else f"probes * {steps[c][0]}"
            ws, wu = cost.PUBLISHED_WEIGHTS[c]
            parts.append(f"SELECT la, tick, '{direction}' AS direction, '{c}' AS structure, {search} AS search, updates * {steps[c][1]} AS upkeep, {search} * {ws}::double + updates * {steps[c][1]} * {wu}::double AS c FROM {per} LEFT JOIN {chain} USING (la, tick)")
    pairs = ", ".join(f"('{p}')" for p in cost.PUBLISHED_PAIRS)
    return f"""z AS (SELECT {scaled} FROM events),
r AS (SELECT event_id AS id, event_id * {workloads.KEY_FACTOR} % {workloads.KEY_MODULUS} AS key, win_a, win_b, unnest([{', '.join(map(str, rates))}]) AS la FROM events, z),
q AS (SELECT *, id + 1 AS seq, CASE WHEN id < win_a THEN 'A' WHEN id < win_a + win_b THEN 'B' WHEN id * 7919 % {UNIT} < la THEN 'A' ELSE 'B' END AS side, CASE WHEN id >= win_a + win_b THEN (id - win_a - win_b) // {UNIT} END AS tick FROM r),
s AS MATERIALIZED (SELECT *, cast(sum((side = 'A')::int) OVER o AS bigint) AS na, cast(sum((side = 'B')::int) OVER o AS bigint) AS nb FROM q WINDOW o AS (PARTITION BY la ORDER BY seq ROWS UNBOUNDED PRECEDING)),
x AS MATERIALIZED ({' UNION ALL '.join(parts)}),
m AS (SELECT la, tick, pair, sum(c) AS cost FROM x, (VALUES {pairs}) p(pair) WHERE structure = CASE direction WHEN 'BA' THEN pair[1] ELSE pair[2] END GROUP BY 1, 2, 3)"""


# cost a unit of eight pairs over A's share of a fixed total rate, equal windows
add(
    "measured_curve",
    lambda s, d: measured_costs(s, d, SHARES, 5000, 5000).groupBy("la", "pair").agg(F.round(F.avg("cost"), 6).alias("cost"), F.count(F.lit(1)).alias("units")),
    f"WITH {measured_sql(SHARES, 5000, 5000)} SELECT la, pair, round(avg(cost), 6) AS cost, count(*) AS units FROM m GROUP BY 1, 2",
)
add(
    "measured_winners",
    lambda s, d: measured_costs(s, d, SHARES, 5000, 5000).groupBy("la", "pair").agg(F.avg("cost").alias("cost")).groupBy("la").agg(F.min_by("pair", F.struct("cost", "pair")).alias("pair")),
    f"WITH {measured_sql(SHARES, 5000, 5000)}, g AS (SELECT la, pair, avg(cost) AS cost FROM m GROUP BY 1, 2) SELECT la, arg_min(pair, (cost, pair)) AS pair FROM g GROUP BY 1",
)


def workload_agreement(s, d) -> DataFrame:
    """Model against measured cost in the three workloads, at the windows that the stream's length allows."""
    out = []
    for name, la, lb, win_a, win_b in SCENARIOS:
        rows, a, b = _rows(s, d, (int(la),), win_a, win_b)
        measured = workloads.pair_costs_by_tick(workloads.touches_by_tick(rows, a, b)).groupBy("pair").agg(F.avg("cost").alias("cost"))
        params = s.createDataFrame([(name, la, lb, a, b, 10, 100)], "scenario string, la double, lb double, win_a int, win_b int, bucket_size int, node_size int")
        out.append(replay.agreement(cost.pair_costs(params), measured, "cost").withColumn("scenario", F.lit(name)))
    return union(out)


def _agreement_sql() -> str:
    parts = []
    for name, la, lb, win_a, win_b in SCENARIOS:
        params = f"params AS (SELECT '{name}' AS scenario, {la}::double AS la, {lb}::double AS lb, win_a, win_b, 10 AS bucket_size, 100 AS node_size FROM z)"
        ctes = f"{measured_sql((int(la),), win_a, win_b)}, {costs_sql(params)}"
        parts.append(
            f"SELECT * FROM (WITH {ctes}, j AS (SELECT pair, c.cost AS m, g.cost AS s FROM (SELECT pair, avg(cost) AS cost FROM m GROUP BY 1) g JOIN costs c USING (pair)), "
            "k AS (SELECT *, row_number() OVER (ORDER BY m, pair) AS rm, row_number() OVER (ORDER BY s, pair) AS rs FROM j) "
            "SELECT (SELECT round(avg(sign((x.m - y.m) * (x.s - y.s))), 6) FROM j x JOIN j y ON x.pair < y.pair) AS kendall, round(corr(rm, rs), 6) AS spearman, "
            f"arg_min(pair, (m, pair)) AS model_winner, arg_min(pair, (s, pair)) AS measured_winner, round(avg(abs(m / s - 1)), 6) AS relative_error, arg_min(pair, (m, pair)) = arg_min(pair, (s, pair)) AS same_winner, '{name}' AS scenario FROM k)"
        )
    return " UNION ALL ".join(parts)


for _name, _la, _, _a, _b in SCENARIOS:
    _case = ((int(_la),), _a, _b)
    add(
        f"workload_{_name}_costs",
        lambda s, d, c=_case: workloads.cumulative(measured_costs(s, d, *c), UNIT).select("pair", "tuples", F.round("cost", 6).alias("cost")),
        f"WITH {measured_sql(*_case)} SELECT pair, (tick + 1) * {UNIT} AS tuples, round(sum(cost) OVER (PARTITION BY pair ORDER BY tick), 6) AS cost FROM m",
    )
    add(
        f"workload_{_name}_touches",
        lambda s, d, c=_case: workloads.touches_by_tick(*_rows(s, d, *c)).groupBy("direction", "structure").agg(F.round(F.sum("search"), 3).alias("search"), F.round(F.sum("update"), 3).alias("update")),
        f"WITH {measured_sql(*_case)} SELECT direction, structure, round(sum(search), 3) AS search, round(sum(upkeep), 3) AS update FROM x GROUP BY 1, 2",
    )
add("workload_agreement", workload_agreement, _agreement_sql())
