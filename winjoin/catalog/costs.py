"""Cost model."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from ..functions import cost
from ..operators import arrival, join
from ..spec import PhysicalWindow
from ..streaming import joins as live
from .base import add, events, events_sql, inside_sql
from .windows import W1

SCENARIOS = [("a", 2.0, 998.0, 9500, 500), ("b", 800.0, 200.0, 7000, 3000), ("c", 550.0, 450.0, 4000, 6000)]
_PARAMS = "scenario string, la double, lb double, win_a int, win_b int, bucket_size int, node_size int"


def params(spark: SparkSession, rows=SCENARIOS, bucket: int = 10, node: int = 100) -> DataFrame:
    return spark.createDataFrame([(*r, bucket, node) for r in rows], _PARAMS)


def params_sql(rows=SCENARIOS, bucket: int = 10, node: int = 100) -> str:
    return "params(scenario, la, lb, win_a, win_b, bucket_size, node_size) AS (VALUES " + ", ".join(f"('{r[0]}', {r[1]}::double, {r[2]}::double, {r[3]}, {r[4]}, {bucket}, {node})" for r in rows) + ")"


def _levels_sql(w: str) -> str:
    return f"(1 + (SELECT count(*) FROM range(0, 8) p(i) WHERE power(node_size + 1, i) < ceil({w} / node_size)))"


def _steps_sql(w: str) -> dict[str, tuple[str, str]]:
    """Search and update touches written out again for the oracle."""
    cmp = "ceil(log2(node_size))"
    down = f"1.5 * greatest(ceil(log2(ceil({w} / node_size))) - 1, 0)"
    b = f"{_levels_sql(w)} * {cmp}"
    return {"N": (w, "2"), "H": (f"least({w}, bucket_size)", "2"), "B": (b, f"2 * {b}"), "T": (f"({down} + {cmp})", f"2 * ({down} + {cmp})")}


def costs_sql(with_params: str, structures="NHBT") -> str:
    """CTEs up to costs(scenario, ..., pair, cost)."""
    side = lambda w, probe, update: " UNION ALL ".join(f"SELECT *, '{c}' AS code, {probe} * {_steps_sql(w)[c][0]} * {cost.PUBLISHED_WEIGHTS[c][0]}::double + {update} * {_steps_sql(w)[c][1]} * {cost.PUBLISHED_WEIGHTS[c][1]}::double AS c FROM params" for c in structures)
    return f"{with_params}, ab AS ({side('win_b', 'la', 'lb')}), ba AS ({side('win_a', 'lb', 'la')}), costs AS (SELECT ba.*, ba.code || ab.code AS pair, ab.c + ba.c AS cost FROM ba JOIN ab USING (scenario))"


_EIGHT = "('" + "', '".join(cost.PUBLISHED_PAIRS) + "')"
_COST = f"WITH {costs_sql(params_sql())}"
add("cost_table3", lambda s, d: cost.pair_costs(params(s), ("N", "H", "T")).where(F.col("pair").isin(*cost.PUBLISHED_PAIRS)).select("scenario", "pair", F.round("cost", 2).alias("cost")), _COST + f" SELECT scenario, pair, round(cost, 2) AS cost FROM costs WHERE pair IN {_EIGHT}")
add("cost_all_pairs", lambda s, d: cost.pair_costs(params(s)).select("scenario", "pair", F.round("cost", 6).alias("cost")), _COST + " SELECT scenario, pair, round(cost, 6) AS cost FROM costs")
add("cost_rank", lambda s, d: cost.rank_pairs(params(s)).select("scenario", "pair", "rnk"), _COST + " SELECT scenario, pair, cast(row_number() OVER (PARTITION BY scenario ORDER BY cost, pair) AS integer) AS rnk FROM costs")
add("asymmetry_gain", lambda s, d: cost.asymmetry_gain(params(s)), _COST + f", g AS (SELECT scenario, min(cost) FILTER (pair[1] = pair[2]) AS sym, min(cost) AS best FROM costs WHERE pair IN {_EIGHT} GROUP BY 1) SELECT scenario, round(sym / best - 1, 6) AS gain, round(1 - best / sym, 6) AS saving FROM g")
add("search_update_ratio", lambda s, d: cost.search_update_ratio(params(s)), f"WITH {params_sql()} SELECT scenario, round(la / (2 * lb), 6) AS ab, round(lb / (2 * la), 6) AS ba FROM params")


def _grid_sql(win_a: int, win_b: int, bucket: int = 10, node: int = 100) -> str:
    return f"params AS (SELECT cast(i AS varchar) AS scenario, i AS step, i * 1.0::double AS la, 1000.0::double - i AS lb, {win_a} AS win_a, {win_b} AS win_b, {bucket} AS bucket_size, {node} AS node_size FROM range(1, 1000) r(i))"


_RUNS = ", best AS (SELECT step, arg_min(pair, (cost, pair)) AS pair FROM {0} GROUP BY step), m AS (SELECT *, coalesce((lag(pair) OVER (ORDER BY step) <> pair)::int, 1) AS new FROM best), r AS (SELECT *, cast(sum(new) OVER (ORDER BY step) AS bigint) AS run FROM m) SELECT run, pair, min(step) AS from_step, max(step) AS to_step FROM r GROUP BY run, pair"
_EIGHT_COSTS = f", eight AS (SELECT * FROM costs WHERE pair IN {_EIGHT})"


def _eight(curve: DataFrame) -> DataFrame:
    return curve.where(F.col("pair").isin(*cost.PUBLISHED_PAIRS))


add("cost_curve", lambda s, d: cost.cost_curve(s, 5000, 5000).select("step", "pair", F.round("cost", 5).alias("cost")), f"WITH {costs_sql(_grid_sql(5000, 5000))} SELECT step, pair, round(cost, 5) AS cost FROM costs")
add("winning_ranges", lambda s, d: cost.winning_ranges(_eight(cost.cost_curve(s, 5000, 5000))), f"WITH {costs_sql(_grid_sql(5000, 5000))}{_EIGHT_COSTS}" + _RUNS.format("eight"))
add("winning_ranges_bucket2", lambda s, d: cost.winning_ranges(_eight(cost.cost_curve(s, 5000, 5000, bucket_size=2))), f"WITH {costs_sql(_grid_sql(5000, 5000, 2))}{_EIGHT_COSTS}" + _RUNS.format("eight"))
add("winning_ranges_all", lambda s, d: cost.winning_ranges(cost.cost_curve(s, 5000, 5000)), f"WITH {costs_sql(_grid_sql(5000, 5000))}" + _RUNS.format("costs"))


BUCKETS, NODES = (2, 5, 10, 20, 50, 100), (10, 25, 50, 100, 200, 400)


def _sweep(what: str):
    def make(s, d):
        rows = [(f"{r[0]}{v}", *r[1:], v if what == "bucket" else 10, v if what == "node" else 100) for r in SCENARIOS for v in (BUCKETS if what == "bucket" else NODES)]
        return cost.rank_pairs(s.createDataFrame(rows, _PARAMS)).where("rnk = 1").select("scenario", "pair", F.round("cost", 6).alias("cost"))

    return make


def _sweep_sql(what: str) -> str:
    values = ", ".join(f"('{r[0]}{v}', {r[1]}::double, {r[2]}::double, {r[3]}, {r[4]}, {v if what == 'bucket' else 10}, {v if what == 'node' else 100})" for r in SCENARIOS for v in (BUCKETS if what == "bucket" else NODES))
    return f"WITH {costs_sql(f'params(scenario, la, lb, win_a, win_b, bucket_size, node_size) AS (VALUES {values})')} SELECT scenario, arg_min(pair, (cost, pair)) AS pair, round(min(cost), 6) AS cost FROM costs GROUP BY scenario"


add("bucket_sweep", _sweep("bucket"), _sweep_sql("bucket"))
add("node_sweep", _sweep("node"), _sweep_sql("node"))
add("tree_gap", lambda s, d: cost.pair_costs(params(s)).groupBy("scenario").agg(*[F.round(F.max(F.when(F.col("pair") == p, F.col("cost"))), 6).alias(p.lower()) for p in ("BB", "TT", "HH")]), _COST + " SELECT scenario, round(max(cost) FILTER (pair = 'BB'), 6) AS bb, round(max(cost) FILTER (pair = 'TT'), 6) AS tt, round(max(cost) FILTER (pair = 'HH'), 6) AS hh FROM costs GROUP BY scenario")
WINDOWS = ((5000, 5000), (9500, 500), (7000, 3000), (500, 9500))


def _crossover_rows(s, d):
    return s.createDataFrame([(a, b, p, q, round(r, 6)) for a, b in WINDOWS for p, q, r in cost.crossovers(a, b)], "win_a int, win_b int, first string, second string, ratio double")


def _crossover_sql() -> str:
    n = lambda c, w, k: f"(({_steps_sql(w)[c][k]}) * {cost.PUBLISHED_WEIGHTS[c][k]}::double)"
    parts = []
    for p, q in cost.MEETINGS:
        on_b = p[1] != q[1]
        x, y, w = (p[1], q[1], "win_b") if on_b else (p[0], q[0], "win_a")
        ratio = f"({n(y, w, 1)} - {n(x, w, 1)}) / ({n(x, w, 0)} - {n(y, w, 0)})"
        parts.append(f"SELECT win_a, win_b, '{p}' AS first, '{q}' AS second, round({ratio if on_b else f'1 / ({ratio})'}, 6) AS ratio FROM params")
    return "WITH params(win_a, win_b, bucket_size, node_size) AS (VALUES " + ", ".join(f"({a}, {b}, 10, 100)" for a, b in WINDOWS) + ") " + " UNION ALL ".join(parts)


add("crossovers", _crossover_rows, _crossover_sql())
add("crossover_shift", lambda s, d: _crossover_rows(s, d).groupBy("first", "second").agg(F.round(F.max(F.when(F.col("win_a") == 9500, F.col("ratio"))) / F.max(F.when((F.col("win_a") == 5000), F.col("ratio"))), 4).alias("shift")), f"WITH c AS ({_crossover_sql()}) SELECT first, second, round(max(ratio) FILTER (win_a = 9500) / max(ratio) FILTER (win_a = 5000), 4) AS shift FROM c GROUP BY 1, 2")
FEASIBLE = [("slack", 10.0, 10.0, 100.0), ("edge", 50.0, 50.0, 100.0), ("short", 800.0, 200.0, 100.0)]
add(
    "feasibility",
    lambda s, d: s.createDataFrame([(n, cost.is_feasible(*r)) for n, *r in FEASIBLE], "scenario string, feasible boolean"),
    "SELECT scenario, la + lb < mu AS feasible FROM (VALUES " + ", ".join(f"('{n}', {a}, {b}, {m})" for n, a, b, m in FEASIBLE) + ") t(scenario, la, lb, mu)",
)
SHARES = (0.01, 0.2, 0.5, 0.8, 0.99)
add(
    "saturation_rate",
    lambda s, d: s.createDataFrame([(c, x, round(cost.saturation_rate(c, 5000, x, 60.0), 6)) for c in "NHBT" for x in SHARES], "structure string, probe_share double, rate double"),
    "WITH params(win, bucket_size, node_size) AS (VALUES (5000, 10, 100)), x AS (SELECT unnest([" + ", ".join(f"{x}::double" for x in SHARES) + "]) AS probe_share) "
    + " UNION ALL ".join(f"SELECT '{c}' AS structure, probe_share, round(60.0::double / (probe_share * {_steps_sql('win')[c][0]} * {cost.PUBLISHED_WEIGHTS[c][0]}::double + (1 - probe_share) * {_steps_sql('win')[c][1]} * {cost.PUBLISHED_WEIGHTS[c][1]}::double), 6) AS rate FROM params, x" for c in "NHBT"),
)
UNIT_COSTS = [("nested", 800.0, 200.0, 2.1, 1e-4, 1e-4), ("hash", 800.0, 200.0, 5.5e-3, 7.8e-4, 7.8e-4)]
add(
    "unit_cost",
    lambda s, d: s.createDataFrame([(n, round(cost.unit_cost((a, b, b), p, i, e), 6)) for n, a, b, p, i, e in UNIT_COSTS], "scenario string, cost double"),
    "SELECT scenario, round(la * p + lb * i + lb * e, 6) AS cost FROM (VALUES " + ", ".join("('" + r[0] + "', " + ", ".join(f"{v}::double" for v in r[1:]) + ")" for r in UNIT_COSTS) + ") t(scenario, la, lb, p, i, e)",
)

# touches measured on the stream: what a probe or an upkeep visits, by structure
_BUCKETS = 50


def touches(s, d, code: str) -> DataFrame:
    st = events(s, d)
    live = F.least(F.lit(200), F.col("nb"))
    a, b = st.where("side = 'A'"), st.where("side = 'B'")
    if code == "N":
        probe, update = a.select(live.cast("double").alias("x")), b.select(F.lit(2.0).alias("x"))
    elif code in ("H", "h"):
        bucketed = st.withColumn("key", F.pmod("key", F.lit(_BUCKETS)))
        probe = join.one_way(bucketed, "A", PhysicalWindow(500, 200)).select(F.lit(1.0).alias("x"))
        update = b.select(F.lit(2.0).alias("x"))
        if code == "h":  # no chain: an expiry scans its bucket, the oldest tuple included
            same = join.one_way(bucketed.where("side = 'B'").unionByName(bucketed.where("side = 'B'").withColumn("side", F.lit("A"))).withColumn("na", F.col("nb")), "A", PhysicalWindow(200, 200))
            update = b.select(F.lit(2.0).alias("x")).unionByName(same.select(F.lit(1.0).alias("x")))
    else:
        sized = {"B": f"{cost.tree_levels('w', '10')} * 4.0", "T": f"1.5 * greatest({cost.ceil_log2(cost.nodes('w', '10'))} - 1, 0) + 4.0"}[code]
        probe = a.withColumn("w", live).select(F.expr(sized).cast("double").alias("x"))
        update = b.withColumn("w", live).select(F.expr(f"2.0 * ({sized})").cast("double").alias("x"))
    return probe.agg(F.lit("probe").alias("op"), F.round(F.sum("x"), 3).alias("touched")).unionByName(update.agg(F.lit("update").alias("op"), F.round(F.sum("x"), 3).alias("touched")))


def _touch_sql(probe: str, update: str) -> str:
    return f"WITH {events_sql()} SELECT 'probe' AS op, round({probe}, 3) AS touched UNION ALL SELECT 'update', round({update}, 3)"


_M = "ceil(least(200, nb) / 10)"
_LV = f"(1 + CASE WHEN {_M} <= 1 THEN 0 WHEN {_M} <= 11 THEN 1 ELSE 2 END) * 4.0"
_TT = f"(1.5 * greatest(ceil(log2({_M})) - 1, 0) + 4.0)"
_BUCKET = f"(SELECT count(*) FROM a JOIN b ON a.key % {_BUCKETS} = b.key % {_BUCKETS} AND {inside_sql(W1, 'AB')})::double"
add("touches_nlj", lambda s, d: touches(s, d, "N"), _touch_sql("(SELECT sum(least(200, nb)) FROM a)::double", "(SELECT 2.0 * count(*) FROM b)::double"))
add("touches_hash", lambda s, d: touches(s, d, "H"), _touch_sql(_BUCKET, "(SELECT 2.0 * count(*) FROM b)::double"))
add("touches_hash_naive_expiry", lambda s, d: touches(s, d, "h"), _touch_sql(_BUCKET, f"((SELECT 2 * count(*) FROM b) + (SELECT count(*) FROM b JOIN b o ON b.key % {_BUCKETS} = o.key % {_BUCKETS} AND o.nb < b.nb AND o.nb > b.nb - 200))::double"))
add("touches_btree", lambda s, d: touches(s, d, "B"), _touch_sql(f"(SELECT sum({_LV}) FROM a)::double", f"(SELECT sum(2 * {_LV}) FROM b)::double"))
add("touches_ttree", lambda s, d: touches(s, d, "T"), _touch_sql(f"(SELECT sum({_TT}) FROM a)::double", f"(SELECT sum(2 * {_TT}) FROM b)::double"))
