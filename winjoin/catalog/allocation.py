"""Splits of scarce resources."""

from __future__ import annotations

from collections.abc import Callable
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import rates
from ..operators import join, shed
from ..plans import allocate, planner
from ..spec import PhysicalWindow, Workload
from .base import add, inside_sql, pairs_sql, slots, slots_sql, union
from .costs import SCENARIOS, _COST

QUADRANTS = [("none", 10.0, 10.0, 100.0, 100.0, 100.0, 1000), ("cpu", 800.0, 200.0, 100.0, 200.0, 100.0, 1000), ("memory", 10.0, 50.0, 1000.0, 1000.0, 100.0, 1000), ("both", 50.0, 50.0, 100.0, 100.0, 10.0, 100)]
_VALUES = lambda rows: ", ".join("(" + ", ".join(f"'{v}'" if isinstance(v, str) else f"{v}::double" for v in r) + ")" for r in rows)
add("classify_quadrant", lambda s, d: s.createDataFrame([(n, allocate.classify(*r)) for n, *r in QUADRANTS], "scenario string, quadrant string"), f"SELECT scenario, CASE WHEN la + lb > mu AND a + b > mem THEN 'both' WHEN la + lb > mu THEN 'cpu' WHEN a + b > mem THEN 'memory' ELSE 'none' END AS quadrant FROM (VALUES {_VALUES(QUADRANTS)}) t(scenario, la, lb, a, b, mu, mem)")


def cpu_alloc(s, d) -> DataFrame:
    rows = [(n, *allocate.cpu_split(n, 800, 200, 100, 200, 100)) for n in allocate.CPU_STRATEGIES] + [("optimal", *allocate.cpu_optimal(800, 200, 100, 200, 100))]
    return s.createDataFrame([(n, round(float(a), 6), round(float(b), 6), round(0.01 * (a * 200 + b * 100), 6)) for n, a, b in rows], "strategy string, eff_la double, eff_lb double, output_rate double")


add("cpu_alloc_five", cpu_alloc, "WITH x(strategy, a) AS (VALUES ('MaxA', 100.0::double), ('MaxB', 0.0), ('rates', 100 * 800 / 1000.0), ('windows', 100 * 100 / 300::double), ('equal', 50.0), ('optimal', 100.0)) SELECT strategy, round(a, 6) AS eff_la, round(100 - a, 6) AS eff_lb, round(0.01 * (a * 200 + (100 - a) * 100), 6) AS output_rate FROM x")
add("cpu_alloc_floor", lambda s, d: s.createDataFrame([(f, *(float(v) for v in allocate.cpu_optimal(800, 800, 500, 1000, 100, f, f))) for f in (0.0, 10.0)], "floor double, eff_la double, eff_lb double").withColumn("per_sigma", F.expr("eff_la * 1000 + eff_lb * 500")), "SELECT f AS floor, 100 - f AS eff_la, f AS eff_lb, (100 - f) * 1000 + f * 500 AS per_sigma FROM (VALUES (0.0::double), (10.0)) t(f)")


def mem_alloc(s, d) -> DataFrame:
    rows = [(n, *allocate.mem_split(n, 10, 50, 1000)) for n in allocate.MEM_STRATEGIES] + [("optimal", *allocate.mem_optimal(10, 50, 1000))]
    return s.createDataFrame([(n, round(float(a), 6), round(float(b), 6), round(0.005 * (10 * b + 50 * a), 6)) for n, a, b in rows], "strategy string, win_a double, win_b double, output_rate double")


add("mem_alloc_five", mem_alloc, "WITH x(strategy, a) AS (VALUES ('MaxA', 1000.0::double), ('MaxB', 0.0), ('rates', 1000 * 10 / 60::double), ('inverse', 1000 * 50 / 60::double), ('equal', 500.0), ('optimal', 1000.0)) SELECT strategy, round(a, 6) AS win_a, round(1000 - a, 6) AS win_b, round(0.005 * (10 * (1000 - a) + 50 * a), 6) AS output_rate FROM x")


def joint_alloc(s, d) -> DataFrame:
    rows = [(n, *allocate.joint_split(n, 50, 50, 10, 100)) for n in allocate.JOINT_STRATEGIES] + [("optimal", *allocate.joint_optimal(50, 50, 10, 100))]
    return s.createDataFrame([(n, round(0.01 * (a * wb + b * wa), 6)) for n, a, b, wa, wb in rows], "strategy string, output_rate double")


_JOINT_GRID = "x(strategy, share, a) AS (VALUES ('MaxA/Maxlb', 0.0::double, 100.0::double), ('MaxB/Maxla', 1.0, 0.0), ('MaxA/Maxla', 1.0, 100.0), ('MaxB/Maxlb', 0.0, 0.0), ('equal', 0.5, 50.0))"
_JOINT_RATE = "0.01 * 10 * (share * (100 - a) + (1 - share) * a)"
add(
    "joint_alloc_five",
    joint_alloc,
    f"WITH {_JOINT_GRID} SELECT strategy, round({_JOINT_RATE}, 6) AS output_rate FROM x UNION ALL "
    "SELECT 'optimal', round(max(0.01 * 10 * (i / 10 * (100 - j) + (1 - i / 10) * j)), 6) FROM range(0, 11) a(i), range(0, 101) b(j)",
)
add("joint_surface", lambda s, d: s.range(0, 11).select((F.col("id") / 10).alias("x")).join(s.range(0, 11).select((F.col("id") * 10.0).alias("win_a"))).select("x", "win_a", F.round(F.expr("0.01 * 10 * (x * (100 - win_a) + (1 - x) * win_a)"), 6).alias("output_rate")), "SELECT i / 10 AS x, j * 10.0::double AS win_a, round(0.1::double * (i / 10 * (100 - j * 10) + (1 - i / 10) * j * 10), 6) AS output_rate FROM range(0, 11) a(i), range(0, 11) b(j)")


def allocation_gain(s, d) -> DataFrame:
    """Best allocation over the equal split, less one, in the three experiments."""
    frames = [("cpu", cpu_alloc(s, d)), ("memory", mem_alloc(s, d)), ("both", joint_alloc(s, d))]
    best, equal = F.max("output_rate"), F.max(F.when(F.col("strategy") == "equal", F.col("output_rate")))
    return union([f.agg(F.lit(n).alias("case"), F.round(best / equal - 1, 6).alias("gain")) for n, f in frames])


add(
    "allocation_gain",
    allocation_gain,
    "SELECT 'cpu' AS case, round(max(0.01 * (i * 200 + (100 - i) * 100)) / max(0.01 * (i * 200 + (100 - i) * 100)) FILTER (i = 50) - 1, 6) AS gain FROM range(0, 101) a(i) UNION ALL "
    "SELECT 'memory', round(max(0.005 * (10 * (1000 - i) + 50 * i)) / max(0.005 * (10 * (1000 - i) + 50 * i)) FILTER (i = 500) - 1, 6) FROM range(0, 1001) a(i) UNION ALL "
    f"(WITH {_JOINT_GRID} SELECT 'both', round(max({_JOINT_RATE}) / max({_JOINT_RATE}) FILTER (strategy = 'equal') - 1, 6) FROM x)",
)


def _md5_keep(fraction: float, alias: str, salt: str = "") -> str:
    return f"('0x' || substr(md5('{salt}' || {alias}.id::varchar), 1, 8))::bigint < {int(fraction * (1 << 32))}"


def _measured(streams: Callable, sql_streams: str, unit: int, warm: int, cases: list[tuple[str, float, float, int, int]]):
    """cases: strategy, served share of A's and B's probes, window sizes. Pairs a full unit after warm-up for each."""

    def make(s, d):
        st, out = streams(s, d), []
        for name, fa, fb, wa, wb in cases:
            parts = []
            for probe, f, w in (("A", fa, wb), ("B", fb, wa)):
                if f > 0 and w > 0:
                    parts.append(join.one_way(st, probe, PhysicalWindow(max(wa, 1), max(wb, 1)), "H", probes=shed.kept(f)).select("p_seq"))
            found = union(parts) if parts else st.where("false").select(F.col("seq").alias("p_seq"))
            out.append(rates.measured_output(found, st, unit, warm).select(F.lit(name).alias("strategy"), "rate", "units"))
        return union(out)

    parts = []
    for name, fa, fb, wa, wb in cases:
        found = []
        for dr, f, w in (("AB", fa, wb), ("BA", fb, wa)):
            if f > 0 and w > 0:
                new = "a" if dr == "AB" else "b"
                found.append(f"SELECT {new}.seq AS p_seq FROM a JOIN b ON a.key = b.key AND {inside_sql(PhysicalWindow(max(wa, 1), max(wb, 1)), dr)} AND {_md5_keep(f, new)}")
        body = f"(SELECT count(*) FROM ({' UNION ALL '.join(found)}) WHERE (p_seq - 1) // {unit} >= {warm} AND (p_seq - 1) // {unit} < ticks)" if found else "0"
        parts.append(f"SELECT '{name}' AS strategy, round({body} / nullif(greatest(ticks - {warm}, 0), 0), 6) AS rate, greatest(ticks - {warm}, 0) AS units FROM t")
    return make, f"WITH {sql_streams}, t AS (SELECT coalesce(max(seq), 0) // {unit} AS ticks FROM s) " + " UNION ALL ".join(parts)


_cpu_cases = [(n, a / 800, b / 200, 100, 200) for n in allocate.CPU_STRATEGIES for a, b in [allocate.cpu_split(n, 800, 200, 100, 200, 100)]]
add("cpu_alloc_measured", *_measured(lambda s, d: slots(s, d, 1000, 800), slots_sql(1000, 800), 1000, 1, _cpu_cases))
_mem_cases = [(n, 1.0, 1.0, round(a), round(b)) for n in allocate.MEM_STRATEGIES for a, b in [allocate.mem_split(n, 10, 50, 1000)]]
add("mem_alloc_measured", *_measured(lambda s, d: slots(s, d, 60, 10, True), slots_sql(60, 10, True), 60, 110, _mem_cases))
_joint_cases = [(n, a / 50, b / 50, round(wa), round(wb)) for n in allocate.JOINT_STRATEGIES for a, b, wa, wb in [allocate.joint_split(n, 50, 50, 10, 100)]]
add("joint_alloc_measured", *_measured(lambda s, d: slots(s, d, 100, 50), slots_sql(100, 50), 100, 3, _joint_cases))

RUNS = [Workload(800, 200, 70, 30), Workload(800, 200, 100, 200, mu=100, mem=1000), Workload(800, 200, 100, 100, mu=2000, mem=100), Workload(800, 200, 100, 200, mu=100, mem=100)]


def run_plans(s, d) -> DataFrame:
    """The joins that the plans of four workloads describe, run on the event stream: pairs found and pairs estimated by direction."""
    stamped, out = slots(s, d, 1000, 800), []
    for n, load in enumerate(RUNS):
        p, pairs = planner.run_plan(stamped, load)
        found = pairs.groupBy("direction").agg(F.count(F.lit(1)).alias("found"), F.round(F.sum("weight"), 4).alias("estimate"))
        out.append(found.withColumn("n", F.lit(n)).withColumn("quadrant", F.lit(p.quadrant)))
    return union(out)


def _run_plans_sql() -> str:
    """Shares served and stored are written out by the allocation rules: (quadrant, A's probes, B's probes, window A, window B)."""
    rules = [("none", 1, 1, 1, 1), ("cpu", 100 / 800, 0, 1, 1), ("memory", 1, 1, 0, 1.0), ("both", 100 / 800, 0, 0, 100 / 200)]
    parts = []
    for n, (load, (quadrant, fa, fb, sa, sb)) in enumerate(zip(RUNS, rules, strict=True)):
        for dr, f, g in (("AB", fa, sb), ("BA", fb, sa)):
            if f > 0 and g > 0:
                new, old = ("a", "b") if dr == "AB" else ("b", "a")
                keep = "" if f == 1 else f" AND {_md5_keep(f, new)}"
                keep += "" if g == 1 else f" AND {_md5_keep(g, old, 'w')}"
                rows = f"SELECT 1 FROM a JOIN b ON a.key = b.key AND {inside_sql(PhysicalWindow(load.win_a, load.win_b), dr)}{keep}"
                parts.append(f"SELECT '{dr}' AS direction, count(*) AS found, round(count(*) * {1 / (f * g)}::double, 4) AS estimate, {n} AS n, '{quadrant}' AS quadrant FROM ({rows}) HAVING count(*) > 0")
    return f"WITH {slots_sql(1000, 800)} " + " UNION ALL ".join(parts)


add("run_plan", run_plans, _run_plans_sql())

PLANS = [Workload(800, 200, 7000, 3000), Workload(800, 200, 100, 200, mu=100, mem=1000), Workload(10, 50, 1000, 1000, mu=100, mem=1000), Workload(50, 50, 100, 100, mu=10, mem=100), Workload(2, 998, 9500, 500)]
_PLANNED = [("none", 800, 200, 7000, 3000), ("cpu", 100, 0, 100, 200), ("memory", 10, 50, 1000, 0), ("both", 10, 0, 0, 100), ("none", 2, 998, 9500, 500)]
add(
    "plan_end_to_end",
    lambda s, d: s.createDataFrame([(n, p.quadrant, *(float(v) for v in (p.eff_la, p.eff_lb, p.win_a, p.win_b)), round(p.output_rate, 6)) for n, w in enumerate(PLANS) for p in [planner.plan(w)]], "n int, quadrant string, eff_la double, eff_lb double, win_a double, win_b double, output_rate double"),
    "SELECT n, quadrant, a::double AS eff_la, b::double AS eff_lb, wa::double AS win_a, wb::double AS win_b, round(0.01::double * (a * wb + b * wa), 6) AS output_rate FROM (VALUES " + ", ".join(f"({n}, '{q}', {a}, {b}, {wa}, {wb})" for n, (q, a, b, wa, wb) in enumerate(_PLANNED)) + ") t(n, quadrant, a, b, wa, wb)",
)
add("plan_pairs", lambda s, d: s.createDataFrame([(r[0], planner.choose_pair(Workload(*r[1:]))[0], planner.choose_pair(Workload(*r[1:]), ("N", "H", "T"))[0]) for r in SCENARIOS], "scenario string, best_of_16 string, best_of_9 string"), _COST + " SELECT scenario, arg_min(pair, (cost, pair)) AS best_of_16, arg_min(pair, (cost, pair)) FILTER (NOT contains(pair, 'B')) AS best_of_9 FROM costs GROUP BY scenario")
