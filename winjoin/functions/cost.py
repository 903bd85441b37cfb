"""Unit-time cost of window joins: per direction, per structure, for all sixteen pairs.

A direction costs its probes' searches plus the probed window's upkeep (one insert and one expiry a tuple):
touched tuples times a weight. Formulas are SQL expressions over a params frame (la, lb, win_a, win_b,
bucket_size, node_size), joined with the four-row weights, so a million scenarios are one projection.
Logarithms are taken on integers by bit length and by comparing powers.
"""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

# Fitted weights of one search and one update touch for each structure
PUBLISHED_WEIGHTS = {"N": (3e-4, 1e-4), "H": (5.5e-4, 7.8e-4), "B": (2.6e-4, 2.6e-4), "T": (2.6e-4, 2.7e-4)}
PUBLISHED_PAIRS = ("HH", "TT", "HT", "TH", "HN", "NH", "TN", "NT")
#: Published memory of structures relative to the T-tree, at bucket 10 and tree order 50; the buffer, for which no
#: figure is published, holds its tuples and no index and counts as the T-tree here.
MEMORY = {"T": 1.0, "H": 1.05, "B": 1.10, "N": 1.0}


def ceil_log2(x: str) -> str:
    return f"(CASE WHEN {x} <= 1 THEN 0 ELSE length(bin(cast({x} - 1 AS bigint))) END)"


def nodes(w: str, n: str = "node_size") -> str:
    """Nodes of n tuples that hold w."""
    return f"cast(floor(({w} + {n} - 1) / {n}) AS bigint)"


def tree_levels(w: str, n: str = "node_size") -> str:
    """Levels of a B+tree with fan-out n + 1 over leaves of n tuples."""
    m = nodes(w, n)
    steps = " ".join(f"WHEN {m} <= {'*'.join([f'cast({n} + 1 AS double)'] * k)} THEN {k + 1}" for k in range(1, 7))
    return f"(CASE WHEN {m} <= 1 THEN 1 {steps} ELSE 8 END)"


def search_touches(code: str, w: str) -> str:
    if code == "N":
        return f"cast({w} AS double)"
    if code == "H":
        return f"cast(least({w}, bucket_size) AS double)"
    if code == "B":
        return f"cast({tree_levels(w)} * {ceil_log2('node_size')} AS double)"
    return f"(1.5 * greatest({ceil_log2(nodes(w))} - 1, 0) + {ceil_log2('node_size')})"


def update_touches(code: str, w: str, variant: str = "grouped", ordered_chain: bool = True) -> str:
    """Touches of one insert plus one expiry."""
    if code == "N":
        return "2.0"
    if code == "H":
        return "2.0" if ordered_chain else f"(1.0 + {search_touches('H', w)})"
    if code == "T" and variant == "printed":
        return f"(3.0 * greatest({ceil_log2(nodes(w))} - 1, 0) + {ceil_log2('node_size')})"
    return f"(2.0 * {search_touches(code, w)})"


def _by_code(column: str, make) -> str:
    return f"CASE {column} " + " ".join(f"WHEN '{c}' THEN {make(c)}" for c in "NHBT") + " END"


def direction_sql(probe: str, w: str, update: str, code: str, s: str, u: str, variant: str = "grouped", ordered_chain: bool = True) -> str:
    """Cost of one direction: probe rate, window size, update rate and the structure's column names."""
    return f"({probe} * ({_by_code(code, lambda c: search_touches(c, w))}) * {s} + {update} * ({_by_code(code, lambda c: update_touches(c, w, variant, ordered_chain))}) * {u})"


def unit_cost(rates: tuple[float, float, float], probe: float, insert: float, expire: float) -> float:
    """Generic cost: arrivals of the probing side, inserts and expiries of the probed window, times their unit costs."""
    return rates[0] * probe + rates[1] * insert + rates[2] * expire


def weights_frame(spark: SparkSession, weights: dict[str, tuple[float, float]] = PUBLISHED_WEIGHTS) -> DataFrame:
    return spark.createDataFrame([(c, s, u) for c, (s, u) in weights.items()], "code string, w_search double, w_update double")


def pair_costs(params: DataFrame, structures: tuple[str, ...] = ("N", "H", "B", "T"), weights: dict = PUBLISHED_WEIGHTS, variant: str = "grouped", ordered_chain: bool = True) -> DataFrame:
    """params with pair, its two directions' cost and their sum. First letter: window A's structure."""
    w = weights_frame(params.sparkSession, {c: weights[c] for c in structures})
    a = F.broadcast(w.select(F.col("code").alias("code_a"), F.col("w_search").alias("sa"), F.col("w_update").alias("ua")))
    b = F.broadcast(w.select(F.col("code").alias("code_b"), F.col("w_search").alias("sb"), F.col("w_update").alias("ub")))
    both = params.join(a).join(b)  # four constant rows on either side
    cost_ab = direction_sql("la", "win_b", "lb", "code_b", "sb", "ub", variant, ordered_chain)
    cost_ba = direction_sql("lb", "win_a", "la", "code_a", "sa", "ua", variant, ordered_chain)
    return both.withColumn("pair", F.concat("code_a", "code_b")).withColumn("cost_ab", F.expr(cost_ab)).withColumn("cost_ba", F.expr(cost_ba)).withColumn("cost", F.expr("cost_ab + cost_ba")).drop("sa", "ua", "sb", "ub", "code_a", "code_b")


def rank_pairs(params: DataFrame, **options) -> DataFrame:
    w = Window.partitionBy("scenario").orderBy("cost", "pair")
    return pair_costs(params, **options).withColumn("rnk", F.row_number().over(w))


def crossover(first: str, second: str, win_a: int, win_b: int, bucket_size: int = 10, node_size: int = 100, weights: dict = PUBLISHED_WEIGHTS, variant: str = "grouped") -> float:
    """la/lb at which two pairs that differ in one letter cost the same; nan if they never do."""
    if (first[0] != second[0]) + (first[1] != second[1]) != 1:
        raise ValueError("pairs must differ in exactly one letter")
    on_b = first[1] != second[1]
    x, y, w = (first[1], second[1], win_b) if on_b else (first[0], second[0], win_a)
    values = {}
    for c in (x, y):
        s, u = weights[c]
        values[c] = (s * touches(c, w, bucket_size, node_size)[0], u * touches(c, w, bucket_size, node_size, variant)[1])
    down = values[x][0] - values[y][0]
    if not down:
        return float("nan")
    ratio = (values[y][1] - values[x][1]) / down  # probing rate over updating rate
    return ratio if on_b else 1 / ratio


def touches(code: str, w: int, bucket_size: int = 10, node_size: int = 100, variant: str = "grouped") -> tuple[float, float]:
    """Search and update touches in plain numbers, for drivers and UDFs."""
    log2 = lambda n: max(0, (int(n) - 1).bit_length())
    m = -(-w // node_size)
    if code == "N":
        return float(w), 2.0
    if code == "H":
        return float(min(w, bucket_size)), 2.0
    if code == "B":
        levels, top = 1, 1
        while top < m:
            levels, top = levels + 1, top * (node_size + 1)
        return float(levels * log2(node_size)), 2.0 * levels * log2(node_size)
    down, cmp = 1.5 * max(log2(m) - 1, 0), log2(node_size)
    return down + cmp, 2 * down + (cmp if variant == "printed" else 2 * cmp)


#: Winners in order of A's rate share and the neighbours that meet at each crossover.
MEETINGS = (("TN", "TH"), ("TH", "HH"), ("HH", "HT"), ("HT", "NT"))


def crossovers(win_a: int, win_b: int, bucket_size: int = 10, node_size: int = 100) -> list[tuple[str, str, float]]:
    return [(p, q, crossover(p, q, win_a, win_b, bucket_size, node_size)) for p, q in MEETINGS]


def cost_curve(spark: SparkSession, win_a: int, win_b: int, total: float = 1000.0, steps: int = 999, bucket_size: int = 10, node_size: int = 100, **options) -> DataFrame:
    """Cost of the pairs over A's share of a fixed total rate."""
    grid = spark.range(1, steps + 1).select(
        F.col("id").cast("string").alias("scenario"), F.col("id").alias("step"), (F.col("id") * (total / (steps + 1))).alias("la"), (F.lit(total) - F.col("id") * (total / (steps + 1))).alias("lb"),
        F.lit(win_a).alias("win_a"), F.lit(win_b).alias("win_b"), F.lit(bucket_size).alias("bucket_size"), F.lit(node_size).alias("node_size"),
    )
    return pair_costs(grid, **options)


def winning_ranges(curve: DataFrame) -> DataFrame:
    """Runs of steps with one cheapest pair."""
    best = curve.groupBy("step").agg(F.min_by("pair", F.struct("cost", "pair")).alias("pair"))
    order = Window.orderBy("step")  # one row a step of the grid
    marked = best.withColumn("new", F.coalesce((F.lag("pair").over(order) != F.col("pair")).cast("int"), F.lit(1))).withColumn("run", F.sum("new").over(order))
    return marked.groupBy("run", "pair").agg(F.min("step").alias("from_step"), F.max("step").alias("to_step"))


def asymmetry_gain(params: DataFrame, pairs: tuple[str, ...] | None = PUBLISHED_PAIRS) -> DataFrame:
    """Best symmetric over best of all, minus one; and the saving form."""
    c = pair_costs(params)
    c = c.where(F.col("pair").isin(*pairs)) if pairs else c
    sym = F.substring("pair", 1, 1) == F.substring("pair", 2, 1)
    out = c.groupBy("scenario").agg(F.min(F.when(sym, F.col("cost"))).alias("sym"), F.min("cost").alias("best"))
    return out.select("scenario", F.round(F.col("sym") / F.col("best") - 1, 6).alias("gain"), F.round(1 - F.col("best") / F.col("sym"), 6).alias("saving"))


def search_update_ratio(params: DataFrame) -> DataFrame:
    """Probes over updates of each direction; about one is a workload without skew."""
    return params.select("scenario", F.round(F.col("la") / (2 * F.col("lb")), 6).alias("ab"), F.round(F.col("lb") / (2 * F.col("la")), 6).alias("ba"))


def fit_weight(loads: pd.Series, seconds: pd.Series) -> float:
    """Least squares through the origin."""
    return float((loads * seconds).sum() / max((loads * loads).sum(), 1e-30))


def saturation_rate(code: str, w: int, probe_share: float, capacity: float = 1.0, weights: dict = PUBLISHED_WEIGHTS, bucket_size: int = 10, node_size: int = 100) -> float:
    """Total rate at which one direction's cost in a unit of time reaches the capacity."""
    search, update = touches(code, w, bucket_size, node_size)
    s, u = weights[code]
    return capacity / (probe_share * search * s + (1 - probe_share) * update * u)


def is_feasible(la: float, lb: float, mu: float) -> bool:
    """Whether the service rate keeps up with both streams."""
    return la + lb < mu


def memory_units(code: str, w: float) -> float:
    return MEMORY[code] * w


def fit_quality(loads: pd.Series, seconds: pd.Series) -> float:
    """Share of the variance of seconds that the line through the origin explains."""
    left = ((seconds - fit_weight(loads, seconds) * loads) ** 2).sum()
    return float(1 - left / max(((seconds - seconds.mean()) ** 2).sum(), 1e-30))
