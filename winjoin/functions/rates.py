"""Arrival rates, selectivity and output rates of stamped frames."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def arrival_rates(ticked: DataFrame) -> DataFrame:
    """Average tuples of each side in a unit of time."""
    n = ticked.groupBy("tick", "side").count()
    return n.groupBy("side").agg(F.round(F.avg("count"), 6).alias("rate"), F.count(F.lit(1)).alias("ticks"))


def key_selectivity(stamped: DataFrame, window: int) -> DataFrame:
    """Distinct keys in each side's last `window` tuples at the end of the stream, and 1 / that."""
    number = F.when(F.col("side") == "A", F.col("na")).otherwise(F.col("nb"))
    live = stamped.withColumn("n", number)
    last = live.groupBy("side").agg(F.max("n").alias("last"))
    live = live.join(F.broadcast(last), "side").where(F.col("n") > F.col("last") - window)
    return live.groupBy("side").agg(F.countDistinct("key").alias("n_keys")).withColumn("sigma", F.round(1 / F.col("n_keys"), 9))


def distinct_in_window(stamped: DataFrame, side: str, window: int) -> DataFrame:
    """Average number of distinct keys in the sliding window: a tuple is new where its key's last arrival is outside."""
    number = "na" if side == "A" else "nb"
    own = stamped.where(F.col("side") == side)
    gap = F.lead(number).over(Window.partitionBy("key").orderBy(number)) - F.col(number)
    # a tuple represents its key for as many later places as its key stays away, the window at most
    return own.select(F.least(F.coalesce(gap, F.lit(window)), F.lit(window)).alias("g")).agg(F.round(F.sum("g") / F.count(F.lit(1)), 6).alias("avg_distinct"))


def output_rate(sigma: float, la: float, lb: float, win_a: float, win_b: float) -> float:
    """Result tuples a unit of time: each side's probes times the other window, times the join selectivity."""
    return sigma * (la * win_b + lb * win_a)


def measured_output(pairs: DataFrame, stamped: DataFrame, unit: int, warm_ticks: int) -> DataFrame:
    """Average pairs in a full unit of time after warm-up, by the later tuple's unit, and how many units that are.

    A stream that ends before its warm-up has no such unit: rate is null."""
    ticks = stamped.agg(F.expr(f"coalesce(max(seq), 0) div {unit}").alias("ticks"))
    counted = pairs.withColumn("tick", F.expr(f"(p_seq - 1) div {unit}")).join(F.broadcast(ticks), F.col("tick") < F.col("ticks"))
    n = counted.where(F.col("tick") >= warm_ticks).agg(F.count(F.lit(1)).alias("n"))
    units = F.greatest(F.col("ticks") - warm_ticks, F.lit(0))
    return n.join(ticks).select(F.round(F.col("n") / F.nullif(units, F.lit(0)), 6).alias("rate"), units.alias("units"))


def join_selectivity(stamped: DataFrame, n_a: int, n_b: int) -> DataFrame:
    """One row: 1 / distinct keys of each window, averaged over the sliding window, and the smaller of both."""
    a, b = (distinct_in_window(stamped, s, n).select((1 / F.col("avg_distinct")).alias(f"sigma_{s.lower()}")) for s, n in (("A", n_a), ("B", n_b)))
    return a.join(b).select(*[F.round(c, 9).alias(c) for c in ("sigma_a", "sigma_b")], F.round(F.least("sigma_a", "sigma_b"), 9).alias("sigma"))


def match_probability(stamped: DataFrame) -> DataFrame:
    """Chance that a tuple of A and one of B have equal keys: the two key frequencies joined."""
    n = stamped.groupBy("key").agg(F.sum((F.col("side") == "A").cast("long")).alias("a"), F.sum((F.col("side") == "B").cast("long")).alias("b"))
    return n.agg(F.round(F.sum(F.col("a") * F.col("b")) / (F.sum("a").cast("double") * F.sum("b")), 9).alias("probability"))
