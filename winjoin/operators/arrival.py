"""Arrival numbers, window contents and window flow.

A stamped frame adds seq (place in the merged order), na and nb (tuples of A and B accepted up to and
including the row). Arrival order is total: ties in time are broken by the other order columns.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..scratch import write_out
from ..spec import PhysicalWindow

ORDER = ("t", "id")


def _side(s: str):
    return (F.col("side") == s).cast("long")


def stamp(df: DataFrame, order: Sequence[str] = ORDER) -> DataFrame:
    """Numbers by one global window: for small frames, as one task orders them all."""
    w = Window.orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    return df.withColumn("seq", F.row_number().over(Window.orderBy(*order)).cast("long")).withColumn("na", F.sum(_side("A")).over(w)).withColumn("nb", F.sum(_side("B")).over(w))


def _tagged(df: DataFrame, order: Sequence[str], partitions: int | None) -> DataFrame:
    """Rows range-partitioned by the order with their partition's number, written out.

    Range bounds are sampled and a recomputation may move them, so what follows reads the written rows."""
    ranged = df.repartitionByRange(partitions, *order) if partitions else df.repartitionByRange(*order)
    return write_out(ranged.withColumn("part", F.spark_partition_id()), "ranged")


def stamp_distributed(df: DataFrame, order: Sequence[str] = ORDER, partitions: int | None = None) -> DataFrame:
    """The same numbers with range partitions ordered apart and shifted by the counts of those before them.

    The stamped rows are written once: a join reads them four times (two sides, two directions) and would
    else number them four times."""
    tagged = _tagged(df, order, partitions)
    counts = tagged.groupBy("part").agg(F.count(F.lit(1)).alias("n"), F.sum(_side("A")).alias("a"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a partition
    shifts = counts.select("part", *[F.coalesce(F.sum(c).over(before), F.lit(0)).alias(f"{c}0") for c in "na"])
    own = Window.partitionBy("part").orderBy(*order).rowsBetween(Window.unboundedPreceding, 0)
    out = tagged.join(F.broadcast(shifts), "part")
    out = out.withColumn("seq", F.count(F.lit(1)).over(own) + F.col("n0")).withColumn("na", F.sum(_side("A")).over(own) + F.col("a0"))
    return write_out(out.withColumn("nb", F.col("seq") - F.col("na")).drop("part", "n0", "a0"), "stamped")


def in_time(df: DataFrame, accepted: Sequence[str], lateness: int, time: str = "t", partitions: int | None = None) -> DataFrame:
    """Rows that a watermark admits: of those accepted earlier, none is more than `lateness` younger.

    accepted: columns of the acceptance order. The running maximum is taken inside range partitions and
    lifted by the maximum of the partitions before."""
    tagged = _tagged(df, accepted, partitions)
    tops = tagged.groupBy("part").agg(F.max(time).alias("top"))
    before = Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)  # one row a partition
    tops = tops.select("part", F.max("top").over(before).alias("top0"))
    own = Window.partitionBy("part").orderBy(*accepted).rowsBetween(Window.unboundedPreceding, -1)
    seen = F.greatest(F.max(time).over(own), F.col("top0"))
    out = tagged.join(F.broadcast(tops), "part").withColumn("newest", seen)
    return out.where(F.col("newest").isNull() | (F.col(time) >= F.col("newest") - lateness)).drop("part", "top0", "newest")


def stamp_generated(df: DataFrame, accepted: Sequence[str], lateness: int, order: Sequence[str] = ORDER) -> DataFrame:
    """Numbers by generation time: rows come in acceptance order, too late ones go, the rest is numbered by its clock."""
    return stamp_distributed(in_time(df, accepted, lateness, order[0]), order)


def with_tick(stamped: DataFrame, unit: int) -> DataFrame:
    """One unit of time is `unit` consecutive arrivals of the merged stream."""
    return stamped.withColumn("tick", F.expr(f"(seq - 1) div {unit}"))


def window_at(stamped: DataFrame, side: str, at_seq: int, n: int | None = None, t: int | None = None) -> DataFrame:
    """Live tuples of one side right after arrival at_seq: its last n tuples, or those of the last t microseconds."""
    seen = stamped.where((F.col("side") == side) & (F.col("seq") <= at_seq))
    if n is not None:
        return seen.orderBy(F.desc("seq")).limit(n)
    now = stamped.where(F.col("seq") == at_seq).select(F.col("t").alias("now"))
    return seen.join(F.broadcast(now), F.col("t") > F.col("now") - t).drop("now")


def window_flow_physical(stamped: DataFrame, unit: int, n_a: int, n_b: int) -> DataFrame:
    """Tuples inserted into and expired from each window in each unit; a full window expires one an insert."""
    number = F.when(F.col("side") == "A", F.col("na")).otherwise(F.col("nb"))
    size = F.when(F.col("side") == "A", n_a).otherwise(n_b)
    rows = with_tick(stamped, unit)
    return rows.groupBy("tick", "side").agg(F.count(F.lit(1)).alias("inserted"), F.sum((number > size).cast("long")).alias("expired"))


def window_flow_logical(stamped: DataFrame, unit_us: int, t_a: int, t_b: int) -> DataFrame:
    """Tuples inserted and expired by units of clock time."""
    life = F.when(F.col("side") == "A", t_a).otherwise(t_b)
    insert = stamped.select("side", F.expr(f"t div {unit_us}").alias("tick"), F.lit(1).alias("i"), F.lit(0).alias("e"))
    expire = stamped.withColumn("end", F.col("t") + life).select("side", F.expr(f"end div {unit_us}").alias("tick"), F.lit(0).alias("i"), F.lit(1).alias("e"))
    return insert.union(expire).groupBy("tick", "side").agg(F.sum("i").alias("inserted"), F.sum("e").alias("expired"))


def expiry_dispersion(stamped: DataFrame, unit_us: int) -> DataFrame:
    """Mean, variance and their ratio of arrivals (hence later expiries) by unit of clock time and side."""
    n = stamped.groupBy("side", F.expr(f"t div {unit_us}").alias("tick")).count()
    out = n.groupBy("side").agg(F.avg("count").alias("mean"), F.var_samp("count").alias("var"))
    return out.select("side", F.round("mean", 6).alias("mean_n"), F.round("var", 6).alias("var_n"), F.round(F.col("var") / F.col("mean"), 6).alias("dispersion"))


def arrivals(spark, n: int, rate: float, pattern: str = "poisson", seed: int = 1) -> DataFrame:
    """Synthetic arrival times in seconds at a rate: even spacing, or exponential gaps summed up."""
    ids = spark.range(n)
    if pattern == "even":
        return ids.withColumn("at", F.col("id") / rate)
    gaps = ids.withColumn("gap", -F.log(1 - F.rand(seed)) / rate)
    return gaps.withColumn("at", F.sum("gap").over(Window.orderBy("id").rowsBetween(Window.unboundedPreceding, 0))).drop("gap")


def stamp_by_partition(df: DataFrame, partitions: int, order: Sequence[str] = ORDER) -> DataFrame:
    """Numbers counted inside `partitions` groups of keys only: no global order, so count windows become
    n / partitions tuples a group and the join is approximate (exact per group)."""
    part = F.pmod("key", F.lit(partitions))
    own = Window.partitionBy("part").orderBy(*order)
    run = own.rowsBetween(Window.unboundedPreceding, 0)
    out = df.withColumn("part", part).withColumn("seq", F.row_number().over(own).cast("long"))
    return out.withColumn("na", F.sum(_side("A")).over(run)).withColumn("nb", F.sum(_side("B")).over(run))


def steady_size(t: float, rate: float) -> float:
    """Tuples that a time window of length t holds at a steady rate."""
    return t * rate


def sliding_aggregates(stamped: DataFrame, rows: int, t: int) -> DataFrame:
    """Per tuple: count and sum of value over its key's last `rows` tuples and over its last t microseconds."""
    by = Window.partitionBy("side", "key")
    last_n, last_t = by.orderBy("seq").rowsBetween(-(rows - 1), 0), by.orderBy("t").rangeBetween(-(t - 1), 0)
    return stamped.select("id", F.count("value").over(last_n).alias("n_rows"), F.round(F.sum("value").over(last_n), 4).alias("sum_rows"), F.count("value").over(last_t).alias("n_time"), F.round(F.sum("value").over(last_t), 4).alias("sum_time"))


def truncated(window: PhysicalWindow, n_a: float, n_b: float) -> PhysicalWindow:
    """The window cut to its most recent tuples: what an allocation of n_a and n_b tuples can hold."""
    return PhysicalWindow(max(1, min(window.n_a, round(n_a))), max(1, min(window.n_b, round(n_b))))


def live_sizes(stamped: DataFrame, t: int) -> DataFrame:
    """By side: average live tuples of a time window over its tuples' arrivals, beside t times the rate."""
    w = Window.partitionBy("side").orderBy("t").rangeBetween(-(t - 1), 0)
    rows = stamped.withColumn("live", F.count(F.lit(1)).over(w))
    out = rows.groupBy("side").agg(F.avg("live").alias("live"), ((F.count(F.lit(1)) - 1) / (F.max("t") - F.min("t")) * t).alias("steady"))
    return out.select("side", F.round("live", 6).alias("live"), F.round("steady", 6).alias("steady"))
