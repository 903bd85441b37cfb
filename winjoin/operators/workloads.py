"""Touched tuples of window structures over the published workloads, counted from arrival numbers.

A workload fixes, of every `unit` arrivals, how many belong to A, with both windows full from the start: the
first arrivals fill window A and window B, the rest is dealt by a slot number and counted. Slots are dealt
in exact proportion within any `unit` consecutive ids, so a row's numbers follow from its own unit and no
global count is needed. Rates may be many at once (one copy of the stream for each).

A probe touches all live tuples of a buffer, those in the probed bucket of a hash window, and the compares
of a descent in a tree; an upkeep is one insert and one expiry. Keys are scattered so that a directory of
window / bucket_size buckets holds bucket_size tuples a bucket.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import cost
from ..sources import tables

#: Multiplier and modulus of the generator that scatters keys
KEY_FACTOR, KEY_MODULUS = 48271, 2147483647
#: Arrivals for which the published windows are used in full; a shorter stream has them in proportion.
FULL_STREAM = 100_000


def scaled(n_events: int, win_a: int, win_b: int) -> tuple[int, int]:
    share = min(FULL_STREAM, n_events)
    return max(1, win_a * share // FULL_STREAM), max(1, win_b * share // FULL_STREAM)


def warmed(spark: SparkSession, sf_dir: str, rates: tuple[int, ...], unit: int, win_a: int, win_b: int) -> DataFrame:
    """la, side, key, seq, na, nb, tick (null for the rows that fill the windows); event ids count arrivals from 0."""
    e = tables.load(spark, sf_dir, "events").select(F.col("event_id").alias("id"))
    warm = win_a + win_b
    e = e.select("id", (F.col("id") * KEY_FACTOR % KEY_MODULUS).alias("key"), F.explode(F.array(*[F.lit(r) for r in rates])).alias("la"))
    slot = F.col("id") * 7919 % unit
    side = F.when(F.col("id") < win_a, "A").when(F.col("id") < warm, "B").when(slot < F.col("la"), "A").otherwise("B")
    tick = F.when(F.col("id") >= warm, F.expr(f"(id - {warm}) div {unit}"))
    rows = e.withColumn("side", side).withColumn("tick", tick).withColumn("seq", F.col("id") + 1)
    own = Window.partitionBy("la", "tick").orderBy("id").rowsBetween(Window.unboundedPreceding, 0)
    in_unit = F.sum(F.when(F.col("tick").isNotNull() & (F.col("side") == "A"), 1).otherwise(0)).over(own)
    na = F.when(F.col("tick").isNull(), F.least("seq", F.lit(win_a))).otherwise(F.lit(win_a) + F.col("tick") * F.col("la") + in_unit)
    return rows.withColumn("na", na.cast("long")).withColumn("nb", F.col("seq") - F.col("na"))


def tree_touches(code: str, window: int, node_size: int) -> tuple[float, float]:
    return cost.touches(code, window, node_size=node_size)


def touches_by_tick(rows: DataFrame, win_a: int, win_b: int, bucket_size: int = 10, node_size: int = 100) -> DataFrame:
    """la, tick, direction, structure (of the probed window), search and update touches."""
    out = []
    for direction, probe, other, number, window in (("AB", "A", "B", "nb", win_b), ("BA", "B", "A", "na", win_a)):
        bucket = F.pmod("key", F.lit(max(1, window // bucket_size)))
        near = Window.partitionBy("la", "bucket").orderBy(number).rangeBetween(-(window - 1), 0)
        seen = rows.withColumn("bucket", bucket).withColumn("chain", F.sum((F.col("side") == other).cast("long")).over(near))
        seen = seen.where("tick IS NOT NULL")
        is_probe = F.col("side") == probe
        per = seen.groupBy("la", "tick").agg(F.sum(is_probe.cast("long")).alias("probes"), F.sum((~is_probe).cast("long")).alias("updates"), F.sum(F.when(is_probe, F.col("chain")).otherwise(0)).alias("chain"))
        cells = {"N": (F.col("probes") * window, 2.0), "H": (F.col("chain"), 2.0)}
        for code in "BT":
            search, update = tree_touches(code, window, node_size)
            cells[code] = (F.col("probes") * search, update)
        structs = [F.struct(F.lit(c).alias("structure"), s.cast("double").alias("search"), (F.col("updates") * u).alias("update")) for c, (s, u) in cells.items()]
        out.append(per.select("la", "tick", F.lit(direction).alias("direction"), F.explode(F.array(*structs)).alias("x")).select("la", "tick", "direction", "x.*"))
    return out[0].unionByName(out[1])


def pair_costs_by_tick(touches: DataFrame, pairs: tuple[str, ...] = cost.PUBLISHED_PAIRS, weights: dict = cost.PUBLISHED_WEIGHTS) -> DataFrame:
    """la, tick, pair, cost: touches times weights, window A's structure from direction BA, window B's from AB."""
    w = F.broadcast(cost.weights_frame(touches.sparkSession, weights).withColumnRenamed("code", "structure"))
    priced = touches.join(w, "structure").select("la", "tick", "direction", "structure", (F.col("search") * F.col("w_search") + F.col("update") * F.col("w_update")).alias("c"))
    letter = F.when(F.col("direction") == "BA", F.substring("pair", 1, 1)).otherwise(F.substring("pair", 2, 1))
    names = F.explode(F.array(*[F.lit(p) for p in pairs])).alias("pair")
    return priced.select("*", names).where(letter == F.col("structure")).groupBy("la", "tick", "pair").agg(F.sum("c").alias("cost"))


def cumulative(costs: DataFrame, unit: int) -> DataFrame:
    """Cost summed up over the input tuples consumed so far."""
    so_far = Window.partitionBy("la", "pair").orderBy("tick")
    return costs.select("la", "pair", ((F.col("tick") + 1) * unit).alias("tuples"), F.sum("cost").over(so_far).alias("cost"))
