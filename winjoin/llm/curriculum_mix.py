"""Mixing sources to target weights along a time-varying curriculum; DataFrame functions only.

Each source gets a word budget: its weight's share of all words, at most `cap` passes over itself, the
excess shared again by weight. A source's schedule is a piecewise linear density over training time
0..1. Its integral says how much of the budget is due by a time; the inverse gives each copy of a
document the time at which the words before it are used up. Documents are then range-sorted by time.

Inside a source documents follow a fixed hash order. Running totals are taken inside hash ranges of
about `rows_per_range` documents, and ranges are offset by their own running totals, so no source is
ordered in one task. The last, partial pass takes documents in that order and cuts the one on its edge.

Defined cases: null and empty texts have size 0, take 0 words and no time; the null source is a source
and comes last; a source of size 0 gets target 0; rows equal in id, source and size are interchangeable;
an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from . import runtime

WEIGHTS = (5.0, 2.0, 1.0)
#: (time, density) knots for each weight class: heavy sources fade, light ones grow, the middle is even.
SCHEDULES: tuple[tuple[tuple[float, float], ...], ...] = (((0.0, 1.25), (1.0, 0.75)), ((0.0, 1.0), (1.0, 1.0)), ((0.0, 0.5), (0.5, 1.0), (1.0, 1.5)))
WORD = r"[^\x20\x09-\x0D]+"


def by_class(values: Sequence, index: Column) -> Column:
    out = F.lit(values[0])
    for i, v in enumerate(values[1:], 1):
        out = F.when(index == i, F.lit(v)).otherwise(out)
    return out


def invert_schedule(knots: Sequence[tuple[float, float]], due: Column) -> Column:
    """The time at which the integral of the density through the knots, scaled to end at 1, reaches `due`."""
    parts = [*zip(knots, knots[1:], strict=False)]
    areas = [(t1 - t0) * (m0 + m1) / 2 for (t0, m0), (t1, m1) in parts]
    total, out = sum(areas), None
    for i in reversed(range(len(parts))):
        (t0, m0), (t1, m1) = parts[i]
        left, slope = (due - F.lit(sum(areas[:i]) / total)) * F.lit(total), (m1 - m0) / (t1 - t0)
        if abs(slope) < 1e-12:
            time = F.lit(t0) + left / F.lit(m0)
        else:
            time = F.lit(t0) + (F.sqrt(F.greatest(F.lit(0.0), F.lit(m0 * m0) + left * F.lit(2 * slope))) - F.lit(m0)) / F.lit(slope)
        out = time if out is None else F.when(due < F.lit(sum(areas[: i + 1]) / total), time).otherwise(out)
    return out


def source_targets(sizes: DataFrame, weights: Sequence[float] = WEIGHTS, cap: float = 3.0) -> DataFrame:
    """A row for each source: its size, rows, weight class and target words. sizes: doc_id, source, size.

    Filling by weight under caps: in order of cap over weight, the common level is the largest of
    (all words - caps of sources before) / (weights from here on)."""
    per = sizes.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("source_rows"))
    order = Window.orderBy(F.col("source").isNull(), "source")
    fill = Window.orderBy(F.col("ratio"), F.col("source").isNull(), "source")
    everything = Window.partitionBy()
    per = per.withColumn("weight_class", (F.row_number().over(order) - 1) % len(weights))
    per = per.withColumn("weight", by_class([float(w) for w in weights], F.col("weight_class"))).withColumn("ratio", F.col("source_size") * F.lit(float(cap)) / F.col("weight"))
    before = F.coalesce(F.sum("source_size").over(fill.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)) * F.lit(float(cap))
    level = (F.sum("source_size").over(everything) - before) / F.sum("weight").over(fill.rowsBetween(0, Window.unboundedFollowing))
    per = per.withColumn("level", level).withColumn("level", F.max("level").over(everything))
    return per.withColumn("target", F.least(F.col("source_size") * F.lit(float(cap)), F.col("weight") * F.col("level")))


def curriculum_mix(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", weights: Sequence[float] = WEIGHTS, cap: float = 3.0, schedules=SCHEDULES, rows_per_range: int = 1000) -> DataFrame:
    """One row a document: sizes, target, words taken, and the training time of each of its copies."""
    spark = docs.sparkSession
    sizes = docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).alias("source"), F.coalesce(F.regexp_count(F.col(text_col), F.lit(WORD)), F.lit(0)).cast("long").alias("size"))
    sizes = runtime.materialise(sizes, "sizes")
    targets = runtime.materialise(source_targets(sizes, weights, cap), "targets")
    full = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    targets = targets.select("source", "source_size", "target", "weight_class", full.alias("full"), F.ceil(F.col("source_rows") / rows_per_range).alias("n_ranges"))
    targets = targets.withColumn("rest", F.round(F.col("target") - F.col("full") * F.col("source_size")).cast("long"))

    key = F.md5(F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    unit = F.conv(F.substring("key", 1, 8), 16, 10).cast("double") / F.lit(float(1 << 32))
    join = sizes["source"].eqNullSafe(targets["source"])
    rows = sizes.join(runtime.broadcast_if_small(targets), join).drop(targets["source"]).withColumn("key", key).withColumn("range", F.floor(unit * F.col("n_ranges")))
    ranges = rows.groupBy("source", "range").agg(F.sum("size").alias("range_size"))
    inside = Window.partitionBy("source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    ranges = runtime.materialise(ranges.select("source", "range", F.coalesce(F.sum("range_size").over(inside), F.lit(0)).alias("range_start")), "ranges")
    r = ranges.select(F.col("source").alias("r_source"), F.col("range").alias("r_range"), "range_start")
    rows = rows.join(runtime.broadcast_if_small(r), rows["source"].eqNullSafe(r["r_source"]) & (rows["range"] == r["r_range"]))
    order = Window.partitionBy("source", "range").orderBy("key", "doc_id", "size").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("before", F.col("range_start") + F.coalesce(F.sum("size").over(order), F.lit(0)))
    rows = rows.withColumn("part", F.greatest(F.lit(0), F.least(F.col("size"), F.col("rest") - F.col("before"))))
    rows = rows.withColumn("taken", F.col("full") * F.col("size") + F.col("part"))
    copies = F.when(F.col("size") > 0, F.col("full") + (F.col("part") > 0).cast("long")).otherwise(F.lit(0)).cast("int")
    rows = rows.withColumn("copies", copies)

    def time_of(p: Column) -> Column:
        due = (p * F.col("source_size") + F.col("before")) / F.col("target")
        out = invert_schedule(schedules[0], due)
        for i in range(1, len(schedules)):
            out = F.when(F.col("weight_class") % len(schedules) == i, invert_schedule(schedules[i], due)).otherwise(out)
        return F.round(out, 9)

    times = F.when(F.col("copies") > 0, F.transform(F.sequence(F.lit(0), F.col("copies") - 1), time_of)).otherwise(F.array().cast("array<double>"))
    return rows.select("doc_id", "source", "size", "source_size", "target", "taken", "copies", "part", times.alias("times"))


def training_order(mix: DataFrame) -> DataFrame:
    """One row a copy that the mix takes, with its words, range-sorted by training time over all partitions."""
    copies = mix.select("doc_id", "source", "size", "part", "copies", F.posexplode("times").alias("copy", "time"))
    words = F.when((F.col("copy") == F.col("copies") - 1) & (F.col("part") > 0), F.col("part")).otherwise(F.col("size"))
    return copies.select("doc_id", "source", "copy", words.alias("words"), "time").orderBy("time", "doc_id", "copy")
