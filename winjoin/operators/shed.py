"""Random shedding of probes and window tuples, and estimates from what is left.

Choices hash the tuple's id, so retries, streams and both directions agree on them.
"""

from __future__ import annotations

from bisect import bisect_left, insort
from collections import deque

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: The same number of the column id, as SQL.
UNIT_HASH = "cast(conv(substring(md5(cast(id AS string)), 1, 8), 16, 10) AS bigint)"


def unit_hash(id_col: str = "id", salt: str = "") -> Column:
    """First 32 bits of md5, the same in other engines."""
    return F.conv(F.substring(F.md5(F.concat(F.lit(salt), F.col(id_col).cast("string"))), 1, 8), 16, 10).cast("long")


def kept(fraction: float, id_col: str = "id", salt: str = "") -> Column:
    return unit_hash(id_col, salt) < F.lit(int(fraction * (1 << 32)))


def thin_exact(stamped: DataFrame, side: str, window: int, keep: int) -> DataFrame:
    """Of each run of `window` tuples of a side, the `keep` with the smallest hashes (bottom-k)."""
    number = "na" if side == "A" else "nb"
    own = stamped.where(F.col("side") == side).withColumn("run", F.expr(f"({number} - 1) div {window}"))
    rank = F.row_number().over(Window.partitionBy("run").orderBy(unit_hash(), "id"))
    return own.withColumn("r", rank).where(F.col("r") <= keep).drop("r", "run")


def live_subset_join(stamped: DataFrame, probe: str, window: int, keep: int) -> DataFrame:
    """One-way join with a random subset of the live window: at each probe the `keep` smallest hashes of the last `window` tuples.

    A chunk of window positions holds the probing tuples that stand in it and the window's tuples of this
    and the chunk before, so a task holds two windows and the probes between. Tuples leave and enter a
    sorted list of hashes as the window slides."""
    build, own = ("B", "nb") if probe == "A" else ("A", "na")
    chunk = F.expr(f"{own} div {window}")
    rows = stamped.select("side", "id", "key", "seq", F.col(own).alias("at"), unit_hash().alias("h"), chunk.alias("chunk"))
    stored = rows.where(F.col("side") == build).withColumn("chunk", F.explode(F.array(F.col("chunk"), F.col("chunk") + 1)))
    both = rows.where(F.col("side") == probe).unionByName(stored)

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        live, left, out = [], deque(), []
        for side, id_, key, at, h in pdf.sort_values("seq")[["side", "id", "key", "at", "h"]].itertuples(index=False):
            if side == build:
                insort(live, (h, id_, key))
                left.append((at, (h, id_, key)))
            while left and left[0][0] <= at - window:
                live.pop(bisect_left(live, left.popleft()[1][:2]))
            if side == probe:
                out += [(id_, i) for _, i, k in live[:keep] if k == key]
        return pd.DataFrame(out, columns=["p_id", "w_id"])

    return both.groupBy("chunk").applyInPandas(run, "p_id long, w_id long")


def approx_agg(pairs: DataFrame, f_ab: float, f_ba: float, measure: str = "delay_us") -> DataFrame:
    """Count, sum and average of a join from pairs kept with probability f_ab or f_ba by direction."""
    weight = F.when(F.col("direction") == "AB", 1 / f_ab).otherwise(1 / f_ba)
    total, n = F.sum(weight * F.col(measure)), F.sum(weight)
    return pairs.agg(F.round(n, 6).alias("est_count"), F.round(total, 6).alias("est_sum"), F.round(total / n, 2).alias("est_avg"))


def replicated_error(pairs: DataFrame, f_ab: float, f_ba: float, replicates: int = 10) -> DataFrame:
    """Standard error of the count from replicate groups of probing tuples; pairs of one tuple stay together."""
    weight = F.when(F.col("direction") == "AB", 1 / f_ab).otherwise(1 / f_ba)
    group = F.pmod(unit_hash("p_seq"), F.lit(replicates))
    per = pairs.groupBy(group.alias("g")).agg((F.sum(weight) * replicates).alias("n"))
    return per.agg(F.round(F.stddev_samp("n") / replicates**0.5, 6).alias("standard_error"))
