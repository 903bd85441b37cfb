"""Tuple-at-a-time replay of the three steps of an arrival: probe the other window, insert, expire.

This is the reference semantics for tests, calibration and measured costs, not the path for large inputs
(operators.join is). A replay for pairs holds one whole stream pair (a scenario or a key partition) in memory; one
for costs works through its stream in order and holds the windows only.
"""

from __future__ import annotations

import time
from collections.abc import Iterable, Iterator

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.types import NumericType

from ..scratch import write_out
from .structures import STRUCTURE


def sized(code: str, window: int, bucket_size: int = 10, **options):
    """A structure for a window of so many tuples: its hash directory has window / bucket_size buckets."""
    return STRUCTURE[code](n_buckets=options.pop("n_buckets", None) or max(1, window // bucket_size), **options)


class Replay:
    """The windows of a stream pair; tuples come in order, a few or all at a time."""

    def __init__(self, pair: str, n_a: int, n_b: int, below, **options):
        self.windows = {"A": sized(pair[0], n_a, **options), "B": sized(pair[1], n_b, **options)}
        self.limit, self.ids, self.below = {"A": n_a, "B": n_b}, {}, below

    def work(self, tuples: Iterable[tuple]) -> Iterator[list[tuple]]:
        """The pairs that each (side, id, key, seq) finds."""
        windows, limit, ids = self.windows, self.limit, self.ids
        for side, id_, key, seq in tuples:
            other = "B" if side == "A" else "A"
            ids[seq] = id_
            known = key is not None and key == key
            if known:
                yield [(id_, ids[s], "AB") if side == "A" else (ids[s], id_, "BA") for s in windows[other].probe(key)]
            # a null key counts in its window but equals nothing: it sorts below all keys, where no probe looks
            windows[side].insert(seq, key if known else self.below)
            if len(windows[side]) > limit[side]:
                ids.pop(windows[side].expire()[0], None)

    def touches(self) -> dict:
        return {s: dict(w.touches, slots=w.slots()) for s, w in self.windows.items()}


def replay(rows: pd.DataFrame, pair: str, n_a: int, n_b: int, **options) -> tuple[list[tuple], dict]:
    """Pairs (a_id, b_id, direction) and touches by structure and operation of one stamped frame."""
    below = float("-inf") if pd.api.types.is_numeric_dtype(rows["key"]) else ""
    stream, out = Replay(pair, n_a, n_b, below, **options), []
    for found in stream.work(rows.sort_values("seq")[["side", "id", "key", "seq"]].itertuples(index=False)):
        out += found
    return out, stream.touches()


def replay_join(stamped: DataFrame, pair: str, n_a: int, n_b: int, by: str | None = None, **options) -> DataFrame:
    """The pairs of a replay for each group of `by` (default: one group)."""
    g = stamped.withColumn("g", F.col(by) if by else F.lit(0)).select("g", "side", "id", "key", "seq")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        return pd.DataFrame(replay(pdf, pair, n_a, n_b, **options)[0], columns=["a_id", "b_id", "direction"])

    return g.groupBy("g").applyInPandas(run, "a_id long, b_id long, direction string")


#: Tuples of a packed row.
PACK = 4096


def packed(stamped: DataFrame) -> DataFrame:
    """The stream as written rows of up to PACK tuples each, which follow one another: first seq, sides, keys and seqs."""

    def run(batches):
        for b in batches:
            for i in range(0, b.num_rows, PACK):
                part = b.slice(i, PACK)
                lists = [pa.ListArray.from_arrays(pa.array([0, part.num_rows], pa.int32()), pa.concat_arrays([part.column(c)])) for c in ("side", "key", "seq")]
                yield pa.RecordBatch.from_arrays([part.column("seq").slice(0, 1), *lists], names=["at", "side", "key", "seq"])

    rows = stamped.select("side", "key", "seq").repartitionByRange("seq").sortWithinPartitions("seq")
    key = stamped.schema["key"].dataType.simpleString()
    return write_out(rows.mapInArrow(run, f"at long, side array<string>, key array<{key}>, seq array<long>"), "packed")


def replay_costs(stamped: DataFrame, pairs: list[str], n_a: int, n_b: int, repeat: int = 1, **options) -> DataFrame:
    """pair, median seconds of `repeat` runs, touches of probes and upkeep, slots: one task for each pair and run.

    Packed copies of the stream are sorted, and each task works through one in order: it holds its windows and a batch."""
    spark = stamped.sparkSession
    codes = spark.createDataFrame([(p, i) for p in pairs for i in range(repeat)], "pair string, run int")
    below = float("-inf") if isinstance(stamped.schema["key"].dataType, NumericType) else ""
    g = packed(stamped).join(F.broadcast(codes))  # a copy of the stream for each run
    g = g.repartition(len(pairs) * repeat, "pair", "run").sortWithinPartitions("pair", "run", "at")
    g = g.select("pair", "run", F.explode(F.arrays_zip("side", "key", "seq")).alias("t")).select("pair", "run", "t.side", "t.key", "t.seq")

    def result(pair: str, stream: Replay, n: int, spent: float) -> pa.RecordBatch:
        touched = stream.touches()
        sums = [sum(t[c] for t in touched.values() for c in cs) for cs in (("probe",), ("insert", "expire"), ("slots",))]
        return pa.RecordBatch.from_pydict(dict(zip(names, ([v] for v in (pair, n, spent, *sums)), strict=True)))

    def run(batches):
        now, stream, n, spent = None, None, 0, 0.0
        for b in batches:
            names_of, nth = b.column("pair").to_pylist(), b.column("run").to_pylist()
            side, key, seq = (b.column(c).to_pylist() for c in ("side", "key", "seq"))
            heads = [i for i in range(len(seq)) if not i or (names_of[i], nth[i]) != (names_of[i - 1], nth[i - 1])]
            for i, j in zip(heads, [*heads[1:], len(seq)], strict=True):
                if (names_of[i], nth[i]) != now:
                    if now:
                        yield result(now[0], stream, n, spent)
                    now, n, spent = (names_of[i], nth[i]), 0, 0.0
                    stream = Replay(now[0], n_a, n_b, below, **options)
                tuples = [*zip(side[i:j], seq[i:j], key[i:j], seq[i:j], strict=True)]
                began = time.perf_counter()
                for found in stream.work(tuples):
                    n += len(found)
                spent += time.perf_counter() - began
        if now:
            yield result(now[0], stream, n, spent)

    names = ["pair", "n_pairs", "seconds", "probe_touches", "upkeep_touches", "slots"]
    runs = g.mapInArrow(run, "pair string, n_pairs long, seconds double, probe_touches long, upkeep_touches long, slots long")
    same = ("n_pairs", "probe_touches", "upkeep_touches", "slots")  # equal in every run
    return runs.groupBy("pair").agg(F.median("seconds").alias("seconds"), F.count(F.lit(1)).alias("runs"), *[F.max(c).alias(c) for c in same])


def sampled_keys(stamped: DataFrame, n: int) -> list:
    """n keys drawn from the whole stream: of the rows that a hash deals to each of n slots, the one with the least hash."""
    slot, order = F.pmod(F.xxhash64("seq"), F.lit(n)), F.xxhash64("seq", F.lit(1))
    picked = stamped.where("key IS NOT NULL").groupBy(slot.alias("slot")).agg(F.min_by("key", order).alias("key"))
    return [r["key"] for r in picked.orderBy("slot").collect()]


def calibrate(stamped: DataFrame, structures: str = "NHBT", window: int = 500, loads: int = 20, rate: int = 5, seconds: int = 60, repeat: int = 1) -> DataFrame:
    """Seconds for one touch of a search and of an update, fitted through the origin over search-only and update-only runs.

    Load i is `seconds` units' worth of tuples at a rate of i * rate a unit, worked through without pauses on a
    filled window; the least of `repeat` times counts. points and quality (explained variance) tell how well the line fits."""
    from ..functions import cost

    spark = stamped.sparkSession
    shared = spark.sparkContext.broadcast(sampled_keys(stamped, window + loads * rate * seconds))
    runs = spark.createDataFrame([(c, op, i) for c in structures for op in ("search", "update") for i in range(1, loads + 1)], "structure string, op string, load int")

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        out, keys = [], shared.value
        for c, op, load in pdf[["structure", "op", "load"]].itertuples(index=False):
            best = float("inf")
            for _ in range(repeat):
                w = sized(c, window)
                for s in range(window):
                    w.insert(s, keys[s % len(keys)])
                start = dict(w.touches)
                began = time.perf_counter()
                for i in range(window, window + load * rate * seconds):
                    if op == "search":
                        w.probe(keys[i % len(keys)])
                    else:
                        w.insert(i, keys[i % len(keys)])
                        w.expire()
                best = min(best, time.perf_counter() - began)
            out.append((c, op, float(sum(w.touches.values()) - sum(start.values())), best))
        return pd.DataFrame(out, columns=["structure", "op", "touched", "seconds"])

    points = runs.repartition("structure", "op").groupBy("structure", "op").applyInPandas(run, "structure string, op string, touched double, seconds double")
    fit, quality = (F.pandas_udf(f, "double") for f in (cost.fit_weight, cost.fit_quality))
    return write_out(points, "points").groupBy("structure", "op").agg(fit("touched", "seconds").alias("weight"), quality("touched", "seconds").alias("quality")).withColumn("points", F.lit(loads))


def structure_slots(stamped: DataFrame, side: str, window: int, buckets: tuple[int, ...] = (2, 5, 10, 20, 50, 100), nodes: tuple[int, ...] = (25, 50, 100, 200)) -> DataFrame:
    """Slots that each structure holds when the stream ends, by bucket or node size, and as a share of the T-tree's at 100.

    One task works through the whole side for each setting: an experiment, not a path for large inputs."""
    cases = [("N", 0), *[("H", b) for b in buckets], *[(c, n) for c in "BT" for n in nodes]]
    g = stamped.where(F.col("side") == side).select("key", "seq").join(F.broadcast(stamped.sparkSession.createDataFrame(cases, "structure string, size int")))

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        code, size = pdf["structure"].iloc[0], int(pdf["size"].iloc[0])
        w = sized(code, window, bucket_size=size or 1, node_size=size or 1)
        for seq, key in pdf.sort_values("seq")[["seq", "key"]].dropna().itertuples(index=False):
            w.insert(seq, key)
            if len(w) > window:
                w.expire()
        return pd.DataFrame([(code, size, len(w), w.slots())], columns=["structure", "size", "live", "slots"])

    out = write_out(g.groupBy("structure", "size").applyInPandas(run, "structure string, size int, live long, slots long"), "slots")
    tree = out.where("structure = 'T' AND size = 100").select(F.col("slots").alias("tree"))
    return out.join(F.broadcast(tree)).select("structure", "size", "live", "slots", F.round(F.col("slots") / F.col("tree"), 6).alias("relative"))


def agreement(model: DataFrame, measured: DataFrame, cost_col: str = "seconds") -> DataFrame:
    """How model and measured cost agree over pairs: winners, Kendall's and Spearman's rank correlation, mean relative error."""
    both = write_out(model.select("pair", F.col("cost").alias("m")).join(measured.select("pair", F.col(cost_col).alias("s")), "pair"), "agreement")
    x, y = both.alias("x"), both.alias("y")
    pairs = x.join(y, F.col("x.pair") < F.col("y.pair"))  # at most sixteen rows
    tau = pairs.agg(F.round(F.avg(F.signum((F.col("x.m") - F.col("y.m")) * (F.col("x.s") - F.col("y.s")))), 6).alias("kendall"))
    ranks = [F.row_number().over(Window.orderBy(c, "pair")).alias(f"r{c}") for c in "ms"]
    rho = both.select(*ranks).agg(F.round(F.corr("rm", "rs"), 6).alias("spearman"))
    best = both.agg(F.min_by("pair", F.struct("m", "pair")).alias("model_winner"), F.min_by("pair", F.struct("s", "pair")).alias("measured_winner"), F.round(F.avg(F.abs(F.col("m") / F.col("s") - 1)), 6).alias("relative_error"))
    return tau.join(rho).join(best).withColumn("same_winner", F.col("model_winner") == F.col("measured_winner"))
