"""Window joins over stamped frames as two one-way joins.

A one-way join lets the tuples of one side probe the older tuples in the other side's window. A window
is a range [lo, hi] of the probed side's position (its arrival number, its time or the merged place), so
the join becomes an equality on the key and on a chunk of positions as wide as the window: a probe meets
at most two chunks, and the exact range stays as a residual. Work per task is bounded by key and chunk,
and no pair of rows is formed outside a key's neighbouring chunks.

Structure codes choose the physical join of a direction: N joins chunks only and compares keys as a
residual (every probe scans its window); H hashes the window side; B and T sort-merge it. With
small=True the window side is broadcast if its measured bytes allow it.

A chunk holds at most the window's tuples where positions are arrival numbers; by time, and for windows
beyond the limits below, the fullest (key, chunk) is counted first. Too full ones are cut into narrower
chunks: a probe then meets a few more of them, and a hot key's work spreads over as many tasks.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..spec import Band, Equal, LogicalWindow, PhysicalWindow, Theta, Window, WindowPair, WithinArrivals, WithinTime


@dataclass(frozen=True)
class Reach:
    """Position of the probed side and the range that a probing tuple reaches."""

    position: Column
    lo: Column
    hi: Column
    width: int


def reach(window: Window, probed: str) -> Reach:
    """Range of the window on side `probed` for a tuple of the other side; columns of each side's own frame."""
    own = "na" if probed == "A" else "nb"
    if isinstance(window, WindowPair):
        return reach(window.a if probed == "A" else window.b, probed)
    if isinstance(window, PhysicalWindow):
        n = window.n_a if probed == "A" else window.n_b
        return Reach(F.col(own), F.col(own) - n + 1, F.col(own), n)
    if isinstance(window, LogicalWindow):
        t = window.t_a if probed == "A" else window.t_b
        return Reach(F.col("t"), F.col("t") - t + 1, F.col("t"), t)
    if isinstance(window, WithinTime):
        return Reach(F.col("t"), F.col("t") - window.t, F.col("t"), window.t + 1)
    if isinstance(window, WithinArrivals):
        return Reach(F.col("seq"), F.col("seq") - window.n, F.col("seq") - 1, window.n)
    raise TypeError(window)


def _by_number(window: Window, probed: str) -> bool:
    """Whether positions on side `probed` are arrival numbers, which bounds a chunk's rows by its width."""
    if isinstance(window, WindowPair):
        window = window.a if probed == "A" else window.b
    return isinstance(window, PhysicalWindow | WithinArrivals)


def check_structure(code: str, on) -> None:
    if code not in "NHBT" or len(code) != 1:
        raise ValueError(f"unknown structure {code!r}")
    if code == "H" and not isinstance(on, Equal):
        raise ValueError("a hash window answers equality only; use N, B or T for this predicate")


_HINTS = {"N": "merge", "H": "shuffle_hash", "B": "merge", "T": "merge"}
#: Rows of one (key, chunk) that a task may hold in a hash table or scan for every probe.
GROUP_ROWS, SCAN_ROWS = 1_000_000, 5_000
#: Bytes of a window side that may be broadcast, at about 64 bytes a row.
BROADCAST_BYTES, ROW_BYTES = 64 << 20, 64


def splits(window_side: DataFrame, r: Reach, by_number: bool, code: str, on) -> int:
    """Into how many narrower chunks a window is cut so that none is too full for one task."""
    limit = SCAN_ROWS if code == "N" or isinstance(on, Theta) else GROUP_ROWS
    if by_number and r.width <= limit:
        return 1
    keys = [F.expr(f"at div {max(1, r.width)}").alias("c")]
    if code != "N" and not isinstance(on, Theta):
        keys.append(F.col("w_key") if isinstance(on, Equal) else F.col("bin"))
    fullest = window_side.groupBy(*keys).count().agg(F.max("count")).first()[0] or 0
    return -(-fullest // limit) or 1


def fits_broadcast(window_side: DataFrame) -> bool:
    return window_side.count() * ROW_BYTES <= BROADCAST_BYTES


def one_way(stamped: DataFrame, probe: str, window: Window, code: str = "H", on=Equal(), small: bool = False, probes: Column | None = None, tuples: Column | None = None) -> DataFrame:
    """Pairs found when `probe` ('A' or 'B') arrives: id, key, seq, t, value of both sides as p_* and w_*.

    probes and tuples restrict the probing tuples and the window's contents (shedding); both apply before
    any shuffle."""
    check_structure(code, on)
    build = "B" if probe == "A" else "A"
    r = reach(window, build)
    left = stamped.where((F.col("side") == probe) & (F.lit(True) if probes is None else probes))
    right = stamped.where((F.col("side") == build) & (F.lit(True) if tuples is None else tuples))
    left = left.select(*[F.col(c).alias(f"p_{c}") for c in ("id", "key", "seq", "t", "value")], r.lo.alias("lo"), r.hi.alias("hi"))
    right = right.select(*[F.col(c).alias(f"w_{c}") for c in ("id", "key", "seq", "t", "value")], r.position.alias("at"))
    if isinstance(on, Band):
        left = left.withColumn("bin", F.floor(F.col("p_key") / on.width)).withColumn("bin", F.explode(F.array(F.col("bin") - 1, F.col("bin"), F.col("bin") + 1)))
        right = right.withColumn("bin", F.floor(F.col("w_key") / on.width))
    inside = (F.col("at") >= F.col("lo")) & (F.col("at") <= F.col("hi")) & (F.col("w_seq") < F.col("p_seq"))
    same = ~(F.col("p_key") < F.col("w_key")) & ~(F.col("p_key") > F.col("w_key"))
    if small and fits_broadcast(right):
        right = F.broadcast(right)
        equality = same if code == "N" else F.col("p_key") == F.col("w_key")
        chunked = inside
    else:
        w = -(-max(1, r.width) // splits(right, r, _by_number(window, build), code, on))
        left = left.withColumn("chunk", F.explode(F.expr(f"sequence(greatest(lo, 0L) div {w}, greatest(hi, 0L) div {w})")))
        right = right.withColumn("c", F.expr(f"at div {w}")).hint(_HINTS[code])
        equality = same if code == "N" else F.col("p_key") == F.col("w_key")
        chunked = inside & (F.col("chunk") == F.col("c"))
    a, b = ("p", "w") if probe == "A" else ("w", "p")
    if isinstance(on, Equal):
        condition = equality
    elif isinstance(on, Theta):
        x, y = F.col(f"{a}_key"), F.col(f"{b}_key")
        condition = {"<": x < y, "<=": x <= y, ">": x > y, ">=": x >= y}[on.op]
    else:
        near = F.abs(F.col("p_key") - F.col("w_key")) <= on.width
        left, right = left.withColumnRenamed("bin", "p_bin"), right.withColumnRenamed("bin", "w_bin")
        condition = near & (F.col("p_bin") == F.col("w_bin"))
    return left.join(right, condition & chunked).drop("lo", "hi", "at", "chunk", "c", "p_bin", "w_bin")


def as_pairs(found: DataFrame, probe: str) -> DataFrame:
    a, b = ("p", "w") if probe == "A" else ("w", "p")
    return found.select(
        F.col(f"{a}_id").alias("a_id"), F.col(f"{b}_id").alias("b_id"), F.col(f"{a}_key").alias("a_key"), F.col(f"{a}_seq").alias("a_seq"), F.col(f"{b}_seq").alias("b_seq"),
        F.lit("AB" if probe == "A" else "BA").alias("direction"), (F.col(f"{b}_t") - F.col(f"{a}_t")).alias("delay_us"),
        F.col(f"{a}_value").alias("a_value"), F.col(f"{b}_value").alias("b_value"), F.col("p_seq"),
    )


def window_join(stamped: DataFrame, window: Window, pair: str = "HH", on=Equal(), small: bool = False, keep_a: Column | None = None, keep_b: Column | None = None, store_a: Column | None = None, store_b: Column | None = None) -> DataFrame:
    """All pairs inside the window. pair: structure of window A, then of window B.

    keep_*: probing tuples that are served; store_*: tuples that enter the windows."""
    ab = one_way(stamped, "A", window, pair[1], on, small, keep_a, store_b)
    ba = one_way(stamped, "B", window, pair[0], on, small, keep_b, store_a)
    return as_pairs(ab, "A").unionByName(as_pairs(ba, "B"))


def matched(stamped: DataFrame, window: Window, how: str, side: str = "A", pair: str = "HH") -> DataFrame:
    """Tuples of one side with (semi) or without (anti) a partner, or all with their partners (left, full)."""
    pairs = window_join(stamped, window, pair).select("a_id", "b_id")
    a = stamped.where("side = 'A'").select(F.col("id").alias("a_id"))
    b = stamped.where("side = 'B'").select(F.col("id").alias("b_id"))
    own, name = (a, "a_id") if side == "A" else (b, "b_id")
    if how in ("semi", "anti"):
        return own.join(pairs.select(name), name, f"left_{how}")
    out = own.join(pairs, name, "left").select("a_id", "b_id") if how == "left" else a.join(pairs, "a_id", "left").select("a_id", "b_id")
    if how == "full":
        out = out.unionByName(b.join(pairs.select("b_id"), "b_id", "left_anti").select(F.lit(None).cast("long").alias("a_id"), "b_id"))
    return out


def pairs_due(stamped: DataFrame, window: PhysicalWindow) -> DataFrame:
    """How many pairs a count window owes, by counting equal keys in sliding ranges instead of joining."""
    total = []
    for probe, other, number, n in (("A", "B", "nb", window.n_b), ("B", "A", "na", window.n_a)):
        near = W.partitionBy("key").orderBy(number).rangeBetween(-(n - 1), 0)
        seen = stamped.where("key IS NOT NULL").withColumn("seen", F.sum((F.col("side") == other).cast("long")).over(near))
        total.append(seen.where(F.col("side") == probe).select("seen"))
    return total[0].union(total[1]).agg(F.coalesce(F.sum("seen"), F.lit(0)).alias("due"))


def chunk_metrics(stamped: DataFrame, probe: str, window: PhysicalWindow) -> DataFrame:
    """Load of a one-way join on a cluster: probing rows, their copies over chunks, window rows and the fullest (key, chunk)."""
    build = "B" if probe == "A" else "A"
    r = reach(window, build)
    left = stamped.where(F.col("side") == probe).select(r.lo.alias("lo"), r.hi.alias("hi"))
    left = left.select(F.size(F.expr(f"sequence(greatest(lo, 0L) div {r.width}, greatest(hi, 0L) div {r.width})")).alias("copies"))
    right = stamped.where(F.col("side") == build).groupBy("key", (r.position / r.width).cast("long").alias("c")).count()
    left = left.agg(F.count(F.lit(1)).alias("probes"), F.sum("copies").alias("probe_copies"))
    return left.join(right.agg(F.sum("count").alias("window_rows"), F.max("count").alias("fullest")))


def asof_latest(stamped: DataFrame) -> DataFrame:
    """For each tuple of A the latest earlier tuple of B with its key: a window of one tuple a key, in one pass."""
    w = W.partitionBy("key").orderBy("seq").rowsBetween(W.unboundedPreceding, -1)
    last = F.last(F.when(F.col("side") == "B", F.col("id")), ignorenulls=True).over(w)
    return stamped.withColumn("b_id", last).where("side = 'A'").select(F.col("id").alias("a_id"), "b_id")
