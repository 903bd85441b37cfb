"""Shedding and estimates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import arrival, join, shed
from ..spec import PhysicalWindow
from .allocation import _md5_keep
from .base import PAIR_COLUMNS, add, events, events_sql, pairs_sql
from .windows import W1

def shed_pairs(s, d, f: float = 0.5) -> DataFrame:
    return join.window_join(events(s, d), W1, keep_a=shed.kept(f), keep_b=shed.kept(f))


def _shed_sql(f: float = 0.5) -> str:
    return pairs_sql(events_sql(), W1) + f", kept AS (SELECT pairs.* FROM pairs JOIN s ON s.seq = pairs.p_seq WHERE {_md5_keep(f, 's')})"


add("shed_join", lambda s, d: shed_pairs(s, d).select(*PAIR_COLUMNS), _shed_sql() + f" SELECT {', '.join(PAIR_COLUMNS)} FROM kept")
add("thin_join", lambda s, d: join.window_join(events(s, d), W1, store_a=shed.kept(0.5), store_b=shed.kept(0.5)).select(*PAIR_COLUMNS), pairs_sql(events_sql(), W1) + f" SELECT {', '.join('pairs.' + c for c in PAIR_COLUMNS)} FROM pairs JOIN s ON s.seq = CASE direction WHEN 'AB' THEN pairs.b_seq ELSE pairs.a_seq END WHERE {_md5_keep(0.5, 's')}")
add(
    "thin_exact_runs",
    lambda s, d: shed.thin_exact(events(s, d), "B", 200, 50).select("id", "nb"),
    f"WITH {events_sql()}, r AS (SELECT id, nb, row_number() OVER (PARTITION BY (nb - 1) // 200 ORDER BY ('0x' || substr(md5(id::varchar), 1, 8))::bigint, id) AS r FROM b) SELECT id, nb FROM r WHERE r <= 50",
)
add(
    "thin_exact_join",
    lambda s, d: shed.live_subset_join(events(s, d), "A", 200, 50),
    f"WITH {events_sql()}, w AS (SELECT a.id AS p_id, a.key AS k, b.id AS w_id, b.key AS wk, row_number() OVER (PARTITION BY a.seq ORDER BY ('0x' || substr(md5(b.id::varchar), 1, 8))::bigint, b.id) AS r FROM a JOIN b ON b.nb > a.nb - 200 AND b.nb <= a.nb) "
    "SELECT p_id, w_id FROM w WHERE r <= 50 AND k = wk",
)
_CUT = arrival.truncated(W1, 125, 50)
add("truncated_join", lambda s, d: join.window_join(events(s, d), _CUT).select(*PAIR_COLUMNS), pairs_sql(events_sql(), PhysicalWindow(125, 50)) + f" SELECT {', '.join(PAIR_COLUMNS)} FROM pairs")
add("approx_avg_delay", lambda s, d: shed.approx_agg(shed_pairs(s, d), 0.5, 0.5), _shed_sql() + " SELECT round(2.0::double * count(*), 6) AS est_count, round(2.0::double * sum(delay_us), 6) AS est_sum, round(sum(delay_us)::double * 2 / (2 * count(*)), 2) AS est_avg FROM kept")


def approx_error(s, d) -> DataFrame:
    st = events(s, d)
    full = join.window_join(st, W1).agg(F.count(F.lit(1)).alias("exact"))
    part = join.window_join(st, W1, keep_a=shed.kept(0.5), keep_b=shed.kept(0.5)).agg(F.count(F.lit(1)).alias("produced"))
    return full.join(part).select("exact", "produced", F.round(F.col("produced") / F.col("exact"), 6).alias("coverage"), F.round(2 * F.col("produced") / F.col("exact") - 1, 6).alias("rel_error"))


add("approx_error", approx_error, _shed_sql() + ", n AS (SELECT (SELECT count(*) FROM pairs) AS exact, (SELECT count(*) FROM kept) AS produced) SELECT exact, produced, round(produced / exact, 6) AS coverage, round(2 * produced / exact - 1, 6) AS rel_error FROM n")


def missed_answers(s, d) -> DataFrame:
    st = events(s, d)
    return join.window_join(st, W1).select("a_id", "b_id").exceptAll(join.window_join(st, W1, keep_a=shed.kept(0.5), keep_b=shed.kept(0.5)).select("a_id", "b_id"))


add("missed_answers", missed_answers, _shed_sql() + " SELECT a_id, b_id FROM pairs EXCEPT ALL SELECT a_id, b_id FROM kept")
add(
    "shed_standard_error",
    lambda s, d: shed.replicated_error(shed_pairs(s, d), 0.5, 0.5),
    _shed_sql() + ", g AS (SELECT ('0x' || substr(md5(p_seq::varchar), 1, 8))::bigint % 10 AS g, count(*) * 20.0::double AS n FROM kept GROUP BY 1) SELECT round(stddev_samp(n) / sqrt(10), 6) AS standard_error FROM g",
)
