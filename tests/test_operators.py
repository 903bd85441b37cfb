import random

import pytest
from pyspark.sql import functions as F

from winjoin import catalog
from winjoin.catalog import approximation, base, windows
from winjoin.operators import arrival, join, replay, shed
from winjoin.operators.structures import STRUCTURE
from winjoin.sources import tables
from winjoin.spec import Band, PhysicalWindow, WithinArrivals, WithinTime

SCHEMA = "side string, id long, key long, t long, value double"


def frame(spark, data):
    return spark.createDataFrame(data, SCHEMA)


def brute(data, n_a, n_b):
    out, live = [], {"A": [], "B": []}
    for side, i, key, *_ in sorted(data, key=lambda r: (r[3], r[1])):
        other = "B" if side == "A" else "A"
        for j, k in live[other]:
            if k is not None and k == key:
                out.append((i, j) if side == "A" else (j, i))
        live[side] = (live[side] + [(i, key)])[-(n_a if side == "A" else n_b) :]
    return sorted(out)


@pytest.mark.parametrize("n_a,n_b", [(1, 1), (3, 7), (1000, 1000)])
def test_count_windows_with_ties_nulls_and_repeats(spark, n_a, n_b):
    r = random.Random(n_a)
    data = [(r.choice("AB"), i, r.choice([None, 1, 2, 3]), r.randrange(40), 0.0) for i in range(120)]
    st = arrival.stamp_distributed(frame(spark, data), partitions=3)
    for pair in ("HH", "NT", "BN"):
        got = sorted((x["a_id"], x["b_id"]) for x in join.window_join(st, PhysicalWindow(n_a, n_b), pair).collect())
        assert got == brute(data, n_a, n_b)
    rep = sorted((x["a_id"], x["b_id"]) for x in replay.replay_join(st, "TB", n_a, n_b, node_size=4).collect())
    assert rep == brute(data, n_a, n_b)


def test_empty_and_one_sided(spark):
    empty = arrival.stamp_distributed(frame(spark, []))
    assert join.window_join(empty, PhysicalWindow(5, 5)).count() == 0
    one = arrival.stamp(frame(spark, [("A", 1, 1, 0, 0.0)]))
    assert join.window_join(one, WithinArrivals(3)).count() == 0
    assert join.matched(one, PhysicalWindow(5, 5), "anti").count() == 1


def test_stamps_agree(spark, sf):
    df = tables.event_streams(spark, sf)
    a, b = arrival.stamp(df), arrival.stamp_distributed(df, partitions=5)
    assert a.exceptAll(b.select(*a.columns)).count() == 0


def test_hash_needs_equality(spark):
    st = arrival.stamp(frame(spark, [("A", 1, 1, 0, 0.0)]))
    with pytest.raises(ValueError):
        join.window_join(st, PhysicalWindow(1, 1), "HH", Band(1.0))
    with pytest.raises(ValueError):
        PhysicalWindow(0, 1)


def test_physical_operators(spark, sf):
    st = arrival.stamp(tables.event_streams(spark, sf))
    plan = lambda code: join.one_way(st, "A", PhysicalWindow(50, 50), code)._jdf.queryExecution().sparkPlan().toString()
    assert "ShuffledHashJoin" in plan("H") and "SortMergeJoin" in plan("T") and "CartesianProduct" not in plan("N")


@pytest.mark.parametrize("code", "NHBT")
def test_structures_against_a_list(code):
    r = random.Random(7)
    w, live, seq = STRUCTURE[code](node_size=4, n_buckets=8), [], 0
    for _ in range(3000):
        if live and r.random() < 0.45:
            assert w.expire() == live.pop(0)
        else:
            seq += 1
            key = r.randrange(30)
            w.insert(seq, key)
            live.append((seq, key))
        key = r.randrange(30)
        assert sorted(w.probe(key)) == [s for s, k in live if k == key]
        if code != "H":
            assert sorted(w.between(5, 9)) == [s for s, k in live if 5 <= k <= 9]
    assert w.slots() >= len(live)
    if code == "T":
        def check(n):
            if n is None:
                return 0
            assert n.entries == sorted(n.entries) and len(n.entries) <= 4
            a, b = check(n.left), check(n.right)
            assert abs(a - b) <= 1
            return 1 + max(a, b)

        check(w.root)


def test_ordered_chain_expires_in_one_touch():
    a, b = STRUCTURE["H"](n_buckets=1), STRUCTURE["H"](n_buckets=1, ordered_chain=False)
    for w in (a, b):
        for i in range(10):
            w.insert(i, i)
        w.expire()
    assert a.touches["expire"] == 1 and b.touches["expire"] == 10


def test_allocation_rankings(spark):
    big = "/root/testdata/sf0.01"
    rank = lambda q: [r["strategy"] for r in catalog.QUERIES[q](spark, big).orderBy(F.desc("rate")).collect()]
    assert rank("cpu_alloc_measured") == ["MaxA", "rates", "equal", "windows", "MaxB"]
    assert rank("mem_alloc_measured") == ["MaxA", "inverse", "equal", "rates", "MaxB"]
    joint = rank("joint_alloc_measured")
    assert set(joint[:2]) == {"MaxA/Maxlb", "MaxB/Maxla"} and joint[2] == "equal"


def test_estimates_are_near(spark):
    big = "/root/testdata/sf0.01"
    r = catalog.QUERIES["approx_error"](spark, big).first()
    assert abs(r["coverage"] - 0.5) < 0.08
    st = base.events(spark, big)
    exact = join.window_join(st, windows.W1).count()
    est = shed.approx_agg(approximation.shed_pairs(spark, big), 0.5, 0.5).first()["est_count"]
    assert abs(est / exact - 1) < 0.15


def test_arrival_patterns(spark):
    even = arrival.arrivals(spark, 1000, 10.0, "even").agg(F.max("at")).first()[0]
    poisson = arrival.arrivals(spark, 1000, 10.0).agg(F.max("at")).first()[0]
    assert even == 99.9 and 80 < poisson < 120


def test_btree_stays_small_on_rising_keys():
    w = STRUCTURE["B"](node_size=4)
    for i in range(20_000):
        w.insert(i, i)
        if len(w) > 50:
            w.expire()
        if i % 5000 == 4999:
            assert w.slots() <= 200 and w.depth() <= 6
    assert w.probe(19_990) == [19_990] and sorted(w.between(0, 10**9)) == list(range(19_950, 20_000))


@pytest.mark.parametrize("code", "NHBT")
def test_hot_keys_and_wide_windows_are_split(spark, monkeypatch, code):
    r = random.Random(3)
    data = [(r.choice("AB"), i, 1 if r.random() < 0.6 else r.randrange(9), i * 10, 0.0) for i in range(400)]
    st = arrival.stamp(frame(spark, data))
    want = [sorted((x["a_id"], x["b_id"]) for x in join.window_join(st, w, code * 2).collect()) for w in (PhysicalWindow(90, 70), WithinTime(700))]
    monkeypatch.setattr(join, "GROUP_ROWS", 20)
    monkeypatch.setattr(join, "SCAN_ROWS", 10)
    cut = []
    whole = join.splits
    monkeypatch.setattr(join, "splits", lambda *a: cut.append(whole(*a)) or cut[-1])
    got = [sorted((x["a_id"], x["b_id"]) for x in join.window_join(st, w, code * 2).collect()) for w in (PhysicalWindow(90, 70), WithinTime(700))]
    assert got == want and min(cut) > 1


def test_broadcast_falls_back_beyond_its_limit(spark, sf, monkeypatch):
    st = arrival.stamp(tables.event_streams(spark, sf))
    plan = lambda: join.one_way(st, "A", PhysicalWindow(50, 50), "H", small=True)._jdf.queryExecution().optimizedPlan().toString()
    assert "strategy=broadcast" in plan()
    monkeypatch.setattr(join, "BROADCAST_BYTES", 10)
    assert "strategy=broadcast" not in plan()


def test_a_join_reads_the_stamped_rows_once_numbered(spark, sf):
    plan = catalog.QUERIES["join_physical_explicit"](spark, sf)._jdf.queryExecution().sparkPlan().toString()
    assert "Window" not in plan.replace("WindowGroup", "") and plan.count("FileScan") == 4


def test_late_rows_are_not_numbered(spark):
    data = [("A", i, 1, t, 0.0) for i, t in enumerate([100, 50, 200, 95, 120, 99])]
    got = arrival.stamp_generated(frame(spark, data).withColumn("n", F.col("id")), ("n",), 100, ("t", "id")).orderBy("seq").collect()
    assert [(r["t"], r["seq"]) for r in got] == [(50, 1), (100, 2), (120, 3), (200, 4)]


def test_live_subset_holds_the_smallest_hashes(spark):
    r = random.Random(5)
    data = [(r.choice("AAB"), i, r.choice([None, 1, 2]), i, 0.0) for i in range(300)]
    st = arrival.stamp(frame(spark, data))
    hashes = {x["id"]: x["h"] for x in st.select("id", shed.unit_hash().alias("h")).collect()}
    live, want = [], []
    for side, i, key, *_ in data:
        if side == "B":
            live = (live + [(hashes[i], i, key)])[-20:]
        else:
            want += [(i, j) for _, j, k in sorted(live)[:7] if key is not None and k == key]
    got = [(x["p_id"], x["w_id"]) for x in shed.live_subset_join(st, "A", 20, 7).collect()]
    assert sorted(got) == sorted(want)


def test_closed_touches_equal_replayed_ones(spark, sf):
    """Scans and chains counted from arrival numbers are what the replayed structures touch."""
    from winjoin.operators import workloads

    rows = workloads.warmed(spark, sf, (30,), 100, 40, 60)
    closed = {(r["direction"], r["structure"]): r["search"] for r in workloads.touches_by_tick(rows, 40, 60).groupBy("direction", "structure").agg(F.sum("search").alias("search")).collect()}
    pdf = rows.toPandas().sort_values("seq").astype({"key": int})
    for code in "NH":
        w = {"A": replay.sized(code, 40), "B": replay.sized(code, 60)}
        for side, key, seq, tick in pdf[["side", "key", "seq", "tick"]].itertuples(index=False):
            other = "B" if side == "A" else "A"
            if tick == tick:
                w[other].probe(key)
            w[side].insert(seq, key)
            if len(w[side]) > {"A": 40, "B": 60}[side]:
                w[side].expire()
        assert closed["AB", code] == w["B"].touches["probe"] and closed["BA", code] == w["A"].touches["probe"]


@pytest.mark.parametrize("kind", ["long", "string"])
def test_costs_of_a_stream_in_batches(spark, kind):
    """A replay for costs takes its stream in batches, in order, instead of holding it; null keys, pairs and touches are those of a replay of the whole."""
    rng = random.Random(7)
    data = [(rng.choice("AB"), i, rng.choice([None, *range(9)]), i * 10, 0.0) for i in range(900)]
    st = arrival.stamp(frame(spark, data)).withColumn("key", F.col("key").cast(kind)).repartition(5)
    before = spark.conf.get("spark.sql.execution.arrow.maxRecordsPerBatch")
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", "70")
    try:
        codes = ["TB", "NT", "HH"][: 3 if kind == "long" else 2]  # buckets of strings differ from one Python process to another
        out = replay.replay_costs(st, codes, 40, 25, repeat=2, node_size=4)
        plan = out._jdf.queryExecution().executedPlan().toString()
        assert "MapInArrow" in plan and "FlatMapGroupsInPandas" not in plan
        got = {r["pair"]: r for r in out.collect()}
    finally:
        spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", before)
    assert set(got) == {*codes}
    for p, r in got.items():
        pairs, touched = replay.replay(st.toPandas(), p, 40, 25, node_size=4)
        assert (r["n_pairs"], r["runs"]) == (len(pairs), 2) and r["slots"] == sum(t["slots"] for t in touched.values())
        assert (r["probe_touches"], r["upkeep_touches"]) == (sum(t["probe"] for t in touched.values()), sum(t["insert"] + t["expire"] for t in touched.values()))


@pytest.mark.parametrize("scenario,pair", [("a", "TN"), ("b", "HT"), ("c", "HH")])
def test_published_winner_and_order(spark, scenario, pair):
    """Full windows on the larger table: the published winner, and the model's order of the eight pairs but for near ties."""
    got = {r["scenario"]: r for r in [*agreed(spark)]}[scenario]
    assert got["measured_winner"] == got["model_winner"] == pair and got["kendall"] >= 0.85 and got["relative_error"] < 0.1


def agreed(spark, cache=[]):  # noqa: B006
    if not cache:
        cache.extend(catalog.QUERIES["workload_agreement"](spark, "/root/testdata/sf0.1").collect())
    return cache


def test_curve_has_the_published_winners(spark):
    got = {r["la"]: r["pair"] for r in catalog.QUERIES["measured_winners"](spark, "/root/testdata/sf0.1").collect()}
    assert got[2] == "TH" and got[998] == "HT" and {got[x] for x in (300, 400, 500, 600, 700)} == {"HH"}
    assert got[100] == "TH" and got[900] == "HT"


@pytest.mark.parametrize("name", ["output_rate_measured", "rate_error", "output_rate_from_data", "cpu_alloc_measured", "mem_alloc_measured", "joint_alloc_measured"])
def test_rates_count_units(spark, name):
    """On a table with full units after warm-up every rate is a number and equals its SQL."""
    from conftest import duck, rows

    big = "/root/testdata/sf0.01"
    got = catalog.QUERIES[name](spark, big).toPandas()
    assert got["rate"].notna().all() and ("units" not in got or (got["units"] > 0).all())
    assert rows(got) == rows(duck(big).sql(catalog.ORACLES[name]).df())


def test_timings_cover_every_pair(spark, sf):
    got = {r["pair"]: r for r in catalog.QUERIES["pair_timing"](spark, sf).collect()}
    assert len(got) == 16 and all(r["runs"] == 3 and r["seconds"] > 0 for r in got.values())
    assert len({r["n_pairs"] for r in got.values()}) == 1 and got["NN"]["probe_touches"] == max(r["probe_touches"] for r in got.values())


def test_calibration_fits(spark, sf):
    fit = {(r["structure"], r["op"]): r for r in catalog.QUERIES["calibration"](spark, sf).collect()}
    assert len(fit) == 8 and all(r["points"] == 20 and r["weight"] > 0 for r in fit.values())
    assert sum(r["quality"] > 0.8 for r in fit.values()) >= 6
    assert fit["N", "search"]["weight"] < fit["T", "search"]["weight"]  # a scanned tuple is cheaper than a tree's compare
    agree = catalog.QUERIES["model_agreement"](spark, "/root/testdata/sf0.01").first()
    assert agree["kendall"] > 0.3 and agree["spearman"] > 0.4


def test_memory_of_structures(spark):
    got = {(r["structure"], r["size"]): r["slots"] for r in catalog.QUERIES["memory_measured"](spark, "/root/testdata/sf0.01").collect()}
    by_bucket = [got["H", b] for b in (2, 5, 10, 20, 50, 100)]
    assert by_bucket == sorted(by_bucket, reverse=True)
    assert by_bucket[0] - by_bucket[2] > 4 * (by_bucket[2] - by_bucket[5])  # steep up to ten, then flat
    assert got["B", 100] > got["T", 100] and max(got["T", n] for n in (50, 100, 200)) < 1.4 * min(got["T", n] for n in (50, 100, 200))


def test_plan_text_and_replanning(spark, sf):
    from winjoin.plans import planner
    from winjoin.spec import Workload
    from winjoin.streaming import joins as live

    text = planner.explain_window_join(Workload(800, 200, 100, 200, mu=100, mem=1000))
    assert "short of: cpu" in text and "served rates: A 100, B 0" in text
    state = {}
    watch = live.replan_on_drift(Workload(500, 500, 100, 200), state)
    even = spark.createDataFrame([("A",)] * 50 + [("B",)] * 50, "side string")
    skewed = spark.createDataFrame([("A",)] * 2 + [("B",)] * 98, "side string")
    watch(even, 0)
    first = state["plan"]
    watch(even, 1)
    assert state["plan"] is first
    watch(skewed, 2)
    assert state["plan"] is not first and state["plan"].pair != first.pair


def test_shed_join_estimates_the_whole(spark):
    """Each quadrant's estimate is near the pairs of the directions that it runs."""
    from winjoin.plans import planner

    st = base.slots(spark, "/root/testdata/sf0.01", 1000, 800)
    for load in catalog.allocation.RUNS:
        p, pairs = planner.run_plan(st, load)
        full = {r["direction"]: r["n"] for r in join.window_join(st, PhysicalWindow(load.win_a, load.win_b)).groupBy("direction").agg(F.count(F.lit(1)).alias("n")).collect()}
        for r in pairs.groupBy("direction").agg(F.sum("weight").alias("w")).collect():
            assert abs(r["w"] / full[r["direction"]] - 1) < 0.25, p


def test_standard_error_by_hand(spark):
    data = [(f"{'AB' if i % 2 else 'BA'}", i, i * 10) for i in range(40)]
    df = spark.createDataFrame(data, "direction string, p_seq long, delay_us long")
    import hashlib
    import statistics

    per = {}
    for d, i, _ in data:
        g = int(hashlib.md5(str(i).encode()).hexdigest()[:8], 16) % 4
        per[g] = per.get(g, 0) + 4 * (1 / 0.5 if d == "AB" else 1 / 0.25)
    want = statistics.stdev(per.values()) / 2
    assert abs(shed.replicated_error(df, 0.5, 0.25, 4).first()[0] - want) < 1e-5
