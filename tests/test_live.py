"""Live streams: any number of batches, restarts, late rows, sources and sinks."""

import uuid

import pytest
from conftest import rows
from pyspark.sql import functions as F

from winjoin import catalog
from winjoin.catalog import live as queries
from winjoin.scratch import scratch_dir
from winjoin.sources import tables
from winjoin.streaming import joins


@pytest.mark.parametrize("parts", [1, 2, 5])
def test_count_windows_over_batches(spark, con, sf, parts):
    got = queries.stream_join_physical(spark, sf, parts).toPandas()
    assert rows(got) == rows(con.sql(catalog.ORACLES["stream_join_physical"]).df())


def test_restart_from_a_checkpoint(spark, con, sf):
    """A query stopped after two of four files and started again on the same folder loses and repeats nothing."""
    whole, part, out = queries.event_files(spark, sf, 4), f"{scratch_dir(spark)}/grow-{uuid.uuid4().hex}", f"{scratch_dir(spark)}/numbered-{uuid.uuid4().hex}"
    steps = [f.path for f in sorted(_files(whole), key=lambda f: spark.read.parquet(f.path).agg(F.min("t")).first()[0])]
    run = lambda: joins.run_available(joins.stream_count_window_join(tables.file_stream(spark, f"{out}/rows", joins.NUMBERED).drop("batch"), 500, 200), f"{out}-join")
    with queries.rocks(spark):
        for half in (steps[:2], steps[2:]):
            for path in half:
                spark.read.parquet(path).coalesce(1).write.mode("append").parquet(part)
                queries.number_files(spark, part, out)
            got = run()
    assert rows(got.toPandas()) == rows(con.sql(catalog.ORACLES["stream_join_physical"]).df())


def _files(path):
    import os

    class File:
        def __init__(self, p):
            self.path = p

    folder = path.removeprefix("file://").removeprefix("file:")
    return [File(os.path.join(folder, f)) for f in os.listdir(folder) if f.endswith(".parquet")]


def test_a_batch_numbered_twice_keeps_its_numbers(spark, sf):
    out = f"{scratch_dir(spark)}/again-{uuid.uuid4().hex}"
    e = tables.event_streams(spark, sf)
    number = joins.sequencer(out)
    number(e.where("id < 500"), 0)
    number(e.where("id >= 500"), 1)
    first = sorted(map(tuple, spark.read.schema(joins.NUMBERED).parquet(f"{out}/rows").collect()))
    number(e.where("id >= 500"), 1)
    again = sorted(map(tuple, spark.read.schema(joins.NUMBERED).parquet(f"{out}/rows").collect()))
    assert first == again and [r[5] for r in sorted(again, key=lambda r: r[5])] == list(range(1, len(again) + 1))


def test_late_rows_are_dropped_and_counted(spark):
    big = "/root/testdata/sf0.01"
    reports = []
    path = queries.event_files(spark, big, 4, shuffled=True)
    out = queries._run(spark, joins.tumbling_rates(queries._stream(spark, path), "6 hours"), progress=reports)
    counted = out.agg(F.sum("count")).first()[0]
    dropped = sum(o.numRowsDroppedByWatermark for p in reports for o in p.stateOperators)
    total = spark.read.parquet(path).count()
    held = total - counted - dropped  # windows that the watermark has not closed when the stream ends
    # partial sums reach the state, so a dropped row of the report may stand for several events
    assert dropped > 0 and 0 <= held and counted > 0
    for p in reports:
        assert p.numInputRows >= 0


def test_partitioned_stream_equals_its_sql(spark, con, sf):
    assert rows(catalog.QUERIES["stream_join_per_partition"](spark, sf).toPandas()) == rows(con.sql(catalog.ORACLES["stream_join_per_partition"]).df())


def test_idempotent_sink(spark):
    path = f"{scratch_dir(spark)}/sink-{uuid.uuid4().hex}"
    put = tables.idempotent_batches(path)
    put(spark.range(5), 0)
    put(spark.range(5, 9), 1)
    put(spark.range(5, 9), 1)
    assert sorted(r["id"] for r in spark.read.parquet(path).collect()) == list(range(9))


def test_rate_source(spark):
    name = f"rate_{uuid.uuid4().hex}"
    q = tables.rate_stream(spark, 50).writeStream.format("memory").queryName(name).start()
    try:
        for _ in range(30):
            q.processAllAvailable()
            if spark.table(name).count():
                break
            q.awaitTermination(1)
        assert spark.table(name).columns == ["timestamp", "value"] and spark.table(name).count() > 0
    finally:
        q.stop()
