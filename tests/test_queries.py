import pytest
from conftest import rows

from winjoin import catalog

FAST = [n for n in catalog.ORACLES if not n.startswith("stream")]


@pytest.mark.parametrize("name", FAST)
def test_query_equals_its_sql(spark, con, sf, name):
    got = catalog.QUERIES[name](spark, sf).toPandas()
    want = con.sql(catalog.ORACLES[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert rows(got) == rows(want)


@pytest.mark.parametrize("name", ["stream_join_logical", "stream_join_physical", "stream_sessions"])
def test_stream_equals_batch(spark, con, sf, name):
    assert rows(catalog.QUERIES[name](spark, sf).toPandas()) == rows(con.sql(catalog.ORACLES[name]).df())
