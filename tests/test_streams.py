import duckdb
import pytest
from lazyagg import registry
from oracle import compare


def test_rows_of_append_streams_stay_out_of_the_driver(spark, tiny):
    """The result is files that executors wrote, not a table in the driver's memory."""
    before = {t.name for t in spark.catalog.listTables()}
    got = registry.QUERIES["stream_dedup"](spark, tiny)
    assert {t.name for t in spark.catalog.listTables()} == before
    assert got.inputFiles() and got.count() == spark.read.parquet(f"{tiny}/events.parquet").count()


@pytest.fixture
def unordered(tiny, tmp_path):
    """Events three times, later ids going back to the first day."""
    c = duckdb.connect()
    c.execute(f"COPY (SELECT e.event_id + k * 100000 AS event_id, ts, user_id + k * 1000 AS user_id, event_type, value, props FROM '{tiny}/events.parquet' e, (SELECT unnest(range(3)) AS k)) TO '{tmp_path}/events.parquet'")
    c.execute(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet'")
    return str(tmp_path), c


def test_ids_out_of_the_order_of_time_lose_no_event(spark, unordered):
    path, con = unordered
    before = {t.name for t in spark.catalog.listTables()}
    got = registry.QUERIES["stream_lazy_topk"](spark, path)
    assert {t.name for t in spark.catalog.listTables()} == before
    assert compare(got, con, registry.ORACLES["stream_lazy_topk"]) == ""
