import pyarrow.parquet as pq

from roamzone import registry


def test_drained_rows_stay_off_the_driver(spark, sf):
    found = registry.QUERIES["stream_duplicates"](spark, sf).collect()
    assert found[0]["n"] == len(set(pq.read_table(f"{sf}/events.parquet").column("event_id").to_pylist()))
    assert not spark.catalog.tableExists("roam_stream_once")
