import duckdb
import pytest

import __spark_entry__ as entry
from roamzone import registry, workloads

QUICK = ["skyline_two_phase", "skyzone_two_pass", "topk_sum", "gap_radius_product", "exact_radius_distance", "skyline_relaxed_circle", "monitor_skyline", "op_asof_join"]


@pytest.mark.parametrize("name", QUICK)
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "benchmark", "labels"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = registry.QUERIES[name](spark, sf)
    cursor = con.execute(registry.ORACLE_SQL[name])
    names = [c[0] for c in cursor.description]
    want = sorted(tuple(r) for r in cursor.fetchall())
    assert sorted(tuple(r[c] for c in names) for r in df.collect()) == want


def test_entry(spark):
    assert entry.entry(spark).count() == 9
    assert set(registry.ORACLE_SQL) <= set(registry.QUERIES) <= set(entry.queries())


def test_experiment_trends(spark, sf):
    rows = {r["method"]: r for r in workloads.w18_naive_gap(spark, sf, 2, 10).where("query = 'skyline'").collect()}
    assert rows["every_tick"]["recomputes"] > rows["zone"]["recomputes"]
