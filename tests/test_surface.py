import duckdb
import pytest

from roamzone import registry

NAMES = ["nearest_object", "skyline_subset_methods", "skyzone_ordered", "skyzone_exact_cells_pruned", "skyzone_stored_cells", "optimal_zone", "irrelevant_region", "guarantee_exact_product", "relaxed_low_distance_weight", "skyline_carry_client", "nd_knn_zone", "rounds_topk", "rounds_skyline", "op_range_join", "index_append", "op_zone_functions", "stream_stream_join", "escape_distance", "network_knn"]


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, sf, name):
    con = duckdb.connect()
    for t in ("region", "nation", "customer", "supplier", "part", "events", "embeddings"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    df = registry.QUERIES[name](spark, sf)
    cursor = con.execute(registry.ORACLE_SQL[name])
    names = [c[0] for c in cursor.description]
    plain = lambda v: float(v) if hasattr(v, "as_tuple") else v
    assert sorted(tuple(plain(v) for v in r) for r in cursor.fetchall()) == sorted(tuple(plain(r[c]) for c in names) for r in df.collect())
