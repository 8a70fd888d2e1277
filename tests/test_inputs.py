import duckdb
import pytest
from pyspark.errors import AnalysisException

from roamzone import registry


@pytest.mark.parametrize(("name", "table"), [("network_distance", "part"), ("op_trace_source", "customer")])
def test_query_reads_its_table(spark, sf, tmp_path, name, table):
    with pytest.raises(AnalysisException, match=f"{table}.parquet"):
        registry.QUERIES[name](spark, str(tmp_path)).collect()
    con = duckdb.connect()
    con.execute(f"CREATE VIEW {table} AS SELECT * FROM '{sf}/{table}.parquet'")
    cursor = con.execute(registry.ORACLE_SQL[name])
    names = [c[0] for c in cursor.description]
    assert sorted(cursor.fetchall()) == sorted(tuple(r[c] for c in names) for r in registry.QUERIES[name](spark, sf).collect())
