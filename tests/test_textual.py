import duckdb

from roamzone import registry


def test_every_passage_is_answered(spark, sf):
    con = duckdb.connect()
    for t in ("documents", "benchmark"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{sf}/{t}.parquet'")
    cursor = con.execute(registry.ORACLE_SQL["doc_weighted_distance_all"])
    names = [c[0] for c in cursor.description]
    got = [tuple(r[n] for n in names) for r in registry.QUERIES["doc_weighted_distance_all"](spark, sf).collect()]
    assert sorted(got) == sorted(cursor.fetchall())
    assert {r[names.index("qid")] for r in got} == {r[0] for r in con.execute("SELECT item_id FROM benchmark").fetchall()}
