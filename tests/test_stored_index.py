import numpy as np
import pytest

from roamzone import workloads
from roamzone.functions.scores import standard
from roamzone.plans import protocol
from roamzone.plans.index import LocalIndex
from roamzone.plans.stored import StoredIndex, as_path
from roamzone.sources import tables

COUNTED = ["qid", "tick", "method", "recomputed", "nodes_read", "rows_read", "radius", "edges", "client_rows", "shipped", "answer"]


@pytest.mark.parametrize("d", [1, 3])
def test_more_objects_than_a_worker_holds_are_read_from_files(monkeypatch, spark, sf, d):
    objs, at = tables.line_objects(spark, sf, d).repartition(3), workloads.walkers(spark, 3, ticks=40)
    whole = protocol.shared_index(objs)
    monkeypatch.setattr(LocalIndex, "MOST_ROWS", 5_000)  # fewer than there are
    stored = protocol.shared_index(objs)
    assert isinstance(stored.value, StoredIndex) and not isinstance(whole.value, StoredIndex)
    assert sorted(stored.value.oid) == whole.value.oid.tolist() and len(stored.value.oid) > 5_000

    def leaves(tree, node):
        return [tree.oid[node.rows].tolist()] if node.rows is not None else [x for c in node.children for x in leaves(tree, c)]

    assert leaves(stored.value, stored.value.root) == leaves(whole.value, whole.value.root)
    for how in (("both",), ("zone", standard("sum", d), 5, 1), ("zone", standard("product", d), 5, 2), ("oracle", standard("distance", d), 5, 1)):
        got, want = (protocol.simulate(objs, at, *how, index=i).select(COUNTED).orderBy("qid", "method", "tick").toPandas() for i in (stored, whole))
        assert len(want) and got.drop(columns=["radius", "answer"]).equals(want.drop(columns=["radius", "answer"]))
        assert got["answer"].map(list).tolist() == want["answer"].map(list).tolist()
        assert np.allclose(got["radius"].astype(float), want["radius"].astype(float), equal_nan=True)


def test_exact_cells_of_all_refuse_stored_objects(monkeypatch, spark, sf):
    monkeypatch.setattr(LocalIndex, "MOST_ROWS", 100)
    stored = protocol.shared_index(tables.part_objects(spark, sf)).value
    with pytest.raises(ValueError):
        protocol.exhaustive_zone(stored, np.array([2500.0, 2500.0]))


def test_indexes_of_many_objects_are_stored_unless_cells_need_them_in_memory(monkeypatch, spark, sf):
    monkeypatch.setattr(protocol, "MOST_IN_WORKERS", 100)
    parts = tables.part_objects(spark, sf)
    assert isinstance(protocol.shared_index(parts, ("zone", "every_tick")).value, StoredIndex)
    assert not isinstance(protocol.shared_index(parts, ("zone", "basic")).value, StoredIndex)


def test_folders_that_only_spark_reads_hold_no_index():
    assert as_path("file:/tmp/a") == as_path("file:///tmp/a") == as_path("/tmp/a") == "/tmp/a"
    assert as_path("hdfs://host/a") is None
