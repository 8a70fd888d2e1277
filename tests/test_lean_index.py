import pickle

import numpy as np
from pyspark.sql import functions as F

from roamzone.plans import protocol
from roamzone.plans.index import LocalIndex
from roamzone.sources import tables


def test_index_comes_packed_and_without_nodes(monkeypatch, spark, sf):
    from pyspark.sql.classic.dataframe import DataFrame

    objs = tables.line_objects(spark, sf, 3)
    monkeypatch.setattr(DataFrame, "toPandas", None)
    tree = LocalIndex.of(objs.repartition(3))
    assert tree._root is None and len(tree.oid) == objs.count() and (np.diff(tree.oid) >= 0).all()
    found = tree.skyline(np.array([2500.0, 2500.0])).tolist()
    again = pickle.loads(pickle.dumps(tree))
    assert tree._root is not None and again._root is None and again.skyline(np.array([2500.0, 2500.0])).tolist() == found
    assert len(protocol.shared_index(objs).value.oid) == len(tree.oid)
    assert len(LocalIndex.of(objs.where(F.lit(False))).oid) == 0
