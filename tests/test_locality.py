import pytest
from pyspark.sql import functions as F

from roamzone.functions.scores import standard
from roamzone.operators import topk
from roamzone.plans import protocol
from roamzone.plans.index import LocalIndex
from roamzone.sources import tables, traces
from roamzone.workloads import walkers


@pytest.fixture(scope="module")
def places(spark, sf):
    """Short and long walks, a jumpy trace and one of a single position."""
    at = walkers(spark, 12, ticks=40).unionByName(walkers(spark, 3, 9000.0, 60).withColumn("qid", F.col("qid") + 100))
    jumps = traces.events_trace(spark, sf).where("qid % 5 = 0 and tick < 9").select(F.col("qid") + 1000, "tick", "x", "y")
    return at.union(jumps).union(at.where("qid = 1 and tick = 0").withColumn("qid", F.lit(5000).cast("long"))).cache()


def answers(df):
    return {(r["qid"], r["tick"]): list(r["answer"]) for r in df.collect()}


@pytest.mark.parametrize("name", [None, "sum", "product", "distance"])
def test_regions_answer_as_the_whole_index(monkeypatch, spark, sf, places, name):
    score = name and standard(name)
    objs = tables.account_objects(spark, sf, "supplier") if score is None else tables.part_objects(spark, sf)
    want = answers(protocol.simulate(objs, places, "every_tick", score, 5))
    monkeypatch.setattr(LocalIndex, "of", None)  # regions gather no objects
    got = protocol.simulate(objs, places, "zone", score, 5, 3, cut=True).cache()
    assert answers(got) == want and 0 < got.where("not recomputed").count()
    assert answers(protocol.rounds(objs, places, score, 5, 3)) == want
    if score is not None:
        rows = topk.every_tick(objs, places, score, 5).groupBy("qid", "tick").agg(F.transform(F.array_sort(F.collect_list(F.struct("rank", "oid"))), lambda r: r["oid"]).alias("answer"))
        assert answers(rows) == want


def test_fewer_objects_than_asked_for(spark, places):
    objs = spark.createDataFrame([(7, 10.0, 20.0, [0.5]), (9, 4000.0, 20.0, [0.1])], "oid long, x double, y double, a array<double>")
    assert {tuple(sorted(r)) for r in answers(protocol.rounds(objs, places, standard("sum", 1), 5, 2)).values()} == {(7, 9)}
    assert {tuple(r) for r in answers(protocol.rounds(objs.limit(0), places)).values()} == {()}
