import pytest
from pyspark.sql import functions as F

from roamzone.functions.scores import standard
from roamzone.operators import network
from roamzone.plans import protocol


def test_rounds_leave_no_position(spark):
    objs = spark.createDataFrame([(i, 1000.0 * i, 1000.0 * (i % 2), [0.1 * i]) for i in range(5)], "oid long, x double, y double, a array<double>")
    at = spark.range(4).select(F.lit(1).cast("long").alias("qid"), F.col("id").alias("tick"), (F.col("id") * 1200.0).alias("x"), F.lit(0.0).alias("y"))
    rows = protocol.rounds(objs, at, standard("sum", 1), 2, 1).collect()
    assert sorted(r["tick"] for r in rows) == [0, 1, 2, 3] and len({r["from_tick"] for r in rows}) > 1
    with pytest.raises(ValueError, match="left"):
        protocol.rounds(objs, at, standard("sum", 1), 2, 1, most_rounds=1)
    assert protocol.rounds(objs, at.limit(0), standard("sum", 1), 2, 1).count() == 0


def test_unfinished_distances_raise(spark):
    with pytest.raises(ValueError, match="improve"):
        network.distances(network.lattice(spark, 5), spark.range(1).select(F.col("id").alias("qid"), F.col("id").alias("vertex")), most_rounds=2)
