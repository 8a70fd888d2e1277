from pyspark.sql import functions as F

from roamzone import workloads


def settings(monkeypatch, spark, name):
    """(objects, cars, ticks) of each setting of an experiment over 30,000 objects, without its costs."""
    objs = spark.range(30_000).select(F.col("id").alias("oid"), F.rand(1).alias("x"), F.rand(2).alias("y"), F.array(F.rand(3)).alias("a"))
    seen = lambda o, at, *a, **b: at.agg(F.countDistinct("qid").alias("cars"), F.countDistinct("tick").alias("ticks")).crossJoin(o.agg(F.count("*").alias("read")))
    for kind in ("line_objects", "part_objects"):
        monkeypatch.setattr(workloads.tables, kind, lambda *a: objs)
    monkeypatch.setattr(workloads.protocol, "shared_index", lambda o: None)
    monkeypatch.setattr(workloads, "skyline_costs", seen)
    monkeypatch.setattr(workloads, "topk_costs", seen)
    return getattr(workloads, name)(spark, "").collect()


def test_sweeps_read_every_object(monkeypatch, spark):
    for name, n, ticks in (("w02_skyline_dimensions", 4, 300), ("w03_skyline_distribution", 4, 300), ("w04_skyline_speed", 5, 300), ("w08_topk_sum", 5, 3600), ("w12_topk_dimensions", 4, 3600), ("w13_topk_speed", 5, 3600)):
        rows = settings(monkeypatch, spark, name)
        assert [(r["read"], r["cars"], r["ticks"]) for r in rows] == [(30_000, 100, ticks)] * n


def test_cardinalities_are_the_surveys(monkeypatch, spark):
    assert [r["read"] for r in settings(monkeypatch, spark, "w11_topk_cardinality")] == [30_000] * 5  # smaller than the least size
    assert workloads.SIZES == (50_000, 75_000, 100_000, 125_000, 150_000)
