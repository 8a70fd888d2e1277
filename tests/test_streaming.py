import shutil

from pyspark.sql import functions as F

from roamzone.functions.scores import standard
from roamzone.plans import protocol
from roamzone.sources import tables
from roamzone.streaming import monitor


def test_stream_answers_equal_batch(spark, sf, tmp_path):
    folder = tmp_path / "in"
    folder.mkdir()
    shutil.copy(f"{sf}/events.parquet", folder / "a.parquet")
    o, score = tables.part_objects(spark, sf), standard("sum")
    stream = monitor.monitor_topk(monitor.event_positions(spark, str(folder)), o, score, 5, 2)
    monitor.run_to_table(stream, "roam_answers", str(tmp_path / "cp"))
    got = {(r["qid"], r["tick"]): r["answer"] for r in spark.table("roam_answers").collect()}
    e = tables.read(spark, sf, "events").select(F.col("user_id").alias("qid"), F.unix_micros(F.col("ts").cast("timestamp")).alias("tick"), "event_id")
    at = tables.located(e, F.col("event_id")).dropDuplicates(["qid", "tick"])
    want = {(r["qid"], r["tick"]): r["answer"] for r in protocol.simulate(o, at, "every_tick", score, 5).collect()}
    assert set(got) == set(want)
    assert sum(got[k] != want[k] for k in want) <= e.count() - at.count()  # repeats of one tick keep the first


def test_windowed_exits(spark):
    rows = spark.createDataFrame([(1, "2024-01-01 00:00:00", True), (1, "2024-01-01 01:00:00", False), (1, "2024-01-02 01:00:00", True)], "qid long, ts string, recomputed boolean").withColumn("ts", F.col("ts").cast("timestamp"))
    got = sorted((r["ticks"], r["recomputes"]) for r in monitor.exits_by_window(rows).collect())
    assert got == [(1, 1), (2, 1)]


def test_stream_skylines_equal_batch(spark, sf, tmp_path):
    folder = tmp_path / "in"
    folder.mkdir()
    shutil.copy(f"{sf}/events.parquet", folder / "a.parquet")
    o = tables.account_objects(spark, sf, "supplier")
    monitor.run_to_table(monitor.monitor_skyline(monitor.event_positions(spark, str(folder)), o), "roam_skylines", str(tmp_path / "cp"))
    got = {(r["qid"], r["tick"]): r["answer"] for r in spark.table("roam_skylines").collect()}
    e = tables.read(spark, sf, "events").select(F.col("user_id").alias("qid"), F.unix_micros(F.col("ts").cast("timestamp")).alias("tick"), "event_id")
    at = tables.located(e, F.col("event_id")).dropDuplicates(["qid", "tick"])
    want = {(r["qid"], r["tick"]): r["answer"] for r in protocol.simulate(o, at, "every_tick").collect()}
    assert set(got) == set(want)
    assert sum(got[k] != want[k] for k in want) <= e.count() - at.count()
