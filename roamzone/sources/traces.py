"""Query traces: positions of moving queries by tick."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from roamzone.sources.tables import UNIVERSE, axis, read


def events_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One position per event of a user, in time order (jumpy): POSITION rows."""
    e = read(spark, sf_dir, "events")
    order = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return e.select(F.col("user_id").alias("qid"), F.row_number().over(order).cast("long").alias("tick"), F.col("ts").cast("timestamp").alias("ts"), axis(F.col("event_id"), 0).alias("x"), axis(F.col("event_id"), 1).alias("y"))


def drive_trace(waypoints: DataFrame, kmh: float = 80.0, ticks: int = 300) -> DataFrame:
    """Constant speed along each query's waypoints, one position a tick (second): qid, tick, x, y.

    A leg's ticks come from its own start and end distances, so legs are computed apart from each other.
    """
    step = kmh / 3600.0
    order = Window.partitionBy("qid").orderBy("tick")
    legs = waypoints.withColumns({"x2": F.lead("x").over(order), "y2": F.lead("y").over(order)}).where("x2 is not null")
    legs = legs.withColumn("leg", F.sqrt((F.col("x2") - F.col("x")) ** 2 + (F.col("y2") - F.col("y")) ** 2))
    legs = legs.withColumn("until", F.sum("leg").over(order.rowsBetween(Window.unboundedPreceding, 0))).withColumn("since", F.col("until") - F.col("leg"))
    first, last = F.ceil(F.col("since") / F.lit(step)), F.least(F.ceil(F.col("until") / F.lit(step)) - 1, F.lit(ticks - 1).cast("long"))
    at = legs.where(first <= last).withColumn("t", F.explode(F.sequence(first, last)))
    share = (F.col("t") * F.lit(step) - F.col("since")) / F.col("leg")
    return at.select("qid", F.col("t").alias("tick"), (F.col("x") + share * (F.col("x2") - F.col("x"))).alias("x"), (F.col("y") + share * (F.col("y2") - F.col("y"))).alias("y"))


def walk_trace(users: DataFrame, kmh: float = 80.0, ticks: int = 300) -> DataFrame:
    """Straight lines from hashed starts at hashed headings, reflected at the borders: qid, tick, x, y."""
    turn = F.radians((F.col("qid") * 37 % 360).cast("double"))
    at = users.select("qid", axis(F.col("qid"), 0).alias("x0"), axis(F.col("qid"), 1).alias("y0"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(ticks - 1).cast("long"))).alias("tick"))
    gone = F.col("tick") * F.lit(kmh / 3600.0)

    def reflected(v):
        folded = F.pmod(v, F.lit(2 * UNIVERSE))
        return F.when(folded > UNIVERSE, 2 * UNIVERSE - folded).otherwise(folded)

    return at.select("qid", "tick", reflected(F.col("x0") + gone * F.cos(turn)).alias("x"), reflected(F.col("y0") + gone * F.sin(turn)).alias("y"))


def register_trace_source(spark: SparkSession) -> None:
    """``spark.read.format("roam_trace")`` with options queries, ticks, kmh: walks without any table."""
    from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

    class Share(InputPartition):
        def __init__(self, begin: int, end: int):
            self.begin, self.end = begin, end

    class Reader(DataSourceReader):
        def __init__(self, options):
            self.queries, self.ticks, self.kmh = int(options.get("queries", "100")), int(options.get("ticks", "300")), float(options.get("kmh", "80"))

        def partitions(self):
            size = max(1, self.queries // 8)
            return [Share(b, min(b + size, self.queries)) for b in range(0, self.queries, size)]

        def read(self, partition):
            import numpy as np
            import pyarrow as pa

            size = max(1, 65536 // max(1, self.ticks))
            for begin in range(partition.begin, partition.end, size):
                users = np.arange(begin, min(begin + size, partition.end), dtype=np.int64)
                qid, tick = users.repeat(self.ticks), np.tile(np.arange(self.ticks, dtype=np.int64), len(users))
                gone, turn, at = tick * self.kmh / 3600.0, np.radians(qid * 37 % 360), []
                for (shift, prime), way in zip(((271828, 999983), (314159, 999959)), (np.cos(turn), np.sin(turn)), strict=True):
                    u = (qid + shift) % prime
                    fold = (u * u % prime * u % prime * 5000.0 / prime + gone * way) % 10000.0
                    at.append(np.where(fold > 5000.0, 10000.0 - fold, fold))
                yield pa.RecordBatch.from_arrays([pa.array(c) for c in (qid, tick, *at)], ["qid", "tick", "x", "y"])

    class Trace(DataSource):
        @classmethod
        def name(cls):
            return "roam_trace"

        def schema(self):
            return "qid long, tick long, x double, y double"

        def reader(self, schema):
            return Reader(self.options)

    spark.dataSource.register(Trace)
