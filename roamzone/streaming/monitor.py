"""Streaming clients: a stateful operator keeps each query's zone and answers every position.

Positions arrive as a stream; the state of a query holds its circle, carry set and last tick. Inside the
circle the carry set is rescored, outside it a new zone comes from a broadcast snapshot of checked size.
Positions older than a query's last tick, and repeats of it, are counted and left out.
"""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from roamzone.functions.circles import Options
from roamzone.functions.scores import Score
from roamzone.plans.index import LocalIndex

ANSWER = "qid long, tick long, recomputed boolean, late long, answer array<long>"
STATE = "tick long, cx double, cy double, radius double, carry array<long>, late long"


def event_positions(spark: SparkSession, folder: str, files_per_trigger: int = 1) -> DataFrame:
    """A file stream of events as positions: qid, ts (with a watermark's type), x, y, event_id."""
    from roamzone.schemas import TABLES
    from roamzone.sources.tables import axis

    events = spark.readStream.schema(TABLES["events"]).option("maxFilesPerTrigger", files_per_trigger).parquet(folder)
    at = events.select(F.col("user_id").alias("qid"), F.col("ts").cast("timestamp").alias("ts"), axis(F.col("event_id"), 0).alias("x"), axis(F.col("event_id"), 1).alias("y"), "event_id")
    return at.withColumn("tick", F.unix_micros("ts"))


def monitor_topk(positions: DataFrame, objs: DataFrame, score: Score, k: int, m: int = 1, options: Options = Options()) -> DataFrame:
    """ANSWER rows of a stream of (qid, tick, x, y); works on a batch DataFrame's rows per micro-batch."""
    index = objs.sparkSession.sparkContext.broadcast(LocalIndex.of(objs))

    def step(key, batches, state):
        own = index.value
        place = {int(o): i for i, o in enumerate(own.oid)}
        tick, cx, cy, radius, carry, late = state.get if state.exists else (None, 0.0, 0.0, -1.0, [], 0)
        carry = [place[o] for o in carry if o in place]
        rows = pd.concat(list(batches)).sort_values("tick")
        out = []
        for t, x, y in rows[["tick", "x", "y"]].itertuples(index=False):
            if tick is not None and t <= tick:
                late += 1
                continue
            tick, q = t, np.array([x, y])
            inside = radius >= 0 and np.hypot(x - cx, y - cy) <= radius
            if not inside:
                result, r, carry = own.topk_zone(q, k, m, score, options)
                cx, cy, radius = x, y, r * score.scale
            s = score.combine(score.static(own.a[carry]), np.hypot(*(own.xy[carry] - q).T) / score.scale)
            best = np.lexsort((own.oid[carry], np.asarray(s, float)))[:k]
            out.append((key[0], t, not inside, late, own.oid[np.array(carry)[best]].tolist()))
        state.update((int(tick), float(cx), float(cy), float(radius), [int(own.oid[i]) for i in carry], int(late)))
        yield pd.DataFrame(out, columns=["qid", "tick", "recomputed", "late", "answer"])

    return positions.groupBy("qid").applyInPandasWithState(step, ANSWER, STATE, "append", GroupStateTimeout.NoTimeout)


def events_of(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1) -> DataFrame:
    """The events of a folder of tables as a stream, with ts as a watermark needs it."""
    from roamzone.schemas import TABLES

    stream = spark.readStream.schema(TABLES["events"]).option("maxFilesPerTrigger", files_per_trigger).option("pathGlobFilter", "events.parquet").parquet(sf_dir)
    return stream.withColumn("ts", F.col("ts").cast("timestamp"))


def before_purchases(purchases: DataFrame, seen: DataFrame, within: str = "2 hours") -> DataFrame:
    """(purchase, seen): events of the same user at most so long before each purchase; both sides are streams, whose
    state the watermarks bound."""
    a = purchases.where("event_type = 'purchase'").withWatermark("ts", "1 day").alias("a")
    b = seen.where("event_type <> 'purchase'").withWatermark("ts", "1 day").alias("b")
    near = (F.col("a.user_id") == F.col("b.user_id")) & (F.col("b.ts") <= F.col("a.ts")) & (F.col("b.ts") >= F.col("a.ts") - F.expr(f"INTERVAL {within}"))
    return a.join(b, near).select(F.col("a.event_id").alias("purchase"), F.col("b.event_id").alias("seen"))


def monitor_skyline(positions: DataFrame, objs: DataFrame) -> DataFrame:
    """(qid, tick, recomputed, late, answer) of a stream of positions: a stateful processor holds each query's zone, its
    members and its last tick, and asks for a new zone where a position leaves it.

    The objects (as many as an index in memory may hold) travel as arrays within the processor, since Spark sets it up
    in a worker of the driver that has no broadcasts; each task builds its index from them.
    """
    from pyspark.sql.streaming import StatefulProcessor

    from roamzone.functions import geometry as g

    whole = LocalIndex.of(objs)
    arrays = (whole.oid, whole.xy, whole.a)

    class Client(StatefulProcessor):
        def init(self, handle) -> None:
            self.index = LocalIndex(*arrays)
            self.zone = handle.getValueState("zone", "pieces array<array<array<double>>>, ids array<long>")
            self.last = handle.getValueState("last", "tick long, late long")

        def handleInputRows(self, key, rows, timers):
            held = self.zone.get()
            zone, ids = ([np.array(p) for p in held[0]], list(held[1])) if held is not None else (None, [])
            last = self.last.get()
            tick, late = last if last is not None else (None, 0)
            out = []
            for t, x, y in pd.concat(list(rows)).sort_values("tick")[["tick", "x", "y"]].itertuples(index=False):
                if tick is not None and t <= tick:
                    late += 1
                    continue
                tick, q = int(t), np.array([x, y])
                inside = zone is not None and g.contains(zone, q)
                if not inside:
                    members, zone = self.index.skyline_zone(q)
                    ids = sorted(self.index.oid[list(members)].tolist())
                out.append((key[0], tick, not inside, late, ids))
            self.zone.update(([p.tolist() for p in zone], ids) if zone is not None else ([], []))
            self.last.update((tick, late))
            yield pd.DataFrame(out, columns=["qid", "tick", "recomputed", "late", "answer"])

        def close(self) -> None:
            pass

    return positions.groupBy("qid").transformWithStateInPandas(Client(), ANSWER, "Append", "None")


def exits_by_window(answers: DataFrame, width: str = "1 day", late: str = "1 hour") -> DataFrame:
    """Recomputes per time window of answers that carry ts, with a watermark for late ones."""
    return answers.withWatermark("ts", late).groupBy(F.window("ts", width)).agg(F.count("*").alias("ticks"), F.count_if("recomputed").alias("recomputes"))


def run_to_table(stream: DataFrame, name: str, checkpoint: str, mode: str = "append") -> None:
    """Drain what is available into an in-memory table (tests and small demos)."""
    query = stream.writeStream.format("memory").queryName(name).option("checkpointLocation", checkpoint).outputMode(mode).trigger(availableNow=True).start()
    query.awaitTermination()


def run_to_files(stream: DataFrame, folder: str, checkpoint: str) -> DataFrame:
    """Drain what is available into files of a shared folder, so that no row comes to the driver, and read them."""
    query = stream.writeStream.format("parquet").option("path", folder).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()
    query.awaitTermination()
    return stream.sparkSession.read.schema(stream.schema).parquet(folder)
