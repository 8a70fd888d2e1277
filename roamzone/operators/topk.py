"""Top-k under a monotone score of statics and distance."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roamzone.functions.metrics import EUCLID, Metric, place
from roamzone.functions.scores import Score
from roamzone.plans.index import LocalIndex
from roamzone.plans.locality import by_region
from roamzone.plans.shared import spread


def scored(objs: DataFrame, queries: DataFrame, score: Score, metric: Metric = EUCLID, coords: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """Objects beside each query of a batch (broadcast, bounded): qid, oid, coordinates, a, dist, score."""
    o, q = objs.alias("o"), F.broadcast(queries.alias("q"))
    dist = metric.column(place("o", coords), place("q", coords))
    rows = o.crossJoin(q).select("q.qid", *[F.col(f"q.{c}").alias(f"q{c}") for c in coords], "o.oid", *[f"o.{c}" for c in coords], "o.a", dist.alias("dist"))
    return rows.withColumn("score", score.column(lambda i: F.get(F.col("a"), F.lit(i)), F.col("dist")))


def search(objs: DataFrame, queries: DataFrame, score: Score, k: int, metric: Metric = EUCLID, ordered: bool = True, where: Column | None = None, coords: tuple[str, ...] = ("x", "y")) -> DataFrame:
    """The k best per query: qid, rank, oid, score and what ``scored`` has. Ties go by oid.

    The rank filter becomes a group limit before the shuffle, so each task sends k rows a query. Without
    ``ordered`` the rank is by oid within the set.
    """
    rows = scored(spread(objs if where is None else objs.where(where)), queries, score, metric, coords)
    best = rows.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("score", "oid"))).where(F.col("rank") <= k)
    if not ordered:
        best = best.withColumn("rank", F.row_number().over(Window.partitionBy("qid").orderBy("oid")))
    return best


def search_one(objs: DataFrame, x: float, y: float, score: Score, k: int) -> DataFrame:
    """One query: a global top-k without any shuffle of the objects."""
    query = objs.sparkSession.range(1).select(F.lit(0).cast("long").alias("qid"), F.lit(float(x)).alias("x"), F.lit(float(y)).alias("y"))
    return scored(objs, query, score).orderBy("score", "oid").limit(k)


def every_tick(objs: DataFrame, positions: DataFrame, score: Score, k: int) -> DataFrame:
    """The recompute baseline: top-k at each (qid, tick). Every position is held against all objects that can be among
    the k best anywhere in its region, which are the whole tables' k best there."""
    def run(index: LocalIndex, rows: pd.DataFrame, at_once: int = 1 << 22) -> pd.DataFrame:
        out, static = [], score.static(index.a)
        size = max(1, at_once // max(1, len(index.oid)))
        for begin in range(0, len(rows), size):
            part = rows.iloc[begin : begin + size]
            gap = part[["x", "y"]].to_numpy()[:, None] - index.xy[None]
            dist = np.sqrt(gap[..., 0] * gap[..., 0] + gap[..., 1] * gap[..., 1]) / score.scale
            s = np.stack([np.asarray(score.combine(static, row), float) for row in dist]) if static.dtype == object else np.asarray(score.combine(static[None], dist), float)
            best = np.argsort(s, axis=1, kind="stable")[:, :k]  # objects are in the order of their ids
            n = best.shape[1]
            out.append(pd.DataFrame({"qid": part["qid"].to_numpy().repeat(n), "tick": part["tick"].to_numpy().repeat(n), "rank": np.tile(np.arange(1, n + 1), len(part)), "oid": index.oid[best].ravel(), "score": np.take_along_axis(s, best, axis=1).ravel()}))
        return pd.concat(out)

    return by_region(objs, positions, run, "qid long, tick long, rank int, oid long, score double", score, k)


def changes(results: DataFrame) -> DataFrame:
    """Ticks at which a query's result set differs from the tick before (the first tick included)."""
    sets = results.groupBy("qid", "tick").agg(F.array_sort(F.collect_list("oid")).alias("ids"))
    past = F.lag("ids").over(Window.partitionBy("qid").orderBy("tick"))
    return sets.withColumn("past", past).where(F.col("past").isNull() | (F.col("past") != F.col("ids"))).select("qid", "tick")
