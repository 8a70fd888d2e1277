"""Regions of positions by preference: where one object is preferred to another, where an object cannot enter the
result, and where the result stays as it is. They are tested point by point, never drawn."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roamzone.functions.scores import Score
from roamzone.operators import topk
from roamzone.plans.shared import spread


def score_at(score: Score, o: Column, x: Column, y: Column) -> Column:
    """Score at (x, y) of an object given as a struct with x, y and a."""
    dist = F.sqrt((o["x"] - x) * (o["x"] - x) + (o["y"] - y) * (o["y"] - y))
    return score.column(lambda i: F.get(o["a"], F.lit(i)), dist)


def prefers(score: Score, o: Column, p: Column, x: Column, y: Column) -> Column:
    """Is (x, y) in the preferred region of o over p: o scores no worse there?"""
    return score_at(score, o, x, y) <= score_at(score, p, x, y)


def irrelevant(score: Score, result: Column, p: Column, x: Column, y: Column) -> Column:
    """Is (x, y) in the irrelevant region of p: all result objects are preferred to it there?"""
    return F.forall(result, lambda o: prefers(score, o, p, x, y))


def results(objs: DataFrame, queries: DataFrame, score: Score, k: int) -> DataFrame:
    """(qid, result): the top-k as an array of structs, best first."""
    best = topk.search(objs, queries, score, k).select("qid", F.struct("rank", "oid", "x", "y", "a").alias("o"))
    return best.groupBy("qid").agg(F.array_sort(F.collect_list("o")).alias("result"))


def optimal_contains(objs: DataFrame, queries: DataFrame, positions: DataFrame, score: Score, k: int) -> DataFrame:
    """(qid, probe, inside): is a position in the irrelevant regions of all other objects, that is in the largest zone?

    One read of the objects: at each position the best of the others is held against the worst of the result.
    """
    found = results(objs, queries, score, k)
    asked = positions.join(found, "qid").select("qid", "probe", F.col("x").alias("px"), F.col("y").alias("py"), "result")
    asked = asked.withColumn("worst", F.array_max(F.transform("result", lambda o: score_at(score, o, F.col("px"), F.col("py"))))).withColumn("ids", F.transform("result", lambda o: o["oid"])).drop("result")
    rows = spread(objs).select("oid", F.struct("x", "y", "a").alias("p")).crossJoin(F.broadcast(asked))  # one row a position of the batch
    others = rows.where(~F.array_contains("ids", F.col("oid"))).groupBy("qid", "probe").agg(F.min(score_at(score, F.col("p"), F.col("px"), F.col("py"))).alias("best"), F.first("worst").alias("worst"))
    return others.select("qid", "probe", (F.col("worst") <= F.col("best")).alias("inside"))
