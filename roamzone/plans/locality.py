"""Monitoring without an index of all objects: positions are dealt into regions, and each region gets the objects that
can be in an answer somewhere in it.

A region is the box of all positions of the queries dealt to it. Objects are read by their tasks alone (twice for a
top-k), and only candidates travel; the driver sees one row a region.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from roamzone.functions.scores import Score
from roamzone.functions.sweep import least_of_rivals
from roamzone.operators.skyline import statics_of
from roamzone.plans.index import LocalIndex
from roamzone.plans.shared import gathered, spread
from roamzone.sources.tables import UNIVERSE

#: Side of the smallest regions' grid; queries that range farther go to grids of twice, four times ... that side.
SIDE = UNIVERSE / 40
MOST_REGIONS = 100_000
#: Cells that one step holds beside a share of objects.
AT_ONCE = 256


def dealt(positions: DataFrame) -> DataFrame:
    """(qid, tick, x, y, region): all positions of a query are in one region."""
    ends = positions.groupBy("qid").agg(*[f(c).alias(f"{c}{i}") for c in ("x", "y") for i, f in enumerate((F.min, F.max))])
    size = F.greatest(F.col("x1") - F.col("x0"), F.col("y1") - F.col("y0"))
    level = F.greatest(F.ceil(F.log2(F.greatest(size, F.lit(1e-9)) / F.lit(SIDE))), F.lit(0))
    at = lambda c: F.floor((F.col(f"{c}0") + F.col(f"{c}1")) / 2 / (F.lit(SIDE) * F.pow(F.lit(2.0), level)))
    own = ends.select("qid", F.concat_ws("/", level, at("x"), at("y")).alias("region"))
    return positions.select("qid", "tick", "x", "y").join(own, "qid")


def boxes_of(placed: DataFrame) -> tuple[list[str], np.ndarray]:
    """Names and boxes (x0, y0, x1, y1) of the regions, whose number is checked."""
    rows = placed.groupBy("region").agg(F.min("x").alias("x0"), F.min("y").alias("y0"), F.max("x").alias("x1"), F.max("y").alias("y1"))
    found = sorted(gathered(rows, MOST_REGIONS, "regions"))
    return [r["region"] for r in found], np.array([[r[c] for c in ("x0", "y0", "x1", "y1")] for r in found]).reshape(-1, 4)


def reaches(xy: np.ndarray, boxes: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Squared least and greatest distance from each box (rows) to each place (columns)."""
    near, far = 0.0, 0.0
    for i in range(2):
        lo, hi = boxes[:, i, None], boxes[:, i + 2, None]
        near = near + np.maximum(np.maximum(lo - xy[:, i], xy[:, i] - hi), 0) ** 2
        far = far + np.maximum(np.abs(xy[:, i] - lo), np.abs(xy[:, i] - hi)) ** 2
    return near, far


def possible_members(a: np.ndarray, near: np.ndarray, far: np.ndarray) -> np.ndarray:
    """Rows that no rival is nearer than from everywhere in a box. What is ruled out isn't needed to rule out others."""
    twin, strict = least_of_rivals(a, far)
    return np.flatnonzero(np.minimum(twin, strict) >= near * (1 - 1e-12))


def possible_near(index: LocalIndex, rows: pd.DataFrame) -> LocalIndex:
    """The objects that can be a skyline member in the box of some positions."""
    ends = rows[["x", "y"]].to_numpy()
    near, far = reaches(index.xy, np.concatenate([ends.min(0), ends.max(0)])[None])
    keep = possible_members(index.a, near[0], far[0])
    return LocalIndex(index.oid[keep], index.xy[keep], index.a[keep])


def fields(batch: pa.RecordBatch | pa.Table) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    return batch.column("oid").to_numpy(), np.column_stack([batch.column("x").to_numpy(), batch.column("y").to_numpy()]), statics_of(batch.column("a"))


def batch_of(region: np.ndarray, oid: np.ndarray, xy: np.ndarray, a: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(region, pa.int64()), pa.array(oid), pa.array(xy[:, 0]), pa.array(xy[:, 1]), pa.array(list(a), pa.list_(pa.float64()))], ["at", "oid", "x", "y", "a"])


CANDIDATE = "at long, oid long, x double, y double, a array<double>"


def skyline_candidates(objs: DataFrame, boxes: np.ndarray) -> DataFrame:
    """CANDIDATE rows: objects that a task's others leave as a possible member in a box; ``at`` is the box's number."""
    shipped = objs.sparkSession.sparkContext.broadcast(boxes)

    def local(batches):
        held: dict[int, tuple] = {}
        for batch in batches:
            if not batch.num_rows:
                continue
            oid, xy, a = fields(batch)
            for begin in range(0, len(shipped.value), AT_ONCE):
                near, far = reaches(xy, shipped.value[begin : begin + AT_ONCE])
                for i in range(len(near)):
                    rows = oid, xy, a, near[i], far[i]
                    if begin + i in held:
                        rows = tuple(np.concatenate(both) for both in zip(held[begin + i], rows, strict=True))
                    keep = possible_members(*rows[2:])
                    held[begin + i] = tuple(x[keep] for x in rows)
        for at, (oid, xy, a, _, _) in held.items():
            yield batch_of(np.full(len(oid), at), oid, xy, a)

    return objs.select("oid", "x", "y", "a").mapInArrow(local, CANDIDATE)


def topk_candidates(objs: DataFrame, boxes: np.ndarray, score: Score, k: int) -> DataFrame:
    """CANDIDATE rows: objects whose best score over a box is no worse than the k-th least of all worst scores over it."""
    spark = objs.sparkSession
    shipped = spark.sparkContext.broadcast(boxes)
    objs = objs.select("oid", "x", "y", "a")

    def shares(batch, limit: Callable[[], float], size: int = 1024):
        """Rows by their score at no distance, in shares, until none can be within the limit."""
        oid, xy, a = fields(batch)
        static = score.static(a)
        least = np.asarray(score.combine(static, np.zeros(len(static))), float)
        order = np.argsort(least, kind="stable")
        for begin in range(0, len(order), size):
            rows = order[begin : begin + size]
            if least[rows[0]] > limit():
                return
            yield oid[rows], xy[rows], a[rows], static[rows]

    def scored(static, d2: np.ndarray) -> np.ndarray:
        d = np.sqrt(d2) / score.scale
        return np.asarray(score.combine(static[None], d), float) if static.dtype != object else np.stack([np.asarray(score.combine(static, row), float) for row in d])

    def worst(batches):
        n = len(shipped.value)
        held = np.full((n, k), np.inf)
        for batch in batches:
            for _, xy, _, static in shares(batch, lambda: held.max(initial=-np.inf)) if batch.num_rows else ():
                for begin in range(0, n, AT_ONCE):
                    part = slice(begin, begin + AT_ONCE)
                    both = np.concatenate([held[part], scored(static, reaches(xy, shipped.value[part])[1])], axis=1)
                    held[part] = np.partition(both, k - 1, axis=1)[:, :k]
        at, _ = np.nonzero(held < np.inf)
        yield pa.RecordBatch.from_arrays([pa.array(at, pa.int64()), pa.array(held[held < np.inf])], ["at", "worst"])

    ends = objs.mapInArrow(worst, "at long, worst double").groupBy("at").agg(F.get(F.array_sort(F.collect_list("worst")), F.lit(k - 1)).alias("limit"))
    limits = np.full(len(boxes), np.inf)
    for r in gathered(ends, MOST_REGIONS, "regions"):
        limits[r["at"]] = np.inf if r["limit"] is None else r["limit"] + 1e-9 * max(1.0, abs(r["limit"]))
    bounds = spark.sparkContext.broadcast(limits)

    def within(batches):
        for batch in batches:
            for oid, xy, a, static in shares(batch, lambda: bounds.value.max(initial=-np.inf)) if batch.num_rows else ():
                for begin in range(0, len(shipped.value), AT_ONCE):
                    part = slice(begin, begin + AT_ONCE)
                    at, i = np.nonzero(scored(static, reaches(xy, shipped.value[part])[0]) <= bounds.value[part, None])
                    if len(i):
                        yield batch_of(at + begin, oid[i], xy[i], a[i])

    return objs.mapInArrow(within, CANDIDATE)


def by_region(objs: DataFrame, positions: DataFrame, run: Callable[[LocalIndex, pd.DataFrame], pd.DataFrame], schema: str, score: Score | None = None, k: int = 0) -> DataFrame:
    """``run(index, rows)`` for each region: an index of its candidates (of skylines without a score) and its positions."""
    spark = objs.sparkSession
    placed = dealt(positions)
    names, boxes = boxes_of(placed)
    objs = spread(objs)
    found = skyline_candidates(objs, boxes) if score is None else topk_candidates(objs, boxes, score, k)
    numbers = spark.createDataFrame([(n, i) for i, n in enumerate(names)], "region string, at long")

    def one(rows: pd.DataFrame, own: pd.DataFrame) -> pd.DataFrame:
        own = own.sort_values("oid")
        xy, a = own[["x", "y"]].to_numpy(), np.stack(own["a"].to_numpy()) if len(own) else np.zeros((0, 1))
        index = LocalIndex(own["oid"].to_numpy(), xy, a)
        return run(possible_near(index, rows) if score is None else index, rows)

    placed = placed.join(F.broadcast(numbers), "region").select("at", "qid", "tick", "x", "y")  # one row a region
    return placed.groupBy("at").cogroup(found.groupBy("at")).applyInPandas(one, schema)
