"""Skylines of static attributes and the distance to a query, for many queries at once.

Ties: a statically better object at the same distance removes the other, a statically equal one doesn't.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roamzone.functions.dominance import complete
from roamzone.functions.metrics import EUCLID, Metric, place
from roamzone.functions.sweep import least_of_rivals
from roamzone.plans.shared import gathered, spread


def with_distance(objs: DataFrame, queries: DataFrame, metric: Metric = EUCLID) -> DataFrame:
    """Objects beside each query: qid, oid, x, y, a, category, d2 (orders like the distance).

    The query side is a set of positions of bounded size (a batch of queries), so it is broadcast.
    """
    o, q = objs.alias("o"), F.broadcast(queries.alias("q"))
    return o.crossJoin(q).select("q.qid", "o.oid", "o.x", "o.y", "o.a", "o.category", metric.ordering(place("o"), place("q")).alias("d2"))


def dims(objs: DataFrame) -> int:
    row = objs.select(F.size("a")).first()
    return row[0] if row else 1


def definitional(objs: DataFrame, queries: DataFrame, metric: Metric = EUCLID, where: Column | None = None) -> DataFrame:
    """No object dominates a member: an anti join (quadratic; for reference)."""
    objs = objs if where is None else objs.where(where)
    d = dims(objs)
    near = with_distance(objs, queries, metric)
    o, r = near.alias("o"), near.alias("r")
    better = (F.col("r.qid") == F.col("o.qid")) & complete(F.col("r.a"), F.col("r.d2"), F.col("o.a"), F.col("o.d2"), d)
    return o.join(r, better, "left_anti").select("qid", "oid")


def by_parts(objs: DataFrame, queries: DataFrame, keep: Callable[[np.ndarray, np.ndarray], np.ndarray], metric: Metric) -> DataFrame:
    """(qid, oid) of the rows that ``keep(statics, d2)`` leaves. What a rival rules out can't be needed to rule out others,
    as its own nearest rival does so too: tasks send what is left of their share, one task a query judges that."""
    objs = spread(objs)
    at = objs.sparkSession.sparkContext.broadcast(positions_of(queries))
    distance = (lambda xy, q: ((xy - q) ** 2).sum(axis=1)) if metric is EUCLID else metric.array

    def local(batches):
        held: dict[int, tuple] = {}
        for batch in batches:
            oid, xy, a = batch.column("oid").to_numpy(), np.column_stack([batch.column("x").to_numpy(), batch.column("y").to_numpy()]), statics_of(batch.column("a"))
            for qid, q in at.value if len(oid) else ():
                rows = oid, a, distance(xy, q)
                if qid in held:
                    rows = tuple(np.concatenate(both) for both in zip(held[qid], rows, strict=True))
                left = keep(rows[1], rows[2])
                held[qid] = tuple(x[left] for x in rows)
        for qid, (oid, a, d2) in held.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(oid), qid)), pa.array(oid), pa.array(list(a), pa.list_(pa.float64())), pa.array(d2)], ["qid", "oid", "a", "d2"])

    def judge(table: pa.Table) -> pa.Table:
        left = keep(statics_of(table.column("a")), table.column("d2").to_numpy())
        return table.take(pa.array(left)).select(["qid", "oid"])

    return objs.select("oid", "x", "y", "a").mapInArrow(local, "qid long, oid long, a array<double>, d2 double").groupBy("qid").applyInArrow(judge, "qid long, oid long")


def before_rivals(statics: np.ndarray, d2: np.ndarray, size: int = 1024) -> np.ndarray:
    """Rows nearer than all their rivals, and as near as their twins. Shares are compared pair by pair, and what a share
    rules out isn't compared again."""
    left = np.zeros(0, np.int64)
    for begin in range(0, len(d2), size):
        rows = np.concatenate([left, np.arange(begin, min(begin + size, len(d2)))])
        a, d = statics[rows], d2[rows]
        weak = np.ones((len(rows), len(rows)), bool)
        twin = weak.copy()
        for i in range(a.shape[1]):
            weak &= a[None, :, i] <= a[:, None, i]
            twin &= a[None, :, i] == a[:, None, i]
        nearer = np.where(twin, d[:, None] <= d[None], d[:, None] < d[None])
        left = rows[(nearer | ~weak).all(axis=1)]
    return left


def own_nearest_rivals(statics: np.ndarray, d2: np.ndarray) -> np.ndarray:
    """Rows whose nearest rival is themselves or a twin as near; at equal distance strict dominators go first."""
    twin, strict = least_of_rivals(statics, d2)
    return np.flatnonzero((d2 == twin) & (twin < strict))


def by_rivals(objs: DataFrame, queries: DataFrame, metric: Metric = EUCLID, where: Column | None = None) -> DataFrame:
    """A member is nearer than all its rivals (objects at least as good on all statics)."""
    return by_parts(objs if where is None else objs.where(where), queries, before_rivals, metric)


def by_nearest_rival(objs: DataFrame, queries: DataFrame, metric: Metric = EUCLID, where: Column | None = None) -> DataFrame:
    """A member is the nearest of its rivals, itself included; at equal distance strict dominators go first."""
    return by_parts(objs if where is None else objs.where(where), queries, own_nearest_rivals, metric)


def members(statics: np.ndarray, d2: np.ndarray) -> np.ndarray:
    """Positions of the skyline among rows of statics and (squared) distances.

    Rows go in an order in which no row is dominated by a later one: float sums grow with dominance, and
    where they are equal the vectors decide.
    """
    full = np.column_stack([statics, d2])
    order = np.lexsort((*full.T[::-1], full.sum(axis=1)))
    kept: list[int] = []
    chosen = np.empty((0, full.shape[1]))
    for begin in range(0, len(order), 512):
        part = order[begin : begin + 512]
        rows = full[part]
        alive = np.ones(len(part), bool)
        for k in range(0, len(chosen), 2048):
            c = chosen[k : k + 2048]
            alive[alive] = ~((c[None] <= rows[alive, None]).all(axis=2) & (c[None] < rows[alive, None]).any(axis=2)).any(axis=1)
        rest, rows = part[alive], rows[alive]
        own: list[int] = []
        for i in range(len(rest)):
            mine = rows[own]
            if not len(own) or not ((mine <= rows[i]).all(axis=1) & (mine < rows[i]).any(axis=1)).any():
                own.append(i)
        kept += rest[own].tolist()
        chosen = np.concatenate([chosen, rows[own]])
    return np.array(kept, np.int64)


def statics_of(column: pa.Array | pa.ChunkedArray) -> np.ndarray:
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    n = len(flat)
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(n, -1) if n else np.zeros((0, 1))


MEMBER = "qid long, oid long, x double, y double, a array<double>"


#: Query positions of one batch that may be shipped with the tasks.
MOST_QUERIES = 200_000


def positions_of(queries: DataFrame) -> list[tuple[int, np.ndarray]]:
    """(qid, place) of a batch of queries, whose number is checked."""
    return [(r["qid"], np.array([r["x"], r["y"]])) for r in gathered(queries.select("qid", "x", "y"), MOST_QUERIES, "queries in a batch")]


def best_rows(statics: np.ndarray, d2: np.ndarray, strong_a: np.ndarray, strong_d: np.ndarray) -> np.ndarray:
    """Rows that none of a few strong ones dominates."""
    weak = (strong_d[None] <= d2[:, None]) & ((strong_d[None] < d2[:, None]) | (strong_a[None] != statics[:, None]).any(2))
    for i in range(statics.shape[1]):
        weak &= strong_a[None, :, i] <= statics[:, None, i]
    return np.flatnonzero(~weak.any(axis=1))


def two_phase(objs: DataFrame, queries: DataFrame, metric: Metric = EUCLID, where: Column | None = None, strong: int = 24) -> DataFrame:
    """Skylines of partitions, then of what they leave. skyline(A + B) = skyline(skyline(A) + skyline(B)).

    The first phase reads each object once for all queries and keeps a running skyline for each, so a task sends
    its members only; where there are many tasks, their members are merged in two steps.
    """
    objs = spread(objs if where is None else objs.where(where))
    at = objs.sparkSession.sparkContext.broadcast(positions_of(queries))
    distance = (lambda xy, q: ((xy - q) ** 2).sum(axis=1)) if metric is EUCLID else metric.array

    def local(batches):
        held: dict[int, tuple] = {}
        for batch in batches:
            if not batch.num_rows:
                continue
            oid, xy, a = batch.column("oid").to_numpy(), np.column_stack([batch.column("x").to_numpy(), batch.column("y").to_numpy()]), statics_of(batch.column("a"))
            for qid, q in at.value:
                d2 = distance(xy, q)
                if qid in held:
                    o, p, b, d = held[qid]
                    new = best_rows(a, d2, b[:strong], d[:strong])
                    rows = np.concatenate([o, oid[new]]), np.concatenate([p, xy[new]]), np.concatenate([b, a[new]]), np.concatenate([d, d2[new]])
                else:
                    rows = oid, xy, a, d2
                keep = members(rows[2], rows[3])  # by the sum of their criteria, so strong ones come first
                held[qid] = tuple(x[keep] for x in rows)
        for qid, (oid, xy, a, _) in held.items():
            yield pa.RecordBatch.from_arrays([pa.array(np.full(len(oid), qid)), pa.array(oid), pa.array(xy[:, 0]), pa.array(xy[:, 1]), pa.array(list(a), pa.list_(pa.float64()))], ["qid", "oid", "x", "y", "a"])

    def merge(key: tuple, table: pa.Table) -> pa.Table:
        q = dict(at.value)[key[0].as_py()]
        xy = np.column_stack([table.column("x").to_numpy(), table.column("y").to_numpy()])
        return table.take(pa.array(members(statics_of(table.column("a")), distance(xy, q))))

    out = objs.select("oid", "x", "y", "a").mapInArrow(local, MEMBER)
    tasks = objs.rdd.getNumPartitions()
    if tasks > 256:
        out = out.groupBy("qid", F.pmod(F.spark_partition_id(), F.lit(int(tasks**0.5))).alias("part")).applyInArrow(merge, MEMBER)
    return out.groupBy("qid").applyInArrow(merge, MEMBER)


def expected_size(n: int, d: int) -> float:
    """Expected number of members for independent statics: ln(n)^d / d!."""
    return math.log(max(n, 1)) ** d / math.factorial(d)


def partial_skyline_udaf():
    """A grouped-aggregate UDF: list of member ids of a group, for SQL use."""
    from pyspark.sql.functions import pandas_udf

    @pandas_udf("array<long>")
    def skyline_ids(oid: pd.Series, a: pd.Series, dist: pd.Series) -> list:
        if not len(oid):
            return []
        keep = members(np.stack(a.to_numpy()), dist.to_numpy())
        return sorted(oid.to_numpy()[keep].tolist())

    return skyline_ids
