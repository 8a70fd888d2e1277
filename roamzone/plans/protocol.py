"""Continuous monitoring: clients that ask for a new answer only when they leave their safe zone.

``simulate`` replays positions of many queries in parallel, one group a query, against a broadcast index of
checked size, and returns a cost row and the answer for every tick. ``rounds`` is the distributed form for object
sets of any size: each region of positions meets the objects that can be in an answer there.
"""

from __future__ import annotations

import time

import numpy as np
import pandas as pd
from pyspark import Broadcast
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from roamzone.functions import geometry as g
from roamzone.functions.circles import Options
from roamzone.functions.scores import Score
from roamzone.plans.index import LocalIndex
from roamzone.plans.locality import by_region, possible_near
from roamzone.plans.shared import checkpointed, dealt_out

TICK = "qid long, tick long, method string, recomputed boolean, nodes_read long, rows_read long, server_us double, client_us double, radius double, edges int, client_rows long, shipped long, answer array<long>"
SKYLINE_METHODS = ("every_tick", "exhaustive_zone", "oracle", "zone", "no_prune", "no_active", "basic")
TOPK_METHODS = ("every_tick", "oracle", "zone")


def exhaustive_zone(index: LocalIndex, q: np.ndarray) -> tuple[list[int], list[np.ndarray]]:
    """All exact cells, every node read: members' intersected, others' subtracted. The index makes the cells once, as no query
    changes them; those whose box the members' zone doesn't meet cut nothing from it."""
    nodes, held = index.nodes
    index.reads, index.rows = index.reads + len(nodes), index.rows + int(held.sum())
    cells, _ = index.cells
    members = cells.holding(q).tolist()
    zone = [g.BOX]
    for i in members:
        zone = g.intersect(zone, cells.of(i))
    if zone:
        corners = np.concatenate(zone)
        for i in np.setdiff1d(cells.meeting(corners.min(0), corners.max(0)), members).tolist():
            zone = g.subtract(zone, cells.of(i))
    return members, zone


COLUMNS = [c.split()[0] for c in TICK.split(", ")]


def stay(held, points: np.ndarray, begin: int) -> int:
    """First position after ``begin`` that isn't held; ever longer stretches are tested at once."""
    at, size = begin + 1, 16
    while at < len(points):
        out = np.flatnonzero(~held(points[at : at + size]))
        if len(out):
            return at + int(out[0])
        at, size = at + size, size * 2
    return len(points)


def corners_of(zone: list[np.ndarray]) -> int:
    return sum(map(len, zone))


def box_around(points: np.ndarray, margin: float = 1.0) -> np.ndarray:
    """Corners of the box of some places, a little wider."""
    (x0, y0), (x1, y1) = points.min(0) - margin, points.max(0) + margin
    return np.array([[x0, y0], [x1, y0], [x1, y1], [x0, y1]])


def skyline_trace(index: LocalIndex, rows: pd.DataFrame, method: str, cut: bool = False) -> list[tuple]:
    """TICK rows of one query's ticks. With method "both" the zone's rows and those of the oracle bound, whose exits are the
    same and whose costs are the search's alone. ``cut`` zones end at the box of the trace, beyond which no tick asks."""
    out = []
    qid, ticks, points = int(rows["qid"].iloc[0]), rows["tick"].tolist(), rows[["x", "y"]].to_numpy()
    box = box_around(points) if cut and len(points) else g.BOX
    i = 0
    while i < len(points):
        q = points[i]
        costs = []
        if method in ("every_tick", "oracle", "both"):
            index.reads = index.rows = 0
            t1 = time.perf_counter_ns()
            members = index.skyline(q)
            costs.append(["every_tick" if method == "every_tick" else "oracle", index.reads, index.rows, (time.perf_counter_ns() - t1) / 1000, len(members)])
        zone, until, client = None, i + 1, 0.0
        if method != "every_tick":
            index.reads = index.rows = 0
            made = index.cells[1] if method in ("exhaustive_zone", "basic") else 0.0  # these methods keep no cells: each recompute bears them
            t1 = time.perf_counter_ns()
            if method in ("exhaustive_zone", "basic"):
                members, zone = exhaustive_zone(index, q)
            else:
                members, zone = index.skyline_zone(q, prune=method != "no_prune", active=method != "no_active", box=box)
            if method != "oracle":
                costs.append(["zone" if method == "both" else method, index.reads, index.rows, made + (time.perf_counter_ns() - t1) / 1000, len(members) + corners_of(zone)])
            t1 = time.perf_counter_ns()
            until = stay(lambda some, zone=zone: g.contains_many(zone, some), points, i)
            client = (time.perf_counter_ns() - t1) / 1000 / (until - i)
        ids, edges = sorted(index.oid[list(members)].tolist()), g.edge_count(zone) if zone is not None else None
        for name, reads, seen, micros, shipped in costs:
            out.append((qid, ticks[i], name, True, reads, seen, micros, client, None, edges, 0, shipped, ids))
            out += [(qid, t, name, False, 0, 0, 0.0, client, None, None, corners_of(zone) if name != "oracle" else 0, 0, ids) for t in ticks[i + 1 : until]]
        i = until
    return out


def topk_trace(index: LocalIndex, rows: pd.DataFrame, method: str, score: Score, k: int, m: int, ordered: bool, options: Options, how: str, cut: bool = False) -> list[tuple]:
    """TICK rows of one query's ticks. The oracle bound searches only where the result set changes; which ticks these are
    is told by zones whose costs don't count. ``cut`` circles reach no farther than the trace goes on."""
    if method == "oracle":
        return oracle_trace(index, rows, topk_trace(index, rows, "zone", score, k, max(m, 5), ordered, options, how), score, k, ordered)
    out = []
    qid, ticks, points = int(rows["qid"].iloc[0]), rows["tick"].tolist(), rows[["x", "y"]].to_numpy()
    statics = index.statics(score)
    i = 0
    while i < len(points):
        q = points[i]
        index.reads = index.rows = 0
        t1 = time.perf_counter_ns()
        if method == "every_tick":
            result, radius, carry = index.topk(q, k, score), None, []
        else:
            reach = (np.hypot(*(points[i:] - q).T).max() + 1.0) / score.scale if cut else np.inf
            result, radius, carry = index.topk_zone(q, k, m, score, options, how, reach=reach)
            radius *= score.scale
        server = (time.perf_counter_ns() - t1) / 1000
        ids = index.oid[result].tolist()
        out.append((qid, ticks[i], method, True, index.reads, index.rows, server, 0.0, radius, None, 0, len(carry), ids if ordered else sorted(ids)))
        until = i + 1
        if method == "zone":
            t1 = time.perf_counter_ns()
            until = stay(lambda some, q=q, radius=radius: np.hypot(*(some - q).T) <= radius, points, i)
            answers, rescored = None, 0
            if until > i + 1 and (ordered or m > 1):
                own = np.array(carry)[np.argsort(index.oid[carry], kind="stable")]
                rescored = len(own)
                away = np.hypot(*(points[i + 1 : until, None] - index.xy[own][None]).transpose(2, 0, 1)) / score.scale
                s = np.stack([np.asarray(score.combine(statics[own], row), float) for row in away]) if statics.dtype == object else np.asarray(score.combine(statics[own][None], away), float)
                answers = index.oid[own[np.argsort(s, axis=1, kind="stable")[:, :k]]]
                answers = answers if ordered else np.sort(answers, axis=1)
            client = (time.perf_counter_ns() - t1) / 1000 / max(1, until - i - 1)
            for j, t in enumerate(ticks[i + 1 : until]):
                out.append((qid, t, method, False, 0, 0, 0.0, client, None, None, rescored, 0, answers[j].tolist() if answers is not None else ids if ordered else sorted(ids)))
        i = until
    return out


def oracle_trace(index: LocalIndex, rows: pd.DataFrame, known: list[tuple], score: Score, k: int, ordered: bool) -> list[tuple]:
    out, past = [], None
    for (qid, tick, x, y), (*_, answer) in zip(rows[["qid", "tick", "x", "y"]].itertuples(index=False), known, strict=True):
        changed, index.reads, index.rows, t1 = frozenset(answer) != past, 0, 0, time.perf_counter_ns()
        if changed:
            index.topk(np.array([x, y]), k, score)
            past = frozenset(answer)
        server = (time.perf_counter_ns() - t1) / 1000 if changed else 0.0
        out.append((qid, tick, "oracle", changed, index.reads, index.rows, server, 0.0, None, None, len(answer) if ordered and not changed else 0, len(answer) if changed else 0, answer))
    return out


#: Methods over exact cells of all objects, which only an index in memory makes.
OF_CELLS = frozenset(("exhaustive_zone", "basic", "no_active"))
#: An index of more objects is read from files, whose leaves lie together, unless a method needs it in memory.
MOST_IN_WORKERS = 1_000_000


def shared_index(objs: DataFrame, methods: tuple[str, ...] = ()) -> Broadcast:
    """The index of an object set, for several simulations over it: broadcast whole, or where it has many objects as the names
    of its files in the shared folder."""
    from roamzone.plans.stored import laid_out

    most = LocalIndex.MOST_ROWS if OF_CELLS & set(methods) else min(MOST_IN_WORKERS, LocalIndex.MOST_ROWS)
    return objs.sparkSession.sparkContext.broadcast(laid_out(objs) if objs.count() > most else LocalIndex.of(objs))


def simulate(objs: DataFrame, positions: DataFrame, method: str = "zone", score: Score | None = None, k: int = 10, m: int = 1, ordered: bool = True, options: Options = Options(), how: str = "recursive", index: Broadcast | None = None, cut: bool = False) -> DataFrame:
    """Cost and answer per tick: of the skyline without a score, of the top-k with one. With ``cut`` zones end with what
    the trace can reach, and without an ``index`` each region has one of its own candidates, so that no object set is too
    large: recomputes and answers are the same, costs, radii and edges aren't those of whole zones."""
    def trace(own: LocalIndex, rows: pd.DataFrame) -> list[tuple]:
        rows = rows.sort_values("tick", ignore_index=True)
        return skyline_trace(own, rows, method, cut) if score is None else topk_trace(own, rows, method, score, k, m, ordered, options, how, cut)

    if cut and index is None:
        def run(own: LocalIndex, rows: pd.DataFrame) -> pd.DataFrame:
            return pd.DataFrame([t for _, r in rows.groupby("qid") for t in trace(possible_near(own, r) if score is None else own, r)], columns=COLUMNS)

        return by_region(objs, positions, run, TICK, score, k)
    index = index or shared_index(objs, (method,))
    return dealt_out(positions.select("qid", "tick", "x", "y"), "qid").groupBy("qid").applyInPandas(lambda rows: pd.DataFrame(trace(index.value, rows), columns=COLUMNS), TICK)


def rounds(objs: DataFrame, positions: DataFrame, score: Score | None = None, k: int = 10, m: int = 1, most_rounds: int | None = None) -> DataFrame:
    """(qid, tick, from_tick, answer): for each position the tick of the zone it falls under and its answer, computed
    in rounds: the skyline without a score, the top-k with one. No object comes to the driver.

    A round asks for the zones of all waiting queries and finds each one's first exit; there are as many rounds as the most
    restless query has recomputes. Rounds of queries of one region run in one task, over the objects that can be in an
    answer there. Positions left after ``most_rounds``, if given, are an error.
    """
    def run(own: LocalIndex, rows: pd.DataFrame) -> pd.DataFrame:
        out = []
        for _, r in rows.groupby("qid"):
            r, n = r.sort_values("tick", ignore_index=True), 0
            for qid, tick, _, recomputed, *_, answer in skyline_trace(possible_near(own, r), r, "zone", True) if score is None else topk_trace(own, r, "zone", score, k, m, True, Options(), "recursive", True):
                if recomputed:
                    n, since = n + 1, tick
                out.append((qid, tick, since, answer, n))
        return pd.DataFrame(out, columns=["qid", "tick", "from_tick", "answer", "round"])

    done = by_region(objs, positions, run, "qid long, tick long, from_tick long, answer array<long>, round long", score, k)
    if most_rounds is not None:
        done = checkpointed(done)
        if not done.where(F.col("round") > most_rounds).isEmpty():
            raise ValueError(f"positions are left after {most_rounds} rounds")
    return done.drop("round")


def escape_distance(costs: DataFrame, positions: DataFrame) -> DataFrame:
    """(qid, zones, metres) per query: mean distance travelled within a zone until it is left. The zone that the trace
    ends in isn't counted; a query that never left one has no distance."""
    order = Window.partitionBy("qid").orderBy("tick")
    moved = positions.withColumn("step", F.coalesce(F.sqrt((F.col("x") - F.lag("x").over(order)) ** 2 + (F.col("y") - F.lag("y").over(order)) ** 2), F.lit(0.0)))
    both = moved.join(costs.select("qid", "tick", "recomputed"), ["qid", "tick"])
    left = both.withColumn("exits", F.count_if("recomputed").over(order.rowsBetween(Window.currentRow, Window.unboundedFollowing)) - F.col("recomputed").cast("int"))
    # a step belongs to the zone it sets out from: all steps up to and with the last recompute are in finished zones
    finished = F.sum(F.when((F.col("exits") > 0) | F.col("recomputed"), F.col("step")))
    zones = F.count_if("recomputed") - 1
    return left.groupBy("qid").agg(zones.alias("zones"), F.when(zones > 0, finished / zones * 1000).alias("metres"))


def summary(costs: DataFrame) -> DataFrame:
    """Per method: averages per tick as an index-driven evaluation reports them, radii and payloads per zone."""
    finite = F.col("radius") < float("inf")
    return costs.groupBy("method").agg(
        F.count("*").alias("ticks"), F.count_if("recomputed").alias("recomputes"), (F.count_if("recomputed") / F.count("*")).alias("recompute_share"),
        F.avg("nodes_read").alias("nodes_per_tick"), F.avg("rows_read").alias("rows_per_tick"), F.avg("server_us").alias("server_us"), F.avg("client_us").alias("client_us"), F.avg("client_rows").alias("client_rows"),
        F.avg(F.when(finite, F.col("radius"))).alias("radius"), F.avg(F.when(F.col("radius").isNotNull(), (~finite).cast("int"))).alias("infinite_share"),
        F.avg("edges").alias("edges"), F.max("edges").alias("most_edges"), F.avg(F.when(F.col("recomputed"), F.col("shipped"))).alias("shipped"),
    )


def beside_bound(rows: DataFrame, keys: list[str], bound: str = "oracle") -> DataFrame:
    """Adds io_ratio, cpu_ratio and recompute_ratio: a method's costs over the oracle bound's, within each setting."""
    own = rows.where(F.col("method") == bound).select(*keys, F.col("nodes_per_tick").alias("bound_nodes"), F.col("server_us").alias("bound_us"), F.col("recomputes").alias("bound_recomputes"))
    ratio = lambda a, b: F.when(F.col(b) > 0, F.col(a) / F.col(b))
    out = rows.join(own, keys, "left") if keys else rows.crossJoin(own)
    return out.withColumns({"io_ratio": ratio("nodes_per_tick", "bound_nodes"), "cpu_ratio": ratio("server_us", "bound_us"), "recompute_ratio": ratio("recomputes", "bound_recomputes")}).drop("bound_nodes", "bound_us", "bound_recomputes")
