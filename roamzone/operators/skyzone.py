"""Safe zones of skylines: cells against rivals, zones by assembly, pruning, membership.

The zone of a query is the intersection of its members' cells without the cells of all other objects. A
cell against the current members alone gives the same zone as one against all rivals, so the members are
broadcast and every other object is judged in one pass.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Observation
from pyspark.sql import functions as F

from roamzone.functions import geometry as g
from roamzone.functions.dominance import static_weak_d
from roamzone.functions.metrics import EUCLID, Metric, place
from roamzone.operators import skyline
from roamzone.plans.shared import gathered, spread

#: Members of all queries of a batch that may be gathered and broadcast.
MOST_MEMBERS = 500_000


def rivals(objs: DataFrame) -> DataFrame:
    """Pairs (oid, rid): rid is at least as good as oid on all statics; every object is its own rival."""
    d = skyline.dims(objs)
    o, r = objs.alias("o"), objs.alias("r")
    return o.join(r, static_weak_d(F.col("r.a"), F.col("o.a"), d)).select(F.col("o.oid").alias("oid"), F.col("r.oid").alias("rid"), F.col("o.x").alias("x"), F.col("o.y").alias("y"), F.col("r.x").alias("rx"), F.col("r.y").alias("ry"), (F.col("o.a") == F.col("r.a")).alias("twin"))


def rivals_count(objs: DataFrame) -> DataFrame:
    """How many rivals each object has. Counting needs no pair rows: objects are grouped by static vector
    first, so equal vectors meet once."""
    d = skyline.dims(objs)
    groups = objs.groupBy("a").agg(F.count("*").alias("n"))
    o, r = groups.alias("o"), groups.alias("r")
    per = o.join(r, static_weak_d(F.col("r.a"), F.col("o.a"), d)).groupBy(F.col("o.a").alias("a")).agg(F.sum("r.n").alias("rivals"))
    return objs.join(per, "a").select("oid", "rivals")


def active_rivals(objs: DataFrame, found: DataFrame) -> DataFrame:
    """Pairs of an object and a member of a query's skyline that is at least as good statically.

    ``found`` is (qid, oid, x, y, a), polylogarithmic in the number of objects; Spark broadcasts it where its
    measured size allows.
    """
    d = skyline.dims(objs)
    o, r = objs.alias("o"), found.alias("r")
    return o.join(r, static_weak_d(F.col("r.a"), F.col("o.a"), d) & (F.col("r.oid") != F.col("o.oid"))).select("r.qid", F.col("o.oid").alias("oid"), F.col("r.oid").alias("rid"), F.col("o.x").alias("x"), F.col("o.y").alias("y"), F.col("r.x").alias("rx"), F.col("r.y").alias("ry"))


def half_planes(pairs: DataFrame) -> DataFrame:
    """nx x + ny y <= c: the places at least as near to the object as to the rival."""
    return pairs.withColumns({"nx": F.col("rx") - F.col("x"), "ny": F.col("ry") - F.col("y"), "c": (F.col("rx") * F.col("rx") + F.col("ry") * F.col("ry") - F.col("x") * F.col("x") - F.col("y") * F.col("y")) / 2})


def cells(pairs: DataFrame, box: np.ndarray = g.BOX) -> DataFrame:
    """Convex cells of (oid, x, y, rx, ry) pairs: oid, pieces (corners; none if a better object is at
    the same place). An object whose only rival is itself has the whole box."""

    def one(table: pa.Table) -> pa.Table:
        o = np.array([table.column("x")[0].as_py(), table.column("y")[0].as_py()])
        r = np.column_stack([table.column("rx").to_numpy(), table.column("ry").to_numpy()])
        here = (r == o).all(axis=1)
        blocked = bool((here & ~table.column("twin").to_numpy(zero_copy_only=False)).any())
        piece = g.EMPTY if blocked else g.cell(o, r[~here], box)[0]
        return pa.table({"oid": [table.column("oid")[0].as_py()], "corners": pa.array([[{"x": x, "y": y} for x, y in piece.tolist()]], pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())])))})

    return pairs.groupBy("oid").applyInArrow(one, "oid long, corners array<struct<x: double, y: double>>")


def weak(r: np.ndarray, a: np.ndarray) -> np.ndarray:
    return (r <= a).all(axis=-1)


def member_zone(xy: np.ndarray, a: np.ndarray, box: np.ndarray = g.BOX) -> list[np.ndarray]:
    """Intersection of the members' cells among each other."""
    pieces = [box]
    for i in range(len(xy)):
        others = weak(a, a[i])
        others[i] = False
        near = others & ~(xy == xy[i]).all(axis=1)
        order = np.argsort(((xy[near] - xy[i]) ** 2).sum(axis=1))
        pieces = g.intersect(pieces, [g.bisector(xy[i], r) for r in xy[near][order]])
    return pieces


def planes_of(o: np.ndarray, a: np.ndarray, sxy: np.ndarray, sa: np.ndarray) -> list[tuple[float, float, float]] | None:
    """Half-planes of o's cell against members; None if the cell is empty whatever the place."""
    own = weak(sa, a)
    here = own & (sxy == o).all(axis=1)
    if (here & (sa != a).any(axis=1)).any():
        return None
    r = sxy[own & ~here]
    return [g.bisector(o, p) for p in r[np.argsort(((r - o) ** 2).sum(axis=1))]]


def assemble(zone: list[np.ndarray], cuts: list[list[tuple[float, float, float]]]) -> list[np.ndarray]:
    for planes in cuts:
        zone = g.subtract(zone, planes)
    return zone


ZONE = "qid long, members array<long>, pieces array<array<struct<x: double, y: double>>>, edges int, area double, survivors array<long>, lemma7 long, examined long"


STATE = "qid long, ids array<long>, mx array<double>, my array<double>, ma array<array<double>>, far array<double>, pieces array<array<array<double>>>"


def two_pass(objs: DataFrame, queries: DataFrame, prune_bounds: bool = True, prune_clip: bool = True, only_component: bool = False) -> DataFrame:
    """SKY_ZONE rows in two reads of the objects.

    Pass 1 finds members, and one task a query intersects their cells. Pass 2 drops objects whose cell cannot meet
    the zone that is left (a rival is nearer to all of the zone than the object is to any of it; then by clipping);
    only survivors travel, and their cells are subtracted by one task a query.
    """
    spark = objs.sparkSession
    objs = spread(objs)
    seen = Observation()
    found = skyline.two_phase(objs.observe(seen, F.count("*").alias("rows")), queries)

    def start(key: tuple, rows: pa.Table) -> pa.Table:
        order = np.argsort(rows.column("oid").to_numpy(), kind="stable")
        sxy = np.column_stack([rows.column("x").to_numpy(), rows.column("y").to_numpy()])[order]
        sa = skyline.statics_of(rows.column("a"))[order]
        zone = member_zone(sxy, sa)
        far = g.max_dists(zone, sxy).tolist()
        row = {"qid": key[0].as_py(), "ids": rows.column("oid").to_numpy()[order].tolist(), "mx": sxy[:, 0].tolist(), "my": sxy[:, 1].tolist(), "ma": sa.tolist(), "far": far, "pieces": [p.tolist() for p in zone]}
        return pa.Table.from_pylist([row], schema=pa.schema([("qid", pa.int64()), ("ids", pa.list_(pa.int64())), *[(c, pa.list_(pa.float64())) for c in ("mx", "my")], ("ma", pa.list_(pa.list_(pa.float64()))), ("far", pa.list_(pa.float64())), ("pieces", pa.list_(pa.list_(pa.list_(pa.float64()))))]))

    rows = gathered(found.groupBy("qid").applyInArrow(start, STATE), skyline.MOST_QUERIES, "queries in a batch")
    n_members, examined = sum(len(r["ids"]) for r in rows), seen.get["rows"] if rows else 0
    if n_members > MOST_MEMBERS:
        raise ValueError(f"more than {MOST_MEMBERS} skyline members: ask for fewer queries at once")
    at = dict(skyline.positions_of(queries))
    d = len(rows[0]["ma"][0]) if rows else 1
    state = {r["qid"]: {"ids": r["ids"], "xy": np.column_stack([r["mx"], r["my"]]), "a": np.array(r["ma"]), "zone": [np.array(p) for p in r["pieces"]], "far": r["far"]} for r in rows}
    for qid in at:  # no object at all: the whole space
        state.setdefault(qid, {"ids": [], "xy": np.zeros((0, 2)), "a": np.zeros((0, d)), "zone": [g.BOX], "far": []})
    bounds = []
    for qid, x in state.items():
        corners = np.concatenate(x["zone"]) if x["zone"] else at[qid][None]
        far = x["far"] if x["zone"] else np.hypot(*(x["xy"] - at[qid]).T).tolist()
        bounds.append((qid, *map(float, corners.min(axis=0)), *map(float, corners.max(axis=0)), [(a.tolist(), f) for a, f in zip(x["a"], far, strict=True)], x["ids"]))
    shipped = spark.sparkContext.broadcast(state)  # members, at most MOST_MEMBERS of them
    table = spark.createDataFrame(bounds, "qid long, x0 double, y0 double, x1 double, y1 double, rivals array<struct<a: array<double>, far: double>>, ids array<long>")
    beside = objs.select("oid", "x", "y", "a").crossJoin(F.broadcast(table)).where(~F.array_contains("ids", F.col("oid")))  # one row a query
    away = EUCLID.box_min_column([F.col("x0"), F.col("y0")], [F.col("x1"), F.col("y1")], [F.col("x"), F.col("y")])
    if prune_bounds:
        beside = beside.where(~F.exists("rivals", lambda r: static_weak_d(r["a"], F.col("a"), d) & (r["far"] < away)))

    def clip(batches):
        passed: dict[int, int] = {}
        for batch in batches:
            qids, xy, a = batch.column("qid").to_pylist(), np.column_stack([batch.column("x").to_numpy(), batch.column("y").to_numpy()]), skyline.statics_of(batch.column("a"))
            keep = []
            for i, qid in enumerate(qids):
                passed[qid] = passed.get(qid, 0) + 1
                x = shipped.value[qid]
                planes = planes_of(xy[i], a[i], x["xy"], x["a"])
                if planes is not None and (not prune_clip or g.intersect(x["zone"], planes)):
                    keep.append(i)
            if keep:
                part = batch.take(pa.array(keep, pa.int64())).select(["qid", "oid", "x", "y", "a"])
                yield pa.RecordBatch.from_arrays([*part.columns, pa.nulls(len(keep), pa.int64())], ["qid", "oid", "x", "y", "a", "passed"])
        if passed:  # how many the bound left, one row a query
            none = pa.nulls(len(passed), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(list(passed), pa.int64()), none, none.cast(pa.float64()), none.cast(pa.float64()), pa.nulls(len(passed), pa.list_(pa.float64())), pa.array(list(passed.values()), pa.int64())], ["qid", "oid", "x", "y", "a", "passed"])

    survivors = beside.select("qid", "oid", "x", "y", "a").mapInArrow(clip, skyline.MEMBER + ", passed long")
    parts = survivors.groupBy("qid").agg(F.collect_list(F.when(F.col("oid").isNotNull(), F.struct("oid", "x", "y", "a"))).alias("left"), F.sum("passed").alias("lemma7"))
    parts = table.select("qid").join(parts, "qid", "left")

    def finish(batches):
        for batch in batches:
            rows = []
            for qid, left, lemma7 in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                x = shipped.value[qid]
                left = sorted(left or [], key=lambda r: r["oid"])
                cuts = [planes_of(np.array([r["x"], r["y"]]), np.array(r["a"]), x["xy"], x["a"]) for r in left]
                zone = assemble(x["zone"], [c for c in cuts if c is not None])
                if only_component:
                    zone = g.component(zone, at[qid])
                rows.append({"qid": qid, "members": sorted(x["ids"]), "pieces": [[{"x": px, "y": py} for px, py in p.tolist()] for p in zone], "edges": g.edge_count(zone), "area": sum(map(g.area, zone)), "survivors": [r["oid"] for r in left], "lemma7": lemma7 or 0, "examined": examined})
            yield pa.RecordBatch.from_pylist(rows, schema=pa.schema([("qid", pa.int64()), ("members", pa.list_(pa.int64())), ("pieces", pa.list_(pa.list_(pa.struct([("x", pa.float64()), ("y", pa.float64())])))), ("edges", pa.int32()), ("area", pa.float64()), ("survivors", pa.list_(pa.int64())), ("lemma7", pa.int64()), ("examined", pa.int64())]))

    return parts.select("qid", "left", "lemma7").mapInArrow(finish, ZONE)


CELL = "oid long, corners array<struct<x: double, y: double>>"


def exact_cells(objs: DataFrame) -> DataFrame:
    """The rows of ``cells(rivals(objs))`` without pair rows: tasks hold the objects' places and statics packed, and an object
    meets the rivals near it alone. Sets too large for that meet in pairs."""
    from roamzone.functions.exact import Rivals
    from roamzone.plans.index import LocalIndex

    spark = objs.sparkSession
    if objs.count() > LocalIndex.MOST_ROWS:
        return cells(rivals(objs))
    packed = LocalIndex.of(objs)
    shipped = spark.sparkContext.broadcast((packed.xy, packed.a))  # at most LocalIndex.MOST_ROWS objects

    def own(batches):
        near = None
        for batch in batches:
            if not batch.num_rows:
                continue
            near = near or Rivals(*shipped.value)
            xy, a = np.column_stack([batch.column("x").to_numpy(), batch.column("y").to_numpy()]), skyline.statics_of(batch.column("a"))
            found = near.cells(xy, a)
            pieces = [g.EMPTY if x is None else x[0] for x in found]
            corners = np.concatenate(pieces)
            begins = np.concatenate([[0], np.cumsum([len(p) for p in pieces])])
            points = pa.StructArray.from_arrays([pa.array(corners[:, 0]), pa.array(corners[:, 1])], ["x", "y"])
            yield pa.RecordBatch.from_arrays([batch.column("oid"), pa.ListArray.from_arrays(pa.array(begins, pa.int32()), points)], ["oid", "corners"])

    # cells take far longer than the scan: enough tasks for all cores whatever the files' sizes
    return objs.select("oid", "x", "y", "a").repartition(4 * spark.sparkContext.defaultParallelism).mapInArrow(own, CELL)


def holds(x, y, slack: float = 1e-6):
    """Is (x, y) in a cell? The box of its corners (x0, y0, x1, y1) tells for most."""
    box = (x >= F.col("x0") - slack) & (x <= F.col("x1") + slack) & (y >= F.col("y0") - slack) & (y <= F.col("y1") + slack)
    return F.coalesce(box & inside_corners(F.col("corners"), x, y), F.lit(False))


def marked(cell_rows: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, oid, corners, x0, y0, x1, y1, member): cells (oid, corners), each marked by whether it holds the query."""
    boxed = cell_rows.select("oid", "corners", *[f(F.col(f"corners.{c}")).alias(f"{c}{i}") for i, f in enumerate((F.array_min, F.array_max)) for c in ("x", "y")])
    return boxed.crossJoin(F.broadcast(queries.select("qid", "x", "y"))).withColumn("member", holds(F.col("x"), F.col("y"))).drop("x", "y")


def exhaustive(objs: DataFrame, queries: DataFrame) -> DataFrame:
    """Exact cells of all objects, each marked by whether it holds the query.

    The zone is the intersection of the marked cells without the others (the basic method).
    """
    return marked(exact_cells(objs), queries)


def inside_corners(corners, x, y, slack: float = 1e-6):
    """Is (x, y) in a convex polygon given by counter-clockwise corners? No Python involved."""
    n = F.size(corners)
    edges = F.transform(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0))), lambda i: F.struct(F.get(corners, i).alias("p"), F.get(corners, (i + 1) % F.greatest(n, F.lit(1))).alias("r")))
    turn = lambda e: (e["r"]["x"] - e["p"]["x"]) * (y - e["p"]["y"]) - (e["r"]["y"] - e["p"]["y"]) * (x - e["p"]["x"]) >= F.lit(-slack)
    return (n > 2) & F.forall(edges, turn)


def contains(zones: DataFrame, positions: DataFrame) -> DataFrame:
    """(qid, ..., inside) of positions against their query's zone pieces, as an expression."""
    z = zones.select("qid", "pieces")
    held = F.exists("pieces", lambda p: inside_corners(p, F.col("x"), F.col("y")))
    return positions.join(z, "qid").select(*positions.columns, F.coalesce(held, F.lit(False)).alias("inside"))


def contains_exhaustive(cell_rows: DataFrame, positions: DataFrame) -> DataFrame:
    """The same for the basic method's cells: a position is in the zone if the same cells hold it as hold the query. Cells
    that hold neither tell nothing and don't travel."""
    c, p = cell_rows, F.broadcast(positions.select("qid", "probe", "x", "y"))
    near = F.col("member") | ((F.col("x") >= F.col("x0") - 1e-6) & (F.col("x") <= F.col("x1") + 1e-6) & (F.col("y") >= F.col("y0") - 1e-6) & (F.col("y") <= F.col("y1") + 1e-6))
    judged = c.join(p, "qid").where(near).groupBy("qid", "probe").agg(F.bool_and(holds(F.col("x"), F.col("y")) == F.col("member")).alias("same"))
    return positions.select("qid", "probe").join(judged, ["qid", "probe"], "left").select("qid", "probe", F.coalesce("same", F.lit(True)).alias("inside"))


def predicate(objs: DataFrame, found: DataFrame, positions: DataFrame, metric: Metric = EUCLID) -> DataFrame:
    """(qid, probe, inside) for any metric, by distances alone: at the position every member still is its own
    nearest active rival and no other object is."""
    d = skyline.dims(objs)
    p = F.broadcast(positions.alias("p"))
    o = objs.alias("o").crossJoin(p).select("p.qid", "p.probe", "p.x", "p.y", "o.oid", "o.a", metric.ordering(place("o"), place("p")).alias("d2"))
    s = found.select("qid", F.col("oid").alias("sid"), F.col("a").alias("sa"), F.col("x").alias("sx"), F.col("y").alias("sy"))
    s = positions.join(s, "qid").select("qid", "probe", "sid", "sa", metric.ordering([F.col("sx"), F.col("sy")], [F.col("x"), F.col("y")]).alias("sd2"))
    near = s.groupBy("qid", "probe").agg(F.collect_list(F.struct("sid", "sa", "sd2")).alias("s"))
    beats = lambda r: static_weak_d(r["sa"], F.col("a"), d) & (r["sid"] != F.col("oid")) & ((r["sd2"] < F.col("d2")) | ((r["sd2"] == F.col("d2")) & (r["sa"] != F.col("a"))))
    judged = o.join(near, ["qid", "probe"]).select("qid", "probe", F.exists("s", lambda r: r["sid"] == F.col("oid")).alias("member"), (~F.exists("s", beats)).alias("first"))
    return judged.groupBy("qid", "probe").agg(F.bool_and(F.col("member") == F.col("first")).alias("inside"))


def materialise(objs: DataFrame, path: str) -> None:
    """Store exact cells once; a lookup is then a filter, but every update touches many of them."""
    exact_cells(objs).write.mode("overwrite").parquet(path)


def invalidated_by(objs: DataFrame, delta: DataFrame) -> DataFrame:
    """For each inserted or deleted object, how many stored cells it would change (those it is a rival of)."""
    d = skyline.dims(objs)
    o, c = objs.alias("o"), delta.alias("c")
    return c.join(o, static_weak_d(F.col("c.a"), F.col("o.a"), d) & (F.col("c.oid") != F.col("o.oid")), "left").groupBy("c.oid").agg(F.count("o.oid").alias("cells"))
