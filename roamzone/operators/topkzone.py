"""Safe circles of top-k queries, and relaxed ones that ship m - 1 spare objects.

Inside the circle of radius r around the query the true top-k lies within the carry set. An object's circle
is where all result objects stay preferred to it; the zone is the m-th smallest of these circles and the
carry set holds the result and the owners of the m - 1 smaller ones.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from roamzone.functions import circles
from roamzone.functions.circles import Options
from roamzone.functions.metrics import EUCLID, Metric
from roamzone.functions.scores import DistanceOnly, Score, WeightedDistance, WeightedProduct, WeightedSum
from roamzone.operators import skyline, topk
from roamzone.plans.shared import checkpointed, gathered, spread
from roamzone.sources.tables import UNIVERSE

INF = float("inf")


def gap_column(score: Score, so: Column, do: Column, sp: Column, dp: Column) -> Column:
    w = F.lit(score.w)
    if isinstance(score, WeightedSum):
        r = F.greatest(((sp + w * dp) - (so + w * do)) / (2 * w), (sp - so) / w - do)
    elif isinstance(score, WeightedProduct):
        k = F.pow(sp / so, F.lit(1 / score.w))
        r = (k * dp - do) / (1 + k)
    elif isinstance(score, WeightedDistance):
        r = (so * dp - sp * do) / (so + sp)
    elif isinstance(score, DistanceOnly):
        r = (dp - do) / 2
    else:
        raise NotImplementedError(score.name)
    return F.greatest(r, F.lit(0.0))


def exact_column(score: Score, so: Column, o: tuple[Column, Column], do: Column, sp: Column, p: tuple[Column, Column], dp: Column, q: tuple[Column, Column]) -> Column:
    """Distance to the region where p wins; coordinates in scaled units."""
    between = F.sqrt((p[0] - o[0]) * (p[0] - o[0]) + (p[1] - o[1]) * (p[1] - o[1]))
    flat = F.when(between == 0, F.lit(INF)).otherwise((dp * dp - do * do) / (2 * between))
    if isinstance(score, DistanceOnly):
        return F.greatest(flat, F.lit(0.0))
    mu = F.pow(so / sp, F.lit(1 / score.w)) if isinstance(score, WeightedProduct) else sp / so
    m2 = mu * mu
    cx, cy = (p[0] - m2 * o[0]) / (1 - m2), (p[1] - m2 * o[1]) / (1 - m2)
    rho = mu * between / F.abs(1 - m2)
    away = F.sqrt((q[0] - cx) * (q[0] - cx) + (q[1] - cy) * (q[1] - cy))
    r = F.when(F.abs(mu - 1) < 1e-12, flat).when(between == 0, F.when(mu < 1, F.lit(INF)).otherwise(0.0)).when(mu < 1, away - rho).otherwise(rho - away)
    return F.greatest(r, F.lit(0.0))


def closed_zone(objs: DataFrame, queries: DataFrame, score: Score, k: int, m: int = 1, how: str = "gap", metric: Metric = EUCLID) -> DataFrame:
    """(qid, radius, result, carry) from closed-form circles, all in expressions. Gap circles hold in any metric (as its
    balls), exact ones are Euclidean.

    The k results of each query are one row, joined to the stream of objects; an object's circle is a fold
    over that array, so nothing but each task's m smallest circles is shuffled. The radius is infinite
    where fewer than m objects are left or differ.
    """
    objs, s = spread(objs), F.lit(score.scale)
    static = lambda c: score.static_column(lambda i: F.get(c, F.lit(i)))
    best = topk.search(objs, queries, score, k, metric).withColumn("s", static(F.col("a")))
    result = best.groupBy("qid").agg(F.array_sort(F.collect_list("oid")).alias("result"), F.collect_list(F.struct((F.col("x") / s).alias("x"), (F.col("y") / s).alias("y"), (F.col("dist") / s).alias("d"), "s")).alias("t"))
    rows = topk.scored(objs, queries, score, metric).withColumn("s", static(F.col("a"))).join(F.broadcast(result), "qid")  # one row a query
    rows = rows.where(~F.array_contains("result", F.col("oid")))
    dp, sp = F.col("dist") / s, F.col("s")
    if how == "gap":
        one = lambda t: gap_column(score, t["s"], t["d"], sp, dp)
    else:
        one = lambda t: exact_column(score, t["s"], (t["x"], t["y"]), t["d"], sp, (F.col("x") / s, F.col("y") / s), dp, (F.col("qx") / s, F.col("qy") / s))
    rows = rows.withColumn("r", F.array_min(F.transform("t", one)))
    return smallest(rows, result.select("qid", "result"), m, s)


def smallest(rows: DataFrame, result: DataFrame, m: int, scale: Column | None = None) -> DataFrame:
    """m-th smallest circle and carry set from (qid, oid, r) rows."""
    ranked = rows.select("qid", "oid", "r").withColumn("n", F.row_number().over(Window.partitionBy("qid").orderBy("r", "oid"))).where(F.col("n") <= m)
    spare = ranked.groupBy("qid").agg(F.max(F.when(F.col("n") == m, F.col("r"))).alias("r"), F.collect_list(F.when(F.col("n") < m, F.col("oid"))).alias("spare"))
    out = result.join(spare, "qid", "left").withColumn("spare", F.coalesce("spare", F.array().cast("array<long>")))
    radius = F.coalesce(F.col("r") * (scale if scale is not None else F.lit(1.0)), F.lit(INF))
    return out.select("qid", radius.alias("radius"), "result", F.array_sort(F.concat("result", "spare")).alias("carry"))


CARRIED = "array<struct<oid: long, x: double, y: double, a: array<double>>>"
CIRCLES = f"qid long, r0 double, worst double, known array<long>, top {CARRIED}, held array<struct<r: double, at: int>>"


def far_corner(q: np.ndarray, side: float) -> float:
    """The distance within which the whole universe lies."""
    return float(np.hypot(*np.maximum(q, side - q)))


def relaxed(objs: DataFrame, queries: DataFrame, score: Score, k: int, m: int = 1, options: Options = Options(), how: str = "recursive", runners: int = 8) -> DataFrame:
    """TOPK_ZONE rows by circles of any monotone score, in two passes (see ``relaxed_rows``)."""
    return relaxed_rows(objs, queries, score, k, m, options, how, runners).select("qid", "m", "radius", "result", F.array_sort(F.transform("carried", lambda c: c["oid"])).alias("carry"), "survivors")


def relaxed_rows(objs: DataFrame, queries: DataFrame, score: Score, k: int, m: int = 1, options: Options = Options(), how: str = "recursive", runners: int = 8) -> DataFrame:
    """qid, m, radius, result, carried (the carry set with places and statics), survivors.

    Pass 1 takes the k + m + runners best; one task a query computes true circles of the runners, which bound the final
    radius from above (no bound is wider than the universe, so there is always one). Pass 2 keeps only other
    objects whose best score over that circle beats the worst result's (one filter in expressions); each task
    computes the circles of the few left and sends its m smallest.
    """
    spark, scale = objs.sparkSession, score.scale
    objs = spread(objs)
    at = spark.sparkContext.broadcast({qid: q / scale for qid, q in skyline.positions_of(queries)})
    top = topk.search(objs, queries, score, k + m + runners).select("qid", "rank", "oid", "x", "y", "a")

    def first(key: tuple, rows: pa.Table) -> pa.Table:
        qid = key[0].as_py()
        own = sorted(rows.to_pylist(), key=lambda r: r["rank"])
        q, static = at.value[qid], score.static(np.array([r["a"] for r in own]))
        places = np.array([[r["x"], r["y"]] for r in own]) / scale
        result = [(static[i], places[i]) for i in range(min(k, len(own)))]
        held: list[tuple[float, int, int]] = []
        for i in range(k, len(own)):
            zone = held[m - 1][0] if len(held) == m else INF
            r = circles.object_circle(score, result, static[i], places[i], q, zone, options, how=how)
            if r < zone or len(held) < m:
                held = sorted([*held, (r, own[i]["oid"], i)])[:m]
        r0 = min(held[m - 1][0] if len(held) == m else INF, far_corner(q, UNIVERSE / scale))
        worst = max(float(score.combine(s, np.hypot(*(p - q)) + r0)) for s, p in result)
        row = {"qid": qid, "r0": r0 * scale, "worst": worst, "known": [r["oid"] for r in own], "top": [{c: r[c] for c in ("oid", "x", "y", "a")} for r in own], "held": [{"r": r, "at": i} for r, _, i in held]}
        carried = pa.list_(pa.struct([("oid", pa.int64()), ("x", pa.float64()), ("y", pa.float64()), ("a", pa.list_(pa.float64()))]))
        return pa.Table.from_pylist([row], schema=pa.schema([("qid", pa.int64()), ("r0", pa.float64()), ("worst", pa.float64()), ("known", pa.list_(pa.int64())), ("top", carried), ("held", pa.list_(pa.struct([("r", pa.float64()), ("at", pa.int32())])))]))

    began = checkpointed(top.groupBy("qid").applyInArrow(first, CIRCLES))
    # k + m + runners rows a query, whose number is checked
    state = spark.sparkContext.broadcast({r["qid"]: ([(c["x"], c["y"], c["a"]) for c in r["top"][:k]], r["held"][m - 1]["r"] if len(r["held"]) == m else INF) for r in gathered(began, skyline.MOST_QUERIES, "queries in a batch")})
    bound = F.broadcast(began.select("qid", "r0", "worst", "known"))  # one row a query
    near = topk.scored(objs, queries, score).join(bound, "qid").where(~F.array_contains("known", F.col("oid")))
    least = score.column(lambda i: F.get(F.col("a"), F.lit(i)), F.greatest(F.col("dist") - F.col("r0"), F.lit(0.0)))
    near = near.where(least < F.col("worst"))

    def smaller(batches):
        held: dict[int, list] = {}
        results: dict[int, list] = {}
        passed: dict[int, int] = {}
        for batch in batches:
            if not batch.num_rows:
                continue
            qids, oid, a = batch.column("qid").to_numpy(), batch.column("oid").to_numpy(), skyline.statics_of(batch.column("a"))
            xy = np.column_stack([batch.column("x").to_numpy(), batch.column("y").to_numpy()])
            static = score.static(a)
            for i in np.lexsort((oid, batch.column("score").to_numpy(), qids)).tolist():
                qid = int(qids[i])
                if qid not in results:
                    t, _ = state.value[qid]
                    own = score.static(np.array([c[2] for c in t]))
                    results[qid] = [(own[j], np.array(c[:2]) / scale) for j, c in enumerate(t)]
                    held[qid] = []
                passed[qid] = passed.get(qid, 0) + 1
                zone = min(state.value[qid][1], held[qid][m - 1][0] if len(held[qid]) == m else INF)
                r = circles.object_circle(score, results[qid], static[i], xy[i] / scale, at.value[qid], zone, options, how=how)
                if r < zone or (zone == INF and len(held[qid]) < m):
                    held[qid] = sorted([*held[qid], (r, int(oid[i]), *xy[i].tolist(), a[i].tolist())], key=lambda c: c[:2])[:m]
        for qid, n in passed.items():
            rows = held[qid] or [(None, None, None, None, None)]
            yield pa.RecordBatch.from_arrays([pa.array([qid] * len(rows), pa.int64()), *[pa.array(c, kind) for c, kind in zip(zip(*rows, strict=True), (pa.float64(), pa.int64(), pa.float64(), pa.float64(), pa.list_(pa.float64())), strict=True)], pa.array([n, *[0] * (len(rows) - 1)], pa.int64())], ["qid", "r", "oid", "x", "y", "a", "passed"])

    more = near.select("qid", "oid", "x", "y", "a", "score").mapInArrow(smaller, "qid long, r double, oid long, x double, y double, a array<double>, passed long")
    object_ = F.struct("oid", "x", "y", "a")
    found = more.groupBy("qid").agg(F.collect_list(F.when(F.col("r").isNotNull(), F.struct("r", "oid", object_.alias("o")))).alias("found"), F.sum("passed").alias("survivors"))
    own = F.transform("held", lambda h: F.struct(h["r"].alias("r"), F.get("top", h["at"])["oid"].alias("oid"), F.get("top", h["at"]).alias("o")))
    both = began.join(found, "qid", "left").withColumn("smallest", F.slice(F.array_sort(F.concat(own, F.coalesce("found", F.array().cast(f"array<struct<r: double, oid: long, o: {CARRIED[6:-1]}>>")))), 1, m))
    whole = F.size("smallest") < m
    radius = F.when(whole, F.lit(INF)).otherwise(F.element_at("smallest", -1)["r"] * F.lit(scale * circles.SHRINK))
    spare = F.when(whole, F.col("smallest")).otherwise(F.slice("smallest", 1, m - 1)) if m > 1 else F.when(whole, F.col("smallest")).otherwise(F.slice("smallest", 1, 0))
    result = F.slice("top", 1, k)
    rows = both.select("qid", F.lit(m).alias("m"), radius.alias("radius"), F.array_sort(F.transform(result, lambda c: c["oid"])).alias("result"), F.concat(result, F.transform(spare, lambda c: c["o"])).alias("carried"), F.coalesce("survivors", F.lit(0)).cast("long").alias("survivors"))
    empty = F.array().cast("array<long>")
    alone = queries.join(began, "qid", "left_anti").select("qid", F.lit(m).alias("m"), F.lit(INF).alias("radius"), empty.alias("result"), F.array().cast(CARRIED).alias("carried"), F.lit(0).cast("long").alias("survivors"))
    return rows.unionByName(alone)


def best_of(carried: str, score: Score, k: int) -> Column:
    """Ids of the k best of a carry set at (x, y), by score and id: a client's step within its circle."""
    def scored(c: Column) -> Column:
        dist = F.sqrt((c["x"] - F.col("x")) * (c["x"] - F.col("x")) + (c["y"] - F.col("y")) * (c["y"] - F.col("y")))
        return F.struct(score.column(lambda i: F.get(c["a"], F.lit(i)), dist).alias("score"), c["oid"].alias("oid"))

    return F.transform(F.slice(F.array_sort(F.transform(carried, scored)), 1, k), lambda c: c["oid"])


#: Directions with rational sine and cosine, the same in any engine.
RIM = ((1.0, 0.0), (0.6, 0.8), (0.8, 0.6), (0.0, 1.0), (-0.6, 0.8), (-0.8, 0.6), (-1.0, 0.0), (-0.6, -0.8), (-0.8, -0.6), (0.0, -1.0), (0.6, -0.8), (0.8, -0.6))
SHARES = (0.999, 0.5)


def rim_probes(zones: DataFrame, queries: DataFrame) -> DataFrame:
    """(qid, probe, x, y): positions just within the rim of each finite circle, and half way to it, inside the universe."""
    ways = F.array(*[F.struct(F.lit(i).alias("probe"), F.lit(s * dx).alias("dx"), F.lit(s * dy).alias("dy")) for i, (s, dx, dy) in enumerate((s, dx, dy) for s in SHARES for dx, dy in RIM)])
    at = zones.where(F.col("radius") < INF).select("qid", "radius").join(queries.select("qid", "x", "y"), "qid").withColumn("w", F.explode(ways))
    return at.select("qid", F.col("w.probe").cast("long").alias("probe"), (F.col("x") + F.col("radius") * F.col("w.dx")).alias("x"), (F.col("y") + F.col("radius") * F.col("w.dy")).alias("y")).where(f"x between 0 and {UNIVERSE} and y between 0 and {UNIVERSE}")


def guarantee(objs: DataFrame, queries: DataFrame, zones: DataFrame, score: Score, k: int) -> DataFrame:
    """(qid, probes, broken): positions up to the rim of each zone's circle, and at how many of them the top-k
    leaves the carry set (expected none)."""
    at = rim_probes(zones, queries).withColumnRenamed("probe", "tick")
    judged = topk.every_tick(objs, at, score, k).join(zones.select("qid", "carry"), "qid").withColumn("out", ~F.array_contains("carry", F.col("oid")))
    return judged.groupBy("qid", "tick").agg(F.bool_or("out").alias("out")).groupBy("qid").agg(F.count("*").alias("probes"), F.count_if("out").alias("broken"))


def skyline_circle(objs: DataFrame, queries: DataFrame, m: int = 1, metric: Metric = EUCLID) -> DataFrame:
    """(qid, radius, result, carry) for skylines: an object stays out while one of its dominators stays nearer, so
    its circle is the largest over its active rivals."""
    d = skyline.dims(objs)
    found = skyline.two_phase(objs, queries)
    result = found.groupBy("qid").agg(F.array_sort(F.collect_list("oid")).alias("result"), F.collect_list(F.struct("x", "y", "a")).alias("t"))
    rows = skyline.with_distance(objs, queries).join(queries.withColumnsRenamed({"x": "qx", "y": "qy"}), "qid").join(result, "qid")
    rows = rows.where(~F.array_contains("result", F.col("oid")))

    def one(t: Column) -> Column:
        between = F.sqrt((t["x"] - F.col("x")) * (t["x"] - F.col("x")) + (t["y"] - F.col("y")) * (t["y"] - F.col("y")))
        r2 = (t["x"] - F.col("qx")) * (t["x"] - F.col("qx")) + (t["y"] - F.col("qy")) * (t["y"] - F.col("qy"))
        return F.when(between == 0, F.when(t["a"] != F.col("a"), F.lit(INF)).otherwise(0.0)).otherwise((F.col("d2") - r2) / (2 * between))

    from roamzone.functions.dominance import static_weak_d

    rows = rows.withColumn("r", F.array_max(F.transform(F.filter("t", lambda t: static_weak_d(t["a"], F.col("a"), d)), one)))
    return smallest(rows, result.select("qid", "result"), m)
