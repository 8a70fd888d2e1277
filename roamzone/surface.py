"""More registered queries: regions, zone variants, generalisations, sources, joins and streams, with SQL twins."""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Observation, SparkSession, Window
from pyspark.sql import functions as F

from roamzone import oracles as sql
from roamzone import workloads
from roamzone.functions.circles import Options
from roamzone.functions.metrics import MANHATTAN
from roamzone.functions.scores import DistanceOnly, MonotoneScore, WeightedSum, equal_weights, standard
from roamzone.operators import general, network, regions, skyline, skyzone, topk, topkzone
from roamzone.plans import index, protocol
from roamzone.plans.shared import checkpointed, dealt_out, work_folder
from roamzone.sources import tables, traces
from roamzone.streaming import monitor

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, tuple[Query, str | None]] = {}
K, M, TICKS, SIDE = 10, 5, 60, 12
READ = tables.read
Q = tables.fixed_queries


def query(name: str, oracle: str | None = None):
    def add(f: Query) -> Query:
        QUERIES[name] = (f, oracle)
        return f

    return add


def part(s, d):
    return tables.part_objects(s, d)


def suppliers(s, d):
    return tables.account_objects(s, d, "supplier")


SUPPLIER = sql.account("supplier")


# criteria and skylines
@query("nearest_object", f"WITH o AS ({sql.PART}), q AS ({sql.QUERIES}) SELECT qid, arg_min(o.oid, ({sql.d2('o', 'q')}, o.oid)) AS oid FROM o, q GROUP BY qid")
def nearest_object(s, d):
    return general.nearest(part(s, d), Q(s))


@query("static_equality_pairs", f"WITH o AS ({sql.PART}) SELECT a.oid AS oid, b.oid AS twin FROM o a JOIN o b ON a.a1 = b.a1 AND a.a2 = b.a2 AND a.oid < b.oid")
def static_equality_pairs(s, d):
    a, b = part(s, d).alias("a"), part(s, d).alias("b")
    return a.join(b, (F.col("a.a") == F.col("b.a")) & (F.col("a.oid") < F.col("b.oid"))).select(F.col("a.oid").alias("oid"), F.col("b.oid").alias("twin"))


_ASIA = sql.skyline(f"SELECT * FROM ({sql.account('customer')}) WHERE category = 'ASIA'")


@query("skyline_subset_methods", f"SELECT method, qid, oid FROM ({_ASIA}), (VALUES ('definitional'), ('rivals'), ('nearest'), ('two_phase')) m(method)")
def skyline_subset_methods(s, d):
    objs, asia = tables.account_objects(s, d, "customer"), F.col("category") == "ASIA"
    methods = {"definitional": skyline.definitional, "rivals": skyline.by_rivals, "nearest": skyline.by_nearest_rival, "two_phase": skyline.two_phase}
    return workloads.union([f(objs, Q(s), where=asia).select(F.lit(n).alias("method"), "qid", "oid") for n, f in methods.items()])


@query("skyline_expected_size", f"SELECT 2 AS d, qid, count(*) AS members, round((SELECT power(ln(count(*)), 2) / 2 FROM part), 6) AS expected FROM ({sql.skyline()}) GROUP BY qid")
def skyline_expected_size(s, d):
    objs = part(s, d)
    found = skyline.two_phase(objs, Q(s)).groupBy("qid").agg(F.count("*").alias("members"))
    return found.select(F.lit(2).alias("d"), "qid", "members", F.lit(round(skyline.expected_size(objs.count(), 2), 6)).alias("expected"))


@query("skyline_by_category", f"WITH o AS ({SUPPLIER}), n AS (SELECT *, {sql.d2('o', 'q')} AS d FROM o, (SELECT CAST(2500 AS DOUBLE) AS x, CAST(2500 AS DOUBLE) AS y) q) SELECT category, oid FROM n o WHERE NOT EXISTS (SELECT 1 FROM n r WHERE r.category = o.category AND {sql.BETTER})".replace("SELECT *, ", "SELECT o.oid, o.a1, o.a2, o.category, "))
def skyline_by_category(s, d):
    near = suppliers(s, d).withColumn("d2", (F.col("x") - 2500) * (F.col("x") - 2500) + (F.col("y") - 2500) * (F.col("y") - 2500))
    return near.groupBy("category").agg(skyline.partial_skyline_udaf()("oid", "a", "d2").alias("ids")).select("category", F.explode("ids").alias("oid"))


# zones by other ways
def by_index(s, d, run, schema: str, objs: DataFrame | None = None) -> DataFrame:
    tree = protocol.shared_index(suppliers(s, d) if objs is None else objs, ("basic",))
    return dealt_out(Q(s), "qid").groupBy("qid").applyInPandas(lambda rows: run(tree.value, rows.iloc[0]), schema)


def zone_pieces(tree, q, **options) -> pd.DataFrame:
    _, zone = tree.skyline_zone(np.array([q.x, q.y]), **options)
    return pd.DataFrame({"qid": [int(q.qid)], "pieces": [[[{"x": x, "y": y} for x, y in p.tolist()] for p in zone]]})


PIECES = "qid long, pieces array<array<struct<x: double, y: double>>>"
for _name, _options in {"ordered": {"prune": False}, "exact_cells_pruned": {"active": False}, "branch_and_bound": {}}.items():
    QUERIES[f"skyzone_{_name}"] = (lambda s, d, o=_options: skyzone.contains(by_index(s, d, lambda t, q: zone_pieces(t, q, **o), PIECES), tables.probes(Q(s))).select("qid", "probe", "inside"), sql.membership(SUPPLIER))


@query("skyzone_stored_cells", sql.membership(SUPPLIER))
def skyzone_stored_cells(s, d):
    folder = work_folder(s, "cells")
    skyzone.materialise(suppliers(s, d), folder)
    return skyzone.contains_exhaustive(skyzone.marked(s.read.parquet(folder), Q(s)), tables.probes(Q(s)))


@query("cells_touched", f"WITH o AS ({SUPPLIER}) SELECT c.oid, count(o.oid) AS cells FROM o c LEFT JOIN o ON c.a1 <= o.a1 AND c.oid <> o.oid GROUP BY c.oid")
def cells_touched(s, d):
    return skyzone.invalidated_by(suppliers(s, d), suppliers(s, d))


@query("skyzone_members_and_bounds", f"SELECT s.qid, count(*) AS members, true AS fewer, (SELECT count(*) FROM part) AS examined FROM ({sql.skyline()}) s GROUP BY s.qid")
def skyzone_members_and_bounds(s, d):
    """Members, objects examined, and whether each pruning step leaves no more than the one before."""
    zones = skyzone.two_pass(part(s, d), Q(s))
    return zones.select("qid", F.size("members").cast("long").alias("members"), ((F.size("survivors") <= F.col("lemma7")) & (F.col("lemma7") <= F.col("examined"))).alias("fewer"), "examined")


# scores and regions
@query("topk_best_first", sql.topk("sum", K, columns="qid, rank, oid"))
def topk_best_first(s, d):
    score = standard("sum")

    def run(tree, q):
        found = tree.oid[tree.topk(np.array([q.x, q.y]), K, score)]
        return pd.DataFrame({"qid": int(q.qid), "rank": np.arange(1, len(found) + 1), "oid": found})

    return by_index(s, d, run, "qid long, rank long, oid long", part(s, d))


_RATE = f"((dist / {sql.U}) * (1 + o.a1) / (2 + o.a2))"
PLUG_IN = MonotoneScore("rate", lambda a, dist: dist * (1 + a(0)) / (2 + a(1)), lambda a, dist: dist * (1 + a[0]) / (2 + a[1]), [1, -1])


@query("topk_plug_in", sql.topk("sum", K).replace(sql.SUM, _RATE))
def topk_plug_in(s, d):
    """A user's score: better with small first and large second statics."""
    return topk.search(part(s, d), Q(s), PLUG_IN, K).select("qid", "rank", "oid", F.round("score", 6).alias("score"))


@query("plug_in_zone_safe", "SELECT CAST(0 AS BIGINT) AS broken, true AS asked")
def plug_in_zone_safe(s, d):
    o = suppliers(s, d)
    o = o.withColumn("a", F.array(F.get("a", F.lit(0)), F.lit(1.0) - F.get("a", F.lit(0))))
    zones = topkzone.relaxed(o, Q(s), PLUG_IN, 5, 2, Options(trim="whole"))
    found = topkzone.guarantee(o, Q(s), zones, PLUG_IN, 5)
    return found.agg(F.coalesce(F.sum("broken"), F.lit(0)).alias("broken"), (F.sum("probes") > 0).alias("asked"))


@query("optimal_zone", f"""
WITH obj AS ({sql.PART}), q AS ({sql.QUERIES}), pr AS ({sql.PROBES}),
t AS (SELECT qid, oid FROM ({sql.topk("sum", K)})),
s AS (SELECT pr.qid, probe, o.oid, {sql.SUM.replace("dist", sql.distance("o", "pr"))} AS score FROM pr, obj o),
m AS (SELECT s.*, t.oid IS NOT NULL AS own FROM s LEFT JOIN t ON t.qid = s.qid AND t.oid = s.oid)
SELECT qid, probe, max(score) FILTER (own) <= min(score) FILTER (NOT own) AS inside FROM m GROUP BY qid, probe""")
def optimal_zone(s, d):
    return regions.optimal_contains(part(s, d), Q(s), tables.probes(Q(s)), standard("sum"), K)


@query("irrelevant_region", f"""
WITH obj AS ({sql.PART}), q AS ({sql.QUERIES}), pr AS ({sql.PROBES}),
r AS (SELECT qid, rank, oid FROM ({sql.topk("sum", K + 3)})),
s AS (SELECT r.qid, probe, rank, r.oid, {sql.SUM.replace("dist", sql.distance("o", "pr"))} AS score FROM r JOIN obj o USING (oid) JOIN pr ON pr.qid = r.qid)
SELECT p.qid, p.probe, p.oid, bool_and(o.score <= p.score) AS irrelevant FROM s p JOIN s o ON o.qid = p.qid AND o.probe = p.probe AND o.rank <= {K} WHERE p.rank > {K} GROUP BY p.qid, p.probe, p.oid""")
def irrelevant_region(s, d):
    """The three runners-up: where no result object can be overtaken by them."""
    score = standard("sum")
    found = regions.results(part(s, d), Q(s), score, K + 3).select("qid", F.slice("result", 1, K).alias("result"), F.explode(F.slice("result", K + 1, 3)).alias("p"))
    rows = tables.probes(Q(s)).join(found, "qid")
    return rows.select("qid", "probe", F.col("p.oid").alias("oid"), regions.irrelevant(score, F.col("result"), F.col("p"), F.col("x"), F.col("y")).alias("irrelevant"))


@query("preferred_region", f"""
WITH obj AS ({sql.PART}), q AS ({sql.QUERIES}), pr AS ({sql.PROBES}), r AS (SELECT qid, rank, oid FROM ({sql.topk("sum", 2)})),
s AS (SELECT r.qid, probe, rank, {sql.SUM.replace("dist", sql.distance("o", "pr"))} AS score FROM r JOIN obj o USING (oid) JOIN pr ON pr.qid = r.qid)
SELECT a.qid, a.probe, a.score <= b.score AS prefers FROM s a JOIN s b ON a.qid = b.qid AND a.probe = b.probe WHERE a.rank = 1 AND b.rank = 2""")
def preferred_region(s, d):
    score = standard("sum")
    found = regions.results(part(s, d), Q(s), score, 2).select("qid", F.get("result", F.lit(0)).alias("o"), F.get("result", F.lit(1)).alias("p"))
    return tables.probes(Q(s)).join(found, "qid").select("qid", "probe", regions.prefers(score, F.col("o"), F.col("p"), F.col("x"), F.col("y")).alias("prefers"))


# circles
@query("relaxed_tightness", "SELECT * FROM (VALUES ('distance', CAST(9 AS BIGINT), true, true, true), ('knn', CAST(9 AS BIGINT), true, true, true), ('product', CAST(9 AS BIGINT), true, true, true)) t(score, zones, below_exact, above_gap, same_carry)")
def relaxed_tightness(s, d):
    """Circles found by trimming lie between gap and exact circles; the exact ones' carry sets are theirs."""
    rows = []
    for n in ("product", "distance", "knn"):
        o, score = part(s, d), standard(n)
        ours = topkzone.relaxed(o, Q(s), score, K, M).select("qid", F.col("radius").alias("r"), F.col("carry").alias("c"))
        exact = topkzone.closed_zone(o, Q(s), score, K, M, "exact").select("qid", F.col("radius").alias("e"), "result")
        gap = topkzone.closed_zone(o, Q(s), score, K, M, "gap").select("qid", F.col("radius").alias("g"))
        both = ours.join(exact, "qid").join(gap, "qid")
        rows.append(both.agg(F.lit(n).alias("score"), F.count("*").alias("zones"), F.bool_and(F.col("r") <= F.col("e") * 1.000001 + 1e-9).alias("below_exact"), F.bool_and(F.col("r") >= F.least("g", F.col("e")) - 0.5).alias("above_gap"), F.bool_and(F.size(F.array_except("result", "c")) == 0).alias("same_carry")))
    return workloads.union(rows)


@query("tightness_share")
def tightness_share(s, d):
    """Radius by trimming over the exact one, quantiles by score."""
    rows = []
    for n in ("product", "distance", "knn"):
        o, score = part(s, d), standard(n)
        both = topkzone.relaxed(o, Q(s), score, K, M).select("qid", "radius").join(topkzone.closed_zone(o, Q(s), score, K, M, "exact").select("qid", F.col("radius").alias("exact")), "qid").where("exact > 0")
        share = F.col("radius") / F.col("exact")
        rows.append(both.agg(F.lit(n).alias("score"), F.round(F.min(share), 6).alias("least"), F.round(F.percentile(share, F.lit(0.5)), 6).alias("median"), F.round(F.max(share), 6).alias("most")))
    return workloads.union(rows)


VARIANTS = {
    "as published": (Options(), "recursive"), "gap circles": (Options(), "gap"), "whole boxes": (Options(trim="whole"), "recursive"), "trimmed thrice": (Options(repeat=3), "recursive"),
    "unbounded": (Options(bounded=False), "recursive"), "best first": (Options(worst_first=False), "recursive"), "no quick zero": (Options(quick_zero=False), "recursive"), "no gap shortcut": (Options(gap_shortcut=False), "recursive"),
}


@query("ablation_circles", "SELECT unnest([" + ", ".join(f"'{v}'" for v in VARIANTS) + "]) AS variant, CAST(0 AS BIGINT) AS broken, true AS asked")
def ablation_circles(s, d):
    """Every variant of the circles keeps the guarantee up to the rim."""
    o, score = suppliers(s, d), standard("sum", 1)
    rows = []
    for name, (options, how) in VARIANTS.items():
        zones = checkpointed(topkzone.relaxed(o, Q(s), score, 5, 2, options, how))
        rows.append(topkzone.guarantee(o, Q(s), zones, score, 5).agg(F.lit(name).alias("variant"), F.coalesce(F.sum("broken"), F.lit(0)).alias("broken"), (F.sum("probes") > 0).alias("asked")))
    return workloads.union(rows)


@query("ablation_circle_costs")
def ablation_circle_costs(s, d):
    """Mean radius and boxes opened by variant (one walk of searches over the parts)."""
    from roamzone.functions import circles

    tree = protocol.shared_index(part(s, d))
    score = standard("sum")

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        out = []
        for name, (options, how) in VARIANTS.items():
            q, boxes = rows.iloc[0], []
            own, place = tree.value, np.array([q.x, q.y])
            best = own.topk(place, K + 20, score)
            static, at = own.statics(score)[best], own.xy[best] / score.scale
            result, zone = list(zip(static[:K], at[:K], strict=True)), np.inf
            for i in range(K, len(best)):
                zone = min(zone, circles.object_circle(score, result, static[i], at[i], place / score.scale, zone, options, boxes, how))
            out.append((int(q.qid), name, min(zone, 1.0) * score.scale, len(boxes), float(sum(boxes))))
        return pd.DataFrame(out, columns=["qid", "variant", "radius", "pairs", "boxes"])

    costs = Q(s).groupBy("qid").applyInPandas(run, "qid long, variant string, radius double, pairs long, boxes double")
    return costs.groupBy("variant").agg(F.round(F.avg("radius"), 6).alias("radius"), F.sum("pairs").alias("pairs"), F.sum("boxes").alias("boxes"))


@query("guarantee_exact_product", f"""
WITH z AS ({sql.zone("product", K, M, "exact")}), p AS ({sql.rim("SELECT * FROM z")})
SELECT qid, count(*) AS probes, CAST(0 AS BIGINT) AS broken FROM p GROUP BY qid""")
def guarantee_exact_product(s, d):
    score = standard("product")
    zones = topkzone.closed_zone(part(s, d), Q(s), score, K, M, "exact").withColumn("radius", F.round("radius", 6))
    return topkzone.guarantee(part(s, d), Q(s), zones, score, K)


@query("relaxed_guarantee_all", "SELECT unnest(['blend', 'distance', 'knn', 'product', 'sum']) AS score, CAST(9 AS BIGINT) AS zones, CAST(0 AS BIGINT) AS broken")
def relaxed_guarantee_all(s, d):
    """Trimmed circles of every score: the top-k stays within the carry set up to the rim."""
    rows = []
    for n in ("sum", "product", "distance", "blend", "knn"):
        score = standard(n)
        zones = checkpointed(topkzone.relaxed(part(s, d), Q(s), score, K, M))
        broken = topkzone.guarantee(part(s, d), Q(s), zones, score, K).agg(F.coalesce(F.sum("broken"), F.lit(0)).alias("broken"))
        rows.append(zones.agg(F.lit(n).alias("score"), F.count("*").alias("zones")).crossJoin(broken))
    return workloads.union(rows)


@query("relaxed_low_distance_weight", "SELECT unnest([0.02, 0.005]) AS weight, CAST(9 AS BIGINT) AS zones, CAST(0 AS BIGINT) AS broken")
def relaxed_low_distance_weight(s, d):
    rows = []
    for w in (0.02, 0.005):
        score = WeightedSum(((1 - w) / 2, (1 - w) / 2, w))
        zones = checkpointed(topkzone.relaxed(part(s, d), Q(s), score, K, M))
        broken = topkzone.guarantee(part(s, d), Q(s), zones, score, K).agg(F.coalesce(F.sum("broken"), F.lit(0)).alias("broken"))
        rows.append(zones.agg(F.lit(w).cast("decimal(4,3)").alias("weight"), F.count("*").alias("zones")).crossJoin(broken))
    return workloads.union(rows).withColumn("weight", F.col("weight").cast("decimal(4,3)"))


@query("skyline_carry_client", sql.skyline(queries=sql.rim(sql.skyline_circle(3)), key="qid, probe").replace("SELECT qid, probe, oid FROM near", "SELECT qid, probe, oid FROM near"))
def skyline_carry_client(s, d):
    """A client's step: the skyline of the carry set alone, at positions up to the rim of its circle."""
    zones = topkzone.skyline_circle(part(s, d), Q(s), 3).withColumn("radius", F.round("radius", 6))
    at = topkzone.rim_probes(zones, Q(s))
    carried = zones.select("qid", F.explode("carry").alias("oid")).join(part(s, d), "oid")
    near = at.alias("p").join(carried.alias("c"), "qid").select("qid", "probe", "oid", "a", ((F.col("c.x") - F.col("p.x")) ** 2 + (F.col("c.y") - F.col("p.y")) ** 2).alias("d2"))
    ids = near.groupBy("qid", "probe").agg(skyline.partial_skyline_udaf()("oid", "a", "d2").alias("ids"))
    return ids.select("qid", "probe", F.explode("ids").alias("oid"))


# other metrics and dimensions
_MANHATTAN_ZONE = sql.zone("sum", K, M).replace(sql.distance("o", "q"), "(abs(o.x - q.x) + abs(o.y - q.y))")


@query("manhattan_gap_zone", _MANHATTAN_ZONE)
def manhattan_gap_zone(s, d):
    zones = topkzone.closed_zone(part(s, d), Q(s), standard("sum"), K, M, "gap", MANHATTAN)
    return zones.select("qid", F.round("radius", 6).alias("radius"), F.array_join(F.col("carry").cast("array<string>"), ",").alias("carry"))


def nd_queries(s):
    return s.range(3).select(F.col("id").alias("qid"), *[((F.col("id") - 1) * 0.1).cast("double").alias(f"x{i}") for i in range(3)])


_E = ", ".join([f"CAST(embedding[{i + 1}] AS DOUBLE) AS x{i}" for i in range(3)])


def _nd(metric: str) -> str:
    return f"""WITH o AS (SELECT vec_id AS oid, {_E} FROM embeddings), q AS (SELECT i AS qid, CAST((i - 1) AS DOUBLE) * CAST(0.1 AS DOUBLE) AS v FROM range(3) t(i)),
s AS (SELECT qid, oid, x0, x1, x2, {metric} AS d FROM o, q), r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY d, oid) AS rank FROM s)"""


@query("nd_knn_zone", _nd("sqrt((x0 - v) * (x0 - v) + (x1 - v) * (x1 - v) + (x2 - v) * (x2 - v))") + f""",
c AS (SELECT p.qid, p.oid, min(greatest((p.d * p.d - t.d * t.d) / (2 * sqrt((t.x0 - p.x0) ** 2 + (t.x1 - p.x1) ** 2 + (t.x2 - p.x2) ** 2)), 0)) AS r FROM r p JOIN r t ON t.qid = p.qid AND t.rank <= {K} AND p.rank > {K} GROUP BY p.qid, p.oid),
n AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY r, oid) AS n FROM c)
SELECT qid, round(max(r) FILTER (n = {M}), 6) AS radius FROM n GROUP BY qid""")
def nd_knn_zone(s, d):
    o = general.spread_places(tables.embedding_objects(s, d), 3)
    return general.nd_knn_zone(o, nd_queries(s), K, M, 3).select("qid", F.round("radius", 6).alias("radius"))


@query("manhattan_3d_topk", _nd("(abs(x0 - v) + abs(x1 - v) + abs(x2 - v))") + f" SELECT qid, rank, oid, round(d, 6) AS score FROM r WHERE rank <= {K}")
def manhattan_3d_topk(s, d):
    o = general.spread_places(tables.embedding_objects(s, d), 3)
    return general.nd_topk(o, nd_queries(s), DistanceOnly(1.0), K, 3, MANHATTAN).select("qid", "rank", "oid", F.round("score", 6).alias("score"))


@query("nd_zone_by_boxes", f"SELECT CAST(i AS BIGINT) AS qid, true AS safe FROM range(3) t(i)")
def nd_zone_by_boxes(s, d):
    """Balls of a weighted sum in three dimensions, found by splitting boxes: no position on them has another top-k
    set beyond the carried objects."""
    o = general.spread_places(tables.embedding_objects(s, d), 3)
    return general.nd_zone(o, nd_queries(s), WeightedSum(equal_weights(3), 1.0), 3, 2, 3).select("qid", "safe")


# networks
def net(s):
    return network.lattice(s, SIDE), s.range(3).select(F.col("id").alias("qid"), (F.col("id") * 61).alias("vertex"))


_VERTEX = lambda x: f"CAST(least(greatest(round({x} / {sql.U} * {SIDE - 1}), 0), {SIDE - 1}) AS BIGINT)"
NET = sql.network_distances(SIDE, 48)
#: Edges made longer by the share of all parts at their two ends.
_BUSY = f"pv AS (SELECT {_VERTEX('y')} * {SIDE} + {_VERTEX('x')} AS vertex FROM ({sql.PART})), pn AS (SELECT vertex, count(*) AS n FROM pv GROUP BY vertex)"
NETWORK = {
    "network_distance": NET.replace("WITH v AS", f"WITH {_BUSY}, v AS", 1).replace("e AS (", "e0 AS (", 1).replace(
        "d0 AS", "e AS (SELECT src, dst, length + (coalesce(a.n, 0) + coalesce(b.n, 0)) * CAST(100 AS DOUBLE) / (SELECT greatest(count(*), 1) FROM pv) AS length FROM e0 LEFT JOIN pn a ON a.vertex = src LEFT JOIN pn b ON b.vertex = dst),\nd0 AS", 1)
    + " SELECT qid, vertex, round(dist, 6) AS dist FROM d48",
    "network_knn": NET + f", o AS (SELECT oid, {_VERTEX('y')} * {SIDE} + {_VERTEX('x')} AS vertex FROM ({sql.PART})), r AS (SELECT qid, oid, dist, row_number() OVER (PARTITION BY qid ORDER BY dist, oid) AS rank FROM d48 JOIN o USING (vertex)) SELECT qid, rank, oid, round(dist, 6) AS dist FROM r WHERE rank <= {K}",
}


# monitoring without any gathering of objects
def drive(s, d, ticks=TICKS):
    return traces.drive_trace(traces.events_trace(s, d), 80.0, ticks)


def answers(df):
    return df.select("qid", "tick", F.array_join(F.col("answer").cast("array<string>"), ",").alias("answer"))


_LIST = " SELECT qid, tick, list_aggregate(ids, 'string_agg', ',') AS answer FROM best"


@query("rounds_topk", sql.ticks_topk("sum", 5, TICKS) + _LIST)
def rounds_topk(s, d):
    return answers(protocol.rounds(part(s, d), drive(s, d), standard("sum"), 5, M))


@query("rounds_skyline", sql.ticks_skyline(TICKS) + _LIST)
def rounds_skyline(s, d):
    return answers(protocol.rounds(suppliers(s, d), drive(s, d)))


# sources, sinks and joins
@query("op_formats", f"SELECT f AS format, count(*) AS n, sum(oid) AS ids, round(sum(a1), 6) AS a1 FROM ({sql.PART}), (VALUES ('csv'), ('json'), ('orc'), ('parquet')) t(f) GROUP BY f")
def op_formats(s, d):
    """Objects written to and read from four formats."""
    objs, rows = part(s, d).select("oid", "x", "y", F.get("a", F.lit(0)).alias("a1"), "category"), []
    for f in ("csv", "json", "orc", "parquet"):
        folder = work_folder(s, f)
        objs.write.format(f).save(folder)
        back = s.read.format(f).schema("oid long, x double, y double, a1 double, category string").load(folder)
        rows.append(back.agg(F.lit(f).alias("format"), F.count("*").alias("n"), F.sum("oid").cast("decimal(38,0)").alias("ids"), F.round(F.sum("a1"), 6).alias("a1")))
    return workloads.union(rows)


@query("op_clustered_layout", "SELECT p_partkey AS oid FROM part")
def op_clustered_layout(s, d):
    """The index's clustered objects, written by partition of its upper blocks and read back."""
    placed, _ = index.build(part(s, d), 2)
    folder = work_folder(s, "clustered")
    placed.withColumn("upper", (F.col("block_id") / 56).cast("long")).write.partitionBy("upper").parquet(folder)
    return s.read.parquet(folder).select("oid")


@query("op_join_hints", "SELECT h AS hint, r_name AS name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey, (VALUES ('broadcast'), ('merge'), ('shuffle_hash')) t(h) GROUP BY h, r_name")
def op_join_hints(s, d):
    rows = []
    for hint in ("broadcast", "merge", "shuffle_hash"):
        both = READ(s, d, "supplier").join(READ(s, d, "nation").hint(hint), F.col("s_nationkey") == F.col("n_nationkey")).join(READ(s, d, "region").hint(hint), F.col("n_regionkey") == F.col("r_regionkey"))
        rows.append(both.groupBy(F.lit(hint).alias("hint"), F.col("r_name").alias("name")).agg(F.count("*").alias("n")))
    return workloads.union(rows)


_NEAR = f"WITH o AS ({sql.PART}), q AS ({sql.QUERIES}) SELECT qid, o.oid FROM o, q WHERE {sql.d2('o', 'q')} <= 90000"


@query("op_range_join", _NEAR)
def op_range_join(s, d):
    """Objects within 300 km of each query: blocks by a grid join, then the objects of those blocks."""
    placed, directory = index.build(part(s, d), 2)
    near = index.blocks_by_circle(directory, Q(s).withColumn("radius", F.lit(300.0)))
    both = near.join(placed, "block_id").join(Q(s).select("qid", F.col("x").alias("qx"), F.col("y").alias("qy")), "qid")
    return both.where((F.col("x") - F.col("qx")) * (F.col("x") - F.col("qx")) + (F.col("y") - F.col("qy")) * (F.col("y") - F.col("qy")) <= 90000).select("qid", "oid")


@query("index_readers", "SELECT p_partkey AS oid FROM part")
def index_readers(s, d):
    """From the root level down to all objects by children and object reads."""
    placed, directory = index.build(part(s, d), 2)
    level = directory.agg(F.max("level")).first()[0]
    ids = directory.where(F.col("level") == level).select("block_id")
    for k in range(level, 0, -1):
        ids = index.children(directory, k, ids).select("block_id")
    return index.objects_of(placed, ids).select("oid")


@query("index_append", "SELECT 2 * count(*) AS objects, CAST(2 * count(*) AS HUGEINT) AS listed, CAST(count(*) AS HUGEINT) AS refreshed FROM part")
def index_append(s, d):
    """A directory after an append, and refreshed after the old objects are deleted."""
    objs = part(s, d)
    placed, directory = index.build(objs, 2)
    both, listed = index.append(placed, directory, objs.withColumn("oid", F.col("oid") + 10_000_000), 2)
    left = index.refreshed(both.where("oid >= 10000000"), listed, 2)
    counts = lambda df, name: df.where("level = 0").agg(F.sum("n").cast("decimal(38,0)").alias(name))
    return both.agg(F.count("*").alias("objects")).crossJoin(counts(listed, "listed")).crossJoin(counts(left, "refreshed"))


@query("op_full_outer", "SELECT CASE WHEN d.doc_id IS NULL THEN 'label only' WHEN l.doc_id IS NULL THEN 'document only' ELSE 'both' END AS side, count(*) AS n FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id GROUP BY 1")
def op_full_outer(s, d):
    a, b = READ(s, d, "documents").select("doc_id").alias("a"), READ(s, d, "labels").select("doc_id").alias("b")
    side = F.when(F.col("a.doc_id").isNull(), "label only").when(F.col("b.doc_id").isNull(), "document only").otherwise("both")
    return a.join(b, F.col("a.doc_id") == F.col("b.doc_id"), "full").groupBy(side.alias("side")).agg(F.count("*").alias("n"))


@query("op_approximate", "SELECT true AS distinct_close, true AS median_close")
def op_approximate(s, d):
    exact = READ(s, d, "lineitem").agg(F.countDistinct("l_partkey").alias("n"), F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.percentile("l_extendedprice", F.lit(0.5)).alias("m"), F.percentile_approx("l_extendedprice", 0.5, 1000).alias("p"))
    return exact.select((F.abs(F.col("a") / F.col("n") - 1) < 0.1).alias("distinct_close"), (F.abs(F.col("p") / F.col("m") - 1) < 0.02).alias("median_close"))


@query("op_page_of_objects", f"SELECT oid FROM ({sql.PART}) ORDER BY a1, a2, oid LIMIT 10 OFFSET 20")
def op_page_of_objects(s, d):
    return part(s, d).orderBy("a", "oid").offset(20).limit(10).select("oid")


@query("op_dates", "SELECT strftime(date_trunc('month', ts), '%Y-%m-%d') AS month, count(*) AS n, min(epoch_us(ts)) AS first_us, strftime(max(ts) + INTERVAL 36 HOUR, '%Y-%m-%d') AS later FROM events GROUP BY 1")
def op_dates(s, d):
    e = READ(s, d, "events")
    day = lambda c: F.date_format(c, "yyyy-MM-dd")
    us = F.unix_micros(F.to_timestamp_ltz(F.col("ts")))
    return e.groupBy(day(F.date_trunc("month", F.col("ts"))).alias("month")).agg(F.count("*").alias("n"), F.min(us).alias("first_us"), day(F.max("ts") + F.make_dt_interval(F.lit(0), F.lit(36))).alias("later"))


@query("op_variant_k", "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
def op_variant_k(s, d):
    return READ(s, d, "events").select("event_id", F.variant_get(F.parse_json("props"), "$.k", "long").alias("k"))


@query("op_maps", f"SELECT oid, round(a1, 6) AS first, round(a1 + a2, 6) AS total, CASE WHEN a1 <= a2 THEN 'price' ELSE 'size' END AS larger FROM ({sql.PART})".replace("CASE WHEN a1 <= a2 THEN 'price' ELSE 'size' END", "CASE WHEN a2 >= a1 THEN 'price' ELSE 'size' END"))
def op_maps(s, d):
    m = F.map_from_arrays(F.array(F.lit("size"), F.lit("price")), F.col("a"))
    total = F.aggregate(F.map_values("m"), F.lit(0.0), lambda t, v: t + v)
    larger = F.array_max(F.transform(F.map_entries("m"), lambda e: F.struct(e["value"].alias("v"), (e["key"] == "price").alias("p"), e["key"].alias("k"))))
    return part(s, d).withColumn("m", m).select("oid", F.round(F.element_at("m", "size"), 6).alias("first"), F.round(total, 6).alias("total"), larger["k"].alias("larger"))


@query("op_observed", "SELECT count(*) AS rows, count(*) FILTER (p_size > 25) AS large FROM part")
def op_observed(s, d):
    """Counts observed on the way of another query."""
    seen = Observation()
    READ(s, d, "part").observe(seen, F.count("*").alias("rows"), F.count_if(F.col("p_size") > 25).alias("large")).write.format("noop").mode("overwrite").save()
    return s.createDataFrame([(seen.get["rows"], seen.get["large"])], "rows long, large long")


@query("op_invariants", "SELECT unnest(['carry holds the result', 'members lie in the zone', 'pieces do not overlap', 'radius is not negative']) AS invariant, CAST(0 AS BIGINT) AS broken")
def op_invariants(s, d):
    """Invariants as queries that find nothing."""
    zones, rings = checkpointed(skyzone.two_pass(part(s, d), Q(s))), checkpointed(topkzone.relaxed(part(s, d), Q(s), standard("sum"), K, M))
    at = skyzone.contains(zones, Q(s).withColumn("probe", F.lit(0)))
    held = F.size(F.filter("pieces", lambda p: skyzone.inside_corners(p, F.col("x"), F.col("y"), -1e-6)))
    twice = tables.probes(Q(s)).join(zones.select("qid", "pieces"), "qid").agg(F.count_if(held > 1).alias("broken"))
    found = {"members lie in the zone": at.agg(F.count_if(~F.col("inside")).alias("broken")), "pieces do not overlap": twice, "radius is not negative": rings.agg(F.count_if(F.col("radius") < 0).alias("broken")), "carry holds the result": rings.agg(F.count_if(F.size(F.array_except("result", "carry")) > 0).alias("broken"))}
    return workloads.union([v.select(F.lit(k).alias("invariant"), "broken") for k, v in found.items()])


@query("op_zone_functions", f"""WITH z AS ({sql.skyline()}) SELECT (SELECT count(*) FROM z WHERE qid = 4) AS members, true AS holds_query, CAST(0 AS DOUBLE) AS away""")
def op_zone_functions(s, d):
    """A zone from a SQL table function, and the distance of the query to it by a UDF."""
    from roamzone import api

    api.register(s)
    part(s, d).createOrReplaceTempView("roam_objects")
    return s.sql("""SELECT CAST(size(members) AS BIGINT) AS members, zone_min_dist(pieces, 2500.0D, 2500.0D) = 0 AS holds_query, zone_min_dist(pieces, 2500.0D, 2500.0D) AS away
                    FROM skyline_zone(TABLE(SELECT * FROM roam_objects) WITH SINGLE PARTITION, 2500.0D, 2500.0D)""")


@query("op_topk_zone_function", "SELECT 5 + 2 AS carried, true AS wide")
def op_topk_zone_function(s, d):
    from roamzone import api

    api.register(s)
    part(s, d).createOrReplaceTempView("roam_objects")
    return s.sql("SELECT size(carry) AS carried, radius >= 0 AS wide FROM topk_zone(TABLE(SELECT * FROM roam_objects) WITH SINGLE PARTITION, 2500.0D, 2500.0D, 5, 3, 'sum')")


# windows and streams
@query("op_sliding_windows", """WITH w AS (SELECT event_id, time_bucket(INTERVAL 1 DAY, ts) - d * INTERVAL 1 DAY AS begin FROM events, (VALUES (0), (1)) t(d))
SELECT strftime(begin, '%Y-%m-%d') AS begin, count(*) AS n FROM w GROUP BY 1""")
def op_sliding_windows(s, d):
    return READ(s, d, "events").groupBy(F.window(F.col("ts"), "2 days", "1 day")).agg(F.count("*").alias("n")).select(F.date_format("window.start", "yyyy-MM-dd").alias("begin"), "n")


@query("op_session_windows", """WITH o AS (SELECT user_id, ts, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 12 HOUR THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
g AS (SELECT user_id, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM o), c AS (SELECT user_id, k, count(*) AS n FROM g GROUP BY user_id, k)
SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY user_id""")
def op_session_windows(s, d):
    own = READ(s, d, "events").groupBy("user_id", F.session_window("ts", "12 hours")).agg(F.count("*").alias("n"))
    return own.groupBy("user_id").agg(F.count("*").alias("sessions"), F.max("n").alias("longest"))


def drained(s, stream: DataFrame, name: str, mode: str = "append") -> DataFrame:
    """The rows of a drained stream, by files in the shared folder; only a complete result, which is small, stays in memory."""
    if mode == "append":
        return monitor.run_to_files(stream, work_folder(s, name), work_folder(s, name))
    monitor.run_to_table(stream, name, work_folder(s, name), mode)
    return s.table(name)


@query("stream_static_join", "SELECT event_id, p_brand AS brand FROM events JOIN part ON p_partkey = user_id WHERE event_type = 'purchase'")
def stream_static_join(s, d):
    """A stream of purchases beside a stored table."""
    e = monitor.events_of(s, d).where("event_type = 'purchase'")
    return drained(s, e.join(READ(s, d, "part"), F.col("p_partkey") == F.col("user_id")).select("event_id", F.col("p_brand").alias("brand")), "roam_stream_static")


@query("stream_stream_join", "SELECT a.event_id AS purchase, b.event_id AS seen FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'purchase' AND b.event_type <> 'purchase' AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 2 HOUR")
def stream_stream_join(s, d):
    """Positions in the two hours before a purchase of the same user, both sides streamed."""
    return drained(s, monitor.before_purchases(monitor.events_of(s, d), monitor.events_of(s, d)), "roam_stream_stream")


@query("stream_windows", "SELECT strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d') AS day, count(*) AS n FROM events GROUP BY 1")
def stream_windows(s, d):
    counts = monitor.events_of(s, d).withWatermark("ts", "1 hour").groupBy(F.window("ts", "1 day")).agg(F.count("*").alias("n"))
    return drained(s, counts, "roam_stream_windows", "complete").select(F.date_format("window.start", "yyyy-MM-dd").alias("day"), "n")


@query("stream_duplicates", "SELECT count(DISTINCT event_id) AS n FROM events")
def stream_duplicates(s, d):
    """Each position sent twice is kept once."""
    e = monitor.events_of(s, d).withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2)))).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"])
    return drained(s, e.select("event_id"), "roam_stream_once").agg(F.count("*").alias("n"))
