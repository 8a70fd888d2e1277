"""Registered queries and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from roamzone import oracles as sql
from roamzone import surface, workloads
from roamzone.functions.dominance import static_strict
from roamzone.functions.metrics import MANHATTAN
from roamzone.functions.scores import WeightedSum, equal_weights, standard
from roamzone.operators import general, network, skyline, skyzone, topk, topkzone
from roamzone.plans import index, protocol
from roamzone.sources import tables, traces

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE_SQL: dict[str, str] = {}
K, M, TICKS = 10, 5, 60


def add(name: str, query: Callable[[SparkSession, str], DataFrame], oracle: str | None = None) -> None:
    QUERIES[name] = query
    if oracle:
        ORACLE_SQL[name] = oracle


def rounded(df: DataFrame, *columns: str) -> DataFrame:
    return df.withColumns({c: F.round(c, 6) for c in columns})


def flat(objs: DataFrame, d: int = 2) -> DataFrame:
    return rounded(objs.select("oid", "x", "y", *[F.get("a", F.lit(i)).alias(f"a{i + 1}") for i in range(d)], "category"), "x", "y", *[f"a{i + 1}" for i in range(d)])


def part(s, d):
    return tables.part_objects(s, d)


ROUND2 = "SELECT oid, round(x, 6) AS x, round(y, 6) AS y, round(a1, 6) AS a1, round(a2, 6) AS a2, category FROM ({})"
add("objects_part", lambda s, d: flat(part(s, d)), ROUND2.format(sql.PART))
add("objects_lineitem", lambda s, d: flat(tables.line_objects(s, d, 2)), ROUND2.format(sql.LINE))
add("objects_customer", lambda s, d: flat(tables.account_objects(s, d, "customer"), 1), ROUND2.format(sql.account("customer")).replace(", round(a2, 6) AS a2", ""))
add("trace_events", lambda s, d: rounded(traces.events_trace(s, d).select("qid", "tick", "x", "y"), "x", "y"), f"SELECT qid, tick, round(x, 6) AS x, round(y, 6) AS y FROM ({sql.TRACE})")


def drive(s, d, ticks=TICKS):
    return traces.drive_trace(traces.events_trace(s, d), 80.0, ticks)


add("trace_drive", lambda s, d: rounded(drive(s, d, 300), "x", "y"), f"SELECT qid, tick, round(x, 6) AS x, round(y, 6) AS y FROM ({sql.drive(300)})")


# dominance and skylines
def dominance_pairs(s, d):
    o = tables.account_objects(s, d, "supplier")
    a, b = o.alias("a"), o.alias("b")
    return a.join(b, static_strict(F.col("a.a"), F.col("b.a"))).select(F.col("a.oid").alias("better"), F.col("b.oid").alias("worse"))


add("static_dominance_pairs", dominance_pairs, f"WITH obj AS ({sql.account('supplier')}) SELECT a.oid AS better, b.oid AS worse FROM obj a JOIN obj b ON a.a1 < b.a1")
add("rivals_count", lambda s, d: skyzone.rivals_count(part(s, d)), f"WITH obj AS ({sql.PART}) SELECT o.oid, CAST(count(*) AS BIGINT) AS rivals FROM obj o JOIN obj r ON r.a1 <= o.a1 AND r.a2 <= o.a2 GROUP BY o.oid")
SKYLINE = sql.skyline()
add("skyline_definitional", lambda s, d: skyline.definitional(part(s, d), tables.fixed_queries(s)), SKYLINE)
add("skyline_by_rivals", lambda s, d: skyline.by_rivals(part(s, d), tables.fixed_queries(s)), SKYLINE)
add("skyline_by_nearest_rival", lambda s, d: skyline.by_nearest_rival(part(s, d), tables.fixed_queries(s)), SKYLINE)
add("skyline_two_phase", lambda s, d: skyline.two_phase(part(s, d), tables.fixed_queries(s)).select("qid", "oid"), SKYLINE)
add("skyline_large", lambda s, d: skyline.two_phase(tables.line_objects(s, d, 3), tables.fixed_queries(s)).select("qid", "oid"))
add("skyline_manhattan", lambda s, d: skyline.two_phase(part(s, d), tables.fixed_queries(s), MANHATTAN).select("qid", "oid"), sql.skyline(metric="(abs(o.x - q.x) + abs(o.y - q.y))"))
add("skyline_constrained", lambda s, d: skyline.two_phase(tables.account_objects(s, d, "customer"), tables.fixed_queries(s), where=F.col("category") == "ASIA").select("qid", "oid"), sql.skyline(f"SELECT * FROM ({sql.account('customer')}) WHERE category = 'ASIA'"))


def branch_and_bound(s, d):
    """Members found by the index search, one task a query."""
    import numpy as np
    import pandas as pd

    tree = s.sparkContext.broadcast(index.LocalIndex.of(part(s, d)))

    def run(rows: pd.DataFrame) -> pd.DataFrame:
        own = tree.value
        q = rows.iloc[0]
        return pd.DataFrame({"qid": q.qid, "oid": own.oid[own.skyline(np.array([q.x, q.y]))]})

    return tables.fixed_queries(s).groupBy("qid").applyInPandas(run, "qid long, oid long")


add("skyline_branch_and_bound", branch_and_bound, SKYLINE)


# cells and zones
def active_half_planes(s, d):
    o = part(s, d)
    found = skyline.two_phase(o, tables.fixed_queries(s))
    return (skyzone.half_planes(skyzone.active_rivals(o, found)).select("qid", "oid", "rid", *[F.round(c, 3).alias(c) for c in ("nx", "ny", "c")]))


add(
    "cells_active_halfplanes",
    active_half_planes,
    f"""WITH obj AS ({sql.PART}), sky AS ({SKYLINE})
SELECT k.qid, o.oid, r.oid AS rid, round(r.x - o.x, 3) AS nx, round(r.y - o.y, 3) AS ny, round((r.x * r.x + r.y * r.y - o.x * o.x - o.y * o.y) / 2, 3) AS c
FROM sky k JOIN obj r ON r.oid = k.oid JOIN obj o ON r.a1 <= o.a1 AND r.a2 <= o.a2 AND r.oid <> o.oid""",
)


def zone_membership(s, d):
    q = tables.fixed_queries(s)
    return skyzone.contains(skyzone.two_pass(part(s, d), q), tables.probes(q)).select("qid", "probe", "inside")


def exhaustive_membership(s, d):
    q = tables.fixed_queries(s)
    return skyzone.contains_exhaustive(skyzone.exhaustive(part(s, d), q), tables.probes(q))


def predicate_membership(s, d):
    q, o = tables.fixed_queries(s), part(s, d)
    return skyzone.predicate(o, skyline.two_phase(o, q), tables.probes(q))


add("skyzone_two_pass", zone_membership, sql.MEMBERSHIP)
add("skyzone_exhaustive", exhaustive_membership, sql.MEMBERSHIP)
add("skyzone_predicate", predicate_membership, sql.MEMBERSHIP)
add("skyzone_shape", lambda s, d: rounded(skyzone.two_pass(part(s, d), tables.fixed_queries(s)).select("qid", "edges", "area", F.size("members").alias("members"), F.size("survivors").alias("survivors"), "lemma7"), "area"))
add("skyzone_large", lambda s, d: rounded(skyzone.two_pass(tables.line_objects(s, d, 2), tables.fixed_queries(s)).select("qid", "edges", "area", F.size("members").alias("members"), F.size("survivors").alias("survivors"), "lemma7", "examined"), "area"))


# top-k and relaxed zones
def ranked(df: DataFrame) -> DataFrame:
    return rounded(df.select("qid", "rank", "oid", "score"), "score")


for _name in ("sum", "product", "distance", "blend", "knn"):
    add(f"topk_{_name}" if _name != "knn" else "knn", lambda s, d, n=_name: ranked(topk.search(part(s, d), tables.fixed_queries(s), standard(n), K)), sql.topk(_name, K))
add("topk_unordered", lambda s, d: topk.search(part(s, d), tables.fixed_queries(s), standard("sum"), K, ordered=False).select("qid", "oid"), sql.topk("sum", K, columns="qid, oid"))
add("topk_large", lambda s, d: ranked(topk.search(tables.line_objects(s, d, 2), tables.fixed_queries(s), standard("sum"), K)), sql.topk("sum", K, sql.LINE))
add("metric_manhattan_topk", lambda s, d: ranked(general.manhattan_topk(part(s, d), tables.fixed_queries(s), standard("sum"), K)), sql.topk("sum", K, dist="(abs(o.x - q.x) + abs(o.y - q.y))"))


def zone_row(df: DataFrame) -> DataFrame:
    return df.select("qid", F.round("radius", 6).alias("radius"), F.array_join(F.col("carry").cast("array<string>"), ",").alias("carry"))


for _name in ("sum", "product", "distance"):
    add(f"gap_radius_{_name}", lambda s, d, n=_name: zone_row(topkzone.closed_zone(part(s, d), tables.fixed_queries(s), standard(n), K, M, "gap")), sql.zone(_name, K, M))
for _name in ("product", "distance", "knn"):
    add(f"exact_radius_{_name}", lambda s, d, n=_name: zone_row(topkzone.closed_zone(part(s, d), tables.fixed_queries(s), standard(n), K, M, "exact")), sql.zone(_name, K, M, "exact"))
add("exact_radius_sum", lambda s, d: zone_row(topkzone.relaxed(part(s, d), tables.fixed_queries(s), standard("sum"), K, M, how="exact")))
for _name in ("sum", "product", "distance", "blend"):
    add(f"relaxed_{_name}", lambda s, d, n=_name: zone_row(topkzone.relaxed(part(s, d), tables.fixed_queries(s), standard(n), K, M)))
add("relaxed_large", lambda s, d: zone_row(topkzone.relaxed(tables.line_objects(s, d, 3), tables.fixed_queries(s), standard("sum", 3), K, M)))


def guarantee(s, d):
    o, q, score = part(s, d), tables.fixed_queries(s), standard("sum")
    return topkzone.guarantee(o, q, topkzone.relaxed(o, q, score, K, M), score, K)


add("relaxed_guarantee", guarantee)
add("skyline_relaxed_circle", lambda s, d: zone_row(topkzone.skyline_circle(part(s, d), tables.fixed_queries(s), 3)), sql.skyline_circle(3))


# monitoring, oracle bounds, measures
def answers(df: DataFrame) -> DataFrame:
    return df.select("qid", "tick", F.array_join(F.col("answer").cast("array<string>"), ",").alias("answer"))


SUPPLIERS = lambda s, d: tables.account_objects(s, d, "supplier")
add("monitor_topk", lambda s, d: answers(protocol.simulate(part(s, d), drive(s, d), "zone", standard("sum"), 5, M, cut=True)), sql.ticks_topk("sum", 5, TICKS) + " SELECT qid, tick, list_aggregate(ids, 'string_agg', ',') AS answer FROM best")
add("monitor_skyline", lambda s, d: answers(protocol.simulate(SUPPLIERS(s, d), drive(s, d), "zone", cut=True)), sql.ticks_skyline(TICKS) + " SELECT qid, tick, list_aggregate(ids, 'string_agg', ',') AS answer FROM best")
add("topk_changes", lambda s, d: topk.changes(topk.every_tick(part(s, d), drive(s, d), standard("sum"), 5)), sql.ticks_topk("sum", 5, TICKS).replace(f"arg_min(oid, score, 5)", "list_sort(arg_min(oid, score, 5))") + f" SELECT qid, tick FROM (SELECT *, {sql.CHANGED} AS past FROM best) WHERE past IS NULL OR past <> ids")
add("skyline_changes", lambda s, d: protocol.simulate(SUPPLIERS(s, d), drive(s, d), "zone", cut=True).where("recomputed").select("qid", "tick"), sql.ticks_skyline(TICKS) + f" SELECT qid, tick FROM (SELECT *, {sql.CHANGED} AS past FROM best) WHERE past IS NULL OR past <> ids")
add(
    "escape_distance",
    lambda s, d: protocol.escape_distance(protocol.simulate(SUPPLIERS(s, d), drive(s, d), "zone", cut=True), drive(s, d)).withColumn("metres", F.round("metres", 3)),
    sql.ticks_skyline(TICKS)
    + f""", ch AS (SELECT qid, count(*) AS starts, max(tick) AS last_exit FROM (SELECT *, {sql.CHANGED} AS past FROM best) WHERE past IS NULL OR past <> ids GROUP BY qid),
mv AS (SELECT qid, tick, coalesce(sqrt((x - lag(x) OVER w) ** 2 + (y - lag(y) OVER w) ** 2), 0) AS step FROM tr WINDOW w AS (PARTITION BY qid ORDER BY tick))
SELECT qid, max(starts) - 1 AS zones, CASE WHEN max(starts) > 1 THEN round(sum(step) / (max(starts) - 1) * 1000, 3) END AS metres FROM ch JOIN mv USING (qid) WHERE mv.tick <= ch.last_exit GROUP BY qid""",
)


def cost_rollup(s, d):
    o, at = part(s, d), workloads.walkers(s, 10, ticks=30)
    costs = [workloads.labelled(protocol.simulate(o, at, "zone", standard("sum"), k, m), k=k, m=m) for k in (1, 5) for m in (1, 5)]
    costs = workloads.union(costs)
    return costs.rollup("k", "m").agg(F.count("*").alias("ticks"), F.count_if("recomputed").alias("recomputes"), F.round(F.avg("nodes_read"), 6).alias("nodes"))


add("cost_rollup", cost_rollup)


# other metrics and dimensions
def nd_queries(s):
    return s.range(3).select(F.col("id").alias("qid"), *[((F.col("id") - 1) * 0.1).cast("double").alias(f"x{i}") for i in range(3)])


def nd_topk(s, d):
    o = general.spread_places(tables.embedding_objects(s, d), 3)
    return ranked(general.nd_topk(o, nd_queries(s), WeightedSum(equal_weights(3), 1.0), K, 3))


_E = ", ".join([f"CAST(embedding[{i + 1}] AS DOUBLE) AS x{i}" for i in range(3)] + [f"greatest(CAST(embedding[{i + 4}] AS DOUBLE) + CAST(0.6 AS DOUBLE), 0) AS a{i}" for i in range(3)])
add(
    "nd_topk_embeddings",
    nd_topk,
    f"""WITH o AS (SELECT vec_id AS oid, {_E} FROM embeddings), q AS (SELECT i AS qid, CAST((i - 1) AS DOUBLE) * CAST(0.1 AS DOUBLE) AS v FROM range(3) t(i)),
s AS (SELECT qid, oid, 0.25 * a0 + 0.25 * a1 + 0.25 * a2 + 0.25 * sqrt((x0 - v) * (x0 - v) + (x1 - v) * (x1 - v) + (x2 - v) * (x2 - v)) AS score FROM o, q),
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY score, oid) AS rank FROM s) SELECT qid, rank, oid, round(score, 6) AS score FROM r WHERE rank <= {K}""",
)
SIDE = 12
SOURCES = lambda s: s.range(3).select(F.col("id").alias("qid"), (F.col("id") * 61).alias("vertex"))
add("network_distance", lambda s, d: rounded(network.distances(network.busy(network.lattice(s, SIDE), network.vertex_of(part(s, d), SIDE)), SOURCES(s)), "dist"), surface.NETWORK["network_distance"])
add("network_knn", lambda s, d: rounded(network.knn(network.vertex_of(part(s, d), SIDE), network.lattice(s, SIDE), SOURCES(s), K), "dist"), surface.NETWORK["network_knn"])
add("network_zone", lambda s, d: network.zone(network.vertex_of(SUPPLIERS(s, d), SIDE), network.lattice(s, SIDE), SOURCES(s)))


def textual_all(s, d):
    """Every benchmark passage, asked from the lattice place of its id modulo 9."""
    docs = tables.located(tables.read(s, d, "documents").select(F.col("doc_id").alias("oid"), "text"), F.col("oid"))
    wanted = tables.read(s, d, "benchmark").select(F.col("item_id").alias("qid"), F.col("text").alias("passage"))
    at = tables.fixed_queries(s).withColumnRenamed("qid", "place").join(wanted.select("qid"), F.col("place") == F.col("qid") % 9).select("qid", "x", "y")
    return rounded(general.spatio_textual(docs, wanted, at, K), "score")


add(
    "doc_weighted_distance_all",
    textual_all,
    f"""WITH o AS (SELECT doc_id AS oid, {sql.located("doc_id")}, list_distinct(string_split(lower(coalesce(text, '')), ' ')) AS w FROM documents), q AS ({sql.QUERIES}),
b AS (SELECT item_id, list_distinct(string_split(lower(text), ' ')) AS v FROM benchmark),
s AS (SELECT item_id AS qid, oid, {sql.distance("o", "q")} / {sql.U} / (len(list_intersect(w, v)) / CAST(len(w) + len(v) - len(list_intersect(w, v)) AS DOUBLE) + CAST(0.01 AS DOUBLE)) AS score FROM o, q JOIN b ON q.qid = b.item_id % 9),
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY score, oid) AS rank FROM s) SELECT qid, rank, oid, round(score, 6) AS score FROM r WHERE rank <= {K}""",
)


# index
def directory(s, d):
    _, blocks = index.build(part(s, d), 2, index.node_capacity(2))
    return blocks.groupBy("level").agg(F.sum("n").alias("objects"), F.count_if(F.col("n") > 0).alias("blocks"))


add("index_directory", directory)
add("index_objects", lambda s, d: index.build(part(s, d), 2)[1].where("level = 0").agg(F.sum("n").alias("objects")), "SELECT CAST(count(*) AS BIGINT) AS objects FROM part")

# relational surface
READ = tables.read
add("op_region_join", lambda s, d: tables.account_objects(s, d, "supplier").groupBy("category").agg(F.count("*").alias("n")), "SELECT r_name AS category, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name")


def as_of(s, d):
    """Latest position of each user at or before each purchase, by one window over the union."""
    e = READ(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    seen = e.where("event_type <> 'purchase'").select("user_id", "ts", "event_id", F.col("event_id").alias("at"), F.lit(0).alias("side"))
    asked = e.where("event_type = 'purchase'").select("user_id", "ts", "event_id", F.lit(None).cast("long").alias("at"), F.lit(1).alias("side"))
    w = Window.partitionBy("user_id").orderBy("ts", "side", "event_id").rowsBetween(Window.unboundedPreceding, 0)
    return seen.unionByName(asked).withColumn("latest", F.last("at", ignorenulls=True).over(w)).where("side = 1").select("event_id", F.coalesce("latest", F.lit(-1)).alias("latest"))


add("op_asof_join", as_of, "SELECT a.event_id, coalesce((SELECT max_by(b.event_id, (b.ts, b.event_id)) FROM events b WHERE b.user_id = a.user_id AND b.event_type <> 'purchase' AND b.ts <= a.ts), -1) AS latest FROM events a WHERE a.event_type = 'purchase'")


def intervals(s, d):
    """Ticks beside the validity interval of the zone that covers them."""
    got = protocol.simulate(SUPPLIERS(s, d), drive(s, d), "zone", cut=True).select("qid", "tick", "recomputed")
    order = Window.partitionBy("qid").orderBy("tick")
    spans = got.where("recomputed").select("qid", F.col("tick").alias("since"), F.lead("tick", 1, TICKS).over(order).alias("until"))
    t, z = got.alias("t"), spans.alias("z")
    return t.join(z, (F.col("t.qid") == F.col("z.qid")) & (F.col("t.tick") >= F.col("z.since")) & (F.col("t.tick") < F.col("z.until"))).select("t.qid", "t.tick", "z.since")


add("op_interval_join", intervals, sql.ticks_skyline(TICKS) + f" SELECT qid, tick, max(CASE WHEN new THEN tick END) OVER (PARTITION BY qid ORDER BY tick) AS since FROM (SELECT qid, tick, past IS NULL OR past <> ids AS new FROM (SELECT *, {sql.CHANGED} AS past FROM best))")
add("op_unlabelled_docs", lambda s, d: READ(s, d, "documents").select("doc_id").join(READ(s, d, "labels").select("doc_id"), "doc_id", "left_anti"), "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels WHERE doc_id IS NOT NULL)")


def set_operations(s, d):
    best = lambda n: topk.search(part(s, d), tables.fixed_queries(s), standard(n), K).select("qid", "oid")
    a, b = best("sum"), best("product")
    return a.intersect(b).withColumn("side", F.lit("both")).unionByName(a.exceptAll(b).withColumn("side", F.lit("sum"))).unionByName(b.exceptAll(a).withColumn("side", F.lit("product")))


_A, _B = (f"({sql.topk(n, K, columns='qid, oid')})" for n in ("sum", "product"))
add("op_set_operations", set_operations, f"SELECT *, 'both' AS side FROM ({_A} INTERSECT {_B}) UNION ALL SELECT *, 'sum' FROM ({_A} EXCEPT {_B}) UNION ALL SELECT *, 'product' FROM ({_B} EXCEPT {_A})")
add("op_grouping_sets", lambda s, d: READ(s, d, "part").cube("p_brand", "p_type").agg(F.count("*").alias("n")), "SELECT p_brand, p_type, count(*) AS n FROM part GROUP BY CUBE (p_brand, p_type)")
add("op_windows", lambda s, d: READ(s, d, "part").select("p_partkey", F.rank().over(Window.partitionBy("p_brand").orderBy("p_size")).alias("r"), F.dense_rank().over(Window.partitionBy("p_brand").orderBy("p_size")).alias("dr"), F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")).alias("quartile")), "SELECT p_partkey, rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS r, dense_rank() OVER (PARTITION BY p_brand ORDER BY p_size) AS dr, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS quartile FROM part")
add("op_json_k", lambda s, d: READ(s, d, "events").select("event_id", F.from_json("props", "k long").getField("k").alias("k")), "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events")
add("op_event_hours", lambda s, d: READ(s, d, "events").groupBy(F.date_format("ts", "yyyy-MM-dd HH").alias("hour")).agg(F.countDistinct("user_id").alias("users")), "SELECT strftime(ts, '%Y-%m-%d %H') AS hour, count(DISTINCT user_id) AS users FROM events GROUP BY 1")
add("op_html_terms", lambda s, d: READ(s, d, "pages").select("page_id", F.size(general.html_terms(F.col("html"))).alias("terms")))
add("op_rejected", lambda s, d: tables.rejected(tables.part_objects(s, d)), "SELECT CAST(0 AS BIGINT) AS rejected, count(*) AS rows FROM part")
add("op_radius_percentiles", lambda s, d: topkzone.closed_zone(part(s, d), tables.fixed_queries(s), standard("sum"), K, M).agg(F.round(F.percentile("radius", F.lit(0.5)), 6).alias("median"), F.round(F.max("radius"), 6).alias("largest")), f"SELECT round(quantile_cont(radius, 0.5), 6) AS median, max(radius) AS largest FROM ({sql.zone('sum', K, M)})")


def lateral_nearest(s, d):
    q, o = tables.fixed_queries(s).alias("q"), SUPPLIERS(s, d).alias("o")
    d2 = (F.col("x") - F.col("q.x").outer()) ** 2 + (F.col("y") - F.col("q.y").outer()) ** 2
    return q.lateralJoin(SUPPLIERS(s, d).select("oid", d2.alias("d2")).orderBy("d2", "oid").limit(3)).select("qid", "oid")


add("op_lateral_nearest", lateral_nearest, f"WITH o AS ({sql.account('supplier')}), q AS ({sql.QUERIES}) SELECT qid, oid FROM (SELECT q.qid, o.oid, row_number() OVER (PARTITION BY q.qid ORDER BY (o.x - q.x) ** 2 + (o.y - q.y) ** 2, o.oid) AS n FROM o, q) WHERE n <= 3")


def trace_source(s, d):
    """Ticks of a walk for each customer, beside the customers."""
    traces.register_trace_source(s)
    customers = READ(s, d, "customer")
    n = customers.agg(F.max("c_custkey")).first()[0]
    walks = s.read.format("roam_trace").option("queries", 0 if n is None else n + 1).option("ticks", 30).load()
    ticks = walks.groupBy("qid").agg(F.count("*").alias("ticks"))
    return customers.join(ticks, F.col("c_custkey") == F.col("qid")).select("qid", F.col("c_name").alias("name"), "ticks")


def sql_surface(s, d):
    from roamzone import api

    api.register(s)
    part(s, d).createOrReplaceTempView("roam_objects")
    return s.sql("SELECT oid FROM skyline_at(TABLE(SELECT * FROM roam_objects) WITH SINGLE PARTITION, 2500.0D, 2500.0D)")


add("op_trace_source", trace_source, "SELECT c_custkey AS qid, c_name AS name, CAST(30 AS BIGINT) AS ticks FROM customer")
add("op_sql_table_function", sql_surface, f"SELECT oid FROM ({SKYLINE}) WHERE qid = 4")

for _name, (_query, _oracle) in surface.QUERIES.items():
    add(_name, _query, _oracle)

# experiments, the longest queries, last
for _name in ("w01_skyline_cardinality", "w02_skyline_dimensions", "w03_skyline_distribution", "w04_skyline_speed", "w05_escape_distance", "w06_edges", "w07_ablation", "w08_topk_sum", "w09_topk_product", "w10_topk_distance", "w11_topk_cardinality", "w12_topk_dimensions", "w13_topk_speed", "w14_distance_weight", "w15_ordered", "w16_exact_or_relaxed", "w18_naive_gap", "w19_long_monitoring", "w20_updates"):
    add(_name, lambda s, d, n=_name: getattr(workloads, n)(s, d).drop(*workloads.TIMES))
