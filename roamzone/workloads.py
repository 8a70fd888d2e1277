"""The experiments: sweeps over cardinality, dimensions, distribution, speed, k, m and weights.

Each returns one row per setting with the averages that an index-driven evaluation reports. Costs that are times
vary from run to run; counts, radii, edges and distances do not.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from roamzone.functions.scores import Score, WeightedSum, standard
from roamzone.operators import skyzone
from roamzone.plans import protocol
from roamzone.plans.shared import checkpointed
from roamzone.sources import tables, traces

K, SPEED = 10, 80.0
#: The survey's settings: cars, ticks of a skyline and of a top-k trace, objects, km/h.
CARS, SHORT, LONG = 100, 300, 3600
SIZES = (50_000, 75_000, 100_000, 125_000, 150_000)
SPEEDS = (40.0, 60.0, 80.0, 100.0, 120.0)


def sampled(objs: DataFrame, n: int) -> DataFrame:
    """About n objects, by a hash of their ids (the sampling operator of the cardinality sweeps)."""
    total = objs.count()
    if total <= n:
        return objs
    return objs.where(F.pmod(F.xxhash64("oid"), F.lit(1_000_000)) < int(n / total * 1_000_000))


def walkers(spark: SparkSession, n: int = 100, kmh: float = SPEED, ticks: int = 60) -> DataFrame:
    return traces.walk_trace(spark.range(n).withColumnRenamed("id", "qid"), kmh, ticks)


def labelled(df: DataFrame, **setting) -> DataFrame:
    return df.select(*[F.lit(v).alias(k) for k, v in setting.items()], *df.columns)


def union(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def skyline_costs(objs: DataFrame, positions: DataFrame, methods: tuple[str, ...] = ("both",)) -> DataFrame:
    """Averages by method, escape distances and ratios to the oracle bound; "both" is the zone and the bound in one run."""
    index = protocol.shared_index(objs, methods)
    costs = checkpointed(union([protocol.simulate(objs, positions, m, index=index) for m in methods]))
    names = [n for m in methods for n in (("zone", "oracle") if m == "both" else (m,))]
    away = union([labelled(protocol.escape_distance(costs.where(F.col("method") == n), positions).agg(F.avg("metres").alias("escape_m"), F.sum("zones").alias("exits")), method=n) for n in names])
    out = protocol.summary(costs).join(away, "method")
    return protocol.beside_bound(out, []) if "oracle" in names else out


def topk_costs(objs: DataFrame, positions: DataFrame, score: Score, k: int = K, ms: tuple[int, ...] = (1, 5), ordered: bool = True, index=None) -> DataFrame:
    """One row a value of m and one for the oracle bound (m = 0), with ratios to it."""
    index = index or protocol.shared_index(objs)
    out = [labelled(protocol.simulate(objs, positions, "zone", score, k, m, ordered, index=index), m=m) for m in ms]
    costs = checkpointed(union([*out, labelled(protocol.simulate(objs, positions, "oracle", score, k, 1, ordered, index=index), m=0)]))
    return protocol.beside_bound(union([labelled(protocol.summary(costs.where(F.col("m") == m)), m=m) for m in (*ms, 0)]), [])


def w01_skyline_cardinality(spark, sf_dir, sizes=SIZES, n=CARS, ticks=SHORT):
    return union([labelled(skyline_costs(sampled(tables.line_objects(spark, sf_dir, 2), s), walkers(spark, n, ticks=ticks)), objects=s) for s in sizes])


def w02_skyline_dimensions(spark, sf_dir, dims=(1, 2, 3, 4), n=CARS, ticks=SHORT):
    return union([labelled(skyline_costs(tables.line_objects(spark, sf_dir, d), walkers(spark, n, ticks=ticks)), d=d) for d in dims])


def w03_skyline_distribution(spark, sf_dir, kinds=("corr", "unif", "norm", "anti"), n=CARS, ticks=SHORT):
    base = tables.line_objects(spark, sf_dir, 2)
    return union([labelled(skyline_costs(tables.distributed_objects(base, kind), walkers(spark, n, ticks=ticks)), distribution=kind) for kind in kinds])


def w04_skyline_speed(spark, sf_dir, speeds=SPEEDS, n=CARS, ticks=SHORT):
    return union([labelled(skyline_costs(tables.part_objects(spark, sf_dir), walkers(spark, n, v, ticks)), kmh=v) for v in speeds])


def w05_escape_distance(spark, sf_dir):
    return w01_skyline_cardinality(spark, sf_dir).where("method = 'zone'").select("objects", "exits", "escape_m")


def w06_edges(spark, sf_dir):
    return w01_skyline_cardinality(spark, sf_dir).where("method = 'zone'").select("objects", "edges", "most_edges")


def w07_ablation(spark, sf_dir, n=4, ticks=SHORT, objs: DataFrame | None = None, methods=("zone", "no_prune", "no_active", "basic")):
    """Full method, without pruning, without active rivals, and the basic method. The last makes the exact cells of all objects,
    in each worker that follows a walk, so the registered sweep is over the parts; any other set can be given."""
    return skyline_costs(tables.part_objects(spark, sf_dir) if objs is None else objs, walkers(spark, n, 120.0, ticks), methods)


def topk_sweep(spark, sf_dir, name: str, ks=(1, 5, 10, 15, 20), n=CARS, ticks=LONG):
    objs = tables.line_objects(spark, sf_dir, 3)
    index = protocol.shared_index(objs)
    return union([labelled(topk_costs(objs, walkers(spark, n, ticks=ticks), standard(name, 3), k, tuple(sorted({1, 2, 5, k})), index=index), k=k) for k in ks])


def w08_topk_sum(spark, sf_dir):
    return topk_sweep(spark, sf_dir, "sum")


def w09_topk_product(spark, sf_dir, ticks=SHORT):
    """Five minutes in place of an hour: circles of these scores are a few km, and most ticks of small m ask anew."""
    return topk_sweep(spark, sf_dir, "product", ticks=ticks)


def w10_topk_distance(spark, sf_dir, ticks=SHORT):
    return topk_sweep(spark, sf_dir, "distance", ticks=ticks)


def w11_topk_cardinality(spark, sf_dir, sizes=SIZES, n=CARS, ticks=LONG):
    return union([labelled(topk_costs(sampled(tables.line_objects(spark, sf_dir, 3), s), walkers(spark, n, ticks=ticks), standard("sum", 3), ms=(5, K)), objects=s) for s in sizes])


def w12_topk_dimensions(spark, sf_dir, dims=(1, 2, 3, 4), n=CARS, ticks=LONG):
    return union([labelled(topk_costs(tables.line_objects(spark, sf_dir, d), walkers(spark, n, ticks=ticks), standard("sum", d), ms=(5,)), d=d) for d in dims])


def w13_topk_speed(spark, sf_dir, speeds=SPEEDS, n=CARS, ticks=LONG):
    return union([labelled(topk_costs(tables.part_objects(spark, sf_dir), walkers(spark, n, v, ticks), standard("sum")), kmh=v) for v in speeds])


def w14_distance_weight(spark, sf_dir, weights=(0.1, 0.3, 0.5, 0.7, 0.9), n=20, ticks=60):
    objs = tables.part_objects(spark, sf_dir)
    return union([labelled(topk_costs(objs, walkers(spark, n, ticks=ticks), WeightedSum(((1 - w) / 2, (1 - w) / 2, w)), ms=(5,)), distance_weight=w) for w in weights])


def w15_ordered(spark, sf_dir, n=20, ticks=60):
    objs = tables.part_objects(spark, sf_dir)
    return union([labelled(topk_costs(objs, walkers(spark, n, ticks=ticks), standard("sum"), ordered=o), ordered=o) for o in (True, False)])


def w16_exact_or_relaxed(spark, sf_dir):
    """Exact skyline zones beside relaxed circles of the same queries: area of both."""
    from roamzone.operators.topkzone import skyline_circle

    objs, q = tables.part_objects(spark, sf_dir), tables.fixed_queries(spark)
    zones = skyzone.two_pass(objs, q).select("qid", "edges", F.round("area", 3).alias("zone_area"))
    out = zones
    for m in (1, 3, 5):
        out = out.join(skyline_circle(objs, q, m).select("qid", F.round(F.pi() * F.pow("radius", F.lit(2)), 3).alias(f"circle_area_m{m}")), "qid")
    return out


def w18_naive_gap(spark, sf_dir, n=4, ticks=20):
    """Recompute at each tick and the exhaustive zone beside safe zones, skyline and top-k."""
    objs, at = tables.part_objects(spark, sf_dir), walkers(spark, n, ticks=ticks)
    index = protocol.shared_index(objs)
    sky = protocol.summary(union([protocol.simulate(objs, at, m, index=index) for m in ("every_tick", "zone")]))
    few = tables.account_objects(spark, sf_dir, "supplier")
    fewer = protocol.shared_index(few)
    whole = protocol.summary(union([protocol.simulate(few, at, m, index=fewer) for m in ("every_tick", "exhaustive_zone", "zone")]))
    score = standard("sum")
    top = protocol.summary(union([protocol.simulate(objs, at, m, score, K, 5, index=index) for m in ("every_tick", "zone")]))
    return labelled(sky, query="skyline").unionByName(labelled(whole, query="skyline, suppliers")).unionByName(labelled(top, query="topk"))


def w19_long_monitoring(spark, sf_dir, n=20):
    """Five minutes of skylines and an hour of top-k queries."""
    objs = tables.part_objects(spark, sf_dir)
    sky = labelled(protocol.summary(protocol.simulate(objs, walkers(spark, n, ticks=SHORT), "both")), query="skyline", m=0)
    top = labelled(topk_costs(objs, walkers(spark, n, ticks=LONG), standard("sum"), ms=(5,)), query="topk")
    return sky.unionByName(top, allowMissingColumns=True)


def w20_updates(spark, sf_dir):
    """One in a hundred objects deleted and as many inserted: stored cells that would change, and live zones that do."""
    objs, q = tables.part_objects(spark, sf_dir), tables.fixed_queries(spark)
    wanted = max(1, objs.count() // 100)
    gone = sampled(objs, wanted)
    moved = F.lit(tables.UNIVERSE) - F.col("x")
    new = sampled(objs.withColumn("oid", F.col("oid") + 10_000_000).withColumn("x", moved), wanted)
    touched = skyzone.invalidated_by(objs, gone.unionByName(new)).agg(F.count("*").alias("updates"), F.sum("cells").alias("cells_changed"))
    now = lambda o: skyzone.two_pass(o, q).select("qid", "members", F.round("area", 6).alias("area"))
    before = now(objs)

    def changed(after: DataFrame, name: str) -> DataFrame:
        both = before.alias("b").join(after.alias("n"), "qid")
        return both.agg(F.count_if((F.col("b.members") != F.col("n.members")) | (F.abs(F.col("b.area") - F.col("n.area")) > 1e-3)).alias(name))

    deleted = changed(now(objs.join(gone.select("oid"), "oid", "left_anti")), "changed_by_deletes")
    inserted = changed(now(objs.unionByName(new)), "changed_by_inserts")
    return touched.crossJoin(deleted).crossJoin(inserted)


#: Columns whose values vary with the machine.
TIMES = ("server_us", "client_us", "cpu_ratio")


def entry(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Skyline members, zone edges and area of the fixed queries over the parts."""
    zones = skyzone.two_pass(tables.part_objects(spark, sf_dir), tables.fixed_queries(spark))
    return zones.select("qid", F.size("members").alias("members"), "edges", F.round("area", 6).alias("area"), F.size("survivors").alias("survivors"))
