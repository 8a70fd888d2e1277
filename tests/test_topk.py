import numpy as np
import pytest
from pyspark.sql import functions as F

from roamzone.functions.circles import Options
from roamzone.functions.scores import standard
from roamzone.operators import network, topk, topkzone
from roamzone.plans import protocol
from roamzone.plans.index import LocalIndex
from roamzone.sources import tables, traces
from roamzone.workloads import walkers

NAMES = ["sum", "product", "distance", "blend", "knn"]


@pytest.fixture(scope="module")
def parts(spark, sf):
    return tables.part_objects(spark, sf).cache()


@pytest.mark.parametrize("name", NAMES)
def test_index_and_sql_agree(spark, parts, name):
    q, score = tables.fixed_queries(spark), standard(name)
    tree = LocalIndex.of(parts)
    best = {}
    for r in topk.search(parts, q, score, 7).orderBy("rank").collect():
        best.setdefault(r["qid"], []).append(r["oid"])
    for r in q.collect():
        assert tree.oid[tree.topk(np.array([r["x"], r["y"]]), 7, score)].tolist() == best[r["qid"]]
    one = [r["oid"] for r in topk.search_one(parts, 2500.0, 2500.0, score, 7).collect()]
    assert one == best[4]


@pytest.mark.parametrize("name", NAMES)
@pytest.mark.parametrize("m", [1, 3])
def test_relaxed_guarantee(spark, parts, name, m):
    q, score = tables.fixed_queries(spark), standard(name)
    zones = topkzone.relaxed(parts, q, score, 5, m)
    rows = zones.collect()
    assert all(len(r["carry"]) == 5 + m - 1 for r in rows if np.isfinite(r["radius"]))
    assert all(r["broken"] == 0 for r in topkzone.guarantee(parts, q, zones, score, 5).collect())


def test_radius_grows_with_m_and_shrinks_with_k(spark, parts):
    tree, score, q = LocalIndex.of(parts), standard("sum"), np.array([2500.0, 2500.0])
    by_m = [tree.topk_zone(q, 5, m, score)[1] for m in (1, 2, 3, 5)]
    assert by_m == sorted(by_m)
    cached, each = tree.topk_zone(q, 5, 3, score), tree.topk_zone(q, 5, 3, score, cached_worst=False)
    assert cached == each


def test_gap_below_exact(spark, parts):
    q = tables.fixed_queries(spark)
    for name in ("product", "distance", "knn"):
        gap = {r["qid"]: r["radius"] for r in topkzone.closed_zone(parts, q, standard(name), 5, 2, "gap").collect()}
        exact = {r["qid"]: r["radius"] for r in topkzone.closed_zone(parts, q, standard(name), 5, 2, "exact").collect()}
        ours = {r["qid"]: r["radius"] for r in topkzone.relaxed(parts, q, standard(name), 5, 2).collect()}
        assert all(gap[k] <= exact[k] + 1e-6 for k in gap)
        assert all(ours[k] <= exact[k] * 1.001 + 1e-6 for k in gap)


def test_few_objects(spark, parts):
    q, score = tables.fixed_queries(spark).limit(1), standard("sum")
    few = parts.orderBy("oid").limit(5)
    row = topkzone.relaxed(few, q, score, 2, 4).first()  # k + m - 1 objects: the whole space
    assert row["radius"] == float("inf") and len(row["carry"]) == 5
    sizes = [topkzone.relaxed(few, q, score, 2, m).first()["radius"] for m in (1, 2, 3)]
    assert sizes == sorted(sizes) and np.isfinite(sizes[-1])
    assert topkzone.relaxed(few, q, score, 9, 1).first()["radius"] == float("inf")
    assert topkzone.closed_zone(few, q, score, 2, 4).first()["radius"] == float("inf")
    assert topkzone.relaxed(few.limit(0), q, score, 2, 1).first()["carry"] == []


@pytest.mark.parametrize("ordered", [True, False])
@pytest.mark.parametrize("m", [1, 4])
def test_monitored_answers(spark, parts, ordered, m):
    at, score = walkers(spark, 4, ticks=40), standard("sum")
    plain = {(r["qid"], r["tick"]): r["answer"] for r in protocol.simulate(parts, at, "every_tick", score, 5, 1, ordered).collect()}
    ours = protocol.simulate(parts, at, "zone", score, 5, m, ordered)
    got = {(r["qid"], r["tick"]): r["answer"] for r in ours.collect()}
    same = {k: sorted(v) for k, v in got.items()} if not ordered else got
    assert same == plain
    oracle = protocol.simulate(parts, at, "oracle", score, 5, 1, ordered).where("recomputed").count()
    assert m > 1 or oracle <= ours.where("recomputed").count()


def test_monitored_skyline(spark, sf):
    o, at = tables.account_objects(spark, sf, "customer"), walkers(spark, 3, ticks=30)
    answers = [{(r["qid"], r["tick"]): r["answer"] for r in protocol.simulate(o, at, m).collect()} for m in ("every_tick", "zone", "oracle", "no_prune", "no_active")]
    assert all(a == answers[0] for a in answers[1:])
    s = {r["method"]: r for m in ("zone", "no_prune", "basic") for r in protocol.summary(protocol.simulate(o, at, m)).collect()}
    assert s["zone"]["nodes_per_tick"] <= s["no_prune"]["nodes_per_tick"] <= s["basic"]["nodes_per_tick"]


def test_rounds(spark, parts):
    at, score = walkers(spark, 2, ticks=12), standard("sum")
    got = protocol.rounds(parts, at, score, 5, 3)
    assert got.count() == 24 and got.where("from_tick > tick").count() == 0


def test_network_against_dijkstra(spark):
    import heapq

    edges = network.lattice(spark, 6)
    near: dict[int, list] = {}
    for r in edges.collect():
        near.setdefault(r["src"], []).append((r["dst"], r["length"]))
    best, heap = {}, [(0.0, 7)]
    while heap:
        d, v = heapq.heappop(heap)
        if v not in best:
            best[v] = d
            for w, length in near[v]:
                heapq.heappush(heap, (d + length, w))
    got = network.distances(edges, spark.createDataFrame([(0, 7)], "qid long, vertex long"))
    assert {r["vertex"]: pytest.approx(r["dist"]) for r in got.collect()} == best


def test_traces(spark, sf):
    trace = traces.drive_trace(traces.events_trace(spark, sf), 80.0, 50)
    steps = trace.groupBy("qid").agg(F.count("*").alias("n"), F.min("tick").alias("first")).collect()
    assert all(r["n"] == 50 and r["first"] == 0 for r in steps)
    w = walkers(spark, 3, ticks=5)
    assert w.where("x not between 0 and 5000 or y not between 0 and 5000").count() == 0
    traces.register_trace_source(spark)
    mine = spark.read.format("roam_trace").option("queries", 3).option("ticks", 5).load()
    both = w.alias("a").join(mine.alias("b"), ["qid", "tick"]).where("abs(a.x - b.x) < 1e-6 and abs(a.y - b.y) < 1e-6")
    assert both.count() == 15


def test_options_do_not_change_results(spark, parts):
    tree, score, q = LocalIndex.of(parts), standard("sum"), np.array([1250.0, 2500.0])
    want = tree.topk_zone(q, 5, 2, score)[0]
    for options in (Options(worst_first=False), Options(trim="whole"), Options(bounded=False)):
        assert tree.topk_zone(q, 5, 2, score, options)[0] == want
