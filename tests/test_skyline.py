import numpy as np
import pytest
from pyspark.sql import functions as F

from roamzone.functions import geometry as g
from roamzone.functions.metrics import MANHATTAN, Minkowski
from roamzone.operators import skyline, skyzone
from roamzone.plans import protocol
from roamzone.plans.index import LocalIndex, build, node_capacity
from roamzone.sources import tables


def objects(spark, rows):
    return spark.createDataFrame([(i, float(x), float(y), [float(v) for v in a], "c") for i, x, y, *a in rows], "oid long, x double, y double, a array<double>, category string")


def query(spark, *at):
    return spark.createDataFrame([(i, float(x), float(y)) for i, (x, y) in enumerate(at)], "qid long, x double, y double")


def ids(df, qid=0):
    return sorted(r["oid"] for r in df.where(F.col("qid") == qid).collect())


VARIANTS = [skyline.definitional, skyline.by_rivals, skyline.by_nearest_rival, skyline.two_phase]

#: Five objects: 1 has rivals 1, 2, 3, 5; 4 has 2, 3, 4; the others only themselves (and 2 for 3).
FIVE = [(1, 2400, 2500, 5, 5), (2, 1000, 2500, 1, 3), (3, 2500, 3900, 2, 3), (4, 2500, 4800, 2, 4), (5, 3900, 2500, 4, 1)]


def test_rivals_of_five_objects(spark):
    pairs = skyzone.rivals(objects(spark, FIVE)).groupBy("oid").agg(F.array_sort(F.collect_list("rid")).alias("r"))
    assert {r["oid"]: r["r"] for r in pairs.collect()} == {1: [1, 2, 3, 4, 5], 2: [2], 3: [2, 3], 4: [2, 3, 4], 5: [5]}
    counts = {r["oid"]: r["rivals"] for r in skyzone.rivals_count(objects(spark, FIVE)).collect()}
    assert counts == {1: 5, 2: 1, 3: 2, 4: 3, 5: 1}


def test_zone_is_members_cells_without_others(spark):
    o, q = objects(spark, FIVE), query(spark, (2450, 2500))
    assert ids(skyline.two_phase(o, q)) == [1, 2, 3, 5]
    row = skyzone.two_pass(o, q).first()
    assert row["members"] == [1, 2, 3, 5] and row["survivors"] == []
    pieces = [np.array([[p["x"], p["y"]] for p in x]) for x in row["pieces"]]
    assert g.contains(pieces, np.array([2450.0, 2500.0]))


@pytest.mark.parametrize("find", VARIANTS)
def test_ties(spark, find):
    # a strict dominator at equal distance removes, a twin at equal distance doesn't, a nearer twin does
    rows = [(1, 10, 0, 1, 1), (2, 0, 10, 2, 2), (3, 0, 10, 1, 1), (4, 20, 0, 1, 1), (5, 0, 5, 9, 9)]
    assert ids(find(objects(spark, rows), query(spark, (0, 0)))) == [1, 3, 5]


@pytest.mark.parametrize("find", VARIANTS)
def test_edges(spark, find):
    none = objects(spark, FIVE).limit(0)
    assert find(none, query(spark, (1, 1))).count() == 0
    assert ids(find(objects(spark, FIVE[:1]), query(spark, (2400, 2500)))) == [1]


def test_random_sets_with_twins_agree(spark):
    rng = np.random.default_rng(7)
    rows = [(i, *rng.integers(0, 12, 2), *rng.integers(0, 4, 3)) for i in range(120)]
    o, q = objects(spark, rows), query(spark, (5, 5), (0, 11))
    want = [ids(VARIANTS[0](o, q), k) for k in (0, 1)]
    for find in VARIANTS[1:]:
        assert [ids(find(o, q), k) for k in (0, 1)] == want
    tree = LocalIndex.of(o, 8)
    for k, at in enumerate(((5, 5), (0, 11))):
        assert sorted(tree.oid[tree.skyline(np.array(at, float))].tolist()) == want[k]
        assert sorted(tree.oid[tree.skyline_zone(np.array(at, float))[0]].tolist()) == want[k]


def test_static_order_is_needed(spark):
    # by overall score the dominated object (distance 1) comes before its rival (distance 10)
    rows = [(1, 1, 0, 0.9), (2, 10, 0, 0.1)]
    tree = LocalIndex.of(objects(spark, rows))
    tree.q = np.array([0.0, 0.0])
    assert [int(tree.oid[i]) for i in tree.static_order(lambda n: False)] == [2, 1]


def test_zone_variants_agree_with_probes(spark, sf):
    o = tables.part_objects(spark, sf)
    q = tables.fixed_queries(spark)
    tree = LocalIndex.of(o)
    probes = tables.probes(q, 5, 300.0)
    by = {(r["qid"], r["probe"]): r["inside"] for r in skyzone.contains(skyzone.two_pass(o, q), probes).collect()}
    zones = {r["qid"]: tree.skyline_zone(np.array([r["x"], r["y"]]))[1] for r in q.collect()}
    naive = {r["qid"]: sum(map(g.area, protocol.exhaustive_zone(tree, np.array([r["x"], r["y"]]))[1])) for r in q.limit(2).collect()}
    areas = {r["qid"]: r["area"] for r in skyzone.two_pass(o, q, prune_bounds=False, prune_clip=False).collect()}
    for qid, zone in zones.items():
        assert sum(map(g.area, zone)) == pytest.approx(areas[qid], rel=1e-6)
        assert naive.get(qid, areas[qid]) == pytest.approx(areas[qid], rel=1e-6)
        members = set(tree.skyline(np.array([q.where(f"qid = {qid}").first()[c] for c in ("x", "y")])).tolist())
        for p in probes.where(f"qid = {qid}").collect():
            at = np.array([p["x"], p["y"]])
            same = set(tree.skyline(at).tolist()) == members
            assert by[qid, p["probe"]] == same
            assert g.contains(zone, at) == same


def test_manhattan_predicate_zone(spark, sf):
    o, q = tables.account_objects(spark, sf, "customer"), query(spark, (2500, 2500))
    probes = tables.probes(q, 5, 200.0)
    found = skyline.two_phase(o, q, MANHATTAN)
    got = {r["probe"]: r["inside"] for r in skyzone.predicate(o, found, probes, MANHATTAN).collect()}
    want = ids(found)
    for p in probes.collect():
        assert got[p["probe"]] == (ids(skyline.two_phase(o, query(spark, (p["x"], p["y"])), MANHATTAN)) == want)
    assert skyline.two_phase(o, q, Minkowski(3.0)).count() > 0


def test_rejected_values(spark):
    bad = spark.createDataFrame([(1, 1.0, None, [1.0], "a"), (2, 1.0, 1.0, [float("nan")], "a"), (3, 1.0, 1.0, [1.0], None), (4, 1.0, 1.0, None, "a")], "oid long, x double, y double, a array<double>, category string")
    assert [r["oid"] for r in tables.clean(bad).collect()] == [3]
    assert tables.rejected(bad).first()["rejected"] == 3


def test_block_directory(spark, sf):
    o = tables.part_objects(spark, sf)
    placed, blocks = build(o, 2, 10, 4)
    rows = blocks.collect()
    assert {r["n"] for r in blocks.groupBy("level").sum("n").withColumnRenamed("sum(n)", "n").collect()} == {o.count()}
    assert max(r["level"] for r in rows) >= 1 and node_capacity(2) == 56
    assert all(r["n"] <= 10 for r in rows if r["level"] == 0)
    assert placed.join(blocks.where("level = 0").select("block_id", "lo", "hi"), "block_id").where("x >= lo[0] and x <= hi[0] and y >= lo[1] and y <= hi[1]").count() == o.count()


@pytest.mark.parametrize("capacity", [4, 16, 64])
def test_index_layout_changes_nothing(spark, sf, capacity):
    tree = LocalIndex.of(tables.part_objects(spark, sf), capacity)
    plain = LocalIndex.of(tables.part_objects(spark, sf), 1000)
    at = np.array([2500.0, 2500.0])
    assert set(tree.skyline(at)) == set(plain.skyline(at))
    tree.reads = 0
    tree.skyline_zone(at)
    assert tree.reads > 0
