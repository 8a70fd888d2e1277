"""Zones by the methods that read every node or every rival."""

import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from roamzone import surface, workloads
from roamzone.functions import geometry as g
from roamzone.plans import index as plans
from roamzone.plans import protocol
from roamzone.plans.index import LocalIndex
from roamzone.sources import tables
from roamzone.workloads import walkers

Q = np.array([2400.0, 2600.0])


def objects(n=3000, d=2, seed=5):
    rng = np.random.default_rng(seed)
    xy, a = rng.uniform(0, 5000, (n, 2)), np.round(rng.random((n, d)), 2)
    xy[: n // 10] = np.round(xy[: n // 10] / 250) * 250  # shared places
    return LocalIndex(np.arange(n), xy, a)


def outcome(found):
    members, zone = found
    return sorted(map(int, members)), pytest.approx(sum(map(g.area, zone)), rel=1e-6), g.edge_count(zone)


def test_subtract_keeps_whole_what_the_set_misses():
    square = np.array([[0.0, 0.0], [10.0, 0.0], [10.0, 10.0], [0.0, 10.0]])
    left = g.subtract([square], [(1, 0, 5), (-1, -1, -16)])  # x <= 5 and x + y >= 16: beyond the square
    assert len(left) == 1 and left[0] is square


@pytest.mark.parametrize("d", [1, 2, 3])
def test_unpruned_zones_read_all_and_judge_most_objects_together(monkeypatch, d):
    tree, calls = objects(d=d), []
    want = outcome(tree.skyline_zone(Q))
    kept = plans.planes_of
    monkeypatch.setattr(plans, "planes_of", lambda *a: calls.append(1) or kept(*a))
    tree.reads = tree.rows = 0
    members, zone = tree.skyline_zone(Q, prune=False)
    assert outcome((members, zone)) == want
    nodes, held = tree.nodes
    assert (tree.reads, tree.rows) == (len(nodes), 3000) and int(held.sum()) == 3000
    assert len(calls) < 1500 and len(zone) < 40


def test_queries_of_an_index_go_to_several_tasks(spark, sf):
    zones = surface.by_index(spark, sf, lambda t, q: surface.zone_pieces(t, q, prune=False), surface.PIECES)
    assert zones.select(F.spark_partition_id().alias("task")).distinct().count() > 1


def test_exhaustive_zones_make_each_cell_once(monkeypatch):
    tree, seen = objects(), []
    kept = g.cell
    monkeypatch.setattr(g, "cell", lambda o, rivals, *a: seen.append(len(rivals)) or kept(o, rivals, *a))
    assert outcome(protocol.exhaustive_zone(tree, Q)) == outcome(tree.skyline_zone(Q))
    assert sum(seen) < 3000 * 3000 / 10  # a quarter of all pairs are rivals
    seen.clear()
    tree.reads = tree.rows = 0
    away = Q + [900.0, -1300.0]
    assert outcome(protocol.exhaustive_zone(tree, away)) == outcome(tree.skyline_zone(away, prune=False))
    assert not seen and (tree.reads, tree.rows) == (2 * len(tree.nodes[0]), 6000)


def test_every_recompute_bears_the_cells():
    tree = objects(500)
    walk = pd.DataFrame({"qid": 1, "tick": range(30), "x": np.linspace(500, 4500, 30), "y": 2000.0})
    rows = [r for r in protocol.skyline_trace(tree, walk, "basic") if r[3]]
    assert len(rows) > 5 and all(r[6] >= tree.cells[1] for r in rows)


def test_walks_go_to_several_tasks(spark, sf):
    costs = protocol.simulate(tables.account_objects(spark, sf, "supplier"), walkers(spark, 8, ticks=5), "zone")
    assert costs.select(F.spark_partition_id().alias("task")).distinct().count() > 1


def test_exact_cells_count_the_nodes_of_all_rivals_but_meet_the_near_ones(monkeypatch):
    tree, seen = objects(), []
    want = outcome(tree.skyline_zone(Q))

    def search(node, a):  # every node that can hold a rival
        if not (node.amin <= a).all():
            return 0, 0
        parts = [search(c, a) for c in node.children]
        return 1 + sum(p[0] for p in parts), (0 if node.rows is None else len(node.rows)) + sum(p[1] for p in parts)

    for a in tree.a[:50]:
        tree.reads = tree.rows = 0
        tree.open_rivals(a)
        assert (tree.reads, tree.rows) == search(tree.root, a)
    kept = g.cell
    monkeypatch.setattr(g, "cell", lambda o, rivals, *a: seen.append(len(rivals)) or kept(o, rivals, *a))
    assert outcome(tree.skyline_zone(Q, prune=False, active=False)) == want
    assert len(seen) > 1500 and sum(seen) / len(seen) < 200  # 750 rivals on average


def test_ablation_methods_agree(spark, sf):
    rows = {r["method"]: r for r in workloads.w07_ablation(spark, sf, 3, 200).collect()}
    assert set(rows) == {"zone", "no_prune", "no_active", "basic"}
    for r in rows.values():
        assert (r["recomputes"], r["exits"], r["most_edges"]) == tuple(rows["zone"][c] for c in ("recomputes", "exits", "most_edges"))
        assert r["shipped"] < 2 * rows["zone"]["shipped"]
    assert rows["zone"]["nodes_per_tick"] <= rows["no_prune"]["nodes_per_tick"] == rows["basic"]["nodes_per_tick"] < rows["no_active"]["nodes_per_tick"]
