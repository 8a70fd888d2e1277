import numpy as np
import pytest

from roamzone import registry
from roamzone.functions import geometry as g
from roamzone.functions.exact import Rivals
from roamzone.operators import skyzone
from roamzone.plans.index import LocalIndex
from roamzone.sources import tables


@pytest.mark.parametrize("d,coarse", [(1, False), (2, False), (3, False), (2, True)])
def test_near_rivals_cut_the_cell_of_all_rivals(d, coarse):
    rng = np.random.default_rng(d)
    xy, a = rng.uniform(0, 5000, (400, 2)), rng.random((400, d))
    if coarse:  # shared places, equal vectors
        xy, a = np.round(xy / 500) * 500, np.round(a, 1)
    near, blocked = Rivals(xy, a), 0
    for o, own in zip(xy, a, strict=True):
        rivals = (a <= own).all(axis=1)
        here = rivals & (xy == o).all(axis=1)
        got = near.cell(o, own)
        if (here & (a != own).any(axis=1)).any():
            blocked += 1
            assert got is None
        else:
            assert g.area(got[0]) == pytest.approx(g.area(g.cell(o, xy[rivals & ~here])[0]), rel=1e-9, abs=1e-6)
    assert bool(blocked) == coarse


def test_cells_of_objects_outside_a_cluster():
    xy = np.concatenate([np.random.default_rng(1).normal(2500, 1, (300, 2)), [[10.0, 10.0], [4990.0, 10.0]]])
    a = np.zeros((302, 1))
    near = Rivals(xy, a)
    for o in xy[-3:]:
        assert g.area(near.cell(o, a[0])[0]) == pytest.approx(g.area(g.cell(o, xy[(xy != o).any(axis=1)])[0]))


@pytest.mark.parametrize("d,coarse,crowd", [(1, False, 10**9), (2, False, 300), (3, False, 10**9), (2, True, 10**9)])
def test_cells_side_by_side_are_those_one_by_one(monkeypatch, d, coarse, crowd):
    monkeypatch.setattr(Rivals, "MOST_AT_ONCE", crowd)
    rng = np.random.default_rng(d + 7)
    xy, a = rng.uniform(0, 5000, (900, 2)), rng.random((900, d))
    xy[:40] = 2500 + rng.normal(0, 1e-4, (40, 2))  # cells with next to no area
    if coarse:
        xy, a = np.round(xy / 200) * 200, np.round(a, 1)
    near, alone = Rivals(xy, a), []
    monkeypatch.setattr(near, "cell", lambda *row: alone.append(1) or Rivals.cell(near, *row))
    found = near.cells(xy, a)
    assert 0 < len(alone) < 500
    for got, o, own in zip(found, xy, a, strict=True):
        want = Rivals.cell(near, o, own)
        assert (got is None) == (want is None)
        if got is not None:
            assert len(got[1]) == len(want[1]) and np.allclose(np.array(got[1]).reshape(-1, 3), np.array(want[1]).reshape(-1, 3))
            assert g.area(got[0]) == pytest.approx(g.area(want[0]), rel=1e-9, abs=1e-6)


def no_pairs(objs):
    raise AssertionError("pair rows")


def rows(df):
    return sorted((r["qid"], r["probe"], r["inside"]) for r in df.collect())


def test_exhaustive_zone_makes_no_pair_rows(monkeypatch, spark, sf):
    want = rows(registry.QUERIES["skyzone_two_pass"](spark, sf))
    area = lambda df: {r["oid"]: g.area(np.array([[p["x"], p["y"]] for p in r["corners"]])) if r["corners"] else 0.0 for r in df.collect()}
    objs = tables.part_objects(spark, sf)
    old = area(skyzone.cells(skyzone.rivals(objs)))
    monkeypatch.setattr(skyzone, "rivals", no_pairs)
    assert rows(registry.QUERIES["skyzone_exhaustive"](spark, sf)) == want
    new = area(skyzone.exact_cells(objs))
    assert new.keys() == old.keys() and all(new[k] == pytest.approx(old[k], rel=1e-9, abs=1e-6) for k in old)


def test_sets_beyond_memory_meet_in_pairs(monkeypatch, spark, sf):
    objs = tables.account_objects(spark, sf, "supplier")
    want = {r["oid"]: len(r["corners"]) for r in skyzone.exact_cells(objs).collect()}
    monkeypatch.setattr(LocalIndex, "MOST_ROWS", 3)
    assert {r["oid"]: len(r["corners"]) for r in skyzone.exact_cells(objs).collect()} == want


def test_no_cells_hold_everything(spark, sf):
    objs, q = tables.part_objects(spark, sf).limit(0), tables.fixed_queries(spark)
    found = skyzone.contains_exhaustive(skyzone.exhaustive(objs, q), tables.probes(q)).collect()
    assert len(found) == 225 and all(r["inside"] for r in found)


def test_stored_cells_make_no_pair_rows(monkeypatch, spark, sf):
    objs, q = tables.account_objects(spark, sf, "supplier"), tables.fixed_queries(spark)
    want = rows(skyzone.contains(skyzone.two_pass(objs, q), tables.probes(q)).select("qid", "probe", "inside"))
    monkeypatch.setattr(skyzone, "rivals", no_pairs)
    assert rows(registry.QUERIES["skyzone_stored_cells"](spark, sf)) == want
