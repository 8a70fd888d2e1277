import numpy as np
import pytest

from roamzone.functions import geometry as g


def test_bisector_and_cell():
    nx, ny, c = g.bisector(np.array([0.0, 0.0]), np.array([2.0, 0.0]))
    assert (nx, ny, c) == (2.0, 0.0, 2.0)
    piece, planes = g.cell(np.array([1000.0, 1000.0]), np.array([[3000.0, 1000.0], [4900.0, 1000.0]]))
    assert g.area(piece) == pytest.approx(2000 * 5000)
    assert len(planes) == 1  # the farther rival cuts nothing


def test_subtract_is_disjoint_and_keeps_area():
    rng = np.random.default_rng(1)
    for _ in range(50):
        o = rng.uniform(1000, 4000, 2)
        piece, planes = g.cell(o, rng.uniform(0, 5000, (6, 2)))
        rest = g.subtract([g.BOX], planes)
        assert sum(map(g.area, rest)) + g.area(piece) == pytest.approx(25e6, rel=1e-6)
        for p in rng.uniform(0, 5000, (50, 2)):
            inside = all(nx * p[0] + ny * p[1] <= c for nx, ny, c in planes)
            assert sum(g.contains([x], p) for x in rest) == (0 if inside else 1)


def test_distances_and_edges():
    square = np.array([[0.0, 0.0], [10.0, 0.0], [10.0, 10.0], [0.0, 10.0]])
    assert g.min_dist([square], np.array([5.0, 5.0])) == 0
    assert g.min_dist([square], np.array([13.0, 14.0])) == pytest.approx(5)
    assert g.max_dist([square], np.array([0.0, 0.0])) == pytest.approx(200**0.5)
    halves = [square[:, :] * [0.5, 1], square * [0.5, 1] + [5, 0]]
    assert g.edge_count(halves) == 4  # the shared border doesn't count
    hole = g.subtract([g.BOX], [(1, 0, 3000), (-1, 0, -2000), (0, 1, 3000), (0, -1, -2000)])
    assert g.edge_count(hole) == 8
    assert len(g.component([square, square + 100], np.array([5.0, 5.0]))) == 1


def test_touching_outside_is_not_cut():
    square = np.array([[0.0, 0.0], [10.0, 0.0], [10.0, 10.0], [0.0, 10.0]])
    assert len(g.clip(square, (1, 0, -1))) == 0
    assert g.clip(square, (1, 0, 10)) is square
    assert g.subtract([square], [(1, 0, -5), (0, 1, 5)])[0] is not None
    assert sum(map(g.area, g.subtract([square], [(1, 0, -5)]))) == pytest.approx(100)


def test_farthest_distances_of_many_points():
    square, other = np.array([[0.0, 0.0], [10.0, 0.0], [10.0, 10.0], [0.0, 10.0]]), np.array([[20.0, 0.0], [30.0, 0.0], [30.0, 5.0]])
    points = np.array([[0.0, 0.0], [25.0, 3.0], [-4.0, 12.0]])
    assert g.max_dists([square, other], points).tolist() == [g.max_dist([square, other], p) for p in points]
    assert g.max_dists([], points).tolist() == [0.0] * 3
    assert g.max_dists([square], np.zeros((0, 2))).tolist() == []
