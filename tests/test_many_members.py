import numpy as np
import pytest

from roamzone.functions.shade import Shade
from roamzone.plans import index
from roamzone.plans.index import LocalIndex

Q = np.array([2500.0, 2500.0])


def opposed(n, d, coarse=False):
    """Objects good in one static are bad in the next, so that many are members."""
    rng = np.random.default_rng(d)
    u = rng.random((n, 1))
    a = 0.9 * np.where(np.arange(d) % 2, 1 - u, u) + 0.1 * rng.random((n, d))
    return LocalIndex(np.arange(n), rng.uniform(0, 5000, (n, 2)), np.round(a, 1) if coarse else a, 16)


def ruled_out(columns, of):
    """Which rows of ``of`` a row of ``columns`` dominates."""
    return np.array([((columns <= row).all(1) & (columns < row).any(1)).any() for row in of])


@pytest.mark.parametrize("d,coarse", [(1, False), (2, False), (2, True), (3, False), (4, True)])
def test_searches_find_members_and_open_what_none_dominates(d, coarse):
    tree = opposed(3000, d, coarse)
    every = np.column_stack([tree.a, ((tree.xy - Q) ** 2).sum(1)])
    want = np.flatnonzero(~ruled_out(every, every))
    assert sorted(tree.skyline(Q).tolist()) == want.tolist()
    nodes, stack = [], [tree.root]
    while stack:
        nodes.append(stack.pop())
        stack += nodes[-1].children
    opened = ~ruled_out(every[want], np.array([[*n.amin, n.min_dist(Q) ** 2] for n in nodes]))
    assert tree.reads == opened.sum() and tree.rows == sum(len(n.rows) for n, o in zip(nodes, opened, strict=True) if o and n.rows is not None)
    members, _ = tree.skyline_zone(Q)
    assert sorted(members) == want.tolist()


def test_most_objects_do_not_come_up_one_by_one(monkeypatch):
    tree, pushed = opposed(30_000, 2), []
    push = index.heapq.heappush
    monkeypatch.setattr(index.heapq, "heappush", lambda *x: pushed.append(1) or push(*x))
    tree.skyline_zone(Q)
    assert len(pushed) < tree.rows / 2


def test_shade_is_never_too_small():
    rng = np.random.default_rng(5)
    for d in (1, 2, 3):
        a, v, b = np.round(rng.random((300, d)), 2), rng.random(300), np.round(rng.random((500, d)), 2)
        exact = np.array([v[(a <= row).all(1)].min(initial=np.inf) for row in b])
        under = Shade(a.T, v).under(b)
        assert (under >= exact).all() and (under < np.inf).any()
