import numpy as np

from roamzone.functions.scores import WeightedDistance, equal_weights
from roamzone.plans.index import LocalIndex

Q = np.array([2500.0, 2500.0])


class Counted(WeightedDistance):
    calls = 0

    def combine(self, static, dist):
        self.calls += 1
        return super().combine(static, dist)


def test_leaves_around_a_place_are_scored_together(monkeypatch):
    rng = np.random.default_rng(3)
    tree = LocalIndex(np.arange(20_000), rng.uniform(0, 5000, (20_000, 2)), np.round(rng.random((20_000, 3)), 1), 8)
    score = Counted(equal_weights(3))
    every = np.hypot(*(tree.xy - Q).T) / score.scale / score.static(tree.a)
    want = np.lexsort((tree.oid, every))[:600].tolist()
    monkeypatch.setattr(LocalIndex, "HEAD", 16, raising=False)
    assert tree.topk(Q, 600, score) == want  # far more than are put in order at once
    tree.reads, score.calls = 0, 0
    assert tree.topk(Q, 10, score) == want[:10]
    assert score.calls < tree.reads / 2


def test_statics_are_made_once_for_copies_of_a_score(monkeypatch):
    tree, made = LocalIndex(np.arange(10), np.ones((10, 2)), np.ones((10, 3))), []
    make = WeightedDistance.static
    monkeypatch.setattr(WeightedDistance, "static", lambda self, a: made.append(1) or make(self, a))
    assert tree.statics(WeightedDistance(equal_weights(3))) is tree.statics(WeightedDistance(equal_weights(3))) and len(made) == 1
