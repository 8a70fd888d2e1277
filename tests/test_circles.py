import numpy as np
import pytest

from roamzone.functions import circles
from roamzone.functions.circles import Options
from roamzone.functions.scores import DistanceOnly, MonotoneScore, SumProductBlend, WeightedDistance, WeightedProduct, WeightedSum
from roamzone.operators.general import nd_pair

SCORES = [WeightedSum((0.5, 0.5), 1.0), WeightedProduct((0.5, 0.5), 0.01, 1.0), WeightedDistance((0.5, 0.5), 0.01, 1.0, 1.0), DistanceOnly(1.0), SumProductBlend((0.5, 0.5), 0.5, 0.01, 1.0)]


def ring(q, r, n=240):
    t = np.linspace(0, 2 * np.pi, n, endpoint=False)
    return q + r * np.column_stack([np.cos(t), np.sin(t)])


def draws(score, n, seed=3):
    rng = np.random.default_rng(seed)
    while n:
        o, p, q = rng.random((3, 2))
        so, sp = score.static(rng.random((2, 1)))
        if score.combine(so, np.hypot(*(q - o))) <= score.combine(sp, np.hypot(*(q - p))):
            n -= 1
            yield so, o, sp, p, q


def wrong(score, so, o, sp, p, at):
    inside = ((at >= 0) & (at <= 1)).all(1)
    at = at[inside]
    a, b = score.combine(so, np.hypot(*(at - o).T)), score.combine(sp, np.hypot(*(at - p).T))
    return bool((np.asarray(a, float) > np.asarray(b, float) + 1e-9).any())


@pytest.mark.parametrize("score", SCORES, ids=lambda s: s.name)
def test_circles_are_safe_and_ordered(score):
    for so, o, sp, p, q in draws(score, 40):
        do, dp = np.hypot(*(q - o)), np.hypot(*(q - p))
        gap = circles.gap_pair(score, so, do, sp, dp)
        got = circles.pair(score, so, o, sp, p, q, options=Options(quick_zero=False))
        if score.name != "blend":
            exact = circles.exact_pair(score, so, o, sp, p, q)
            assert gap <= exact + 1e-6
            if np.isfinite(exact) and exact > 1e-3:
                assert wrong(score, so, o, sp, p, ring(q, exact * 1.02)) or not ((ring(q, exact * 1.02) >= 0) & (ring(q, exact * 1.02) <= 1)).all()
                for share in (0.3, 0.9, 0.999):
                    assert not wrong(score, so, o, sp, p, ring(q, exact * share))
        r = min(got, 1.5)
        for share in (0.3, 0.7, 0.999):
            assert not wrong(score, so, o, sp, p, ring(q, r * share))
            assert not wrong(score, so, o, sp, p, ring(q, min(gap, 1.5) * share))


@pytest.mark.parametrize("options", [Options(trim="whole"), Options(repeat=3), Options(worst_first=False), Options(bounded=False), Options(quick_zero=False), Options(gap_shortcut=False)])
def test_options_stay_safe(options):
    score = SCORES[0]
    for so, o, sp, p, q in draws(score, 15, 5):
        r = circles.object_circle(score, [(so, o)], sp, p, q, np.inf, options)
        assert not wrong(score, so, o, sp, p, ring(q, min(r, 1.5) * 0.999))


def test_worked_numbers():
    # statics 20 and 80, equal weights, farthest distance 100 and nearest 20: scores 60 and 50, reaches 80 and 40
    score = WeightedSum((0.5, 0.5), 1.0)
    so, sp = score.static(np.array([[20.0], [80.0]]))
    assert score.combine(so, 100.0) == 60 and score.combine(sp, 20.0) == 50
    assert score.reach(so, 50.0) == 80 and score.reach(sp, 60.0) == 40
    # the whole box isn't dropped, and the discs can still empty it
    o, p = np.array([0.0, 0.0]), np.array([0.0, 120.0])
    assert circles.trim((0.0, 100.0, 0.1, 100.0), score, so, o, sp, p, "whole") is not None
    assert circles.trim((0.0, 0.0, 60.0, 60.0), score, so, o, sp, np.array([200.0, 200.0])) is None


def test_reach_of_blend_and_zero_weight():
    b = SCORES[4]
    s = b.static(np.array([[0.4]]))[0]
    r = b.reach(s, 0.6)
    assert b.combine(s, r) == pytest.approx(0.6, abs=1e-9)
    assert b.reach(s, 0.0) < 0
    z = WeightedSum((1.0, 0.0), 1.0)
    assert z.reach(0.2, 0.3) == np.inf and z.reach(0.4, 0.3) == -np.inf
    assert circles.gap_pair(z, 0.2, 0.5, 0.3, 0.1) == np.inf


def test_plug_in_score_and_directions():
    # larger statics are better
    score = MonotoneScore("rate", lambda a, d: d / (1 + a(0)), lambda s, d: d / (1 + s[0]), [-1], distance_scale=1.0)
    low = score.lower_static(np.array([[0.0]]), np.array([[1.0]]))
    assert score.combine(low, 1.0)[0] == 0.5
    q = np.array([0.5, 0.5])
    r = circles.pair(score, np.array([1.0]), q, np.array([0.0]), np.array([0.9, 0.5]), q, options=Options(trim="whole"))
    assert 0 < r <= 0.4


def test_n_dimensional_radius():
    score = DistanceOnly(1.0)
    o, p, q = np.zeros(3), np.array([1.0, 0, 0]), np.array([0.1, 0, 0])
    for longest in (True, False):
        r = nd_pair(score, 0.0, o, 0.0, p, q, longest_axis=longest, most=20000)
        assert 0.3 < r <= 0.4 + 1e-6
