"""Monotone scores over statics and distance: columns, NumPy twins, bounds and the distance that a score allows.

Less is better. ``distance_scale`` divides lengths before scoring. ``reach(s, score)`` is the distance at
which an object with static part s has that score: negative where even distance 0 is worse, infinite
where distance doesn't matter.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F

from roamzone.sources.tables import UNIVERSE


class Score:
    name = "score"

    def __init__(self, weights: tuple[float, ...], distance_scale: float = UNIVERSE):
        self.weights, self.scale = tuple(weights), distance_scale
        self.w = self.weights[-1]

    # column forms: ``a`` gives the i-th static, ``dist`` the plain distance
    def column(self, a: Callable[[int], Column], dist: Column) -> Column:
        return self.combined_column(self.static_column(a), dist / F.lit(self.scale))

    def static_column(self, a: Callable[[int], Column]) -> Column:
        raise NotImplementedError

    def combined_column(self, static: Column, dist: Column) -> Column:
        raise NotImplementedError

    # array forms: statics (n, d), distances in scaled units
    def static(self, a: np.ndarray) -> np.ndarray:
        raise NotImplementedError

    def combine(self, static, dist):
        raise NotImplementedError

    def reach(self, static, score):
        raise NotImplementedError

    def lower_static(self, amin: np.ndarray, amax: np.ndarray) -> np.ndarray:
        """Static part of the best corner of a block; scores that want large statics take the other corner."""
        return self.static(amin)


class WeightedSum(Score):
    name = "sum"

    def static_column(self, a):
        return reduce(lambda s, t: s + t, [F.lit(w) * a(i) for i, w in enumerate(self.weights[:-1])])

    def combined_column(self, static, dist):
        return static + F.lit(self.w) * dist

    def static(self, a):
        return a @ np.array(self.weights[:-1])

    def combine(self, static, dist):
        return static + self.w * dist

    def reach(self, static, score):
        if self.w == 0:
            return np.where(static <= score, np.inf, -np.inf)
        return (score - static) / self.w


class WeightedProduct(Score):
    name = "product"

    def __init__(self, weights, shift: float = 0.01, distance_scale: float = UNIVERSE):
        super().__init__(weights, distance_scale)
        self.shift = shift

    def static_column(self, a):
        return reduce(lambda s, t: s * t, [F.pow(a(i) + F.lit(self.shift), F.lit(w)) for i, w in enumerate(self.weights[:-1])])

    def combined_column(self, static, dist):
        return static * F.pow(dist, F.lit(self.w))

    def static(self, a):
        return np.prod((a + self.shift) ** np.array(self.weights[:-1]), axis=-1)

    def combine(self, static, dist):
        return static * dist**self.w

    def reach(self, static, score):
        if self.w == 0:
            return np.where(static <= score, np.inf, -np.inf)
        return (score / static) ** (1 / self.w)


class WeightedDistance(Score):
    """Distance over a static score; larger static scores are better. The static score is the product of
    shifted, reflected statics, so that small statics are good here too."""

    name = "distance"

    def __init__(self, weights, shift: float = 0.01, top: float = 1.0, distance_scale: float = UNIVERSE):
        super().__init__(weights, distance_scale)
        self.shift, self.top = shift, top

    def static_column(self, a):
        return reduce(lambda s, t: s * t, [F.pow(F.greatest(F.lit(self.top) - a(i), F.lit(0.0)) + F.lit(self.shift), F.lit(w)) for i, w in enumerate(self.weights[:-1])])

    def combined_column(self, static, dist):
        return dist / static

    def static(self, a):
        return np.prod((np.maximum(self.top - a, 0.0) + self.shift) ** np.array(self.weights[:-1]), axis=-1)

    def combine(self, static, dist):
        return dist / static

    def reach(self, static, score):
        return score * static


class DistanceOnly(Score):
    name = "knn"

    def __init__(self, distance_scale: float = UNIVERSE):
        super().__init__((1.0,), distance_scale)

    def static_column(self, a):
        return F.lit(0.0)

    def combined_column(self, static, dist):
        return dist + static

    def static(self, a):
        return np.zeros(a.shape[:-1])

    def combine(self, static, dist):
        return dist + static

    def reach(self, static, score):
        return score - static


class SumProductBlend(Score):
    """share * sum + (1 - share) * product; its reach is found by bisection."""

    name = "blend"

    def __init__(self, weights, share: float = 0.5, shift: float = 0.01, distance_scale: float = UNIVERSE):
        super().__init__(weights, distance_scale)
        self.share, self.sum, self.product = share, WeightedSum(weights, distance_scale), WeightedProduct(weights, shift, distance_scale)

    def column(self, a, dist):
        return F.lit(self.share) * self.sum.column(a, dist) + F.lit(1 - self.share) * self.product.column(a, dist)

    def static(self, a):
        # both static parts in one complex number: real for the sum, imaginary for the product
        return self.sum.static(a) + 1j * self.product.static(a)

    def combine(self, static, dist):
        return self.share * self.sum.combine(np.real(static), dist) + (1 - self.share) * self.product.combine(np.imag(static), dist)

    def reach(self, static, score):
        if self.combine(static, 0.0) > score:
            return -1.0
        lo, hi = 0.0, 1.0
        while self.combine(static, hi) < score and hi < 1e9:
            hi *= 2
        for _ in range(60):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if self.combine(static, mid) <= score else (lo, mid)
        return lo


class MonotoneScore(Score):
    """A user's score: a column builder, an array function of (statics, distance) and directions.

    ``directions`` has +1 where larger statics are worse and -1 where they are better. Without a
    ``reach`` zones use all-or-nothing trimming.
    """

    def __init__(self, name, column, array, directions, reach=None, distance_scale: float = UNIVERSE):
        super().__init__((1.0,), distance_scale)
        self.name, self._column, self._array, self.directions, self._reach = name, column, array, np.array(directions), reach

    def column(self, a, dist):
        return self._column(a, dist / F.lit(self.scale))

    def static(self, a):
        out = np.empty(a.shape[:-1], dtype=object)
        for i in np.ndindex(out.shape):
            out[i] = a[i]
        return out if out.shape else a

    def combine(self, static, dist):
        if isinstance(static, np.ndarray) and static.dtype == object:
            return np.array([self._array(s, d) for s, d in zip(static, np.broadcast_to(dist, static.shape), strict=True)])
        return self._array(static, dist)

    def reach(self, static, score):
        if self._reach is None:
            raise NotImplementedError("this score has no reach; trim boxes as a whole")
        return self._reach(static, score)

    def lower_static(self, amin, amax):
        return self.static(np.where(self.directions > 0, amin, amax))


def equal_weights(d: int) -> tuple[float, ...]:
    return (1.0 / (d + 1),) * (d + 1)


def standard(name: str, d: int = 2) -> Score:
    w = equal_weights(d)
    return {"sum": WeightedSum, "product": WeightedProduct, "distance": WeightedDistance, "blend": SumProductBlend}[name](w) if name != "knn" else DistanceOnly()
