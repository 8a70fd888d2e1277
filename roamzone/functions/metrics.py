"""Metrics as column expressions, with NumPy twins for kernels."""

from __future__ import annotations

from functools import reduce

import numpy as np
from pyspark.sql import Column
from pyspark.sql import functions as F


class Metric:
    """Distance of two places; places are lists of coordinates (columns or arrays)."""

    name = "euclid"

    def column(self, a: list[Column], b: list[Column]) -> Column:
        return F.sqrt(self.ordering(a, b))

    def ordering(self, a: list[Column], b: list[Column]) -> Column:
        """Something that orders like the distance and is exact in comparisons."""
        return reduce(lambda s, t: s + t, [(p - q) * (p - q) for p, q in zip(a, b, strict=True)])

    def array(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return np.sqrt(((a - b) ** 2).sum(axis=-1))

    def box_min(self, lo: np.ndarray, hi: np.ndarray, p: np.ndarray) -> np.ndarray:
        return self.array(np.clip(p, lo, hi), p)

    def box_max(self, lo: np.ndarray, hi: np.ndarray, p: np.ndarray) -> np.ndarray:
        return self.array(np.where(np.abs(p - lo) > np.abs(p - hi), lo, hi), p)

    def box_min_column(self, lo: list[Column], hi: list[Column], p: list[Column]) -> Column:
        return self.column([F.least(F.greatest(q, a), b) for a, b, q in zip(lo, hi, p, strict=True)], p)


class Minkowski(Metric):
    def __init__(self, power: float):
        self.power, self.name = power, f"minkowski-{power:g}"

    def ordering(self, a: list[Column], b: list[Column]) -> Column:
        return reduce(lambda s, t: s + t, [F.pow(F.abs(p - q), F.lit(self.power)) for p, q in zip(a, b, strict=True)])

    def column(self, a: list[Column], b: list[Column]) -> Column:
        return F.pow(self.ordering(a, b), F.lit(1 / self.power))

    def array(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return (np.abs(a - b) ** self.power).sum(axis=-1) ** (1 / self.power)


class Manhattan(Metric):
    name = "manhattan"

    def ordering(self, a: list[Column], b: list[Column]) -> Column:
        return reduce(lambda s, t: s + t, [F.abs(p - q) for p, q in zip(a, b, strict=True)])

    def column(self, a: list[Column], b: list[Column]) -> Column:
        return self.ordering(a, b)

    def array(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        return np.abs(a - b).sum(axis=-1)


EUCLID, MANHATTAN = Metric(), Manhattan()


def place(alias: str, names: tuple[str, ...] = ("x", "y")) -> list[Column]:
    return [F.col(f"{alias}.{n}") for n in names]
