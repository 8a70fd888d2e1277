"""Dominance relations between two rows' static vectors, and on all criteria with a distance."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def static_equal(a: Column, b: Column) -> Column:
    return a == b


def static_weak(a: Column, b: Column) -> Column:
    """a is at least as good as b on every static (less is better)."""
    return F.forall(F.zip_with(a, b, lambda p, q: p <= q), lambda ok: ok)


def static_weak_d(a: Column, b: Column, d: int) -> Column:
    """The same with the comparisons written out, so that they stay in generated code."""
    out = F.get(a, F.lit(0)) <= F.get(b, F.lit(0))
    for i in range(1, d):
        out = out & (F.get(a, F.lit(i)) <= F.get(b, F.lit(i)))
    return out


def static_strict(a: Column, b: Column) -> Column:
    return static_weak(a, b) & (a != b)


def complete(a: Column, a_dist: Column, b: Column, b_dist: Column, d: int | None = None) -> Column:
    """a dominates b: nowhere worse, distance included, and somewhere better."""
    weak = static_weak(a, b) if d is None else static_weak_d(a, b, d)
    return weak & (a_dist <= b_dist) & ((a != b) | (a_dist < b_dist))


def reflected(value: Column, most: Column | float) -> Column:
    """A criterion where more is better, turned round at its largest value."""
    return (F.lit(most) if not isinstance(most, Column) else most) - value
