"""What vectors already found rule out, told for many others at once."""

from __future__ import annotations

import numpy as np


class Grown:
    """Columns that rows are added to."""

    def __init__(self, columns: int):
        self.n, self._held = 0, np.empty((columns, 64))

    def add(self, *row: float) -> None:
        if self.n == self._held.shape[1]:
            self._held = np.concatenate([self._held, np.empty_like(self._held)], axis=1)
        self._held[:, self.n] = row
        self.n += 1

    @property
    def columns(self) -> np.ndarray:
        return self._held[:, : self.n]


def no_worse(columns: np.ndarray, values) -> np.ndarray:
    """Which rows are at most the given values in every column."""
    out = columns[0] <= values[0]
    for column, v in zip(columns[1:], values[1:], strict=True):
        out &= column <= v
    return out


class Shade:
    """A grid over static vectors (in columns): for others, the least value among vectors of cells below theirs, all of which are
    at least as good on all statics. Vectors in the others' own cells don't count, so it is never too small; it may be too large."""

    SIDES = (256, 64, 20, 10)

    def __init__(self, statics: np.ndarray, values: np.ndarray):
        n = len(values)
        side = self.SIDES[min(len(statics), len(self.SIDES)) - 1]
        at = np.maximum(np.arange(1, side + 1) * n // side - 1, 0)
        self.edges = [np.unique(np.sort(column)[at]) for column in statics]
        self.least = np.full([len(e) + 1 for e in self.edges], np.inf)
        np.minimum.at(self.least, tuple(np.searchsorted(e, column) + 1 for e, column in zip(self.edges, statics, strict=True)), values)
        for axis in range(len(statics)):
            np.minimum.accumulate(self.least, axis=axis, out=self.least)

    def under(self, a: np.ndarray) -> np.ndarray:
        """That least value for rows of statics."""
        return self.least[tuple(np.searchsorted(e, a[:, k], "right") for k, e in enumerate(self.edges))]
