"""Least values over dominating vectors, by sorts in place of pairs.

Vectors are put in lexicographic order, in which whatever is at least as good comes first; runs of 2^b places hand
their least values on to the runs beside them, one coordinate less. n rows of d statics take n log(n)^d steps.
"""

from __future__ import annotations

import numpy as np


def running_least(group: np.ndarray, rank: np.ndarray, none: int) -> np.ndarray:
    """Least rank so far within each group of sorted rows; ranks are at most ``none``."""
    begun = np.concatenate([[0], np.cumsum(group[1:] != group[:-1])]) * (none + 1)
    return np.minimum.accumulate(rank - begun) + begun


def handed(group: np.ndarray, keys: list[np.ndarray], rank: np.ndarray, gives: np.ndarray, none: int) -> np.ndarray:
    """Per row the least rank of giving rows of its group that are no greater in any key."""
    out = np.full(len(group), none)
    order = np.lexsort((~gives, keys[0], group))
    if len(keys) == 1:
        out[order] = running_least(group[order], np.where(gives, rank, none)[order], none)
        return out
    place = np.empty(len(group), np.int64)
    place[order] = np.arange(len(group))
    for b in range(len(group).bit_length()):
        upper = (place >> b) & 1 == 1
        rows = np.flatnonzero(upper ^ gives)  # givers of the lower runs, takers of the upper ones
        part = np.lexsort((place[rows] >> (b + 1), group[rows]))
        rows = rows[part]
        if not len(rows):
            continue
        pair = np.column_stack([group[rows], place[rows] >> (b + 1)])
        own = np.concatenate([[0], np.cumsum((pair[1:] != pair[:-1]).any(axis=1))])
        got = handed(own, [k[rows] for k in keys[1:]], rank[rows], gives[rows], none)
        takes = ~gives[rows]
        out[rows[takes]] = np.minimum(out[rows[takes]], got[takes])
    return out


def least_of_rivals(a: np.ndarray, values: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Per row the least value among rows of the same vector (itself included), and among rows that are at least as
    good on all statics and better on one (infinite if there is none)."""
    n, d = a.shape
    if not n:
        return values.copy(), values.copy()
    order = np.lexsort(a.T[::-1])
    sorted_ = a[order]
    head = np.concatenate([[True], (sorted_[1:] != sorted_[:-1]).any(axis=1)])
    vector = np.cumsum(head) - 1
    own = np.minimum.reduceat(values[order], np.flatnonzero(head))
    vectors = sorted_[head]
    m = len(vectors)
    found, rank = np.unique(own, return_inverse=True)
    none = len(found)
    if d == 1:
        least = np.concatenate([[none], np.minimum.accumulate(rank)[:-1]])
    else:
        least, place = np.full(m, none), np.arange(m)
        for b in range(max(m - 1, 0).bit_length()):
            gives = (place >> b) & 1 == 0
            got = handed(place >> (b + 1), [vectors[:, i] for i in range(1, d)], rank, gives, none)
            least[~gives] = np.minimum(least[~gives], got[~gives])
    better = np.append(found, np.inf)[least]
    twins, strict = np.empty(n), np.empty(n)
    twins[order], strict[order] = own[vector], better[vector]
    return twins, strict
