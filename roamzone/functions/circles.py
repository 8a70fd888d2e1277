"""Circles around a query inside which one object stays preferred to another.

All lengths are in the score's scaled units. ``o`` is the preferred (result) object, ``p`` the other one.
"""

from __future__ import annotations

import heapq
from dataclasses import dataclass

import numpy as np

from roamzone.functions.scores import DistanceOnly, Score, WeightedDistance, WeightedProduct, WeightedSum

SHRINK = 1 - 1e-9


@dataclass
class Options:
    eps: float = 1e-4  # share of the universe's width
    most: int = 100
    quick_zero: bool = True
    trim: str = "discs"  # or "whole"
    repeat: int = 1
    gap_shortcut: bool = True
    worst_first: bool = True
    bounded: bool = True
    side: float = 1.0  # of the universe


def gap_pair(score: Score, so, do: float, sp, dp: float) -> float:
    """Largest circle on which o's worst score is no worse than p's best: a safe lower bound."""
    if isinstance(score, WeightedSum):
        if score.w == 0:
            return np.inf if so <= sp else 0.0
        r = max((score.combine(sp, dp) - score.combine(so, do)) / (2 * score.w), (sp - so) / score.w - do)
    elif isinstance(score, WeightedProduct):
        k = (sp / so) ** (1 / score.w)
        r = (k * dp - do) / (1 + k)
    elif isinstance(score, WeightedDistance):
        r = (so * dp - sp * do) / (so + sp)
    elif isinstance(score, DistanceOnly):
        r = (dp - do) / 2
    else:  # any monotone score: bisection on the radius
        lo, hi = 0.0, 4.0
        for _ in range(50):
            mid = (lo + hi) / 2
            lo, hi = (mid, hi) if score.combine(so, do + mid) <= score.combine(sp, max(0.0, dp - mid)) else (lo, mid)
        r = lo
    return max(0.0, float(r))


def exact_pair(score: Score, so, o: np.ndarray, sp, p: np.ndarray, q: np.ndarray) -> float:
    """Distance from q to the nearest place where p would be preferred."""
    do, dp, between = np.hypot(*(q - o)), np.hypot(*(q - p)), np.hypot(*(p - o))
    if isinstance(score, WeightedSum):
        return hyperbola(score, so, o, sp, p, q, do, dp, between)
    if isinstance(score, DistanceOnly):
        mu = 1.0
    elif isinstance(score, WeightedProduct):
        mu = float((so / sp) ** (1 / score.w))
    elif isinstance(score, WeightedDistance):
        mu = float(sp / so)
    else:
        raise NotImplementedError(score.name)
    # p is at least as good where |x - p| <= mu |x - o|
    if between == 0:
        return np.inf if mu <= 1 else 0.0
    if abs(mu - 1) < 1e-12:
        return max(0.0, float((dp * dp - do * do) / (2 * between)))
    centre = (p - mu * mu * o) / (1 - mu * mu)
    rho = mu * between / abs(1 - mu * mu)
    away = np.hypot(*(q - centre))
    return max(0.0, float(away - rho if mu < 1 else rho - away))


def hyperbola(score: Score, so, o, sp, p, q, do, dp, between) -> float:
    """For the weighted sum: nearest point of the branch |x - o| - |x - p| = delta."""
    if score.w == 0:
        return np.inf if so <= sp else 0.0
    delta = (sp - so) / score.w
    if delta >= between:
        return np.inf
    if delta <= -between or do - dp >= delta:
        return 0.0
    a, f = delta / 2, between / 2
    b = np.sqrt(max(f * f - a * a, 0.0))
    axis = (p - o) / between
    middle = (o + p) / 2
    u, v = (q - middle) @ axis, abs((q - middle) @ np.array([-axis[1], axis[0]]))

    def away(t):  # |x - o| - |x - p| = 2a on x = (a cosh t, b sinh t), to the side of p for a > 0
        return np.hypot(a * np.cosh(t) - u, b * np.sinh(t) - v)

    if a < 0:
        def away(t):  # noqa: F811
            return np.hypot(-abs(a) * np.cosh(t) - u, b * np.sinh(t) - v)
    elif a == 0:
        return float(abs(u))
    grid = np.linspace(-1.0, 12.0, 400)
    k = int(np.argmin(away(grid)))
    lo, hi = grid[max(0, k - 1)], grid[min(len(grid) - 1, k + 1)]
    for _ in range(80):
        m1, m2 = lo + (hi - lo) / 3, hi - (hi - lo) / 3
        lo, hi = (lo, m2) if away(m1) < away(m2) else (m1, hi)
    return float(away((lo + hi) / 2))


def box_min(box, p) -> float:
    return float(np.hypot(max(box[0] - p[0], 0.0, p[0] - box[2]), max(box[1] - p[1], 0.0, p[1] - box[3])))


def box_max(box, p) -> float:
    return float(np.hypot(max(abs(p[0] - box[0]), abs(p[0] - box[2])), max(abs(p[1] - box[1]), abs(p[1] - box[3]))))


def trim(box, score: Score, so, o, sp, p, how: str = "discs"):
    """A box that holds every place of ``box`` where p may be preferred; None if there is none."""
    worst, best = score.combine(so, box_max(box, o)), score.combine(sp, box_min(box, p))
    if worst <= best:
        return None
    if how == "whole":
        return box
    near_p = float(score.reach(sp, worst)) * (1 + 1e-9)  # p is worse than o's worst beyond this
    if near_p < 0:
        return None
    near_o = float(score.reach(so, best)) * SHRINK  # o is better than p's best within this
    if np.isfinite(near_p):
        box = (max(box[0], p[0] - near_p), max(box[1], p[1] - near_p), min(box[2], p[0] + near_p), min(box[3], p[1] + near_p))
        if box[0] > box[2] or box[1] > box[3] or box_min(box, p) > near_p:
            return None
    if near_o <= 0:
        return box
    if box_max(box, o) < near_o:
        return None
    # candidates for the extremes of box within disc(p) and outside disc(o)
    x0, y0, x1, y1 = box
    points = [(x0, y0), (x0, y1), (x1, y0), (x1, y1)]
    for centre, radius in ((p, near_p), (o, near_o)):
        if not np.isfinite(radius):
            continue
        for x in (x0, x1):
            h = radius * radius - (x - centre[0]) ** 2
            if h >= 0:
                points += [(x, centre[1] - h**0.5), (x, centre[1] + h**0.5)]
        for y in (y0, y1):
            h = radius * radius - (y - centre[1]) ** 2
            if h >= 0:
                points += [(centre[0] - h**0.5, y), (centre[0] + h**0.5, y)]
    if np.isfinite(near_p):
        points += [(p[0] - near_p, p[1]), (p[0] + near_p, p[1]), (p[0], p[1] - near_p), (p[0], p[1] + near_p)]
        d = float(np.hypot(p[0] - o[0], p[1] - o[1]))
        if d > 0 and abs(near_p - near_o) <= d <= near_p + near_o:
            a = (near_p**2 - near_o**2 + d * d) / (2 * d)
            h = max(near_p**2 - a * a, 0.0) ** 0.5
            ex, ey = (o[0] - p[0]) / d, (o[1] - p[1]) / d
            points += [(p[0] + a * ex - h * ey, p[1] + a * ey + h * ex), (p[0] + a * ex + h * ey, p[1] + a * ey - h * ex)]
    slack = 1e-9 * (1 + abs(x1) + abs(y1))
    keep = [(x, y) for x, y in points if x0 - slack <= x <= x1 + slack and y0 - slack <= y <= y1 + slack and np.hypot(x - p[0], y - p[1]) <= near_p * (1 + 1e-9) + slack and np.hypot(x - o[0], y - o[1]) >= near_o * (1 - 1e-9) - slack]
    if not keep:
        return None
    xs, ys = zip(*keep, strict=True)
    return (max(x0, min(xs) - slack), max(y0, min(ys) - slack), min(x1, max(xs) + slack), min(y1, max(ys) + slack))


def pair(score: Score, so, o, sp, p, q, most_radius: float = np.inf, options: Options = Options(), counter: list[int] | None = None) -> float:
    """Safe radius by best-first subdivision of the box around q, the boxes trimmed on the way."""
    if options.gap_shortcut and gap_pair(score, so, float(np.hypot(*(q - o))), sp, float(np.hypot(*(q - p)))) >= most_radius:
        return most_radius
    eps = options.eps * options.side

    def cut(box):
        for _ in range(options.repeat):
            new = trim(box, score, so, o, sp, p, options.trim)
            if new is None or new == box:
                return new
            box = new
        return box

    if options.quick_zero:
        half = eps / 2
        if cut((q[0] - half, q[1] - half, q[0] + half, q[1] + half)) is not None:
            return 0.0
    side = options.side
    reach = min(most_radius, 2 * side)
    box = (max(0.0, q[0] - reach), max(0.0, q[1] - reach), min(side, q[0] + reach), min(side, q[1] + reach))
    heap, n = [], 0
    first = cut(box)
    if first is not None:
        heap = [(box_min(first, q), 0, first)]
    while heap:
        away, _, box = heapq.heappop(heap)
        if away >= most_radius:
            break
        n += 1
        if max(box[2] - box[0], box[3] - box[1]) <= eps or n > options.most:
            if counter is not None:
                counter.append(n)
            return away * SHRINK
        mx, my = (box[0] + box[2]) / 2, (box[1] + box[3]) / 2
        for child in ((box[0], box[1], mx, my), (mx, box[1], box[2], my), (box[0], my, mx, box[3]), (mx, my, box[2], box[3])):
            rest = cut(child)
            if rest is not None:
                d = box_min(rest, q)
                if d < most_radius:
                    heapq.heappush(heap, (d, n * 4 + len(heap), rest))
    if counter is not None:
        counter.append(n)
    return most_radius


def object_circle(score: Score, result: list[tuple], sp, p, q, zone: float = np.inf, options: Options = Options(), counter: list[int] | None = None, how: str = "recursive") -> float:
    """Circle inside which every result object stays preferred to p. ``result``: (static, place) best first."""
    radius = zone if options.bounded else np.inf
    best = np.inf
    for so, o in reversed(result) if options.worst_first else result:
        if how == "gap":
            r = gap_pair(score, so, float(np.hypot(*(q - o))), sp, float(np.hypot(*(q - p))))
        elif how == "exact":
            r = exact_pair(score, so, o, sp, p, q)
        else:
            r = pair(score, so, o, sp, p, q, radius if options.bounded else np.inf, options, counter)
        best = min(best, r)
        if options.bounded:
            radius = min(radius, r)
            if radius == 0:
                break
    return best
