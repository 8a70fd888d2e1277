"""Planar geometry on NumPy arrays: half-planes, convex pieces, cells, differences, distances.

A half-plane is (nx, ny, c): nx x + ny y <= c. A convex piece is an (n, 2) array of its corners in
counter-clockwise order; an empty one has no corners.
"""

from __future__ import annotations

from collections.abc import Iterable

import numpy as np

EMPTY = np.zeros((0, 2))
BOX = np.array([[0.0, 0.0], [5000.0, 0.0], [5000.0, 5000.0], [0.0, 5000.0]])
SLACK = 1e-9


def after(rows: np.ndarray) -> np.ndarray:
    """The next row of each, after the last the first."""
    return np.concatenate((rows[1:], rows[:1]))


def before(rows: np.ndarray) -> np.ndarray:
    return np.concatenate((rows[-1:], rows[:-1]))


def bisector(o: np.ndarray, r: np.ndarray) -> tuple[float, float, float]:
    """The places at least as near to o as to r."""
    n = r - o
    return float(n[0]), float(n[1]), float((r @ r - o @ o) / 2)


def clip(piece: np.ndarray, plane: tuple[float, float, float]) -> np.ndarray:
    """The part of a piece in a half-plane; the piece itself if all of it is. Pieces have a few corners: plain floats are faster."""
    if not len(piece):
        return EMPTY
    corners = piece.tolist()
    cut = clipped(corners, plane)
    return piece if cut is corners else np.array(cut) if cut else EMPTY


def clipped(corners: list[list[float]], plane: tuple[float, float, float]) -> list[list[float]]:
    """``clip`` of a list of corners, which is returned itself if all of it is in the half-plane."""
    nx, ny, c = plane
    side = [x * nx + y * ny - c for x, y in corners]
    tolerance = SLACK * max(1.0, abs(nx) + abs(ny))
    inside = [v <= tolerance for v in side]
    if all(inside):
        return corners
    if not any(inside):
        return []
    out, n = [], len(corners)
    for i in range(n):
        j = (i + 1) % n
        if inside[i]:
            out.append(corners[i])
        if inside[i] != inside[j]:
            t = side[i] / (side[i] - side[j])
            (x, y), (u, v) = corners[i], corners[j]
            out.append([x + t * (u - x), y + t * (v - y)])
    return tidy(out)


def tidy(corners: list[list[float]]) -> list[list[float]]:
    """Without corners that repeat; nothing if no area is left."""
    if len(corners) < 3:
        return []
    kept = [p for i, p in enumerate(corners) if abs(p[0] - corners[i - 1][0]) + abs(p[1] - corners[i - 1][1]) > 1e-9]
    if len(kept) < 3:
        return []
    twice = sum(kept[i - 1][0] * kept[i][1] - kept[i - 1][1] * kept[i][0] for i in range(len(kept)))
    return kept if abs(twice) / 2 > 1e-9 else []


def area(piece: np.ndarray) -> float:
    if len(piece) < 3:
        return 0.0
    x, y = piece[:, 0], piece[:, 1]
    return float(abs(x @ after(y) - y @ after(x)) / 2)


def cell(o: np.ndarray, rivals: np.ndarray, box: np.ndarray = BOX) -> tuple[np.ndarray, list[tuple[float, float, float]]]:
    """The convex cell of o against its rivals, and the half-planes that cut it.

    Rivals go by distance; one farther than twice the farthest corner cuts nothing, nor do later ones.
    """
    corners, planes = box.tolist(), []
    if len(rivals):
        px, py = map(float, o)
        away = ((rivals - o) ** 2).sum(axis=1)
        c = ((rivals**2).sum(axis=1) - o @ o) / 2
        order = np.argsort(away, kind="stable")
        reach = np.inf
        for far, (nx, ny), k in zip(away[order].tolist(), (rivals - o)[order].tolist(), c[order].tolist(), strict=True):
            if not corners or far > reach:
                break
            cut = clipped(corners, (nx, ny, k))
            if cut is not corners:
                planes.append((nx, ny, k))
                corners = cut
                reach = 4 * max(((x - px) ** 2 + (y - py) ** 2 for x, y in corners), default=0.0)
    return (np.array(corners) if corners else EMPTY), planes


def intersect(pieces: Iterable[np.ndarray], planes: Iterable[tuple[float, float, float]]) -> list[np.ndarray]:
    out = list(pieces)
    for plane in planes:
        out = [p for p in (clip(x, plane) for x in out) if len(p)]
        if not out:
            break
    return out


def subtract(pieces: Iterable[np.ndarray], planes: list[tuple[float, float, float]]) -> list[np.ndarray]:
    """Pieces without the convex set of the half-planes: disjoint convex pieces."""
    out = []
    for piece in pieces:
        rest = piece
        parts = []
        for nx, ny, c in planes:
            outside = clip(rest, (-nx, -ny, -c))
            if len(outside):
                parts.append(outside)
            rest = clip(rest, (nx, ny, c))
            if not len(rest):
                break
        out += parts if len(rest) else [piece]  # what the set doesn't meet stays whole
    return out


def min_dist(pieces: list[np.ndarray], p: np.ndarray) -> float:
    """0 inside a piece, else the distance to the nearest edge."""
    best = np.inf
    for piece in pieces:
        a, b = piece, after(piece)
        e = b - a
        cross = e[:, 0] * (p[1] - a[:, 1]) - e[:, 1] * (p[0] - a[:, 0])
        if (cross >= 0).all():
            return 0.0
        t = np.clip(((p - a) * e).sum(axis=1) / (e**2).sum(axis=1), 0, 1)
        best = min(best, float(np.sqrt(((a + t[:, None] * e - p) ** 2).sum(axis=1)).min()))
    return best


def max_dist(pieces: list[np.ndarray], p: np.ndarray) -> float:
    return max(float(np.sqrt(((x - p) ** 2).sum(axis=1)).max()) for x in pieces) if pieces else 0.0


def max_dists(pieces: list[np.ndarray], points: np.ndarray) -> np.ndarray:
    """``max_dist`` of many points at once."""
    if not pieces or not len(points):
        return np.zeros(len(points))
    corners = np.concatenate(pieces)
    return np.sqrt(((corners[None] - points[:, None]) ** 2).sum(axis=2).max(axis=1))


def contains(pieces: list[np.ndarray], p: np.ndarray) -> bool:
    return bool(pieces) and min_dist(pieces, p) == 0.0


def contains_many(pieces: list[np.ndarray], points: np.ndarray) -> np.ndarray:
    """``contains`` for many points at once."""
    out = np.zeros(len(points), bool)
    for piece in pieces:
        e = after(piece) - piece
        out |= (e[:, 0] * (points[:, 1, None] - piece[:, 1]) - e[:, 1] * (points[:, 0, None] - piece[:, 0]) >= 0).all(axis=1)
    return out


def edge_count(pieces: list[np.ndarray], digits: int = 6) -> int:
    """Edges of the union of disjoint pieces: borders shared by two pieces don't count, and neighbouring
    stretches of one line count once."""
    lines: dict[tuple, list[tuple[float, float]]] = {}
    for piece in pieces:
        for a, b in zip(piece, after(piece), strict=True):
            d = b - a
            n = np.array([d[1], -d[0]]) / np.hypot(*d)
            if n[0] < -1e-12 or (abs(n[0]) <= 1e-12 and n[1] < 0):
                n = -n
            t = np.array([-n[1], n[0]])
            key = (round(float(n[0]), digits), round(float(n[1]), digits), round(float(n @ a), 4))
            lo, hi = sorted((float(t @ a), float(t @ b)))
            lines.setdefault(key, []).append((lo, hi))
    total = 0
    for spans in lines.values():
        cuts = sorted({round(v, 4) for s in spans for v in s})
        covered = [sum(lo <= (a + b) / 2 <= hi for lo, hi in spans) % 2 for a, b in zip(cuts, cuts[1:], strict=False)]
        total += sum(1 for i, c in enumerate(covered) if c and (i == 0 or not covered[i - 1]))
    return total


def component(pieces: list[np.ndarray], q: np.ndarray) -> list[np.ndarray]:
    """The pieces connected with the one that holds q by shared border."""
    left = list(range(len(pieces)))
    now = [i for i in left if min_dist([pieces[i]], q) <= 1e-7]
    seen = set(now)
    while now:
        i = now.pop()
        for j in left:
            if j not in seen and any(min_dist([pieces[j]], m) <= 1e-6 for m in (pieces[i] + after(pieces[i])) / 2) | any(min_dist([pieces[i]], m) <= 1e-6 for m in (pieces[j] + after(pieces[j])) / 2):
                seen.add(j)
                now.append(j)
    return [pieces[i] for i in sorted(seen)]
