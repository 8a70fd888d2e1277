"""Exact cells of many objects without pairs: each meets the rivals near it alone.

A rival's statics have no greater sum, so an object looks among the first 2^b objects by that sum, b as small as holds all
its rivals. Each such run has a grid, in which a block grows until nothing beyond it can cut the cell.
"""

from __future__ import annotations

import numpy as np

from roamzone.functions import geometry as g

Planes = list[tuple[float, float, float]]


class Rivals:
    #: Objects in a grid's square, on average.
    FILL = 4
    #: Objects in the blocks of a share that is clipped side by side.
    MOST_AT_ONCE = 500_000

    def __init__(self, xy: np.ndarray, a: np.ndarray):
        total = a.sum(axis=1)
        order = np.argsort(total, kind="stable")
        self.total, self.xy, self.a = total[order], xy[order], a[order]
        self.low = xy.min(axis=0) if len(xy) else np.zeros(2)
        self.size = np.maximum(xy.max(axis=0) - self.low, 1e-9) if len(xy) else np.ones(2)
        self._grids: dict[int, tuple[int, np.ndarray, np.ndarray]] = {}

    def grid(self, count: int) -> tuple[int, np.ndarray, np.ndarray]:
        """Squares a side, rows by square and where each square's rows begin, for at least ``count`` objects."""
        level = max(count - 1, 0).bit_length()
        if level not in self._grids:
            n = min(1 << level, len(self.xy))
            side = max(1, int((n / self.FILL) ** 0.5))
            at = np.minimum((self.xy[:n] - self.low) / self.size * side, side - 1).astype(np.int64)
            square = at[:, 0] * side + at[:, 1]
            begins = np.concatenate([[0], np.cumsum(np.bincount(square, minlength=side * side))])
            self._grids[level] = side, np.argsort(square, kind="stable").astype(np.int32), begins
        return self._grids[level]

    def cell(self, o: np.ndarray, a: np.ndarray, box: np.ndarray = g.BOX) -> tuple[np.ndarray, Planes] | None:
        """Corners and half-planes of the cell of an object at ``o`` with statics ``a``; None if a better object is at its place."""
        side, rows, begins = self.grid(int(np.searchsorted(self.total, a.sum(), side="right")))
        step = self.size / side
        i, j = (int(v) for v in np.clip((o - self.low) / self.size * side, 0, side - 1))
        wide = 2
        while True:
            x0, x1, y0, y1 = max(i - wide, 0), min(i + wide, side - 1), max(j - wide, 0), min(j + wide, side - 1)
            near = np.concatenate([rows[begins[x * side + y0] : begins[x * side + y1 + 1]] for x in range(x0, x1 + 1)])
            own = self.a[near]
            weak = own[:, 0] <= a[0]
            for k in range(1, len(a)):
                weak &= own[:, k] <= a[k]
            near = near[weak]
            places = self.xy[near]
            here = (places == o).all(axis=1)
            if here.any():
                if (self.a[near[here]] != a).any():
                    return None
                places = places[~here]
            # how far all is seen: a side with no square beyond it has no object there
            ends = [o[0] - (self.low[0] + x0 * step[0])] * (x0 > 0) + [self.low[0] + (x1 + 1) * step[0] - o[0]] * (x1 < side - 1)
            ends += [o[1] - (self.low[1] + y0 * step[1])] * (y0 > 0) + [self.low[1] + (y1 + 1) * step[1] - o[1]] * (y1 < side - 1)
            seen = float(min(ends)) * (1 - 1e-9) if ends else np.inf
            if ends and len(places) < 3:
                wide *= 2
                continue
            piece, planes = g.cell(o, places, box)
            reach = 2 * float(np.sqrt(((piece - o) ** 2).sum(axis=1).max())) if len(piece) else 0.0
            if reach <= seen:
                return piece, planes
            wide = min(max(wide + 1, int(reach / step.min()) + 1), 2 * wide + 1)


    def cells(self, xy: np.ndarray, a: np.ndarray, box: np.ndarray = g.BOX, at_once: int = 1024) -> list[tuple[np.ndarray, Planes] | None]:
        """``cell`` of many objects (half-planes may come as an array). Shares of them are clipped side by side; those whose
        blocks don't tell, or whose corners come too near each other, go one by one."""
        out: list = [None] * len(xy)
        counts = np.searchsorted(self.total, a.sum(axis=1), side="right")
        levels = np.array([max(int(c) - 1, 0).bit_length() for c in counts], np.int64)
        for level in np.unique(levels):
            waiting, wide = np.flatnonzero(levels == level), 2
            while len(waiting) >= 32 and wide <= 24:
                share = max(16, at_once * 25 // (2 * wide + 1) ** 2)
                later = []
                for begin in range(0, len(waiting), share):
                    part = waiting[begin : begin + share]
                    for i, found in zip(part.tolist(), self._side_by_side(xy[part], a[part], int(level), wide, box), strict=True):
                        if found is False:
                            later.append(i)
                        else:
                            out[i] = found
                waiting, wide = np.array(later, np.int64), 2 * wide
            for i in waiting.tolist():
                out[i] = self.cell(xy[i], a[i], box)
        return out

    def _side_by_side(self, o: np.ndarray, a: np.ndarray, level: int, wide: int, box: np.ndarray) -> list:
        """Cells of objects that look in one grid, by blocks of one width; False for those that need more."""
        side, rows, begins = self.grid(1 << level)
        n, step = len(o), self.size / side
        at = np.clip((o - self.low) / self.size * side, 0, side - 1).astype(np.int64)
        low, high = np.maximum(at - wide, 0), np.minimum(at + wide, side - 1)
        # rows of all blocks: one run of squares for each object and each column of its block
        column = low[:, :1] + np.arange(2 * wide + 1)
        real = column <= high[:, :1]
        column = np.where(real, column, 0)
        first, last = begins[column * side + low[:, 1:]], begins[column * side + high[:, 1:] + 1]
        size = np.where(real, last - first, 0).ravel()
        if n > 1 and size.sum() > self.MOST_AT_ONCE:  # crowded squares
            return [x for half in (slice(None, n // 2), slice(n // 2, None)) for x in self._side_by_side(o[half], a[half], level, wide, box)]
        near = rows[np.repeat(first.ravel() - np.cumsum(size) + size, size) + np.arange(size.sum())]
        owner = np.repeat(np.repeat(np.arange(n), column.shape[1]), size)
        own = self.a[near]
        weak = own[:, 0] <= a[owner, 0]
        for k in range(1, a.shape[1]):
            weak &= own[:, k] <= a[owner, k]
        near, owner = near[weak], owner[weak]
        places = self.xy[near]
        here = (places == o[owner]).all(axis=1)
        blocked = np.zeros(n, bool)
        blocked[owner[here][(self.a[near[here]] != a[owner[here]]).any(axis=1)]] = True
        apart = ~here & ~blocked[owner]
        owner, places = owner[apart], places[apart]
        normal = places - o[owner]
        away = (normal**2).sum(axis=1)
        order = np.lexsort((away, owner))
        owner, normal, away = owner[order], normal[order], away[order]
        c = ((places[order] ** 2).sum(axis=1) - (o[owner] ** 2).sum(axis=1)) / 2
        many = np.bincount(owner, minlength=n)
        start = np.cumsum(many) - many
        gaps = np.concatenate([np.where(low > 0, o - (self.low + low * step), np.inf), np.where(high < side - 1, self.low + (high + 1) * step - o, np.inf)], axis=1)
        seen = gaps.min(axis=1) * (1 - 1e-9)

        corners, used = np.tile(box, (n, 1, 1)), np.full(n, len(box))
        reach, odd = np.full(n, np.inf), np.zeros(n, bool)
        cuts: list[tuple[np.ndarray, np.ndarray]] = []
        alive, j = np.flatnonzero(~blocked), 0
        while True:
            alive = alive[many[alive] > j]
            plane = start[alive] + j
            going = away[plane] <= reach[alive]
            alive, plane = alive[going], plane[going]
            if not len(alive):
                break
            p, m = corners[alive], used[alive]
            value = (p * normal[plane][:, None]).sum(axis=2) - c[plane, None]
            valid = np.arange(p.shape[1]) < m[:, None]
            slack = g.SLACK * np.maximum(1.0, np.abs(normal[plane]).sum(axis=1))
            inside = value <= slack[:, None]
            cut = (valid & ~inside).any(axis=1)
            j += 1
            if not cut.any():
                continue
            who, p, m, value, inside, valid = alive[cut], p[cut], m[cut], value[cut], inside[cut], valid[cut]
            cuts.append((who, plane[cut]))
            after = np.where(np.arange(p.shape[1]) + 1 < m[:, None], np.arange(p.shape[1]) + 1, 0)
            crosses = valid & (inside != np.take_along_axis(inside, after, axis=1))
            with np.errstate(divide="ignore", invalid="ignore"):
                t = np.where(crosses, value / (value - np.take_along_axis(value, after, axis=1)), 0.0)
            between = p + t[..., None] * (np.take_along_axis(p, after[..., None], axis=1) - p)
            points = np.stack([p, between], axis=2).reshape(len(who), -1, 2)
            kept = np.stack([valid & inside, crosses], axis=2).reshape(len(who), -1)
            m = kept.sum(axis=1)
            if m.max() > corners.shape[1]:
                corners = np.concatenate([corners, np.zeros((n, m.max() - corners.shape[1], 2))], axis=1)
            front = np.argsort(~kept, axis=1, kind="stable")[:, : corners.shape[1]]
            new = np.take_along_axis(points, front[..., None], axis=1)
            valid = np.arange(new.shape[1]) < m[:, None]
            new[~valid] = 0.0
            previous = np.take_along_axis(new, np.where(np.arange(new.shape[1]) > 0, np.arange(new.shape[1]) - 1, np.maximum(m - 1, 0)[:, None])[..., None], axis=1)
            twice = np.where(valid, previous[..., 0] * new[..., 1] - previous[..., 1] * new[..., 0], 0.0).sum(axis=1)
            strange = (m < 3) | (valid & (np.abs(new - previous).sum(axis=2) <= 2e-9)).any(axis=1) | (np.abs(twice) < 1e-6)
            if new.shape[1] < corners.shape[1]:
                new = np.concatenate([new, np.zeros((len(who), corners.shape[1] - new.shape[1], 2))], axis=1)
            corners[who], used[who] = new, m
            reach[who] = 4 * np.where(valid, ((new[:, : valid.shape[1]] - o[who, None]) ** 2).sum(axis=2), 0.0).max(axis=1)
            odd[who[strange]] = True
            if strange.any():
                alive = alive[~odd[alive]]

        done = ~odd & ~blocked & (np.sqrt(reach) <= seen)
        whole = ~odd & ~blocked & np.isinf(seen)
        owners = np.concatenate([np.zeros(0, np.int64), *[w for w, _ in cuts]])
        order = np.argsort(owners, kind="stable")
        at = np.concatenate([np.zeros(0, np.int64), *[p for _, p in cuts]])[order]
        planes = np.column_stack([normal[at], c[at]])
        ends = np.cumsum(np.bincount(owners, minlength=n))
        out: list = []
        for i in range(n):
            if blocked[i]:
                out.append(None)
            elif odd[i]:
                out.append(self.cell(o[i], a[i], box))
            elif done[i] or whole[i]:
                out.append((corners[i, : used[i]], planes[ends[i - 1] if i else 0 : ends[i]]))
            else:
                out.append(False)
        return out


class Cells:
    """All exact cells of an object set, packed: half-planes, and the boxes of their corners."""

    def __init__(self, rivals: Rivals, xy: np.ndarray, a: np.ndarray):
        self.box = np.full((len(xy), 4), np.nan)  # of a cell that is empty whatever the place
        counts, planes = np.zeros(len(xy), np.int64), []
        for begin in range(0, len(xy), 16_384):  # what isn't packed is given up with its share
            part, own_planes = slice(begin, begin + 16_384), [np.zeros((0, 3))]
            for i, found in enumerate(rivals.cells(xy[part], a[part]), begin):
                if found is not None:
                    piece, own = found
                    # corners vanish with the area; the half-planes then tell
                    self.box[i] = [*piece.min(axis=0), *piece.max(axis=0)] if len(piece) else [-np.inf, -np.inf, np.inf, np.inf]
                    counts[i] = len(own)
                    own_planes.append(np.array(own).reshape(-1, 3))
            planes.append(np.concatenate(own_planes))
        self.owner = np.repeat(np.arange(len(xy), dtype=np.int32), counts)
        self.begins = np.concatenate([[0], np.cumsum(counts)])
        self.planes = np.concatenate([np.zeros((0, 3)), *planes])

    def of(self, i: int) -> Planes:
        return [tuple(p) for p in self.planes[self.begins[i] : self.begins[i + 1]].tolist()]

    def holding(self, q: np.ndarray) -> np.ndarray:
        """Cells with a place in them: none of their half-planes leaves it out."""
        outside = self.planes[:, 0] * q[0] + self.planes[:, 1] * q[1] > self.planes[:, 2]
        return np.flatnonzero((np.bincount(self.owner[outside], minlength=len(self.box)) == 0) & ~np.isnan(self.box[:, 0]))

    def meeting(self, low: np.ndarray, high: np.ndarray, slack: float = 1e-6) -> np.ndarray:
        """Cells whose box meets another."""
        return np.flatnonzero((self.box[:, :2] <= high + slack).all(axis=1) & (self.box[:, 2:] >= low - slack).all(axis=1))
