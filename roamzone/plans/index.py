"""Block directory of an object set, and best-first searches over it.

``build`` clusters objects by a space-filling order of location and statics, cuts runs into blocks and
stores per-block bounds, level by level; queries then read the directory and the blocks that survive
it. ``LocalIndex`` is the same structure in memory (its size is checked before it is shipped), with
counters of nodes read: searches, zones and their index-driven algorithms run on it.
"""

from __future__ import annotations

import heapq
import pickle
import time
from dataclasses import dataclass, field

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from roamzone.functions import circles
from roamzone.functions import geometry as g
from roamzone.functions.circles import Options
from roamzone.functions.exact import Cells, Rivals
from roamzone.functions.scores import Score
from roamzone.functions.shade import Grown, Shade, no_worse
from roamzone.operators.skyline import statics_of
from roamzone.operators.skyzone import planes_of
from roamzone.plans.shared import checkpointed, spread
from roamzone.sources.tables import UNIVERSE


def node_capacity(d: int, page: int = 4096) -> int:
    """Entries of an index page: two doubles per dimension and a pointer."""
    return page // (16 * (d + 2) + 8)


def z_order(columns: list[Column], bits: int = 10) -> Column:
    """Bits of normalised (0..1) columns interleaved into one long."""
    cells = [F.least(F.greatest((c * F.lit(1 << bits)).cast("long"), F.lit(0)), F.lit((1 << bits) - 1)) for c in columns]
    out = F.lit(0).cast("long")
    for b in range(bits):
        for k, c in enumerate(cells):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(c, b).bitwiseAND(F.lit(1)), b * len(cells) + k))
    return out


def build(objs: DataFrame, d: int, rows_per_block: int = 56, fan_out: int = 56, partitions: int | None = None) -> tuple[DataFrame, DataFrame]:
    """(objects with block_id, BLOCK directory). One range shuffle; parents group neighbouring block ids."""
    keys = [F.col("x") / UNIVERSE, F.col("y") / UNIVERSE, *[F.get(F.col("a"), F.lit(i)) for i in range(d)]]
    n = partitions or int(objs.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    placed = objs.withColumn("z", z_order(keys)).repartitionByRange(n, "z").sortWithinPartitions("z", "oid").withColumn("i", F.monotonically_increasing_id())
    # an id's high bits are the partition, its low bits the place in it; blocks never span partitions
    part, place = F.shiftright("i", 33).cast("int"), F.col("i").bitwiseAND(F.lit((1 << 33) - 1))
    placed = checkpointed(placed.withColumns({"part": part, "local": (place / rows_per_block).cast("long")}).drop("z", "i"))
    sizes = {r["part"]: r["blocks"] for r in placed.groupBy("part").agg((F.max("local") + 1).alias("blocks")).collect()}  # one row a partition
    offsets, total = [], 0
    for i in range(max(sizes, default=-1) + 1):
        offsets.append(total)
        total += sizes.get(i, 0)
    first = F.get(F.array(*[F.lit(o).cast("long") for o in offsets]), F.col("part")) if offsets else F.lit(0).cast("long")
    placed = placed.withColumn("block_id", first + F.col("local")).drop("part", "local")

    def bounds(df: DataFrame, key: str) -> DataFrame:
        low = [F.min(F.get(F.col("lo"), F.lit(i))) for i in range(2)], [F.min(F.get(F.col("amin"), F.lit(i))) for i in range(d)]
        high = [F.max(F.get(F.col("hi"), F.lit(i))) for i in range(2)], [F.max(F.get(F.col("amax"), F.lit(i))) for i in range(d)]
        return df.groupBy(key).agg(F.array(*low[0]).alias("lo"), F.array(*high[0]).alias("hi"), F.array(*low[1]).alias("amin"), F.array(*high[1]).alias("amax"), F.sum("n").alias("n"))

    rows = placed.select("block_id", F.array("x", "y").alias("lo"), F.array("x", "y").alias("hi"), F.col("a").alias("amin"), F.col("a").alias("amax"), F.lit(1).cast("long").alias("n"))
    level = bounds(rows, "block_id")
    # leaf blocks are numbered in order; an upper block holds fan_out neighbours
    now, directory, k, size = level.withColumn("rank", F.col("block_id")), None, 0, total
    while True:
        parent = (F.col("rank") / fan_out).cast("long")
        now = now.withColumn("parent_id", parent)
        part = now.select(F.lit(k).alias("level"), "block_id", "parent_id", "lo", "hi", "amin", "amax", "n")
        directory = part if directory is None else directory.unionByName(part)
        if size <= fan_out:
            return placed, directory
        now = bounds(now.drop("block_id", "rank"), "parent_id").withColumn("block_id", F.col("parent_id")).withColumn("rank", F.col("parent_id"))
        k, size = k + 1, -(-size // fan_out)


def append(objs: DataFrame, directory: DataFrame, delta: DataFrame, d: int, **options) -> tuple[DataFrame, DataFrame]:
    """Add objects as blocks of their own; ids go on after the largest."""
    last = directory.where("level = 0").agg(F.max("block_id")).first()[0] or 0
    placed, blocks = build(delta, d, **options)
    shift = lambda df: df.withColumn("block_id", F.col("block_id") + F.lit(last + 1))
    leaves = shift(blocks.where("level = 0")).withColumn("parent_id", F.lit(None).cast("long"))  # until the next build
    return objs.unionByName(shift(placed)), directory.unionByName(leaves)


def children(directory: DataFrame, level: int, ids: DataFrame) -> DataFrame:
    """Blocks below the blocks ``ids`` (block_id) of a level."""
    below = directory.where(F.col("level") == level - 1)
    return below.join(ids.select(F.col("block_id").alias("parent_id")), "parent_id", "left_semi")


def objects_of(placed: DataFrame, ids: DataFrame) -> DataFrame:
    """Objects of leaf blocks."""
    return placed.join(ids.select("block_id"), "block_id", "left_semi")


def blocks_by_circle(directory: DataFrame, circles_: DataFrame, side: float = 250.0) -> DataFrame:
    """(qid, block_id): leaf blocks whose box a circle (qid, x, y, radius) reaches. Boxes and circles are dealt into the
    cells of a grid that they touch, so that they meet by an equi-join; the box test and a distinct follow."""
    def cells(lo_x, lo_y, hi_x, hi_y):
        steps = lambda lo, hi: F.sequence(F.floor(lo / side), F.floor(hi / side))
        return F.explode(F.flatten(F.transform(steps(lo_x, hi_x), lambda i: F.transform(steps(lo_y, hi_y), lambda j: F.struct(i.alias("i"), j.alias("j"))))))

    lo, hi = (lambda i: F.get("lo", F.lit(i))), (lambda i: F.get("hi", F.lit(i)))
    leaves = directory.where("level = 0").select("block_id", "lo", "hi", cells(lo(0), lo(1), hi(0), hi(1)).alias("cell"))
    asked = circles_.select("qid", "x", "y", "radius", cells(F.col("x") - F.col("radius"), F.col("y") - F.col("radius"), F.col("x") + F.col("radius"), F.col("y") + F.col("radius")).alias("cell"))
    gap = [F.greatest(lo(i) - F.col(c), F.lit(0.0), F.col(c) - hi(i)) for i, c in enumerate(("x", "y"))]
    return leaves.join(asked, "cell").where(gap[0] * gap[0] + gap[1] * gap[1] <= F.col("radius") * F.col("radius")).select("qid", "block_id").distinct()


def refreshed(placed: DataFrame, directory: DataFrame, d: int) -> DataFrame:
    """The directory with the bounds and counts of its leaves taken anew from the objects (after deletes, say)."""
    agg = [F.array(*[f(F.col(c)) for c in ("x", "y")]).alias(name) for f, name in ((F.min, "lo"), (F.max, "hi"))]
    agg += [F.array(*[f(F.get("a", F.lit(i))) for i in range(d)]).alias(name) for f, name in ((F.min, "amin"), (F.max, "amax"))]
    own = placed.groupBy("block_id").agg(*agg, F.count("*").alias("n"))
    leaves = directory.where("level = 0").select("level", "block_id", "parent_id").join(own, "block_id").select("level", "block_id", "parent_id", "lo", "hi", "amin", "amax", "n")
    return leaves.unionByName(directory.where("level > 0"))


def blocks_near(directory: DataFrame, x: float, y: float, radius: float) -> DataFrame:
    """Leaf blocks whose box comes within a distance of a place."""
    away = [F.greatest(F.get("lo", F.lit(i)) - v, F.lit(0.0), F.lit(v) - F.get("hi", F.lit(i))) for i, v in enumerate((x, y))]
    return directory.where(F.col("level") == 0).where(away[0] * away[0] + away[1] * away[1] <= F.lit(radius * radius))


def slab_count(n: int, dims: int, capacity: int) -> int:
    """Slabs of an axis, where as many axes are left to tile by."""
    return max(1, round((-(-n // capacity)) ** (1 / dims)))


def chunks(n: int, parts: int) -> list[int]:
    """Sizes of the parts that ``np.array_split`` makes of n rows."""
    return [n // parts + (i < n % parts) for i in range(parts)]


def tiles(xy: np.ndarray, a: np.ndarray, rows: np.ndarray, dim: int, capacity: int) -> list[np.ndarray]:
    """Rows of each leaf: slabs of equal size by one axis after another."""
    dims = 2 + a.shape[1]
    if len(rows) <= capacity or dim == dims:
        return [rows[i : i + capacity] for i in range(0, len(rows), capacity)]
    along = xy[rows, dim] / UNIVERSE if dim < 2 else a[rows, dim - 2]
    rows = rows[np.argsort(along, kind="stable")]
    return [t for part in np.array_split(rows, slab_count(len(rows), dims - dim, capacity)) for t in tiles(xy, a, part, dim + 1, capacity)]


def bounds_of(xy: np.ndarray, a: np.ndarray, first: np.ndarray) -> dict[str, np.ndarray]:
    """Bounds of runs of rows that begin at the given places."""
    return {"lo": np.minimum.reduceat(xy, first), "hi": np.maximum.reduceat(xy, first), "amin": np.minimum.reduceat(a, first), "amax": np.maximum.reduceat(a, first)}


class TreeNode:
    """What searches open: has lo, hi, amin, amax, children, rows (of a leaf) and bounds (of the children)."""

    __slots__ = ()

    def min_dist(self, q: np.ndarray) -> float:
        d = np.maximum(np.maximum(self.lo - q, q - self.hi), 0)
        return float(np.hypot(*d))


@dataclass
class Node(TreeNode):
    lo: np.ndarray
    hi: np.ndarray
    amin: np.ndarray
    amax: np.ndarray
    children: list[Node] = field(default_factory=list)
    rows: np.ndarray | None = None
    #: Bounds of the children, one row each.
    bounds: tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray] | None = None

    def __post_init__(self):
        if self.children:
            self.bounds = tuple(np.array([getattr(c, side) for c in self.children]) for side in ("lo", "hi", "amin", "amax"))


class Waiting:
    """Entries of a search by key: nodes before objects of equal key, these by statics and nearness, then by when they came. They
    wait in runs, so that many are looked at together."""

    #: Shorter runs are merged when the entries are sifted.
    SHORT = 1024

    def __init__(self, a: np.ndarray):
        self.a, self.heap, self.came = a, [], 0

    def add_nodes(self, nodes: list, lo: np.ndarray, hi: np.ndarray, amin: np.ndarray, keys: np.ndarray) -> None:
        held = np.empty(len(nodes), object)
        held[:] = nodes
        self.came += 1
        self._add(0, (keys, np.full(len(held), self.came), held, lo, hi, amin))

    def add_rows(self, rows: np.ndarray, near: np.ndarray, keys: np.ndarray) -> None:
        self.came += 1
        self._add(1, (keys, np.full(len(rows), self.came), rows, near))

    def _add(self, kind: int, run: tuple) -> None:
        if len(run[0]):
            keys, came, rows, near = run[:4]
            order = np.lexsort((came, near, *self.a[rows].T[::-1], keys)) if kind else np.lexsort((came, keys))
            self._wait(kind, tuple(x[order] for x in run), 0)

    def _wait(self, kind: int, run: tuple, at: int) -> None:
        values = (*self.a[run[2][at]].tolist(), float(run[3][at])) if kind else ()
        heapq.heappush(self.heap, (float(run[0][at]), kind, values, int(run[1][at]), run, at))

    def pop(self):
        """(node, None) or (object's row, nearness)."""
        _, kind, _, _, run, at = heapq.heappop(self.heap)
        if at + 1 < len(run[0]):
            self._wait(kind, run, at + 1)
        return (int(run[2][at]), float(run[3][at])) if kind else (run[2][at], None)

    def sift(self, left_nodes, left_rows) -> None:
        """Drops what isn't left by ``left_nodes(lo, hi, amin)`` and ``left_rows(rows, nearness)``."""
        heap, self.heap = self.heap, []
        for kind, left in ((0, lambda run: left_nodes(*run[3:])), (1, lambda run: left_rows(*run[2:]))):
            runs = [tuple(x[e[5] :] for x in e[4]) for e in heap if e[1] == kind]
            if not runs:
                continue
            mask = left(tuple(np.concatenate(x) for x in zip(*runs, strict=True)))
            ends = np.cumsum([len(run[0]) for run in runs])
            runs = [tuple(x[own] for x in run) for run, own in zip(runs, np.split(mask, ends[:-1]), strict=True)]
            short = [run for run in runs if len(run[0]) < self.SHORT]
            for run in runs:  # long ones are in order
                if len(run[0]) >= self.SHORT:
                    self._wait(kind, run, 0)
            if short:
                self._add(kind, tuple(np.concatenate(x) for x in zip(*short, strict=True)))


class LocalIndex:
    """Tile-packed tree over location and statics. ``reads`` counts nodes opened, ``rows`` objects seen."""

    #: About 60 bytes each as they travel, and as much again for nodes and scores in a worker.
    MOST_ROWS = 4_000_000

    def __init__(self, oid: np.ndarray, xy: np.ndarray, a: np.ndarray, capacity: int | None = None):
        if len(oid) > self.MOST_ROWS:
            raise ValueError("object set too large for an in-memory index; use the distributed operators")
        self.oid, self.xy, self.a = oid, xy, a
        self.capacity = capacity or node_capacity(a.shape[1])
        self.reads = self.rows = 0
        self._statics: dict[int | bytes, tuple[Score, np.ndarray]] = {}
        self._last: tuple[Score, np.ndarray] | None = None
        self._root: Node | None = None
        self._derived: dict[str, object] = {}

    @property
    def root(self) -> Node | None:
        """Built where it is first asked for: the driver that ships an index needs no nodes."""
        if self._root is None and len(self.oid):
            self._root = self._pack()
        return self._root

    def _kept(self, name: str, make):
        if name not in self._derived:
            self._derived[name] = make()
        return self._derived[name]

    @property
    def nodes(self) -> tuple[np.ndarray, np.ndarray]:
        """Least statics of every node, and how many objects it holds itself."""
        def flat():
            found, stack = [], [self.root] if self.root is not None else []
            while stack:
                found.append(stack.pop())
                stack += found[-1].children
            return np.array([n.amin for n in found]).reshape(-1, self.a.shape[1]), np.array([0 if n.rows is None else len(n.rows) for n in found], np.int64)

        return self._kept("nodes", flat)

    @property
    def near_rivals(self) -> Rivals:
        return self._kept("rivals", lambda: Rivals(self.xy, self.a))

    @property
    def cells(self) -> tuple[Cells, float]:
        """All exact cells, which no query changes, and the microseconds that making them took."""
        def make():
            began = time.perf_counter_ns()
            return Cells(self.near_rivals, self.xy, self.a), (time.perf_counter_ns() - began) / 1000

        return self._kept("cells", make)

    @classmethod
    def of(cls, objs: DataFrame, capacity: int | None = None) -> LocalIndex:
        """Objects come packed and a task's at a time, so that the driver holds their arrays and no rows."""
        import pyarrow as pa

        def pack(batches):
            for batch in batches:
                if batch.num_rows:
                    a = statics_of(batch.column("a"))
                    xy = np.column_stack([batch.column(c).to_numpy() for c in ("x", "y")])
                    yield pa.RecordBatch.from_pylist([{"oid": batch.column("oid").to_numpy().tobytes(), "xy": xy.tobytes(), "a": a.tobytes(), "d": a.shape[1]}])

        parts, n, d = ([], [], []), 0, 1
        for r in spread(objs.select("oid", "x", "y", "a")).mapInArrow(pack, "oid binary, xy binary, a binary, d long").toLocalIterator():
            d = r["d"]
            for held, part in zip(parts, (np.frombuffer(r["oid"], np.int64), np.frombuffer(r["xy"]).reshape(-1, 2), np.frombuffer(r["a"]).reshape(-1, d)), strict=True):
                held.append(part)
            n += len(parts[0][-1])
            if n > cls.MOST_ROWS:
                raise ValueError(f"more than {cls.MOST_ROWS} objects in memory: use the join form")
        place = np.empty(n, np.int64)
        place[np.argsort(np.concatenate([np.zeros(0, np.int64), *parts[0]]), kind="stable")] = np.arange(n)
        whole = np.empty(n, np.int64), np.empty((n, 2)), np.empty((n, d))
        for out, held in zip(whole, parts, strict=True):
            end = n
            while held:  # the last first, and each is given up when it is placed
                part = held.pop()
                out[place[end - len(part) : end]] = part
                end -= len(part)
        return cls(*whole, capacity)

    def _pack(self) -> Node:
        def leaf(rows: np.ndarray) -> Node:
            return Node(self.xy[rows].min(0), self.xy[rows].max(0), self.a[rows].min(0), self.a[rows].max(0), rows=rows)

        nodes = [leaf(r) for r in tiles(self.xy, self.a, np.arange(len(self.oid)), 0, self.capacity)]
        while len(nodes) > 1:
            groups = [nodes[i : i + self.capacity] for i in range(0, len(nodes), self.capacity)]
            nodes = [Node(np.min([c.lo for c in s], 0), np.max([c.hi for c in s], 0), np.min([c.amin for c in s], 0), np.max([c.amax for c in s], 0), s) for s in groups]
        return nodes[0]

    def open(self, node: Node):
        self.reads += 1
        if node.rows is not None:
            self.rows += len(node.rows)
        return node.children, node.rows

    def statics(self, score: Score) -> np.ndarray:
        """Static scores of all objects, kept for the last scores asked for; tasks of one worker bring copies of one score."""
        if self._last is None or self._last[0] is not score:
            try:
                key = pickle.dumps(score)
            except (pickle.PicklingError, AttributeError, TypeError):  # a user's score with functions
                key = id(score)
            if key not in self._statics:
                if len(self._statics) > 8:
                    self._statics.clear()
                self._statics[key] = (score, self.made(score))
            self._last = score, self._statics[key][1]
        return self._last[1]

    def made(self, score: Score) -> np.ndarray:
        return score.static(self.a)

    def __getstate__(self):
        return self.__dict__ | {"_statics": {}, "_last": None, "_root": None, "_derived": {}}

    def skyline(self, q: np.ndarray) -> np.ndarray:
        """Branch and bound: entries by static sum plus distance bound, dominated ones dropped. A grid over the members found
        tells most dominated ones, and the members themselves the others."""
        found: list[int] = []
        if self.root is None:
            return np.zeros(0, np.int64)
        members, shade = Grown(self.a.shape[1] + 1), None
        scale, due = 1 / UNIVERSE, 8
        waiting = Waiting(self.a)

        def gaps(lo: np.ndarray, hi: np.ndarray) -> np.ndarray:
            return np.hypot(*np.maximum(np.maximum(lo - q, q - hi), 0).T)

        def dominated(a: np.ndarray, d: float) -> bool:
            columns, values = members.columns, (*a.tolist(), d)
            hit = no_worse(columns, values)
            return bool(hit.any()) and bool((columns[:, hit] < np.array(values)[:, None]).any())

        def left_nodes(lo: np.ndarray, hi: np.ndarray, amin: np.ndarray) -> np.ndarray:
            return ~(shade.under(amin) < gaps(lo, hi) ** 2 * (1 - 1e-12))

        def left_rows(rows: np.ndarray, d2: np.ndarray) -> np.ndarray:
            return ~(shade.under(self.a[rows]) < d2)

        waiting.add_nodes([self.root], *(x[None] for x in (self.root.lo, self.root.hi, self.root.amin)), np.zeros(1))
        while waiting.heap:
            entry, d2 = waiting.pop()
            if d2 is None:
                if found and dominated(entry.amin, entry.min_dist(q) ** 2):
                    continue
                children, rows = self.open(entry)
                if children:
                    lo, hi, amin, _ = entry.bounds
                    left = np.arange(len(children)) if shade is None else np.flatnonzero(left_nodes(lo, hi, amin))
                    waiting.add_nodes([children[i] for i in left.tolist()], lo[left], hi[left], amin[left], amin[left].sum(1) + gaps(lo[left], hi[left]) * scale)
                if rows is not None:
                    near = ((self.xy[rows] - q) ** 2).sum(1)
                    if shade is not None:  # what is dominated now stays so
                        left = left_rows(rows, near)
                        rows, near = rows[left], near[left]
                    waiting.add_rows(rows, near, self.a[rows].sum(1) + np.sqrt(near) * scale)
            elif not (found and dominated(self.a[entry], d2)):
                found.append(entry)
                members.add(*self.a[entry], d2)
                if len(found) >= due:
                    due, shade = due + max(8, due // 8), Shade(members.columns[:-1], members.columns[-1])
                    waiting.sift(left_nodes, left_rows)
        return np.array(found, np.int64)

    def static_order(self, prune, keep=None, since=lambda: 0, keep_nodes=lambda lo, hi, amin: np.ones(len(lo), bool)):
        """Objects by static sum (then static vector, then distance given by the caller's key), entries expanded
        before objects of equal sum; ``prune(node)`` drops entries, ``keep(rows)`` tells which objects of an opened leaf are
        left. What waits is sifted by ``keep`` and ``keep_nodes`` whenever ``since()`` has another value."""
        if self.root is None:
            return
        waiting, then = Waiting(self.a), since()
        waiting.add_nodes([self.root], *(x[None] for x in (self.root.lo, self.root.hi, self.root.amin)), np.zeros(1))
        while waiting.heap:
            if since() != then:
                then = since()
                waiting.sift(keep_nodes, lambda rows, _: keep(rows))
                continue
            entry, near = waiting.pop()
            if near is not None:
                yield entry
                continue
            if prune(entry):
                continue
            children, rows = self.open(entry)
            if children:
                lo, hi, amin, _ = entry.bounds
                left = np.flatnonzero(keep_nodes(lo, hi, amin))
                waiting.add_nodes([children[i] for i in left.tolist()], lo[left], hi[left], amin[left], amin[left].sum(1))
            if rows is not None:
                rows = rows[keep(rows)] if keep is not None else rows
                waiting.add_rows(rows, ((self.xy[rows] - self.q) ** 2).sum(1), self.a[rows].sum(1))

    def all_in_order(self, q: np.ndarray, idle):
        """``static_order`` with every node and object read. ``idle(rows)`` is asked for ever larger shares of the objects; those
        it marks are passed over, now and later."""
        nodes, held = self.nodes
        self.reads, self.rows = self.reads + len(nodes), self.rows + int(held.sum())
        order = np.lexsort((((self.xy - q) ** 2).sum(axis=1), *self.a.T[::-1], self.a.sum(axis=1)))
        begin, size = 0, 16
        while begin < len(order):
            rows = order[begin : begin + size]
            left = rows[~idle(rows)]
            for k in range(0, len(left), 64):  # what came before may have left less to do
                part = left[k : k + 64]
                yield from part[~idle(part)].tolist() if k else part.tolist()
            begin, size = begin + size, min(2 * size, 4096)

    def skyline_zone(self, q: np.ndarray, prune: bool = True, active: bool = True, box: np.ndarray = g.BOX) -> tuple[list[int], list[np.ndarray]]:
        """Members and zone in one pass by static order (branch and bound when pruning).

        ``active=False`` (ablation) cuts the cell of each object by all its rivals in place of members: their
        places have to be read for every object that is reached, and members are told by exact cells.
        """
        self.q = q
        if not active:
            return self._zone_of_exact_cells(q, prune, box)
        members: list[int] = []
        zone = [box]
        known, far, shade, stamp, changes = Grown(self.a.shape[1] + 2), np.zeros(0), None, 0, 0
        sa, sxy = known.columns[2:].T, known.columns[:2].T
        hull = np.array([box.min(0), box.max(0)])

        def hopeless(node: Node) -> bool:
            if not prune or not zone or not len(sxy):
                return False
            gap = np.maximum(np.maximum(node.lo - hull[1], hull[0] - node.hi), 0)
            return bool((no_worse(sa.T, node.amin.tolist()) & (far < np.hypot(*gap))).any())

        def lit(lo: np.ndarray, hi: np.ndarray, a: np.ndarray) -> np.ndarray:
            """What no member rules out by the zone's hull, as far as a grid over the members tells; what it does stays ruled out, as zones only shrink."""
            if not prune or not zone or shade is None:
                return np.ones(len(a), bool)
            return ~(shade.under(a) < np.hypot(*np.maximum(np.maximum(lo - hull[1], hull[0] - hi), 0).T))

        def hopeful(rows: np.ndarray) -> np.ndarray:
            return lit(self.xy[rows], self.xy[rows], self.a[rows])

        def idle(rows: np.ndarray) -> np.ndarray:
            """Rows whose cell a half-plane of one member keeps off q and the zone: they are no members and cut nothing."""
            out = np.zeros(len(rows), bool)
            if not len(sxy):
                return out
            corners = np.array([[hull[i, 0], hull[j, 1]] for i in (0, 1) for j in (0, 1)]) if zone else np.zeros((0, 2))
            for points in (np.vstack([corners, q]), np.vstack([*zone, q])):  # the box about the zone tells for most
                points, m = points - q, sxy - q
                of_members = (m**2).sum(1)[:, None] - 2 * m @ points.T
                left = np.flatnonzero(~out)
                share = max(1, 2_000_000 // (len(m) * len(points)))
                for begin in range(0, len(left), share):
                    part = left[begin : begin + share]
                    o, a = self.xy[rows[part]] - q, self.a[rows[part]]
                    of_rows = (o**2).sum(1)[:, None] - 2 * o @ points.T
                    nearer = (of_members[None] - of_rows[:, None]).max(2) < -1e-6
                    for k in range(a.shape[1]):
                        nearer &= sa[None, :, k] <= a[:, k, None]
                    out[part] = nearer.any(1)
            return out

        for i in self.static_order(hopeless, hopeful, lambda: stamp, lit) if prune else self.all_in_order(q, idle):
            o, a = self.xy[i], self.a[i]
            own = np.flatnonzero(no_worse(sa.T, a.tolist()))
            if prune and zone and len(own):
                gap = float(np.hypot(*np.maximum(np.maximum(o - hull[1], hull[0] - o), 0)))
                nearest = far[own].min()
                if nearest < gap or nearest < g.min_dist(zone, o):
                    continue
            rxy, ra = np.ascontiguousarray(sxy[own]), sa[own]  # members that are no worse alone make planes and dominate
            planes = planes_of(o, a, rxy, ra)
            if planes is None:
                continue
            new = g.intersect(zone, planes)
            if prune and not new:
                continue
            d2 = ((rxy - q) ** 2).sum(1)
            away = float(((o - q) ** 2).sum())
            if not ((d2 < away) | ((d2 == away) & (ra != a).any(1))).any():
                members.append(i)
                known.add(*o, *a)
                sa, sxy = known.columns[2:].T, known.columns[:2].T
            else:
                new = g.subtract(zone, planes)
            same = len(new) == len(zone) and all(x is y for x, y in zip(new, zone, strict=True))
            zone = new
            far = np.append(far, g.max_dists(zone, sxy[len(far) :])) if same else g.max_dists(zone, sxy)
            if zone and not same:
                corners = np.concatenate(zone)
                hull = np.array([corners.min(0), corners.max(0)])
            changes += 1
            if prune and zone and len(members) and changes >= max(8, len(members) // 8):
                shade, stamp, changes = Shade(sa.T, far), stamp + 1, 0
        return members, zone

    def _zone_of_exact_cells(self, q: np.ndarray, prune: bool, box: np.ndarray) -> tuple[list[int], list[np.ndarray]]:
        """Exact cells of the objects that pruning leaves, each against all objects that are at least as good
        statically: every such cell opens the nodes that can hold one."""
        members: list[int] = []
        zone = [box]
        mxy, ma, far = np.zeros((0, 2)), np.zeros((0, self.a.shape[1])), np.zeros(0)
        hull = np.array([box.min(0), box.max(0)])

        def hopeless(node: Node) -> bool:
            if not prune or not zone or not len(mxy):
                return False
            gap = np.maximum(np.maximum(node.lo - hull[1], hull[0] - node.hi), 0)
            return bool(((ma <= node.amin).all(1) & (far < np.hypot(*gap))).any())

        def hopeful(rows: np.ndarray) -> np.ndarray:
            if not prune or not zone or not len(mxy):
                return np.ones(len(rows), bool)
            xy = self.xy[rows]
            gap = np.hypot(*np.maximum(np.maximum(xy - hull[1], hull[0] - xy), 0).T)
            return ~((ma[None] <= self.a[rows][:, None]).all(2) & (far[None] < gap[:, None])).any(1)

        for i in self.static_order(hopeless, hopeful):
            o, a = self.xy[i], self.a[i]
            if prune and zone and len(mxy):
                weak = (ma <= a).all(1)
                if weak.any():
                    nearest = far[weak].min()
                    if nearest < float(np.hypot(*np.maximum(np.maximum(o - hull[1], hull[0] - o), 0))) or nearest < g.min_dist(zone, o):
                        continue
            self.open_rivals(a)
            found = self.near_rivals.cell(o, a, box)
            if found is None:
                continue
            _, planes = found
            if all(nx * q[0] + ny * q[1] <= c for nx, ny, c in planes):
                members.append(i)
                zone = g.intersect(zone, planes)
                mxy, ma = np.vstack([mxy, o]), np.vstack([ma, a])
            else:
                zone = g.subtract(zone, planes)
            far = g.max_dists(zone, mxy)
            if zone:
                corners = np.concatenate(zone)
                hull = np.array([corners.min(0), corners.max(0)])
        return members, zone

    def open_rivals(self, a: np.ndarray) -> None:
        """Counts the nodes that can hold objects at least as good on all statics: a search of the tree opens just these, as no
        node's least statics exceed its children's."""
        nodes, held = self.nodes
        opened = np.ones(len(nodes), bool)
        for k in range(len(a)):
            opened &= nodes[:, k] <= a[k]
        self.reads, self.rows = self.reads + int(opened.sum()), self.rows + int(held[opened].sum())

    def least_of(self, node: Node, q: np.ndarray, score: Score, radius: float = 0.0) -> list[float]:
        """Least scores of anything in each child of a node, for positions within a radius of q."""
        lo, hi, amin, amax = node.bounds
        away = np.hypot(*np.maximum(np.maximum(lo - q, q - hi), 0).T) / score.scale - radius
        return np.asarray(score.combine(score.lower_static(amin, amax), np.maximum(away, 0.0)), float).tolist()

    def least(self, node: Node, q: np.ndarray, score: Score, radius: float = 0.0) -> float:
        """Least score of anything in a node, for positions within a radius of q."""
        away = max(0.0, node.min_dist(q) / score.scale - radius)
        return float(score.combine(score.lower_static(node.amin[None], node.amax[None])[0], away))

    #: Objects of opened leaves that are put in order at once.
    HEAD = 128

    def best_first(self, q: np.ndarray, score: Score, kept=None, opened=None):
        """(score, object, scaled distance) by score, ties by oid; nodes are opened only when their best score is due, those of
        one best score together.

        The objects of leaves opened together wait in one run of the heap, the best of them in order and the others behind them. ``kept(rows,
        distances)`` marks those of a run that still matter, ``opened(node)`` whether a node does; both may be asked again and again.
        """
        if self.root is None:
            return
        tie = 0
        heap: list[tuple] = [(-np.inf, 0, 0, tie, self.root, 0)]
        statics = self.statics(score)

        def push(run, at):
            nonlocal tie
            tie += 1
            heapq.heappush(heap, (float(run[1][at]), 2, int(self.oid[run[0][at]]), tie, run, at))

        def wait(rows, s, away):
            """The best in order; the others come before objects of equal score, to be put in order then."""
            nonlocal tie
            if len(rows) > 2 * self.HEAD:
                best = s <= np.partition(s, self.HEAD - 1)[self.HEAD - 1]
                rest = ~best
                if rest.any():
                    tie += 1
                    heapq.heappush(heap, (float(s[rest].min()), 1, 0, tie, (rows[rest], s[rest], away[rest]), 0))
                    rows, s, away = rows[best], s[best], away[best]
            order = np.lexsort((self.oid[rows], s))
            push((rows[order], s[order], away[order]), 0)

        while heap:
            key, kind, _, _, entry, at = heapq.heappop(heap)
            if not kind:
                due, leaves = [entry], []
                while heap and not heap[0][1] and heap[0][0] == key:  # nothing is yielded before these
                    due.append(heapq.heappop(heap)[4])
                for node in due:
                    if opened is not None and not opened(node):
                        continue
                    children, rows = self.open(node)
                    for c, v in zip(children, self.least_of(node, q, score) if children else (), strict=True):
                        tie += 1
                        heapq.heappush(heap, (v, 0, 0, tie, c, 0))
                    if rows is not None:
                        leaves.append(rows)
                if leaves:
                    rows = np.concatenate(leaves) if len(leaves) > 1 else leaves[0]
                    away = np.hypot(*(self.xy[rows] - q).T) / score.scale
                    wait(rows, np.asarray(score.combine(statics[rows], away), float), away)
                continue
            rows, s, away = entry
            if kept is not None and (mask := kept(rows[at:], away[at:])) is not None:
                left = at + np.flatnonzero(mask)
                if not len(left):
                    continue
                if left[0] != at and kind == 2:
                    push((rows[left], s[left], away[left]), 0)
                    continue
                if len(left) < len(rows) - at:
                    entry = rows, s, away = (rows[left], s[left], away[left])
                    at = 0
            if kind == 1:
                wait(rows, s, away)
                continue
            yield key, int(rows[at]), float(away[at])
            if at + 1 < len(rows):
                push(entry, at + 1)

    def topk(self, q: np.ndarray, k: int, score: Score) -> list[int]:
        out = []
        for _, i, _ in self.best_first(q, score):
            out.append(i)
            if len(out) == k:
                break
        return out

    def topk_zone(self, q: np.ndarray, k: int, m: int, score: Score, options: Options = Options(), how: str = "recursive", cached_worst: bool = True, reach: float = np.inf) -> tuple[list[int], float, list[int]]:
        """Result, radius (scaled units) and carry set by best-first search. Circles that are wider than ``reach``
        don't matter to the caller: the radius is at most that.

        Entries and objects are dropped once their best score over the current circle is no better than
        the result's worst score over it (cached, or compared with each result object).
        """
        if self.root is None:
            return [], np.inf, []
        qs, statics = q / score.scale, self.statics(score)
        result: list[int] = []
        t: list[tuple] = []
        held: list[tuple[float, int]] = []
        radius, over = reach, [np.inf]

        def worst() -> list[float]:
            found = [float(score.combine(s, float(np.hypot(*(p - qs))) + radius)) for s, p in t]
            return [max(found)] if cached_worst else found

        def kept(rows: np.ndarray, away: np.ndarray) -> np.ndarray | None:
            if len(result) < k or not np.isfinite(radius):
                return None
            best = np.asarray(score.combine(statics[rows], np.maximum(away - radius, 0.0)), float)
            if cached_worst:
                return best < over[0]
            return np.logical_or.reduce([best < w for w in over])

        def opened(node: Node) -> bool:
            if len(result) < k or not np.isfinite(radius):
                return True
            best = self.least(node, q, score, radius)
            return best < over[0] if cached_worst else any(best < w for w in over)

        for _, i, _ in self.best_first(q, score, kept, opened):
            if radius == 0:
                break
            static, place = statics[i], self.xy[i] / score.scale
            if len(result) < k:
                result.append(i)
                t.append((static, place))
                if len(result) == k and np.isfinite(radius):
                    over = worst()
                continue
            r = circles.object_circle(score, t, static, place, qs, radius, options, how=how)
            if r < radius or (len(held) < m and radius == np.inf):
                held = sorted([*held, (r, i)])[:m]
                if len(held) == m:
                    radius = held[-1][0]
                    if radius == 0:
                        break
                    if np.isfinite(radius):
                        over = worst()
        carry = result + [i for _, i in (held if len(held) < m else held[: m - 1])]
        return result, (radius * circles.SHRINK if len(held) >= m else reach), carry
