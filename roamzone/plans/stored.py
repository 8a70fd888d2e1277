"""The tree of an object set that is too large for every worker to hold: laid out in files of the shared folder by its
leaves, which tasks map into memory and read a leaf at a time.

The tree is that of ``LocalIndex``: the same leaves in the same order. Tasks write the objects, the driver orders them by
their first axis, and a task tiles each slab of it. The driver holds a few numbers an object, and no objects.
"""

from __future__ import annotations

import atexit
import os
import shutil
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from roamzone.functions.scores import Score
from roamzone.operators.skyline import statics_of
from roamzone.plans.index import LocalIndex, TreeNode, bounds_of, chunks, node_capacity, slab_count, tiles
from roamzone.plans.shared import shared_folder, spread, work_folder

FIELDS = ("oid", "xy", "a")


def as_path(folder: str) -> str | None:
    """A folder as tasks open it; None where only Spark reads it."""
    path = folder.removeprefix("file:")
    return f"/{path.lstrip('/')}" if path.startswith("/") else None


def local_folder(spark) -> str:
    """A new folder of the shared one; it goes when the driver's process ends."""
    path = as_path(work_folder(spark, "index"))
    os.makedirs(path)
    atexit.register(shutil.rmtree, path, ignore_errors=True)
    return path


def mapped(path: str, kind, columns: int = 0) -> np.ndarray:
    """A file's numbers, in rows of some columns."""
    flat = np.memmap(path, kind, "r").view(np.ndarray) if os.path.getsize(path) else np.zeros(0, kind)
    return flat.reshape(-1, columns) if columns else flat


def fields(prefix: str, d: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    return mapped(f"{prefix}.oid", np.int64), mapped(f"{prefix}.xy", np.float64, 2), mapped(f"{prefix}.a", np.float64, d)


def written(objs: DataFrame, path: str) -> tuple[list[tuple[str, int]], int]:
    """(name, objects) of the files that each task wrote, and the number of statics."""
    def write(batches):
        name, n, d = uuid.uuid4().hex, 0, 0
        files = [open(f"{path}/{name}.{f}", "wb") for f in FIELDS]
        for batch in batches:
            if batch.num_rows:
                a = statics_of(batch.column("a"))
                xy = np.column_stack([batch.column(c).to_numpy() for c in ("x", "y")])
                for file, part in zip(files, (batch.column("oid").to_numpy(), xy, a), strict=True):
                    file.write(np.ascontiguousarray(part).data)
                n, d = n + batch.num_rows, a.shape[1]
        for file in files:
            file.close()
        yield pa.RecordBatch.from_pylist([{"name": name, "n": n, "d": d}], pa.schema([("name", pa.string()), ("n", pa.int64()), ("d", pa.int64())]))

    found = spread(objs.select("oid", "x", "y", "a")).mapInArrow(write, "name string, n long, d long").collect()  # one row a task
    return [(r["name"], r["n"]) for r in found if r["n"]], max((r["d"] for r in found), default=1)


def by_first_axis(path: str, parts: list[tuple[str, int]], d: int) -> None:
    """Writes the objects' places in the files, in the order of x; ties by oid."""
    order = np.argsort(np.concatenate([fields(f"{path}/{name}", d)[0] for name, _ in parts]), kind="stable")
    x = np.concatenate([fields(f"{path}/{name}", d)[1][:, 0] for name, _ in parts])
    order[:] = order[np.argsort(x[order], kind="stable")]
    order.tofile(f"{path}/order")


def tiled(path: str, parts: list[tuple[str, int]], d: int, capacity: int, begin: int, end: int) -> tuple[str, int]:
    """One slab of the first axis, tiled by the others and written by leaves; the name of its files and the number of leaves."""
    order = mapped(f"{path}/order", np.int64)[begin:end]
    xy, a, oid = np.empty((end - begin, 2)), np.empty((end - begin, d)), np.empty(end - begin, np.int64)
    last = np.cumsum([n for _, n in parts])
    own = np.searchsorted(last, order, "right")
    for k, (name, n) in enumerate(parts):
        here = np.flatnonzero(own == k)
        for out, of in zip((oid, xy, a), fields(f"{path}/{name}", d), strict=True):
            out[here] = of[order[here] - (last[k] - n)]
    leaves = tiles(xy, a, np.arange(end - begin), 1, capacity)
    rows = np.concatenate(leaves)
    at = np.concatenate([[0], np.cumsum([len(r) for r in leaves])])
    name = uuid.uuid4().hex
    for f, part in zip(FIELDS, (oid[rows], xy[rows], a[rows]), strict=True):
        part.tofile(f"{path}/{name}.{f}")
    np.savez(f"{path}/{name}.npz", at=at, **bounds_of(xy[rows], a[rows], at[:-1]))
    return name, len(leaves)


def joined(path: str, slabs: list[str], d: int, capacity: int) -> StoredIndex:
    """The slabs' files one after another, and the levels of nodes above their leaves."""
    for f in FIELDS:
        with open(f"{path}/objects.{f}", "wb") as out:
            for name in slabs:
                with open(f"{path}/{name}.{f}", "rb") as part:
                    shutil.copyfileobj(part, out, 1 << 24)
                os.remove(f"{path}/{name}.{f}")
    found = [dict(np.load(f"{path}/{name}.npz")) for name in slabs]
    begun = np.cumsum([0, *(s["at"][-1] for s in found)])
    at = np.concatenate([*(s["at"][:-1] + b for s, b in zip(found, begun, strict=False)), begun[-1:]])
    level = {side: np.concatenate([s[side] for s in found]) for side in ("lo", "hi", "amin", "amax")}
    levels = [level]
    while len(level["lo"]) > 1:
        first = np.arange(0, len(level["lo"]), capacity)
        level = {side: (np.minimum if side in ("lo", "amin") else np.maximum).reduceat(v, first) for side, v in level.items()}
        levels.append(level)
    np.concatenate([np.hstack([v[side] for side in ("lo", "hi", "amin", "amax")]) for v in levels]).tofile(f"{path}/nodes")
    at.tofile(f"{path}/leaves")
    return StoredIndex(path, d, capacity, [len(v["lo"]) for v in levels])


def laid_out(objs: DataFrame, capacity: int | None = None) -> LocalIndex:
    """The stored index; the one in memory, which refuses large sets, where tasks can't open the shared folder."""
    spark = objs.sparkSession
    if as_path(shared_folder(spark)) is None:
        return LocalIndex.of(objs, capacity)
    path = local_folder(spark)
    parts, d = written(objs, path)
    capacity, n = capacity or node_capacity(d), sum(k for _, k in parts)
    by_first_axis(path, parts, d)
    ends = np.cumsum([0, *chunks(n, slab_count(n, 2 + d, capacity))]).tolist()
    slabs = list(zip(ends, ends[1:], strict=False))
    found = spark.sparkContext.parallelize(slabs, len(slabs)).map(lambda s: tiled(path, parts, d, capacity, *s)).collect()  # a name a slab
    for name, _ in parts:
        for f in FIELDS:
            os.remove(f"{path}/{name}.{f}")
    os.remove(f"{path}/order")
    return joined(path, [name for name, leaves in found if leaves], d, capacity)


class StoredNode(TreeNode):
    """A node as searches see it, made when its parent is opened."""

    __slots__ = ("tree", "level", "number", "lo", "hi", "amin", "amax", "_children", "_bounds")

    def __init__(self, tree: StoredIndex, level: int, number: int, bounds: np.ndarray):
        self.tree, self.level, self.number, self._children, self._bounds = tree, level, number, None, None
        d = tree.d
        self.lo, self.hi, self.amin, self.amax = bounds[:2], bounds[2:4], bounds[4 : 4 + d], bounds[4 + d :]

    def _open(self) -> None:
        tree, d = self.tree, self.tree.d
        begin, end = self.number * tree.capacity, min((self.number + 1) * tree.capacity, tree.counts[self.level - 1])
        base = sum(tree.counts[: self.level - 1])
        rows = np.array(tree.bounds[base + begin : base + end])
        self._bounds = rows[:, :2], rows[:, 2:4], rows[:, 4 : 4 + d], rows[:, 4 + d :]
        self._children = [StoredNode(tree, self.level - 1, begin + i, row) for i, row in enumerate(rows)]

    @property
    def children(self) -> list[StoredNode]:
        if self._children is None:
            if not self.level:
                return []
            self._open()
        return self._children

    @property
    def bounds(self):
        if self._bounds is None and self.level:
            self._open()
        return self._bounds

    @property
    def rows(self) -> np.ndarray | None:
        return None if self.level else np.arange(self.tree.leaves[self.number], self.tree.leaves[self.number + 1])


class Statics:
    """Static scores of the leaves that are asked for, each made once and as a whole, so that an object has one score. Memory is
    touched where a score is kept."""

    def __init__(self, score: Score, tree: StoredIndex):
        self.score, self.tree = score, tree
        self.dtype = np.asarray(score.static(np.zeros((1, tree.d)))).dtype
        if self.dtype != object:
            self.known, self.values = np.zeros(len(tree.leaves) - 1, bool), np.empty(len(tree.oid), self.dtype)

    def __getitem__(self, rows):
        tree = self.tree
        if self.dtype == object:
            return self.score.static(np.array(tree.a[rows]))
        leaf = np.searchsorted(tree.leaves, rows, "right") - 1
        if not self.known[leaf].all():
            for k in np.unique(leaf[~self.known[leaf]] if np.ndim(leaf) else leaf).tolist():
                own = slice(tree.leaves[k], tree.leaves[k + 1])
                self.values[own], self.known[k] = self.score.static(np.array(tree.a[own])), True
        return self.values[rows]


class StoredIndex(LocalIndex):
    """A ``LocalIndex`` in the shared folder's files; rows are numbered by leaves. Exact cells of all objects and searches that
    read every object aren't made from it."""

    def __init__(self, path: str, d: int, capacity: int, counts: list[int]):
        self.path, self.d, self.capacity, self.counts = path, d, capacity, counts
        self.reads = self.rows = 0
        self._map()

    def _map(self) -> None:
        self.oid, self.xy, self.a = fields(f"{self.path}/objects", self.d)
        self.bounds = mapped(f"{self.path}/nodes", np.float64, 4 + 2 * self.d)
        self.leaves = mapped(f"{self.path}/leaves", np.int64)
        self._statics, self._last, self._root, self._derived = {}, None, None, {}

    @property
    def root(self) -> StoredNode | None:
        if self._root is None and len(self.oid):
            self._root = StoredNode(self, len(self.counts) - 1, 0, np.array(self.bounds[-1]))
        return self._root

    def made(self, score: Score) -> Statics:
        return Statics(score, self)

    @property
    def nodes(self):
        raise ValueError(f"more than {self.MOST_ROWS} objects: this method reads every object in memory")

    near_rivals = cells = nodes

    def __getstate__(self):
        return {k: getattr(self, k) for k in ("path", "d", "capacity", "counts", "reads", "rows")}

    def __setstate__(self, state):
        self.__dict__.update(state)
        self._map()
