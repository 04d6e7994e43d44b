"""Tiles that follow the data: a balanced quadtree over points, and nearest
neighbours through it.

A node splits while it has more than per_tile points, and neighbouring leaves differ
by one level at most, so neither a leaf nor the surroundings of one grow with the
skew of the data. Only counts of nodes come to the driver, a bounded number of them:
with more points leaves get larger, not more.
"""

from __future__ import annotations

import math
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn.util import settle

DEEPEST = 30
MAX_LEAVES = 1_000_000


def _code(ix: np.ndarray, iy: np.ndarray) -> np.ndarray:
    return (ix.astype(np.int64) << 32) | iy.astype(np.int64)


def _up(codes: np.ndarray, levels: int = 1) -> np.ndarray:
    return _code(codes >> 32 >> levels, (codes & 0xFFFFFFFF) >> levels)


def _find(sorted_codes: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """Places of codes in sorted_codes, -1 where they are missing."""
    if not len(sorted_codes):
        return np.full(len(codes), -1)
    at = np.minimum(np.searchsorted(sorted_codes, codes), len(sorted_codes) - 1)
    return np.where(sorted_codes[at] == codes, at, -1)


@dataclass
class Tree:
    """Leaves are numbered over levels and codes; box is the points' bounding box."""

    x0: float
    y0: float
    side: float
    box: tuple[float, float, float, float]
    leaves: dict[int, np.ndarray]  # level -> sorted codes
    first: dict[int, int] = field(default_factory=dict)  # level -> number of its first leaf
    nodes: list[dict] = field(default_factory=list)  # filled nodes by level, for searches

    def __post_init__(self) -> None:
        number = 0
        for level in sorted(self.leaves):
            self.first[level] = number
            number += len(self.leaves[level])
        self.count = number

    def fine(self, v: np.ndarray, origin: float) -> np.ndarray:
        """Cells of the deepest level, not clipped."""
        return np.floor((v - origin) * (2.0**DEEPEST / self.side)).astype(np.int64)

    def _level(self, fx: np.ndarray, fy: np.ndarray, level: int) -> np.ndarray:
        top, shift = 1 << DEEPEST, DEEPEST - level
        at = _find(self.leaves[level], _code(np.clip(fx, 0, top - 1) >> shift, np.clip(fy, 0, top - 1) >> shift))
        return np.where(at >= 0, at + self.first[level], -1)

    def place(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """The leaf of every point."""
        fx, fy = self.fine(x, self.x0), self.fine(y, self.y0)
        return np.max([self._level(fx, fy, level) for level in self.leaves], axis=0)

    def around(self, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(point, leaf) for all leaves whose square, half as wide again on each side,
        holds the point. A point's reach is no wider than the square, so one of its
        four corners lies in each of them."""
        rows, found = [], []
        for level in self.leaves:
            h = self.side / 2.0**level / 2 * (1 - 1e-9)
            for dx in (-h, h):
                for dy in (-h, h):
                    fx, fy = self.fine(x + dx, self.x0), self.fine(y + dy, self.y0)
                    top = 1 << DEEPEST
                    leaf = np.where((fx >= 0) & (fx < top) & (fy >= 0) & (fy < top), self._level(fx, fy, level), -1)
                    some = np.flatnonzero(leaf >= 0)
                    rows.append(some)
                    found.append(leaf[some])
        both = np.unique(np.concatenate(rows) * self.count + np.concatenate(found))
        return both // self.count, both % self.count

    def rectangle(self, leaf: int) -> tuple[float, float, float, float]:
        """A leaf's square (x_lo, x_hi, y_lo, y_hi), half as wide again on each side."""
        level = max(v for v, n in self.first.items() if n <= leaf and len(self.leaves[v]))
        code, s = int(self.leaves[level][leaf - self.first[level]]), self.side / 2.0**level
        x, y = self.x0 + (code >> 32) * s, self.y0 + (code & 0xFFFFFFFF) * s
        h = s / 2 * (1 - 2e-9)
        return x - h, x + s + h, y - h, y + s + h

    def touching(self, leaves: np.ndarray) -> np.ndarray:
        """For each leaf the numbers of all leaves that meet its square, half as wide
        again on each side, some of them more than once, -1 outside. Leaves there are at
        least half as wide, so each holds one of 16 places."""
        levels = np.array(sorted(v for v in self.leaves if len(self.leaves[v])))
        level = levels[np.searchsorted([self.first[v] for v in levels], leaves, side="right") - 1]
        code = np.array([self.leaves[v][n - self.first[v]] for v, n in zip(level.tolist(), leaves.tolist(), strict=True)], np.int64)
        unit = np.left_shift(1, DEEPEST - level)[:, None]
        steps = np.arange(-1, 3)[:, None] * 2 + 1  # quarters of a square
        at = lambda c, d: c[:, None] * unit + d.ravel() * unit // 4
        fx, fy = at(code >> 32, np.repeat(steps, 4)), at(code & 0xFFFFFFFF, np.tile(steps, (4, 1)))
        top = 1 << DEEPEST
        found = np.max([self._level(fx.ravel(), fy.ravel(), int(v)) for v in levels], axis=0).reshape(fx.shape)
        return np.where((fx >= 0) & (fx < top) & (fy >= 0) & (fy < top), found, -1)

    def hold(self, leaf: np.ndarray, boxes: np.ndarray) -> None:
        """Bounding boxes (x_lo, x_hi, y_lo, y_hi) of the filled leaves, and of the
        nodes above them."""
        up_codes, up_boxes = np.empty(0, np.int64), np.empty((0, 4))
        self.nodes = []
        for level in range(max(self.leaves, default=0), -1, -1):
            own = self.leaves.get(level, np.empty(0, np.int64))
            mine = np.flatnonzero((leaf >= self.first.get(level, 0)) & (leaf < self.first.get(level, 0) + len(own))) if len(own) else np.empty(0, np.int64)
            codes = np.concatenate([up_codes, own[leaf[mine] - self.first.get(level, 0)]]) if len(mine) else up_codes
            number = np.concatenate([np.full(len(up_codes), -1), leaf[mine]]).astype(np.int64)
            box = np.concatenate([up_boxes, boxes[mine]])
            order = np.argsort(codes, kind="stable")
            codes, number, box = codes[order], number[order], box[order]
            self.nodes.insert(0, {"codes": codes, "leaf": number, "box": box})
            if level:
                up_codes, where = np.unique(_up(codes), return_inverse=True)
                up_boxes = np.tile([np.inf, -np.inf, np.inf, -np.inf], (len(up_codes), 1))
                for c, f in enumerate((np.minimum, np.maximum, np.minimum, np.maximum)):
                    f.at(up_boxes[:, c], where, box[:, c])
        for above, below in zip(self.nodes, self.nodes[1:], strict=False):
            c = above["codes"]
            above["kids"] = np.stack([_find(below["codes"], _code((c >> 32) * 2 + a, (c & 0xFFFFFFFF) * 2 + b)) for a in (0, 1) for b in (0, 1)], 1)

    def candidates(self, x: np.ndarray, y: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(probe, leaf) for all leaves that can hold a probe's nearest point: down
        the tree, all probes at once, without nodes farther than the farthest corner
        of the box of another one."""
        probe, node = np.arange(len(x)), np.zeros(len(x), np.int64)
        bound = np.full(len(x), np.inf)
        out: list[tuple] = []
        for level in self.nodes:
            if not len(probe) or not len(level["codes"]):
                break
            b, px, py = level["box"][node], x[probe], y[probe]
            near = np.maximum(np.maximum(b[:, 0] - px, px - b[:, 1]), 0) ** 2 + np.maximum(np.maximum(b[:, 2] - py, py - b[:, 3]), 0) ** 2
            far = np.maximum(np.abs(px - b[:, 0]), np.abs(px - b[:, 1])) ** 2 + np.maximum(np.abs(py - b[:, 2]), np.abs(py - b[:, 3])) ** 2
            np.minimum.at(bound, probe, far)
            live = near <= bound[probe] * (1 + 1e-9)
            leaf = level["leaf"][node]
            done = live & (leaf >= 0)
            out.append((probe[done], leaf[done], near[done]))
            live &= leaf < 0
            if "kids" not in level:
                break
            kids = level["kids"][node[live]]
            probe, node = np.repeat(probe[live], 4)[kids.ravel() >= 0], kids.ravel()[kids.ravel() >= 0]
        p, leaf, near = (np.concatenate(c) for c in zip(*out, strict=True)) if out else (np.empty(0, np.int64),) * 3
        keep = near <= bound[p] * (1 + 1e-9)
        return p[keep], leaf[keep]


def plan(points: DataFrame, per_tile: int) -> tuple[Tree, int]:
    """The tree over (x, y), and the number of points; rows without a coordinate take
    no part."""
    points = points.where("x is not null and y is not null")
    b = points.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y"), F.count("*")).first()
    n = b[4]
    x0, x1, y0, y1 = box = tuple(float(v or 0) for v in b[:4])
    fine = lambda c, o: F.least(F.lit((1 << DEEPEST) - 1), F.floor((F.col(c) - F.lit(o)) * F.lit(2.0**DEEPEST / _side(box))))
    cells = points.select(fine("x", x0).cast("long").alias("fx"), fine("y", y0).cast("long").alias("fy"))

    def counted(level: int, above: int, heavy: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
        rows = cells
        if heavy is not None:
            table = points.sparkSession.createDataFrame(pa.table({"hx": heavy >> 32, "hy": heavy & 0xFFFFFFFF}))
            rows = cells.join(F.broadcast(table), (F.shiftright("fx", DEEPEST - above) == F.col("hx")) & (F.shiftright("fy", DEEPEST - above) == F.col("hy")), "left_semi")  # at most MAX_LEAVES / 4 nodes
        got = rows.groupBy(F.shiftright("fx", DEEPEST - level).alias("ix"), F.shiftright("fy", DEEPEST - level).alias("iy")).count().toArrow()  # about 4 n / per nodes
        codes, counts = _code(got.column("ix").to_numpy(), got.column("iy").to_numpy()), got.column("count").to_numpy()
        order = np.argsort(codes)
        return codes[order], counts[order]

    return _grown(box, n, per_tile, counted), n


def plan_here(x: np.ndarray, y: np.ndarray, per_tile: int) -> Tree:
    """The same tree over places that are here already."""
    box = (x.min(), x.max(), y.min(), y.max()) if len(x) else (0.0,) * 4
    fx, fy = (np.minimum((1 << DEEPEST) - 1, np.floor((v - o) * (2.0**DEEPEST / _side(box)))).astype(np.int64) for v, o in ((x, box[0]), (y, box[2])))

    def counted(level: int, above: int, heavy: np.ndarray | None) -> tuple[np.ndarray, np.ndarray]:
        nonlocal fx, fy
        if heavy is not None:  # deeper nodes lie in heavy ones
            under = _find(heavy, _code(fx >> DEEPEST - above, fy >> DEEPEST - above)) >= 0
            fx, fy = fx[under], fy[under]
        return np.unique(_code(fx >> DEEPEST - level, fy >> DEEPEST - level), return_counts=True)

    return _grown(tuple(map(float, box)), len(x), per_tile, counted)


def _side(box: tuple) -> float:
    return max(box[1] - box[0], box[3] - box[2], 1.0) * (1 + 1e-9)


def _grown(box: tuple, n: int, per_tile: int, counted: Callable[[int, int, np.ndarray | None], tuple[np.ndarray, np.ndarray]]) -> Tree:
    """counted: a level, and nodes of a level above it to look into (None: all) ->
    the filled nodes and their counts, sorted."""
    per = max(per_tile, 4 * n / MAX_LEAVES)
    inner: dict[int, np.ndarray] = {}

    def note(codes: np.ndarray, counts: np.ndarray, level: int, top: int) -> None:
        while level >= top:
            inner[level] = np.union1d(inner.get(level, np.empty(0, np.int64)), codes[counts > per])
            codes, where = np.unique(_up(codes), return_inverse=True)
            counts = np.bincount(where, counts, len(codes))
            level -= 1

    level = min(DEEPEST - 1, max(0, math.ceil(math.log(max(1.0, n / per), 4))))
    note(*counted(level, 0, None), level, 0)
    while level < DEEPEST - 1 and len(heavy := inner[level]):
        deeper = min(DEEPEST - 1, level + 2)
        note(*counted(deeper, level, heavy), deeper, level + 1)
        level = deeper
    deepest = max((v for v, c in inner.items() if len(c)), default=-1)
    for v in range(deepest, 0, -1):  # whoever splits has neighbours of its own size
        ix, iy = inner[v] >> 32, inner[v] & 0xFFFFFFFF
        for dx in (-1, 0, 1):
            for dy in (-1, 0, 1):
                jx, jy = ix + dx, iy + dy
                inside = (jx >= 0) & (jy >= 0) & (jx < 1 << v) & (jy < 1 << v)
                inner[v - 1] = np.union1d(inner.get(v - 1, np.empty(0, np.int64)), _code(jx[inside] >> 1, jy[inside] >> 1))
    if deepest < 0:
        leaves = {0: np.zeros(1, np.int64)}
    else:
        kids = lambda c: np.sort(np.concatenate([_code((c >> 32) * 2 + a, (c & 0xFFFFFFFF) * 2 + b) for a in (0, 1) for b in (0, 1)]))
        leaves = {v + 1: np.setdiff1d(kids(inner[v]), inner.get(v + 1, np.empty(0, np.int64))) for v in range(deepest + 1)}
    return Tree(box[0], box[2], _side(box), box, leaves)


def with_leaf(points: DataFrame, tree: Tree, id_col: str = "pid") -> DataFrame:
    """(leaf, id, x, y), settled; the tree then knows the boxes of its leaves."""
    shared = points.sparkSession.sparkContext.broadcast(tree)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            x, y = (batch.column(i).to_numpy(zero_copy_only=False).astype(float) for i in (1, 2))
            leaf = shared.value.place(x, y) if len(x) else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([pa.array(leaf, pa.int64()), *batch.columns], names=["leaf", *batch.schema.names])

    kinds = {f.name: f.dataType.simpleString() for f in points.schema.fields}
    placed = settle(points.where("x is not null and y is not null").select(id_col, "x", "y").mapInArrow(run, f"leaf long, {id_col} {kinds[id_col]}, x {kinds['x']}, y {kinds['y']}"), "placed")
    boxes = placed.groupBy("leaf").agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).toArrow()  # at most MAX_LEAVES rows
    tree.hold(boxes.column(0).to_numpy(), np.stack([boxes.column(i).to_numpy().astype(float) for i in range(1, 5)], 1) if len(boxes) else np.empty((0, 4)))
    return placed


def nearest(placed: DataFrame, tree: Tree, queries: DataFrame, id_col: str = "pid") -> DataFrame:
    """(qid, x, y) -> (qid, pid, dist2): leaves that can hold the answer by one map
    over the queries, one equi-join with the points on leaves, and a minimum that
    combines before its shuffle."""
    shared = placed.sparkSession.sparkContext.broadcast(tree)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, len(batch), 4096):
                some = batch.slice(at, 4096)
                x, y = (some.column(i).to_numpy(zero_copy_only=False).astype(float) for i in (1, 2))
                probe, leaf = shared.value.candidates(x, y)
                yield pa.RecordBatch.from_arrays([pa.array(leaf, pa.int64()), *(c.take(pa.array(probe, pa.int64())) for c in some.columns)], names=["leaf", "qid", "qx", "qy"])

    kinds = {f.name: f.dataType.simpleString() for f in queries.schema.fields}
    asked = queries.select("qid", F.col("x").alias("qx"), F.col("y").alias("qy")).mapInArrow(run, f"leaf long, qid {kinds['qid']}, qx {kinds['x']}, qy {kinds['y']}")
    dx, dy = F.col("x") - F.col("qx"), F.col("y") - F.col("qy")
    found = asked.join(placed.select("leaf", F.col(id_col).alias("pid"), "x", "y"), "leaf").groupBy("qid").agg(F.min(F.struct((dx * dx + dy * dy).alias("dist2"), "pid")).alias("b"))
    return found.select("qid", "b.pid", "b.dist2")
