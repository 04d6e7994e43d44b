"""Voronoi cells: intervals in one dimension, clipped convex polygons in two."""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from privnn.operators import quadtree
from privnn.operators.local import Near
from privnn.operators.nn import exact_nn_tiled, neighbours
from privnn.util import drop, settle

CELL = "site_id long, sx double, sy double, mult int, px array<double>, py array<double>, open array<boolean>"


@dataclass(frozen=True)
class Domain:
    """The space the points live in: a rectangle."""

    x_lo: float
    x_hi: float
    y_lo: float
    y_hi: float

    @property
    def box(self) -> tuple[float, float, float, float]:
        return self.x_lo, self.x_hi, self.y_lo, self.y_hi

    @property
    def area(self) -> float:
        return (self.x_hi - self.x_lo) * (self.y_hi - self.y_lo)


def domain_of(points: DataFrame, margin: float = 0.1) -> Domain:
    """The points' bounding box, widened."""
    b = points.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y")).first()
    if b[0] is None:
        return Domain(0.0, 1.0, 0.0, 1.0)
    mx, my = max(1.0, (b[1] - b[0]) * margin), max(1.0, (b[3] - b[2]) * margin)
    return Domain(math.floor(b[0] - mx), math.ceil(b[1] + mx), math.floor(b[2] - my), math.ceil(b[3] + my))


def sites(points: DataFrame) -> DataFrame:
    """Equal points collapse: (site_id, x, y, pids, mult)."""
    return points.groupBy("x", "y").agg(F.min("pid").alias("site_id"), F.sort_array(F.collect_list("pid")).alias("pids"), F.count("*").cast("int").alias("mult")).select("site_id", "x", "y", "pids", "mult")


def voronoi_1d(points: DataFrame, lo: int, hi: int) -> DataFrame:
    """(pid, v) -> (site_id, v, lo2, hi2): cells on a lattice of half units, so
    that midpoints are whole; together they cover [2 lo, 2 hi]."""
    s = points.groupBy("v").agg(F.min("pid").alias("site_id"))
    n = neighbours(s.select("site_id", "v"), "v")
    return n.select("site_id", "v", F.coalesce(F.col("v") + F.col("_prev"), F.lit(2 * lo).cast("long")).alias("lo2"), F.coalesce(F.col("v") + F.col("_next"), F.lit(2 * hi).cast("long")).alias("hi2"))


def clip(px: np.ndarray, py: np.ndarray, a: float, b: float, c: float) -> tuple[np.ndarray, np.ndarray]:
    """The part of a convex polygon with a x + b y <= c."""
    s = a * px + b * py - c
    if (s <= 0).all():
        return px, py
    inside = s <= 0
    nx, ny, ns = np.roll(px, -1), np.roll(py, -1), np.roll(s, -1)
    cross = inside != (ns <= 0)
    t = np.where(cross, s / np.where(cross, s - ns, 1), 0)
    xs = np.stack([px, px + t * (nx - px)], 1).ravel()
    ys = np.stack([py, py + t * (ny - py)], 1).ravel()
    keep = np.stack([inside, cross], 1).ravel()
    return xs[keep], ys[keep]


class Cells:
    """Convex polygons around sites (centred on them), clipped all at once."""

    def __init__(self, px: np.ndarray, py: np.ndarray, size: np.ndarray) -> None:
        self.px, self.py, self.size = px, py, size

    def reach2(self, rows: np.ndarray) -> np.ndarray:
        """Squared distance of the farthest corner."""
        at = np.arange(self.px.shape[1]) < self.size[rows, None]
        return np.where(at, self.px[rows] ** 2 + self.py[rows] ** 2, 0).max(1)

    def cut(self, rows: np.ndarray, dx: np.ndarray, dy: np.ndarray) -> None:
        """Clip rows by the bisectors towards neighbours at offsets dx, dy."""
        width = self.px.shape[1]
        place = np.arange(width)
        px, py, size = self.px[rows], self.py[rows], self.size[rows]
        valid = place < size[:, None]
        s = dx[:, None] * px + dy[:, None] * py - ((dx * dx + dy * dy) / 2)[:, None]
        hit = ((s > 0) & valid).any(1)
        if not hit.any():
            return
        rows, px, py, size, valid, s = rows[hit], px[hit], py[hit], size[hit], valid[hit], s[hit]
        turn = np.where(place + 1 >= size[:, None], 0, place + 1)
        nx, ny, ns = (np.take_along_axis(m, turn, 1) for m in (px, py, s))
        inside = (s <= 0) & valid
        cross = valid & (inside != (ns <= 0))
        t = np.where(cross, s / np.where(cross, s - ns, 1), 0)
        emitted = inside.astype(np.int64) + cross
        ends = emitted.cumsum(1)
        new = ends[:, -1]
        if new.max() > width:
            more = int(new.max()) + 8 - width
            self.px, self.py = (np.pad(m, ((0, 0), (0, more))) for m in (self.px, self.py))
        ox, oy = np.zeros((len(rows), self.px.shape[1])), np.zeros((len(rows), self.px.shape[1]))
        start = ends - emitted
        r, c = np.nonzero(inside)
        ox[r, start[r, c]], oy[r, start[r, c]] = px[r, c], py[r, c]
        r, c = np.nonzero(cross)
        to = start[r, c] + inside[r, c]
        ox[r, to], oy[r, to] = px[r, c] + t[r, c] * (nx[r, c] - px[r, c]), py[r, c] + t[r, c] * (ny[r, c] - py[r, c])
        self.px[rows], self.py[rows], self.size[rows] = ox, oy, new

    def flat(self, eps: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Corners of all polygons and their numbers, without edges shorter than eps."""
        place = np.arange(self.px.shape[1])
        valid = place < self.size[:, None]
        turn = np.where(place + 1 >= self.size[:, None], 0, place + 1)
        keep = valid & (np.hypot(np.take_along_axis(self.px, turn, 1) - self.px, np.take_along_axis(self.py, turn, 1) - self.py) > eps)
        keep = np.where((keep.sum(1) >= 3)[:, None], keep, valid)
        return self.px[keep], self.py[keep], keep.sum(1)


def _lists(values: np.ndarray, sizes: np.ndarray, kind: pa.DataType) -> pa.Array:
    return pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(sizes)].astype(np.int32)), pa.array(values, kind))


def cells_of(x: np.ndarray, y: np.ndarray, own: np.ndarray, box: tuple[float, float, float, float], block: int = 512, close: int = 24) -> Cells:
    """Cells of the own ones among the sites, clipped to the box: by the closest
    sites first, until none that is left can cut, all cells of a block at once."""
    mine = np.flatnonzero(own)
    corners = np.array([box[0], box[1], box[1], box[0]]), np.array([box[2], box[2], box[3], box[3]])
    px, py = (np.pad(c - v[mine, None], ((0, 0), (0, 12))) for c, v in zip(corners, (x, y), strict=True))
    cells = Cells(px, py, np.full(len(mine), 4))
    for a in range(0, len(mine), block):
        some = mine[a : a + block]
        dx, dy = x[None, :] - x[some, None], y[None, :] - y[some, None]
        d2 = dx * dx + dy * dy
        d2[np.arange(len(some)), some] = np.inf
        live, seen, total = np.arange(len(some)), 0, d2.shape[1] - 1
        while len(live) and seen < total:
            upto = min(total, max(close, 3 * seen))
            if upto < total:  # only the closest ones are sorted
                near = np.argpartition(d2[live], upto - 1, axis=1)[:, :upto]
            else:
                near = np.broadcast_to(np.arange(d2.shape[1]), (len(live), d2.shape[1]))
            near = np.take_along_axis(near, np.argsort(np.take_along_axis(d2[live], near, 1), axis=1, kind="stable"), 1)
            active = np.arange(len(live))
            for j in range(seen, upto):
                rows, n = live[active], near[active, j]
                here = d2[rows, n]
                can = here <= 4 * cells.reach2(a + rows)
                active = active[can]
                if not len(active):
                    break
                rows, n = rows[can], n[can]
                cells.cut(a + rows, dx[rows, n], dy[rows, n])
            live, seen = live[active], upto
    return cells


def closest_of(x: np.ndarray, y: np.ndarray, own: np.ndarray, row: np.ndarray, close: int = 24) -> tuple[np.ndarray, bool]:
    """The closest of the sites row to each of the sites own (which are among them),
    nearest first, -1 for itself, and whether these are all of row."""
    d2 = (x[row] - x[own, None]) ** 2 + (y[row] - y[own, None]) ** 2
    some = np.argpartition(d2, close, axis=1)[:, : close + 1] if len(row) > close + 1 else np.broadcast_to(np.arange(len(row)), d2.shape)
    some = np.take_along_axis(some, np.argsort(np.take_along_axis(d2, some, 1), axis=1, kind="stable"), 1)
    found = np.full((len(own), close + 1), -1)
    found[:, : some.shape[1]] = row[some]
    found[found == own[:, None]] = -1
    return found, len(row) <= close + 1


def cells_by(x: np.ndarray, y: np.ndarray, own: np.ndarray, closest: np.ndarray, box: tuple[float, float, float, float]) -> tuple[Cells, np.ndarray]:
    """Cells of the sites own in the box, cut by their closest sites, and which of
    them farther sites may cut."""
    corners = np.array([box[0], box[1], box[1], box[0]]), np.array([box[2], box[2], box[3], box[3]])
    cells = Cells(*(np.pad(c - v[own, None], ((0, 0), (0, 12))) for c, v in zip(corners, (x, y), strict=True)), np.full(len(own), 4))
    live = np.arange(len(own))
    for j in range(closest.shape[1]):
        n = closest[live, j]
        dx, dy = x[n] - x[own[live]], y[n] - y[own[live]]
        can = (n < 0) | (dx * dx + dy * dy <= 4 * cells.reach2(live))
        live, n, dx, dy = live[can], n[can], dx[can], dy[can]
        if not len(live):
            break
        cells.cut(live[n >= 0], dx[n >= 0], dy[n >= 0])
    open_ = np.zeros(len(own), bool)
    open_[live] = True
    return cells, open_


def settled_cells(cells: Cells, x: np.ndarray, y: np.ndarray, own: np.ndarray, loose: np.ndarray, tree: Near, eps: float, max_rounds: int) -> None:
    """Cut cells around (x, y) of the sites own by the nearest site of each corner,
    until none is nearer than the owner. loose: corners not known to pass."""
    rows = np.arange(len(x))
    for _ in range(max_rounds):
        at, corner = np.nonzero(loose)
        row = rows[at]
        dx, dy = cells.px[row, corner], cells.py[row, corner]
        near, d2 = tree.closest(dx + x[row], dy + y[row])
        bad = (np.sqrt(d2) < np.hypot(dx, dy) - 4 * eps) & (tree.ids[near] != own[row])
        pairs = np.unique(np.stack([row[bad], near[bad]], 1), axis=0)
        if not len(pairs):
            return
        rows, first, n = np.unique(pairs[:, 0], return_index=True, return_counts=True)
        for j in range(n.max()):
            some = pairs[first[n > j] + j]
            cells.cut(some[:, 0], tree.x[some[:, 1]] - x[some[:, 0]], tree.y[some[:, 1]] - y[some[:, 0]])
        loose = np.arange(cells.px.shape[1]) < cells.size[rows, None]
    raise RuntimeError("cells did not pass their certificate")


def voronoi_2d(points: DataFrame, domain: Domain, per_tile: int = 400, max_rounds: int = 60, made_sites: DataFrame | None = None, whole_tree: int = 1_000_000) -> DataFrame:
    """(pid, x, y) -> (site_id, x, y, mult, poly, x_lo, x_hi, y_lo, y_hi), each
    polygon counter-clockwise and clipped to the domain.

    Leaves of a balanced quadtree, half as wide again on each side, clip the cells of
    their own sites. A corner is settled there if the circle around it through its
    owner lies in that square: no site can be nearer. The other corners (few, along
    wide gaps and the border) look for their nearest site through the tree; where
    that is nearer than the owner, it cuts the cell too, and changed cells are looked
    at again. A convex superset of a cell whose corners pass is the cell. Up to
    whole_tree sites are one tree that every task has, so each cuts cells by their
    closest sites and settles them, without a shuffle; more sites are dealt to tiles and
    joined tile by tile in rounds. made_sites: sites(points), settled."""
    spark = points.sparkSession
    s = settle(sites(points).drop("pids"), "sites") if made_sites is None else made_sites.drop("pids")
    eps = 1e-9 * max(domain.x_hi - domain.x_lo, domain.y_hi - domain.y_lo)
    n_sites = s.count()
    if n_sites <= whole_tree:
        held = s.where("x is not null and y is not null").select("site_id", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"), "mult").toArrow()  # at most whole_tree sites
        x, y = (held.column(c).to_numpy() for c in ("x", "y"))
        tree = quadtree.plan_here(x, y, per_tile)
    else:
        tree, _ = quadtree.plan(s, per_tile)
    shared = spark.sparkContext.broadcast(tree)  # at most MAX_LEAVES leaves
    box = domain.box

    def spread(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                x, y = (batch.column(i).to_numpy(zero_copy_only=False).astype(float) for i in (1, 2))
                own = shared.value.place(x, y)
                row, tile = shared.value.around(x, y)
                at = pa.array(row)
                yield pa.RecordBatch.from_arrays([pa.array(tile), pa.array(own[row] == tile), batch.column(0).take(at), pa.array(x[row]), pa.array(y[row]), batch.column(3).take(at)], names=["tile", "own", "site_id", "x", "y", "mult"])

    def made(ids: pa.Array, x: np.ndarray, y: np.ndarray, mult: pa.Array, cells: Cells, known: tuple | None) -> pa.RecordBatch:
        px, py, size = cells.flat(eps)
        owner = np.repeat(np.arange(len(x)), size)
        px, py = px + x[owner], py + y[owner]
        loose = np.ones(len(px), bool)
        if known is not None:  # outside the points' box there is nothing to find
            r = np.hypot(px - x[owner], py - y[owner])
            b = shared.value.box
            loose = (np.maximum(px - r, b[0]) < known[0]) | (np.minimum(px + r, b[1]) > known[1]) | (np.maximum(py - r, b[2]) < known[2]) | (np.minimum(py + r, b[3]) > known[3])
        return pa.RecordBatch.from_arrays([ids, pa.array(x), pa.array(y), mult, _lists(px, size, pa.float64()), _lists(py, size, pa.float64()), _lists(loose, size, pa.bool_())], names=["site_id", "sx", "sy", "mult", "px", "py", "open"])

    def first(table: pa.Table) -> pa.Table:
        own, x, y = (table.column(c).to_numpy().astype(t) for c, t in (("own", bool), ("x", float), ("y", float)))
        mine = table.filter(table.column("own")).combine_chunks()
        take = lambda c: mine.column(c).combine_chunks() if mine.num_rows else pa.array([], mine.schema.field(c).type)
        return pa.Table.from_batches([made(take("site_id"), x[own], y[own], take("mult"), cells_of(x, y, own, box), shared.value.rectangle(table.column("tile")[0].as_py()))])

    def padded(lists: pa.ListArray, centre: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        size = np.diff(lists.offsets.to_numpy())
        out = np.zeros((len(size), int(size.max(initial=0)) + 1))
        out[np.arange(out.shape[1]) < size[:, None]] = lists.flatten().to_numpy(zero_copy_only=False)
        return out - centre[:, None], size

    def again(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Cells (px, py) and the sites (nx, ny) that cut them."""
        for batch in batches:
            if not len(batch):
                continue
            x, y = (batch.column(i).to_numpy(zero_copy_only=False) for i in (1, 2))
            (px, size), (py, _), (nx, n), (ny, _) = (padded(batch.column(i), c) for i, c in ((4, x), (5, y), (6, x), (7, y)))
            cells = Cells(px, py, size)
            for j in range(int(n.max(initial=0))):
                rows = np.flatnonzero(n > j)
                cells.cut(rows, nx[rows, j], ny[rows, j])
            yield made(batch.column(0), x, y, batch.column(3), cells, None)

    def leaves(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """All cells of every tasks-th leaf, some leaves at once."""
        ids, x, y, mult, start = places.value
        for batch in batches:
            for t in batch.column(0).to_pylist():
                mine = np.arange(t, shared.value.count, tasks)
                mine = mine[start[mine + 1] > start[mine]]
                waiting: list[tuple] = []
                for leaf, meets in zip(mine.tolist(), shared.value.touching(mine), strict=True):
                    z = shared.value.rectangle(leaf)
                    row = np.concatenate([np.arange(start[v], start[v + 1]) for v in np.unique(meets[meets >= 0]).tolist()])
                    row = row[(x[row] >= z[0]) & (x[row] <= z[1]) & (y[row] >= z[2]) & (y[row] <= z[3])]
                    own = np.arange(start[leaf], start[leaf + 1])
                    closest, all_of = closest_of(x, y, own, row)
                    waiting.append((own, closest, np.full(len(own), all_of), np.tile(z, (len(own), 1))))
                    if sum(len(w[0]) for w in waiting) >= 4096 or leaf == mine[-1]:
                        own, closest, all_of, z = (np.concatenate(c) for c in zip(*waiting, strict=True))
                        waiting = []
                        cells, open_ = cells_by(x, y, own, closest, box)
                        ox, oy = x[own], y[own]
                        r, (px, py) = np.hypot(cells.px, cells.py), (cells.px + ox[:, None], cells.py + oy[:, None])
                        z, b = z.T[:, :, None], shared.value.box  # outside the points' box there is nothing to find
                        loose = (np.maximum(px - r, b[0]) < z[0]) | (np.minimum(px + r, b[1]) > z[1]) | (np.maximum(py - r, b[2]) < z[2]) | (np.minimum(py + r, b[3]) > z[3])
                        loose = (loose | (open_ & ~all_of)[:, None]) & (np.arange(px.shape[1]) < cells.size[:, None])
                        settled_cells(cells, ox, oy, ids[own], loose, every.value, eps, max_rounds)
                        yield made(pa.array(ids[own]), ox, oy, pa.array(mult[own]), cells, None)

    if n_sites <= whole_tree:
        leaf = tree.place(x, y) if n_sites else np.empty(0, np.int64)
        order = np.argsort(leaf, kind="stable")
        ids, x, y, mult = held.column("site_id").to_numpy()[order], x[order], y[order], held.column("mult").to_numpy()[order]
        places = spark.sparkContext.broadcast((ids, x, y, mult, np.searchsorted(leaf[order], np.arange(tree.count + 1))))
        every = spark.sparkContext.broadcast(Near(x, y, ids))
        tasks = max(1, min(tree.count, 4 * spark.sparkContext.defaultParallelism))
        out = settle(_shaped(spark.range(0, tasks, 1, tasks).mapInArrow(leaves, CELL), s), "cells")
        if made_sites is None:
            drop(s)
        return out
    tiled = s.select("site_id", "x", "y", "mult").mapInArrow(spread, "tile long, own boolean, site_id long, x double, y double, mult int")
    cells = settle(tiled.groupBy("tile").applyInArrow(first, CELL), "cells")
    loose = F.exists("open", lambda v: v)
    done, fresh = cells.where(~loose), cells.where(loose)
    spent = [cells] if made_sites is not None else [s, cells]
    located = s.select(F.col("site_id").alias("pid"), F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    small, _ = quadtree.plan(located, 64)  # a corner compares with few sites
    placed = quadtree.with_leaf(located, small)
    spent.append(placed)
    for _ in range(max_rounds):
        corner = F.explode(F.filter(F.arrays_zip("px", "py", "open"), lambda v: v["open"])).alias("v")
        corners = settle(fresh.select("site_id", "sx", "sy", corner).select(F.monotonically_increasing_id().alias("qid"), "site_id", "sx", "sy", F.col("v.px").alias("x"), F.col("v.py").alias("y")), "corners")
        near = quadtree.nearest(placed, small, corners.select("qid", "x", "y"))
        own = F.sqrt((F.col("x") - F.col("sx")) ** 2 + (F.col("y") - F.col("sy")) ** 2)
        bad = corners.join(near, "qid").where((F.sqrt("dist2") < own - 4 * eps) & (F.col("pid") != F.col("site_id"))).select("site_id", "pid").distinct()
        cuts = settle(bad.join(placed.select("pid", "x", "y"), "pid").groupBy("site_id").agg(F.collect_list("x").alias("nx"), F.collect_list("y").alias("ny")), "cuts")
        done = done.unionByName(fresh.join(cuts.select("site_id"), "site_id", "left_anti"))
        if cuts.limit(1).isEmpty():
            break
        cut = fresh.join(cuts, "site_id").select("site_id", "sx", "sy", "mult", "px", "py", "nx", "ny")
        fresh = settle(cut.mapInArrow(again, CELL), "cells")
        spent += [corners, cuts, fresh]
    else:
        raise RuntimeError("cells did not pass their certificate")
    out = settle(_shaped(done, s), "voronoi")
    drop(*spent)
    return out


def _shaped(cells: DataFrame, s: DataFrame) -> DataFrame:
    """Cells as their users read them, with coordinates of the sites' type."""
    whole = s.schema["x"].dataType.simpleString()
    poly = F.zip_with("px", "py", lambda x, y: F.struct(x.alias("x"), y.alias("y")))
    return cells.select("site_id", F.col("sx").cast(whole).alias("x"), F.col("sy").cast(whole).alias("y"), "mult", poly.alias("poly")).select("site_id", "x", "y", "mult", "poly", *extents())


def extents(column: str = "poly") -> list:
    along = lambda c: F.transform(column, lambda v: v[c])
    return [f(along(c)).alias(f"{c}_{n}") for c in ("x", "y") for f, n in ((F.array_min, "lo"), (F.array_max, "hi"))]


def area(column: str = "poly"):
    """Shoelace formula."""
    p = F.col(column)
    turned = F.concat(F.slice(p, 2, F.size(p)), F.slice(p, 1, 1))
    return F.abs(F.aggregate(F.zip_with(p, turned, lambda a, b: a["x"] * b["y"] - b["x"] * a["y"]), F.lit(0.0), lambda s, v: s + v)) / 2


def wkt(column: str = "poly"):
    """A polygon as well-known text, closed."""
    ring = F.concat(F.col(column), F.slice(column, 1, 1))
    return F.concat(F.lit("POLYGON (("), F.array_join(F.transform(ring, lambda v: F.concat_ws(" ", v["x"].cast("string"), v["y"].cast("string"))), ", "), F.lit("))"))


def certificate_violations(cells: DataFrame, points: DataFrame, eps: float) -> DataFrame:
    """Corners that are nearer to another site than to the owner, by brute force
    over points; for tests and small inputs."""
    corners = cells.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy"), F.explode("poly").alias("v")).select(F.monotonically_increasing_id().alias("qid"), "site_id", "sx", "sy", "v.x", "v.y")
    near = exact_nn_tiled(points.select("pid", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y")), corners.select("qid", "x", "y"))
    return corners.join(near, "qid").where(F.sqrt("dist2") < F.sqrt((F.col("x") - F.col("sx")) ** 2 + (F.col("y") - F.col("sy")) ** 2) - eps)
