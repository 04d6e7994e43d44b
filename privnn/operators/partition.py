"""Partitions of the space into regions and the sites whose cells meet them.

regions: (rid, x_lo, x_hi, y_lo, y_hi); membership: (rid, site_id). A cell meets a
region if its interior does, so cells that only touch a border stay out.
"""

from __future__ import annotations

import heapq
import json
import math
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from privnn.operators import cuts as tasks
from privnn.operators.cuts import best_cut, children
from privnn.operators.cuts import choose as _choose
from privnn.operators.nn import global_rank
from privnn.operators.voronoi import Domain, extents
from privnn.util import drop, settle

REGION = "rid int, x_lo double, x_hi double, y_lo double, y_hi double"


@dataclass
class Partition:
    regions: DataFrame
    membership: DataFrame
    k: int
    cuts: int = 0
    rounds: int = 0
    rects: list = field(default_factory=list)


def _regions(spark: SparkSession, rects: list[tuple]) -> DataFrame:
    names = ("x_lo", "x_hi", "y_lo", "y_hi")
    return spark.createDataFrame(pa.table({"rid": pa.array(range(len(rects)), pa.int32())} | {c: pa.array([float(r[i]) for r in rects], pa.float64()) for i, c in enumerate(names)}), REGION)


def meets(poly: Column, x_lo, x_hi, y_lo, y_hi, eps: float = 0.0) -> Column:
    """Does the interior of a convex counter-clockwise polygon meet a rectangle
    (whose boxes already overlap)? No edge may have the whole rectangle outside."""
    turned = F.concat(F.slice(poly, 2, F.size(poly)), F.slice(poly, 1, 1))

    def apart(a: Column, b: Column) -> Column:
        dx, dy = b["x"] - a["x"], b["y"] - a["y"]
        # the corner that lies farthest to the inner side of this edge
        cx = F.when(dy < 0, x_hi).otherwise(x_lo)
        cy = F.when(dx > 0, y_hi).otherwise(y_lo)
        return dx * (cy - a["y"]) - dy * (cx - a["x"]) <= eps

    return ~F.exists(F.zip_with(poly, turned, apart), lambda v: v)


def uniform_grid(cells: DataFrame, domain: Domain, k: int, shape: tuple[int, int] | None = None) -> Partition:
    """Equal rectangles; square for a square number of regions. Each cell goes to
    the grid places its box covers, and an exact test drops the corners it misses."""
    gx, gy = shape or (max(1, round(math.sqrt(k))),) * 2
    wx, wy = (domain.x_hi - domain.x_lo) / gx, (domain.y_hi - domain.y_lo) / gy
    rects = [(domain.x_lo + i * wx, domain.x_lo + (i + 1) * wx, domain.y_lo + j * wy, domain.y_lo + (j + 1) * wy) for j in range(gy) for i in range(gx)]
    place = lambda c, lo, w, n, up: F.greatest(F.lit(0), F.least(F.lit(n - 1), (F.ceil((F.col(c) - lo) / w) - 1 if up else F.floor((F.col(c) - lo) / w)).cast("int")))
    spread = cells.withColumn("i", F.explode(F.sequence(place("x_lo", domain.x_lo, wx, gx, False), F.greatest(place("x_lo", domain.x_lo, wx, gx, False), place("x_hi", domain.x_lo, wx, gx, True)))))
    spread = spread.withColumn("j", F.explode(F.sequence(place("y_lo", domain.y_lo, wy, gy, False), F.greatest(place("y_lo", domain.y_lo, wy, gy, False), place("y_hi", domain.y_lo, wy, gy, True)))))
    left, low = F.col("i") * wx + domain.x_lo, F.col("j") * wy + domain.y_lo
    hit = spread.where(meets(F.col("poly"), left, left + wx, low, low + wy))
    return Partition(_regions(cells.sparkSession, rects), settle(hit.select((F.col("j") * gx + F.col("i")).cast("int").alias("rid"), "site_id"), "membership"), gx * gy, rects=rects)


def uniform_grid_1d(cells: DataFrame, lo2: int, hi2: int, k: int) -> DataFrame:
    """(site_id, lo2, hi2) -> (rid, site_id): equal intervals of the doubled lattice."""
    width = -(-(hi2 - lo2) // k)
    last = F.lit(k - 1).cast("long")
    place = lambda c: F.least(last, F.greatest(F.lit(0).cast("long"), F.floor((c - lo2) / width)))
    spread = cells.where("lo2 < hi2").select(F.explode(F.sequence(place(F.col("lo2")), place(F.col("hi2") - 1))).alias("rid"), "site_id")
    return spread.select(F.col("rid").cast("int").alias("rid"), "site_id")


def equal_run(cells: DataFrame, k: int) -> Partition:
    """(site_id, v, lo2, hi2) -> runs of consecutive cells, sizes equal up to one:
    the best possible in one dimension. Regions are intervals (x_lo, x_hi)."""
    ranked = settle(global_rank(cells, ["v"]), "ranked")
    n = ranked.count()
    k = max(1, min(k, n))
    member = ranked.withColumn("rid", F.floor((F.col("rank") - 1) * k / n).cast("int"))
    regions = member.groupBy("rid").agg(F.min("lo2").alias("x_lo"), F.max("hi2").alias("x_hi"))
    return Partition(regions, member.select("rid", "site_id"), k)


def score_cuts(held: DataFrame, rects: dict[int, tuple], sizes: dict[int, int], task_rows: int = 500_000, bins: int = 4096) -> dict[int, tuple[str, float] | None]:
    """(rid, x_lo, x_hi, y_lo, y_hi) of the cells of some regions -> their best
    cuts, exact at any size: a region of up to task_rows cells is sorted in one task,
    larger ones are narrowed down by counts of bins that combine before the shuffle."""
    out: dict[int, tuple[str, float] | None] = {}
    small, large = [r for r in rects if sizes[r] <= task_rows], [r for r in rects if sizes[r] > task_rows]
    if small:

        def run(pdf: pd.DataFrame) -> pd.DataFrame:
            r = int(pdf.rid.iloc[0])
            x0, x1, y0, y1 = rects[r]
            cut = _choose({"x": best_cut(pdf.x_lo.to_numpy(), pdf.x_hi.to_numpy(), x0, x1), "y": best_cut(pdf.y_lo.to_numpy(), pdf.y_hi.to_numpy(), y0, y1)})
            return pd.DataFrame([(r, cut[0] if cut else None, cut[1] if cut else None)], columns=["rid", "axis", "at"])

        some = held.where(F.col("rid").isin(small)).select("rid", "x_lo", "x_hi", "y_lo", "y_hi")
        for r in some.groupBy("rid").applyInPandas(run, "rid int, axis string, at double").collect():  # a row for each region
            out[r[0]] = (r[1], r[2]) if r[1] else None
    if large:
        found = _narrowed(held, {(r, axis): rects[r][2 * i : 2 * i + 2] for r in large for i, axis in enumerate("xy")}, task_rows, bins)
        out |= {r: _choose({axis: found[r, axis] for axis in "xy"}) for r in large}
    return out


def _narrowed(held: DataFrame, ranges: dict[tuple[int, str], tuple[float, float]], task_rows: int, bins: int) -> dict[tuple[int, str], tuple | None]:
    """The best cuts of many regions and axes at once. Counts of starts and ends in
    equal bins bound the score of every cut in a bin; only bins that may hold the
    best one are looked at again, until so few ends of extents are left that their
    values with their counts fit the driver."""
    spark = held.sparkSession
    out: dict[tuple[int, str], tuple | None] = {}
    wide = {k: (float(a), float(b)) for k, (a, b) in ranges.items()}
    regions = sorted({r for r, _ in ranges})
    ends = F.array(*[F.struct(F.lit(axis).alias("axis"), F.lit(e).alias("end"), F.col(f"{axis}_{side}").alias("v")) for axis in "xy" for e, side in enumerate(("lo", "hi"))])
    each = held.where(F.col("rid").isin(regions)).select("rid", F.inline(ends))
    while wide:
        table = F.broadcast(spark.createDataFrame([(r, axis, a, b) for (r, axis), (a, b) in wide.items()], "rid int, axis string, a double, b double"))  # two rows a region
        place = F.when(F.col("v") <= F.col("a"), -1).when(F.col("v") >= F.col("b"), bins).otherwise(F.least(F.lit(bins - 1), F.floor((F.col("v") - F.col("a")) / (F.col("b") - F.col("a")) * bins)).cast("int"))
        counts = {k: np.zeros((2, bins + 2), np.int64) for k in wide}
        low = {k: np.full(bins + 2, np.inf) for k in wide}
        high = {k: np.full(bins + 2, -np.inf) for k in wide}
        for r in each.join(table, ["rid", "axis"]).groupBy("rid", "axis", place.alias("bin"), "end").agg(F.count("*").alias("n"), F.min("v").alias("lo"), F.max("v").alias("hi")).collect():  # bins rows a region and axis
            k = (r.rid, r.axis)
            counts[k][r.end, r.bin + 1] += r.n
            low[k][r.bin + 1], high[k][r.bin + 1] = min(low[k][r.bin + 1], r.lo), max(high[k][r.bin + 1], r.hi)
        last = {}
        for k, (a, b) in wide.items():
            n, inner = counts[k], slice(1, bins + 1)
            before, behind = n[0].cumsum(), n[1].sum() - n[1].cumsum()
            # a cut in bin i has before[i - 1] .. before[i] starts on its left and behind[i] .. behind[i - 1] ends on its right
            least, most = (before[:-2], behind[1:-1]), (before[1:-1], behind[:-2])
            filled = n[:, inner].sum(0) > 0
            if not filled.any():
                out[k] = None
                continue
            lower = np.stack([np.maximum(*least), least[0] + least[1]], 1)
            upper = np.stack([np.maximum(*most), most[0] + most[1]], 1)[filled]
            best = min(map(tuple, upper.tolist()))
            may = filled & ((lower[:, 0] < best[0]) | ((lower[:, 0] == best[0]) & (lower[:, 1] <= best[1])))
            i, j = np.flatnonzero(may)[[0, -1]]
            inside = int(n[:, 1 + i : 2 + j].sum())
            lo, hi = float(low[k][1 + i : 2 + j].min()), float(high[k][1 + i : 2 + j].max())
            now = (float(np.nextafter(lo, -np.inf)), float(np.nextafter(hi, np.inf)))
            last[k] = (*now, inside, lo == hi or inside <= task_rows or (i == 0 and j == bins - 1 and now[1] - now[0] >= b - a))
        ready = {k: v for k, v in last.items() if v[3]}
        if ready:
            table = F.broadcast(spark.createDataFrame([(r, axis, v[0], v[1]) for (r, axis), v in ready.items()], "rid int, axis string, a double, b double"))
            spot = F.when(F.col("v") <= F.col("a"), F.col("a")).when(F.col("v") >= F.col("b"), F.col("b")).otherwise(F.col("v"))
            values: dict[tuple[int, str], list] = {k: [] for k in ready}
            for r in each.join(table, ["rid", "axis"]).groupBy("rid", "axis", spot.alias("v")).agg(F.sum(1 - F.col("end")).alias("starts"), F.sum("end").alias("ends")).collect():  # distinct values of narrow ranges
                values[r.rid, r.axis].append((r.v, r.starts, r.ends))
            for k, rows in values.items():
                a, b = ranges[k]
                v, starts, stops = (np.array(c) for c in zip(*sorted(rows), strict=True))
                left, right = starts.cumsum() - starts, stops.sum() - stops.cumsum()
                ok = np.flatnonzero((v > max(a, ready[k][0])) & (v < min(b, ready[k][1])))
                worst, both = np.maximum(left, right), left + right
                i = min(ok, key=lambda i: (worst[i], both[i], abs(v[i] - (a + b) / 2), v[i]), default=None)
                out[k] = None if i is None else (int(worst[i]), int(both[i]), float(v[i]))
        wide = {k: (v[0], v[1]) for k, v in last.items() if not v[3]}
    return out


def _half(poly: Column, axis: str, at: Column, below: bool) -> Column:
    """Part of a polygon on one side of an axis-parallel line."""
    turned = F.concat(F.slice(poly, 2, F.size(poly)), F.slice(poly, 1, 1))
    inside = lambda v: (v[axis] <= at) if below else (v[axis] >= at)

    def edge(a: Column, b: Column) -> Column:
        t = (at - a[axis]) / (b[axis] - a[axis])
        x = F.lit(0.0) + at if axis == "x" else a["x"] + t * (b["x"] - a["x"])
        y = F.lit(0.0) + at if axis == "y" else a["y"] + t * (b["y"] - a["y"])
        cross = F.struct(x.alias("x"), y.alias("y"))
        none = F.slice(F.array(a), 1, 0)
        return F.concat(F.when(inside(a), F.array(a)).otherwise(none), F.when(inside(a) != inside(b), F.array(cross)).otherwise(none))

    return F.flatten(F.zip_with(poly, turned, edge))


def split_rows(held: DataFrame, cuts: dict[int, tuple[str, float, int, int]]) -> DataFrame:
    """(rid, site_id, poly, extents) and rid -> (axis, at, low child, high child):
    rows of cut regions go to the children their cell meets, cut to them; the rest
    stay. One map over the rows."""
    spark = held.sparkSession
    table = spark.createDataFrame([(r, *c) for r, c in cuts.items()], "rid int, axis string, at double, low int, high int")
    rows = held.join(F.broadcast(table), "rid", "left")  # a row for each region
    at, along_x = F.col("at"), F.col("axis") == "x"
    start, end = F.when(along_x, F.col("x_lo")).otherwise(F.col("y_lo")), F.when(along_x, F.col("x_hi")).otherwise(F.col("y_hi"))
    none = F.lit(None).cast("int")
    to = F.array(F.when(at.isNull(), F.col("rid")).when(start < at, F.col("low")).otherwise(none), F.when(end > at, F.col("high")).otherwise(none))
    crossing = (start < at) & (end > at)
    out = rows.withColumn("_crossing", F.coalesce(crossing, F.lit(False))).withColumn("_to", F.explode(F.filter(to, lambda v: v.isNotNull())))
    below = F.col("_to") == F.col("low")
    cut = F.when(along_x & below, _half(F.col("poly"), "x", at, True)).when(along_x, _half(F.col("poly"), "x", at, False)).when(below, _half(F.col("poly"), "y", at, True)).otherwise(_half(F.col("poly"), "y", at, False))
    out = out.withColumn("poly", F.when(F.col("_crossing"), cut).otherwise(F.col("poly"))).where(F.size("poly") >= 3)
    return out.select(F.col("_to").alias("rid"), "site_id", "poly", *extents())


def _start(cells: DataFrame) -> DataFrame:
    return cells.select(F.lit(0).alias("rid"), "site_id", "poly", "x_lo", "x_hi", "y_lo", "y_hi")


def _sizes(held: DataFrame) -> dict[int, int]:
    return {r[0]: r[1] for r in held.groupBy("rid").count().collect()}  # a row for each region


def _in_tasks(held: DataFrame, run: Callable[[int, tasks.Held], tuple[list[tuple[int, np.ndarray]], object]], name: str) -> tuple[DataFrame, dict[int, object], DataFrame]:
    """Whole regions in a task each: run gives the sites of a region's parts and what
    the driver needs to know -> (rid, part, site_id), rid -> that, and the settled table."""

    def each(table: pa.Table) -> pa.Table:
        rid = table.column("rid")[0].as_py()
        parts, notes = run(rid, tasks.Held.of(table))
        part = np.repeat([p for p, _ in parts], [len(v) for _, v in parts]).astype(np.int32)
        n = len(part)
        return pa.table({"rid": pa.array(np.full(n + 1, rid), pa.int32()), "part": pa.array(np.r_[part, -1], pa.int32()), "site_id": pa.array(np.concatenate([*[v for _, v in parts], [-1]]), pa.int64()), "notes": pa.concat_arrays([pa.nulls(n, pa.string()), pa.array([json.dumps(notes)])])})

    made = settle(held.select("rid", "site_id", "poly").groupBy("rid").applyInArrow(each, "rid int, part int, site_id long, notes string"), name)
    notes = {r.rid: json.loads(r.notes) for r in made.where("notes is not null").select("rid", "notes").collect()}  # a row for each region
    return made.where("notes is null").select("rid", "part", "site_id"), notes, made


def local_cut(cells: DataFrame, domain: Domain, k: int, batched: bool = True, task_rows: int = 500_000) -> Partition:
    """Cut the region with the most cells by a segment inside it, k - 1 times.

    The best cut of a region depends on its own cells alone, so batched mode cuts
    many regions ahead and then replays the greedy order on sizes, with the same
    result as one cut at a time: a region of up to task_rows cells is cut to its end
    in one task, larger ones all at once in a round."""
    held = _start(cells)
    rects, sizes, kids, frozen = {0: domain.box}, {0: cells.count()}, {}, set()
    ended: dict[int, dict[int, int]] = {}  # regions that a task has cut to the end, and numbers of its parts
    pieces: list[DataFrame] = []
    spent: list[DataFrame] = []
    settled: DataFrame | None = None
    number, rounds = 1, 0

    def cut(r: int, axis: str, at: float) -> None:
        nonlocal number
        kids[r] = (number, number + 1)
        rects[number], rects[number + 1] = children(rects[r], axis, at)
        number += 2

    while True:
        leaves, heap, need = [0], [(-sizes[0], 0)], []
        while len(leaves) < k and heap:
            _, r = heapq.heappop(heap)
            if r in frozen:
                continue
            if r not in kids:
                need.append(r)
                break
            leaves.remove(r)
            for c in kids[r]:
                leaves.append(c)
                heapq.heappush(heap, (-sizes[c], c))
        if not need:
            break
        if batched:  # the largest leaves are next in the greedy order, whatever their cuts
            ahead = sorted((r for r in leaves if r not in kids and r not in frozen), key=lambda r: (-sizes[r], r))
            need = ahead[: max(1, k - len(leaves))]
        rounds += 1
        small = [r for r in need if sizes[r] <= task_rows] if batched else []
        if small:
            boxes, most = {r: rects[r] for r in small}, k - len(leaves) + 1

            def run(rid: int, of: tasks.Held, boxes=boxes, most=most) -> tuple[list, list]:
                done, parts = tasks.greedy(of, boxes[rid], most)
                return [(p, np.unique(v.site)) for p, v in parts.items()], done

            rows, notes, made = _in_tasks(held.where(F.col("rid").isin(small)), run, "parts")
            pieces.append(rows)
            spent.append(made)
            for r in small:
                names = ended[r] = {0: r}
                for p, axis, at, low, high in notes.get(r, ()):
                    last = len(names)
                    cut(names[p], axis, at)
                    for c, size in zip(kids[names[p]], (low, high), strict=True):
                        names[last], sizes[c] = c, size
                        last += 1
                frozen |= set(names.values()) - set(kids)
        large = [r for r in need if r not in ended]
        found = score_cuts(held, {r: rects[r] for r in large}, sizes, task_rows) if large else {}
        cuts = {}
        for r in large:
            if not found.get(r):
                frozen.add(r)
                continue
            cut(r, *found[r])
            cuts[r] = (*found[r], *kids[r])
        if cuts:
            before, settled = settled, settle(split_rows(held.where(~F.col("rid").isin(list(ended))) if ended else held, cuts), "leaves")
            held = settled
            if before is not None:
                drop(before)
            fresh = _sizes(held)
            for r in cuts:
                for c in kids[r]:
                    sizes[c] = fresh.get(c, 0)
    order = sorted(leaves)
    below = {}  # cuts ahead that the order does not use fold back
    for i, r in enumerate(order):
        todo = [r]
        while todo:
            c = todo.pop()
            below[c] = i
            todo += kids.get(c, ())
    spark = cells.sparkSession
    names = spark.createDataFrame([(r, p, below[c]) for r, parts in ended.items() for p, c in parts.items() if c in below] + [(c, 0, i) for c, i in below.items() if c not in ended], "rid int, part int, new int")
    rest = held.where(~F.col("rid").isin(list(ended))) if ended else held
    rows = reduce(DataFrame.unionByName, pieces, rest.select("rid", F.lit(0).alias("part"), "site_id") if not ended or settled is not None else pieces.pop())
    member = settle(rows.join(F.broadcast(names), ["rid", "part"]).select(F.col("new").alias("rid"), "site_id").distinct(), "membership")
    drop(*spent, *([settled] if settled is not None else []))
    return Partition(_regions(spark, [rects[r] for r in order]), member, len(order), len(order) - 1, rounds, [rects[r] for r in order])


def spanning_cut(cells: DataFrame, domain: Domain, k: int, merge: bool = True, task_rows: int = 500_000) -> Partition:
    """Cut by lines through the whole space, each the best one for the region with
    the most cells, until there are k regions; then merge neighbours back to k
    without a larger largest region. Up to task_rows cells are cut and merged in one
    task; beyond, a line reads and writes the rows of the regions it crosses only, and
    the others stay in the files they are in."""
    spark = cells.sparkSession
    rects, number, lines, frozen = {0: domain.box}, 1, 0, set()
    sizes = {0: cells.count()}
    if sizes[0] <= task_rows:
        return _grid_in_task(cells, domain, k, merge)
    pieces: list[tuple[DataFrame, set[int]]] = [(settle(_start(cells), "grid"), {0})]  # rows, and the regions they still stand for

    def rows_of(wanted: set[int]) -> DataFrame:
        some = [rows.where(F.col("rid").isin(sorted(live & wanted))) for rows, live in pieces if live & wanted]
        return reduce(DataFrame.unionByName, some)

    while len(rects) < k:
        free = [r for r in rects if r not in frozen]
        if not free:
            break
        worst = max(free, key=lambda r: (sizes[r], -r))
        found = score_cuts(rows_of({worst}), {worst: rects[worst]}, sizes, task_rows).get(worst)
        if not found:
            frozen.add(worst)
            continue
        axis, at = found
        cuts = {}
        for r in sorted(rects):
            lo, hi = rects[r][:2] if axis == "x" else rects[r][2:]
            if lo < at < hi:
                cuts[r] = (axis, at, number, number + 1)
                number += 2
        for r, (_, _, a, b) in cuts.items():
            rects[a], rects[b] = children(rects.pop(r), axis, at)
        changed = settle(split_rows(rows_of(set(cuts)), cuts), "grid")
        made = {c for cut in cuts.values() for c in cut[2:]}
        drop(*[rows for rows, live in pieces if not live - set(cuts)])
        pieces = [(rows, live - set(cuts)) for rows, live in pieces if live - set(cuts)] + [(changed, made)]
        sizes |= dict.fromkeys(made, 0) | _sizes(changed)
        lines += 1
    member = settle(rows_of(set(rects)).select("rid", "site_id"), "membership")
    drop(*[rows for rows, _ in pieces])
    if merge and len(rects) > k:
        member, rects = merge_regions(member, rects, k)
    order = sorted(rects)
    names = spark.createDataFrame([(r, i) for i, r in enumerate(order)], "rid int, new int")
    return Partition(_regions(spark, [rects[r] for r in order]), settle(member.join(F.broadcast(names), "rid").select(F.col("new").alias("rid"), "site_id"), "membership"), len(order), lines, lines, [rects[r] for r in order])


def _grid_in_task(cells: DataFrame, domain: Domain, k: int, merge: bool) -> Partition:
    box = domain.box

    def run(rid: int, of: tasks.Held) -> tuple[list, tuple]:
        rects, sites, lines = tasks.grid(of, box, k, merge)
        return list(enumerate(sites)), (rects, lines)

    rows, notes, _ = _in_tasks(_start(cells), run, "membership")
    rects, lines = notes.get(0, ([box], 0))
    rects = [tuple(z) for z in rects]
    return Partition(_regions(cells.sparkSession, rects), rows.select(F.col("part").alias("rid"), "site_id"), len(rects), lines, lines, rects)


def merge_regions(member: DataFrame, rects: dict[int, tuple], k: int) -> tuple[DataFrame, dict[int, tuple]]:
    """Join neighbours whose union is a rectangle, smallest unions first, while there
    are more than k and the largest size stays. A round counts all unions by one
    self-join on sites over neighbouring regions, and rounds grow with the logarithm
    of the merges."""
    spark = member.sparkSession
    owned = lambda owner: member.join(F.broadcast(spark.createDataFrame(list(owner.items()), "rid int, o int")), "rid").select(F.col("o").alias("rid"), "site_id").distinct()

    def count(owner: dict[int, int], pairs: dict) -> tuple[dict, dict]:
        now = settle(owned(owner), "merged")
        table = F.broadcast(spark.createDataFrame(list(pairs), "a int, b int"))  # at most two a region
        shared = {(r[0], r[1]): r[2] for r in now.join(table, now.rid == table.a).select("a", "b", "site_id").join(now.select(F.col("rid").alias("b"), "site_id"), ["b", "site_id"]).groupBy("a", "b").count().collect()}
        sizes = _sizes(now)
        drop(now)
        return sizes, shared

    owner, rects = tasks.merged(rects, k, count)
    return owned(owner), rects


def assign(cells: DataFrame, regions: DataFrame, domain: Domain, bins: int = 64, eps: float = 0.0) -> DataFrame:
    """(rid, site_id) for any rectangles: bins make an equi-join, then the exact
    test; eps below zero lets touching cells in."""
    wx, wy = (domain.x_hi - domain.x_lo) / bins, (domain.y_hi - domain.y_lo) / bins
    at = lambda c, lo, w: F.greatest(F.lit(0), F.least(F.lit(bins - 1), F.floor((F.col(c) - lo) / w).cast("int")))
    spread = lambda d: d.withColumn("_i", F.explode(F.sequence(at("x_lo", domain.x_lo, wx), at("x_hi", domain.x_lo, wx)))).withColumn("_j", F.explode(F.sequence(at("y_lo", domain.y_lo, wy), at("y_hi", domain.y_lo, wy))))
    r = spread(regions).select("_i", "_j", "rid", *[F.col(c).alias(f"r{c}") for c in ("x_lo", "x_hi", "y_lo", "y_hi")])
    c = spread(cells.select("site_id", "poly", "x_lo", "x_hi", "y_lo", "y_hi"))
    near = c.join(r, ["_i", "_j"]).where("x_lo < rx_hi and rx_lo < x_hi and y_lo < ry_hi and ry_lo < y_hi" if eps >= 0 else "x_lo <= rx_hi and rx_lo <= x_hi and y_lo <= ry_hi and ry_lo <= y_hi")
    return near.where(meets(F.col("poly"), F.col("rx_lo"), F.col("rx_hi"), F.col("ry_lo"), F.col("ry_hi"), eps)).select("rid", "site_id").distinct()
