"""Partitions of a bounded number of cells in one task, in numpy."""

from __future__ import annotations

import heapq
from collections.abc import Callable

import numpy as np
import pyarrow as pa


def best_cut(lo: np.ndarray, hi: np.ndarray, a: float, b: float, others: np.ndarray | None = None) -> tuple[int, int, float] | None:
    """Extents of a region's cells along one axis -> (larger side, both sides,
    position) of the best cut strictly between a and b. A cell goes left if it
    starts before the cut and right if it ends after it, so only ends of extents
    need a look, and sorting answers all of them at once. others: further positions to
    try, such as corners of cells in the strip of the region; they can do no better."""
    at = np.unique(np.concatenate([lo, hi] if others is None else [lo, hi, others]))
    at = at[(at > a) & (at < b)]
    if not len(at):
        return None
    left = np.searchsorted(np.sort(lo), at, side="left")
    right = len(hi) - np.searchsorted(np.sort(hi), at, side="right")
    worst, both = np.maximum(left, right), left + right
    i = np.lexsort((at, np.abs(at - (a + b) / 2), both, worst))[0]
    return int(worst[i]), int(both[i]), float(at[i])


def choose(found: dict[str, tuple | None]) -> tuple[str, float] | None:
    options = [(f[0], f[1], axis, f[2]) for axis, f in sorted(found.items()) if f]
    if not options:
        return None
    _, _, axis, at = min(options)
    return axis, at


def children(rect: tuple, axis: str, at: float) -> tuple[tuple, tuple]:
    x0, x1, y0, y1 = rect
    return ((x0, at, y0, y1), (at, x1, y0, y1)) if axis == "x" else ((x0, x1, y0, at), (x0, x1, at, y1))


class Held:
    """Sites with their convex polygons, all corners in one run, and extents."""

    def __init__(self, site: np.ndarray, size: np.ndarray, px: np.ndarray, py: np.ndarray) -> None:
        self.site, self.size, self.px, self.py = site, size, px, py
        self.start = np.cumsum(size) - size
        ends = lambda v: tuple(f.reduceat(v, self.start) if len(site) else np.empty(0) for f in (np.minimum, np.maximum))
        self.box = {"x": ends(px), "y": ends(py)}

    def __len__(self) -> int:
        return len(self.site)

    @staticmethod
    def of(table: pa.Table) -> Held:
        poly = table.column("poly").combine_chunks()
        corners = poly.flatten()
        px, py = (corners.field(c).to_numpy(zero_copy_only=False) for c in ("x", "y"))
        return Held(table.column("site_id").to_numpy(), np.diff(poly.offsets.to_numpy()).astype(np.int64), px, py)

    def take(self, rows: np.ndarray) -> Held:
        keep = np.repeat(rows, self.size)
        return Held(self.site[rows], self.size[rows], self.px[keep], self.py[keep])

    def best(self, rect: tuple) -> tuple[str, float] | None:
        return choose({axis: best_cut(*self.box[axis], *rect[2 * i : 2 * i + 2]) for i, axis in enumerate("xy")})

    def _half(self, axis: str, at: float, below: bool) -> tuple:
        """Parts of the polygons on one side of a line that crosses all of them."""
        v, w = (self.px, self.py) if axis == "x" else (self.py, self.px)
        turn = np.arange(1, len(v) + 1)
        turn[self.start + self.size - 1] = self.start
        inside = (v <= at) if below else (v >= at)
        cross = inside != inside[turn]
        t = np.where(cross, (at - v) / np.where(cross, v[turn] - v, 1), 0)
        keep = np.stack([inside, cross], 1).ravel()
        ov, ow = (np.stack(c, 1).ravel()[keep] for c in ((v, np.full(len(v), at)), (w, w + t * (w[turn] - w))))
        size = np.add.reduceat(inside.astype(np.int64) + cross, self.start) if len(self) else self.size
        return self.site, size, *((ov, ow) if axis == "x" else (ow, ov))

    def halves(self, axis: str, at: float) -> tuple[Held, Held]:
        """The cells that meet either side of a line, cut to it."""
        low, high = self.box[axis][0] < at, self.box[axis][1] > at
        crossing = self.take(low & high)
        out = []
        for below, one in ((True, low & ~high), (False, high & ~low)):
            whole, cut = self.take(one), crossing._half(axis, at, below)
            out.append(Held(*(np.concatenate(c) for c in zip((whole.site, whole.size, whole.px, whole.py), cut, strict=True))))
        return out[0], out[1]


def greedy(held: Held, rect: tuple, k: int) -> tuple[list[tuple], dict[int, Held]]:
    """Cut the part with the most cells until there are k -> cuts (part, axis, at,
    size of either side) in this order, whose sides are numbered 1, 2, .., and the
    parts that are left."""
    parts, rects, heap, cuts, number = {0: held}, {0: rect}, [(-len(held), 0)], [], 1
    while heap and len(parts) < k:
        _, r = heapq.heappop(heap)
        if not (found := parts[r].best(rects[r])):
            continue
        sides = parts.pop(r).halves(*found)
        cuts.append((r, *found, *map(len, sides)))
        for side, box in zip(sides, children(rects[r], *found), strict=True):
            parts[number], rects[number] = side, box
            heapq.heappush(heap, (-len(side), number))
            number += 1
    return cuts, parts


def lines(held: Held, rect: tuple, k: int) -> tuple[dict[int, Held], dict[int, tuple], int]:
    """Lines through the whole rectangle, each the best one for the part with the most
    cells -> parts, their rectangles, and the number of lines."""
    parts, rects, frozen, number, made = {0: held}, {0: rect}, set(), 1, 0
    while len(rects) < k and (free := [r for r in rects if r not in frozen]):
        worst = max(free, key=lambda r: (len(parts[r]), -r))
        if not (found := parts[worst].best(rects[worst])):
            frozen.add(worst)
            continue
        axis, at = found
        for r in sorted(rects):
            lo, hi = rects[r][:2] if axis == "x" else rects[r][2:]
            if lo < at < hi:
                parts[number], parts[number + 1] = parts.pop(r).halves(axis, at)
                rects[number], rects[number + 1] = children(rects.pop(r), axis, at)
                number += 2
        made += 1
    return parts, rects, made


def near(rects: dict[int, tuple]) -> dict[tuple[int, int], tuple]:
    """Pairs that share a whole side, with their unions."""
    by_low = {("x", z[0], z[2], z[3]): r for r, z in rects.items()} | {("y", z[2], z[0], z[1]): r for r, z in rects.items()}
    found = {}
    for a, z in rects.items():
        for key, whole in ((("x", z[1], z[2], z[3]), lambda o, z=z: (z[0], o[1], z[2], z[3])), (("y", z[3], z[0], z[1]), lambda o, z=z: (z[0], z[1], z[2], o[3]))):
            if (b := by_low.get(key)) is not None and b != a:
                found[min(a, b), max(a, b)] = whole(rects[b])
    return found


def merged(rects: dict[int, tuple], k: int, count: Callable[[dict[int, int], dict], tuple[dict, dict]]) -> tuple[dict[int, int], dict[int, tuple]]:
    """Join neighbours whose union is a rectangle, smallest unions first, while there
    are more than k and the largest size stays -> the owner of each part, and
    rectangles. count: owners and pairs -> sizes of parts, and numbers of sites that
    pairs share. A round makes as many unions as do not touch each other."""
    rects, owner, cap = dict(rects), {r: r for r in rects}, None
    while len(rects) > k and (pairs := near(rects)):
        sizes, shared = count(owner, pairs)
        cap = max(sizes.values(), default=0) if cap is None else cap
        used: set[int] = set()
        for size, a, b in sorted((sizes.get(a, 0) + sizes.get(b, 0) - shared.get((a, b), 0), a, b) for a, b in pairs):
            if size > cap or len(rects) == k:
                break
            if a in used or b in used:
                continue
            used |= {a, b}
            rects[a] = pairs[a, b]
            del rects[b]
            owner = {r: a if o == b else o for r, o in owner.items()}
        if not used:
            break
    return owner, rects


def grid(held: Held, rect: tuple, k: int, merge: bool) -> tuple[list[tuple], list[np.ndarray], int]:
    """The lines, and merges back to k -> rectangles in the order of their numbers,
    the sites of each, and the number of lines."""
    parts, rects, made = lines(held, rect, k)
    site = {r: np.unique(v.site) for r, v in parts.items()}
    if merge and len(rects) > k:
        now = {"owner": {r: r for r in rects}}

        def count(owner: dict[int, int], pairs: dict) -> tuple[dict, dict]:
            for r, o in owner.items():
                if (had := now["owner"][r]) != o and had in site:
                    site[o] = np.union1d(site[o], site.pop(had))
            now["owner"] = owner
            return {r: len(v) for r, v in site.items()}, {(a, b): len(np.intersect1d(site[a], site[b], True)) for a, b in pairs}

        owner, rects = merged(rects, k, count)
        count(owner, {})
    return [rects[r] for r in sorted(rects)], [site[r] for r in sorted(rects)], made
