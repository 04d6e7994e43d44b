"""Nearest records of many queries inside one element, on the client, in numpy."""

from __future__ import annotations

import numpy as np


class Near:
    """A balanced k-d tree over whole-number places: levels of bounding boxes, halved
    by count along the longer side, so skew and equal places cost nothing extra."""

    def __init__(self, x: np.ndarray, y: np.ndarray, ids: np.ndarray, per_leaf: int = 16) -> None:
        n = len(x)
        order, start = np.arange(n), np.array([0, n]) if n else np.array([0])
        self.levels: list[tuple[np.ndarray, np.ndarray]] = []  # boxes, and the first child of each node (-1 for leaves)
        while n:
            at = start[:-1]
            box = np.stack([f.reduceat(v[order], at) for v in (x, y) for f in (np.minimum, np.maximum)], 1).astype(float)
            size = np.diff(start)
            if size.max() <= per_leaf:
                self.levels.append((box, np.full(len(size), -1)))
                break
            self.levels.append((box, np.arange(len(size)) * 2))
            node = np.repeat(np.arange(len(size)), size)
            along_x = ((box[:, 1] - box[:, 0]) >= (box[:, 3] - box[:, 2]))[node]
            order = order[np.lexsort((np.where(along_x, x[order], y[order]), node))]
            cut = np.stack([at, at + size // 2], 1).ravel()
            start = np.r_[cut, n]
        self.x, self.y, self.ids, self.start = x[order], y[order], ids[order], start

    def nearest(self, qx: np.ndarray, qy: np.ndarray, block: int = 8192) -> tuple[np.ndarray, np.ndarray]:
        """(id, squared distance) for every query, ties to the smallest id; exact."""
        if not len(self.x):
            raise ValueError("an element without records")
        found = [self._block(qx[a : a + block], qy[a : a + block]) for a in range(0, len(qx), block)]
        return tuple(np.concatenate(c) for c in zip(*found, strict=True)) if found else (np.empty(0, np.int64),) * 2

    def closest(self, qx: np.ndarray, qy: np.ndarray, block: int = 8192) -> tuple[np.ndarray, np.ndarray]:
        """(row, squared distance) of a nearest place to every query, in floats."""
        rows, dist2 = np.zeros(len(qx), np.int64), np.zeros(len(qx))
        for a in range(0, len(qx), block):
            row, probe, rough, least = self._reached(qx[a : a + block], qy[a : a + block])
            hit = rough == least[probe]
            rows[a + probe[hit]], dist2[a : a + block] = row[hit], least
        return rows, dist2

    def _reached(self, fx: np.ndarray, fy: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """Records in leaves that may hold the nearest one: (row, query, squared
        distance in floats), and the least of these for every query."""
        probe, node, bound = np.arange(len(fx)), np.zeros(len(fx), np.int64), np.full(len(fx), np.inf)
        for box, kids in self.levels:
            b, px, py = box[node], fx[probe], fy[probe]
            near = np.maximum(np.maximum(b[:, 0] - px, px - b[:, 1]), 0) ** 2 + np.maximum(np.maximum(b[:, 2] - py, py - b[:, 3]), 0) ** 2
            far = np.maximum(np.abs(px - b[:, 0]), np.abs(px - b[:, 1])) ** 2 + np.maximum(np.abs(py - b[:, 2]), np.abs(py - b[:, 3])) ** 2
            np.minimum.at(bound, probe, far)
            live = near <= bound[probe] * (1 + 1e-9)
            probe, node = probe[live], node[live]
            if kids[0] >= 0:
                probe, node = np.repeat(probe, 2), (kids[node][:, None] + np.arange(2)).ravel()
        size = np.diff(self.start)[node]
        first = np.repeat(self.start[:-1][node], size)
        row = first + np.arange(len(first)) - np.repeat(np.cumsum(size) - size, size)
        probe = np.repeat(probe, size)
        rough = (self.x[row].astype(float) - fx[probe]) ** 2 + (self.y[row].astype(float) - fy[probe]) ** 2
        least = np.full(len(fx), np.inf)
        np.minimum.at(least, probe, rough)
        return row, probe, rough, least

    def _block(self, qx: np.ndarray, qy: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        row, probe, rough, least = self._reached(qx.astype(float), qy.astype(float))
        if least.max(initial=0) > 9.2e18:
            raise OverflowError("a squared distance passes 64 bits")
        close = rough <= least[probe] * (1 + 1e-9)
        row, probe = row[close], probe[close]
        d2 = (self.x[row] - qx[probe]) ** 2 + (self.y[row] - qy[probe]) ** 2
        best = np.full(len(qx), np.iinfo(np.int64).max)
        np.minimum.at(best, probe, d2)
        tie = d2 == best[probe]
        ids = np.full(len(qx), np.iinfo(np.int64).max)
        np.minimum.at(ids, probe[tie], self.ids[row[tie]])
        return ids, best


def nearest(x: np.ndarray, y: np.ndarray, ids: np.ndarray, qx: np.ndarray, qy: np.ndarray, few: int = 100) -> tuple[np.ndarray, np.ndarray]:
    """The same; a few queries pass over the records without a tree."""
    if len(qx) > few:
        return Near(x, y, ids).nearest(qx, qy)
    out = []
    for a, b in zip(qx, qy, strict=True):
        rough = (x - float(a)) ** 2 + (y - float(b)) ** 2
        if (least := rough.min()) > 9.2e18:
            raise OverflowError("a squared distance passes 64 bits")
        row = np.flatnonzero(rough <= least * (1 + 1e-9))
        d2 = (x[row] - a) ** 2 + (y[row] - b) ** 2
        out.append((ids[row[d2 == d2.min()]].min(), d2.min()))
    return tuple(np.array(c, np.int64) for c in zip(*out, strict=True)) if out else (np.empty(0, np.int64),) * 2
