"""A packed tree of boxes in arrays, its searches, and the sweep that joins two sets of boxes without one."""

from __future__ import annotations

import numpy as np

FANOUT = 16
#: Query points that descend together.
TOGETHER = 2048


class PackedTree:
    """A static tree over boxes in arrays: records in slab order, levels of boxes over FANOUT entries each."""

    def __init__(self, boxes: np.ndarray):
        n = len(boxes)
        slabs = max(1, int(np.ceil(np.sqrt(n / FANOUT))))
        x, y = boxes[:, 0] + boxes[:, 2], boxes[:, 1] + boxes[:, 3]
        slab = np.empty(n, np.int64)
        slab[np.argsort(x, kind="stable")] = np.arange(n) * slabs // max(1, n)
        self.order = np.lexsort((y, slab))
        self.levels = [boxes[self.order]]
        while len(self.levels[-1]) > FANOUT:
            below = self.levels[-1]
            cuts = np.arange(0, len(below), FANOUT)
            sides = [f.reduceat(below[:, i], cuts) for i, f in enumerate((np.minimum, np.minimum, np.maximum, np.maximum))]
            self.levels.append(np.column_stack(sides))

    def _children(self, level: int, nodes: np.ndarray) -> np.ndarray:
        kids = (nodes[:, None] * FANOUT + np.arange(FANOUT)).ravel()
        return kids[kids < len(self.levels[level - 1])]

    def search(self, box) -> np.ndarray:
        """Records whose boxes meet a box."""
        nodes = np.arange(len(self.levels[-1]))
        for level in range(len(self.levels) - 1, -1, -1):
            b = self.levels[level][nodes]
            nodes = nodes[(b[:, 0] <= box[2]) & (b[:, 2] >= box[0]) & (b[:, 1] <= box[3]) & (b[:, 3] >= box[1])]
            if level:
                nodes = self._children(level, nodes)
        return self.order[nodes]

    def nearest(self, x: float, y: float, k: int) -> np.ndarray:
        """The k records nearest to a point, and all others as near as the last."""
        return self.nearest_many(np.array([[x, y]], float), k)[1]

    def nearest_many(self, points: np.ndarray, k: int, within: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """For each point its k nearest records and all as near as the last, none farther than `within` (squared):
        numbers of points, in order, numbers of records, and squared distances."""
        parts = [
            self._descend(
                points[at : at + TOGETHER],
                k,
                None if within is None else within[at : at + TOGETHER],
            ) for at in range(0, len(points), TOGETHER)
        ]
        parts = [(q + i * TOGETHER, r, d) for i, (q, r, d) in enumerate(parts)]
        if not parts:
            return np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)
        return tuple(np.concatenate(x) for x in zip(*parts))

    def _descend(self, points: np.ndarray, k: int, within: np.ndarray | None) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """All points go down level by level. Nodes in the order of their farthest corners hold k records up to some
        corner; nodes that begin beyond it are dropped."""
        top = len(self.levels[-1])
        q, nodes = np.repeat(np.arange(len(points)), top), np.tile(np.arange(top), len(points))
        for level in range(len(self.levels) - 1, -1, -1):
            b, p = self.levels[level][nodes], points[q]
            near = np.maximum(np.maximum(b[:, 0] - p[:, 0], p[:, 0] - b[:, 2]), 0) ** 2 + np.maximum(np.maximum(b[:, 1] - p[:, 1], p[:, 1] - b[:, 3]), 0) ** 2
            far = near if level == 0 else np.maximum(abs(p[:, 0] - b[:, 0]), abs(p[:, 0] - b[:, 2])) ** 2 + np.maximum(abs(p[:, 1] - b[:, 1]), abs(p[:, 1] - b[:, 3])) ** 2
            size = np.minimum(FANOUT**level, len(self.levels[0]) - nodes * FANOUT**level)
            order = np.lexsort((far, q))
            held = np.cumsum(size[order])
            own = q[order]
            before = np.r_[0, held][np.searchsorted(own, own, "left")]
            enough = np.flatnonzero(held - before >= k)
            limit = np.full(len(points), np.inf)
            first = enough[np.r_[True, own[enough][1:] != own[enough][:-1]]] if len(enough) else enough
            limit[own[first]] = far[order[first]]
            if within is not None:
                limit = np.minimum(limit, within)
            keep = near <= limit[q]
            q, nodes, near = q[keep], nodes[keep], near[keep]
            if level:
                kids = (nodes[:, None] * FANOUT + np.arange(FANOUT)).ravel()
                q = np.repeat(q, FANOUT)
                real = kids < len(self.levels[level - 1])
                q, nodes = q[real], kids[real]
        return q, self.order[nodes], near

    def join(self, other: PackedTree) -> tuple[np.ndarray, np.ndarray]:
        """Pairs of records that meet: both trees are descended together."""
        i, j = len(self.levels) - 1, len(other.levels) - 1
        a, b = (v.ravel() for v in np.meshgrid(np.arange(len(self.levels[i])), np.arange(len(other.levels[j])), indexing="ij"))
        while True:
            p, q = self.levels[i][a], other.levels[j][b]
            hit = (p[:, 0] <= q[:, 2]) & (p[:, 2] >= q[:, 0]) & (p[:, 1] <= q[:, 3]) & (p[:, 3] >= q[:, 1])
            a, b = a[hit], b[hit]
            if not i and not j:
                return self.order[a], other.order[b]
            if i >= j:
                a, b = self._spread(a, b, len(self.levels[i - 1]))
                i -= 1
            else:
                b, a = self._spread(b, a, len(other.levels[j - 1]))
                j -= 1

    @staticmethod
    def _spread(nodes: np.ndarray, partners: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
        kids = (nodes[:, None] * FANOUT + np.arange(FANOUT)).ravel()
        partners = np.repeat(partners, FANOUT)
        ok = kids < size
        return kids[ok], partners[ok]


def sweep(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of boxes that meet, by a line that moves along x: each box meets those that begin inside its width."""
    out_a, out_b = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    for first, second, flip in ((a, b, False), (b, a, True)):
        order = np.argsort(second[:, 0], kind="stable")
        starts = second[order, 0]
        low = np.searchsorted(starts, first[:, 0], "right" if flip else "left")
        high = np.searchsorted(starts, first[:, 2], "right")
        for at in range(0, len(first), 4096):
            counts = np.maximum(high[at : at + 4096] - low[at : at + 4096], 0)
            own = np.repeat(np.arange(at, at + len(counts)), counts)
            other = order[np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts) + np.repeat(low[at : at + 4096], counts)]
            ok = (first[own, 1] <= second[other, 3]) & (first[own, 3] >= second[other, 1])
            out_a.append(other[ok] if flip else own[ok])
            out_b.append(own[ok] if flip else other[ok])
    return np.concatenate(out_a), np.concatenate(out_b)
