"""Nearest-segment search over the segments of one path in one block, indexed only where probed.

The tree starts as one node. A search goes to the node nearest to the site; if it holds more
than ``beta`` segments it is split into quarters, and only then are its segments dealt out.
Other nodes are looked at while they are nearer than the best segment so far; they are split
only if they hold more than ``beta`` segments and were not made by the same search.
"""

from __future__ import annotations

import heapq

import numpy as np

from detour.functions.geom_np import box_gap, distances, hits_box

MAX_DEPTH = 20


class _Node:
    __slots__ = ("x0", "y0", "side", "rows", "kids", "born", "depth")

    def __init__(self, x0: float, y0: float, side: float, rows: np.ndarray, born: int, depth: int):
        self.x0, self.y0, self.side, self.rows, self.kids, self.born, self.depth = x0, y0, side, rows, None, born, depth

    def gap(self, px: float, py: float) -> float:
        return float(box_gap(self.x0, self.y0, self.x0 + self.side, self.y0 + self.side, px, py, px, py))


class LazyTree:
    """segments: (n, 4). Segments are kept whole; those outside the square widen it."""

    def __init__(self, segments: np.ndarray, beta: int = 16, eager: bool = False, eager_base: bool = False):
        self.seg, self.beta, self.eager_base = segments, beta, eager_base
        lo = np.minimum(segments[:, :2], segments[:, 2:]).min(0)
        hi = np.maximum(segments[:, :2], segments[:, 2:]).max(0)
        self.root = _Node(float(lo[0]), float(lo[1]), float(max((hi - lo).max(), 1e-9)), np.arange(len(segments)), 0, 0)
        self.search = 0
        self.nodes, self.splits, self.tests = 1, 0, 0
        if eager:
            todo = [self.root]
            while todo:
                node = todo.pop()
                if len(node.rows) > beta and self._split(node):
                    todo += node.kids

    def _split(self, node: _Node) -> bool:
        if node.depth >= MAX_DEPTH:
            return False
        half = node.side / 2
        kids = []
        for ox, oy in ((0, 0), (half, 0), (0, half), (half, half)):
            rows = node.rows[hits_box(self.seg[node.rows], node.x0 + ox, node.y0 + oy, half)]
            if len(rows):
                kids.append(_Node(node.x0 + ox, node.y0 + oy, half, rows, self.search, node.depth + 1))
        # rounding must not lose a segment, and a split that separates nothing isn't one
        if sum(len(k.rows) for k in kids) >= 4 * len(node.rows) or len(np.unique(np.concatenate([k.rows for k in kids]))) < len(node.rows):
            return False
        node.kids = kids
        self.nodes += len(kids)
        self.splits += 1
        return True

    def nearest(self, px: float, py: float, best: float = np.inf) -> float:
        """Distance to the nearest segment, or ``best`` if none is nearer."""
        self.search += 1
        heap = [(self.root.gap(px, py), 0, self.root)]
        n, at_base = 1, True
        while heap:
            gap, _, node = heapq.heappop(heap)
            if gap >= best:
                break
            if node.kids is None and len(node.rows) > self.beta:
                if at_base or node.born != self.search:
                    self._split(node)
                    at_base = self.eager_base
            if node.kids is not None:
                for kid in node.kids:
                    heapq.heappush(heap, (kid.gap(px, py), n, kid))
                    n += 1
                continue
            self.tests += len(node.rows)
            best = min(best, float(distances(np.array([px]), np.array([py]), self.seg[node.rows]).min()))
            at_base = False
        return best
