"""The divide-and-prune search of one query over arrays; the kernel of the Spark plans.

Space is a square root cell with four-way splits; cells are (level, ix, iy). Mapping goes down
from the root: a cell that enough paths cross and that holds more than one site is split, every
other one becomes a block, a q-block if it holds sites and an s-block if paths cross it. Then
q-blocks are searched, densest first. For the sites of a block:

* block rule: sum over paths of the block's distance to them; over the bound, the block goes;
* edge rule: with a < T paths in the block, sites deeper than bound / (T - a) go;
* nested rule: in place of block after block, ever smaller cells of sites, nearest first; a cell goes if the sum
  over paths of (distance to its centre - half its diagonal) is over the bound. A cell passes on
  only segments that can be the nearest of their path to some point of it. Paths are mapped only if a cell
  stays too large to be searched at once;
* rings: s-blocks in order of their gap to the block; after each, a path's distance is the nearest
  segment seen or at least r = depth + next gap; over the bound, the site goes; once every seen
  distance is at most r, or no block is left, the sum is exact. Where the root covers all paths, nothing lies beyond its
  own sides, so only a block's inner sides count for the depth (``inner``). With ``radius="point"`` every
  site has rings of its own, by the blocks' gaps to the site itself;
* box rule: a block is not read by sites that its segments' box can't serve, nor one of its paths (``path_box``) by
  sites that this path's box in the block can't.

All sites of a block go through the rings together, as arrays. The bound is the k-th best sum so far.
Any bound that comes from real sites is valid, so tasks may hold different ones.
"""

from __future__ import annotations

import functools
import heapq
from dataclasses import dataclass, field

import numpy as np

from detour.functions.geom_np import box_gap, distances, hits_box, segment_box_gap
from detour.operators.lazytree import LazyTree

SLACK = 1 + 1e-12
ALL_RULES = frozenset({"edge", "bound", "block", "box", "path_box", "inner", "nest"})
LEAF = 4
#: Site-segment pairs of a small cell up to which its sums are taken at once rather than ring by ring.
DIRECT = 100_000


@dataclass
class Query:
    """Segments of one query, sorted by path; path numbers are dense."""

    seg: np.ndarray
    path: np.ndarray
    weights: np.ndarray | None = None

    def __post_init__(self):
        if not len(self.seg):
            raise ValueError("a query needs at least one path")
        if not np.isfinite(self.seg).all():
            raise ValueError("coordinates must be finite")
        _, self.path = np.unique(self.path, return_inverse=True)
        order = np.argsort(self.path, kind="stable")
        self.seg, self.path = self.seg[order], self.path[order]
        self.n_paths = int(self.path[-1]) + 1
        self.first = np.searchsorted(self.path, np.arange(self.n_paths))
        self.w = np.ones(self.n_paths) if self.weights is None else np.asarray(self.weights, float)
        if not (np.isfinite(self.w).all() and (self.w >= 0).all()):
            raise ValueError("weights must be finite and not negative")

    def path_distances(self, px: np.ndarray, py: np.ndarray) -> np.ndarray:
        return np.minimum.reduceat(distances(px, py, self.seg), self.first, axis=1)


def weighted_query(seg: np.ndarray, path: np.ndarray, weight: np.ndarray | None = None) -> Query:
    """A query of segments that may carry their paths' weights."""
    if weight is None:
        return Query(seg, path)
    _, dense = np.unique(path, return_inverse=True)
    w = np.full(int(dense.max(initial=-1)) + 1, -np.inf)
    np.maximum.at(w, dense, weight.astype(float))
    return Query(seg, path, w)


def total(d: np.ndarray, w: np.ndarray, how: str) -> np.ndarray:
    """Sums, or the largest, of weighted path distances along the last axis."""
    if how not in ("sum", "max"):
        raise ValueError(f"unknown how {how!r}")
    return (d * w).sum(-1) if how == "sum" else (d * w).max(-1)


def square_low(query: Query, x0: float, y0: float, side: float, how: str = "sum") -> float:
    """A bound below the sum of any point of a square, from distances to its centre."""
    d = distances(np.array([x0 + side / 2]), np.array([y0 + side / 2]), query.seg)[0]
    near = np.minimum.reduceat(d, query.first) - side * np.sqrt(0.5)
    return float(total(np.maximum(near, 0.0), query.w, how))


@dataclass
class Blocks:
    """Blocks of one query: squares, site counts, path counts, and their segments."""

    level: np.ndarray
    ix: np.ndarray
    iy: np.ndarray
    x0: np.ndarray
    y0: np.ndarray
    side: np.ndarray
    n_sites: np.ndarray
    n_paths: np.ndarray
    rows: list[np.ndarray] = field(default_factory=list)

    @property
    def q(self) -> np.ndarray:
        return np.flatnonzero(self.n_sites > 0)

    @property
    def s(self) -> np.ndarray:
        return np.flatnonzero(self.n_paths > 0)


class Pyramid:
    """Site counts of cells per level: {level: {(ix, iy): n}} behind sorted arrays."""

    def __init__(self, root: tuple[float, float, float], levels: dict[int, tuple[np.ndarray, np.ndarray]]):
        self.root, self.levels = root, levels
        self.max_level = max(levels, default=0)

    @staticmethod
    def of_sites(px: np.ndarray, py: np.ndarray, root: tuple[float, float, float], max_level: int) -> "Pyramid":
        n = 1 << max_level
        ix = np.clip(((px - root[0]) / root[2] * n).astype(np.int64), 0, n - 1)
        iy = np.clip(((py - root[1]) / root[2] * n).astype(np.int64), 0, n - 1)
        levels = {}
        for level in range(max_level, -1, -1):
            key, count = np.unique((ix << 32) | iy, return_counts=True)
            levels[level] = (key, count)
            ix, iy = ix >> 1, iy >> 1
        return Pyramid(root, levels)

    def count(self, level: int, ix: int, iy: int) -> int:
        """Sites in a cell; cells over the root (negative levels) hold what the root's corner holds."""
        if level < 0:
            return self.count(0, 0, 0) if (ix, iy) == (0, 0) else 0
        key, n = self.levels[level]
        k = (ix << 32) | iy
        at = int(np.searchsorted(key, k))
        return int(n[at]) if at < len(key) and key[at] == k else 0


def grown_root(root: tuple[float, float, float], seg: np.ndarray) -> tuple[tuple[float, float, float], int, tuple[int, int]]:
    """The root doubled until it covers all segments: (square, doublings, stored root's cell in it)."""
    x0, y0, side = root
    lo = np.minimum(seg[:, :2], seg[:, 2:]).min(0)
    hi = np.maximum(seg[:, :2], seg[:, 2:]).max(0)
    ups, cx, cy = 0, 0, 0
    while lo[0] < x0 or lo[1] < y0 or hi[0] > x0 + side or hi[1] > y0 + side:
        if lo[0] < x0:
            x0, cx = x0 - side, cx + (1 << ups)
        if lo[1] < y0:
            y0, cy = y0 - side, cy + (1 << ups)
        side *= 2
        ups += 1
        if ups > 60:
            raise ValueError("paths lie too far from the sites")
    return (x0, y0, side), ups, (cx, cy)


def map_paths(query: Query, pyramid: Pyramid, alpha: float | None = None, rule: str = "at_least", root: str = "grow") -> Blocks:
    """Blocks of a query by top-down mapping.

    rule ``at_least`` splits cells with alpha paths or more, ``more_than`` those with more; never
    below two paths. root ``grow`` doubles the sites' square until it covers the paths; ``sites``
    keeps it and makes one outside block of what lies beyond."""
    alpha = query.n_paths / 2 if alpha is None else alpha
    need = max(2, int(np.ceil(alpha)) if rule == "at_least" else int(np.floor(alpha)) + 1)
    ups, cell0, square = 0, (0, 0), pyramid.root
    if root == "grow":
        square, ups, cell0 = grown_root(pyramid.root, query.seg)
    out: list[tuple] = []
    todo = [(0, 0, 0, np.flatnonzero(hits_box(query.seg, *square)))]
    while todo:
        level, ix, iy, rows = todo.pop()
        side = square[2] / (1 << level)
        x0, y0 = square[0] + ix * side, square[1] + iy * side
        own = level - ups
        if own < 0:
            inside = (cell0[0] >> -own, cell0[1] >> -own) == (ix, iy)
            sites = pyramid.count(0, 0, 0) if inside else 0
        else:
            jx, jy = ix - (cell0[0] << own), iy - (cell0[1] << own)
            sites = pyramid.count(own, jx, jy) if 0 <= jx < (1 << own) and 0 <= jy < (1 << own) else 0
        paths = len(np.unique(query.path[rows]))
        if paths >= need and sites > 1 and own < pyramid.max_level:
            half = side / 2
            for ox in (0, 1):
                for oy in (0, 1):
                    inside = rows[hits_box(query.seg[rows], x0 + ox * half, y0 + oy * half, half)]
                    todo.append((level + 1, 2 * ix + ox, 2 * iy + oy, inside))
        elif sites or paths:
            out.append((own, ix, iy, x0, y0, side, sites, paths, rows))
    if root == "sites":
        x, y, side = square
        beyond = np.flatnonzero((query.seg[:, [0, 2]] < x).any(1) | (query.seg[:, [0, 2]] > x + side).any(1) | (query.seg[:, [1, 3]] < y).any(1) | (query.seg[:, [1, 3]] > y + side).any(1))
        if len(beyond):
            out.append((-1, -1, -1, np.nan, np.nan, np.nan, 0, len(np.unique(query.path[beyond])), beyond))
    cols = [np.array(c) for c in list(zip(*out))[:8]]
    return Blocks(*cols, rows=[o[8] for o in out])


class Search:
    """Searches sites against one query's blocks; call ``block`` per q-block, or ``run``.

    blocks may be a function that maps the paths; it is called when blocks are first needed."""

    COUNTERS = ("segment_tests", "block_reads", "dropped_edge", "dropped_bound", "dropped_block", "dropped_nest", "full", "tree_nodes", "tree_splits", "q_blocks", "sites")

    def __init__(
        self, query: Query, blocks, root: tuple[float, float, float], k: int = 1, rules=ALL_RULES, tree: str = "auto", beta: int = 16,
        radius: str = "next", order: str = "dense", bound: float = np.inf, how: str = "sum", eager_base: bool = False,
    ):
        for name, value, known in (("tree", tree, ("auto", "lazy", "eager", "none")), ("radius", radius, ("next", "read", "point")), ("order", order, ("dense", "sparse")), ("how", how, ("sum", "max"))):
            if value not in known:
                raise ValueError(f"unknown {name} {value!r}")
        if set(rules) - ALL_RULES:
            raise ValueError(f"unknown rules {sorted(set(rules) - ALL_RULES)}")
        self.query, self.root, self.k = query, root, k
        self.rules, self.tree, self.beta, self.radius, self.order, self.how, self.eager_base = frozenset(rules), tree, beta, radius, order, how, eager_base
        self.best: list[tuple[float, int, float, float]] = []
        self.seeded = bound
        self.cost = dict.fromkeys(self.COUNTERS, 0)
        self.trees: dict[tuple[int, int], LazyTree] = {}
        self.path_boxes: dict[int, np.ndarray] = {}
        self._lows: dict[int, float] = {}
        self._reads: dict[int, tuple] = {}
        self._map = blocks

    @functools.cached_property
    def blocks(self) -> Blocks:
        return self._map() if callable(self._map) else self._map

    @functools.cached_property
    def s(self) -> np.ndarray:
        return self.blocks.s

    @functools.cached_property
    def boxes(self) -> np.ndarray:
        """Boxes of the s-blocks' segments, in the order of ``s``."""
        return np.array([self._box(self.blocks.rows[i]) for i in self.s])

    def _box(self, rows: np.ndarray) -> tuple:
        seg = self.query.seg[rows]
        return (*np.minimum(seg[:, :2], seg[:, 2:]).min(0), *np.maximum(seg[:, :2], seg[:, 2:]).max(0))

    @functools.cached_property
    def closed(self) -> bool:
        """Whether the root holds all segments."""
        return not np.isnan(self.blocks.x0).any()

    def depth(self, i: int, px: np.ndarray, py: np.ndarray) -> np.ndarray:
        """How deep sites lie in block i, from those of its sides that something can lie beyond."""
        b = self.blocks
        x0, y0, side = b.x0[i], b.y0[i], b.side[i]
        ways = [px - x0, x0 + side - px, py - y0, y0 + side - py]
        if "inner" in self.rules and self.closed:
            rx, ry, rs = self.root
            near = rs * 1e-12
            outer = (x0 - rx <= near, rx + rs - x0 - side <= near, y0 - ry <= near, ry + rs - y0 - side <= near)
            ways = [np.full(len(px), np.inf) if o else way for o, way in zip(outer, ways)]
        return np.maximum(0.0, np.minimum.reduce(ways))

    def edge_rule(self, i: int, depth: np.ndarray) -> np.ndarray:
        """Which sites may stay: paths away from block i are as far as the depth, so their weights times it bound the sum."""
        away = np.ones(self.query.n_paths, bool)
        away[self.query.path[self.blocks.rows[i]]] = False
        if "edge" not in self.rules or not (self.query.w[away] > 0).any():
            return np.ones(len(depth), bool)
        share = self.query.w[away].sum() if self.how == "sum" else self.query.w[away].max()
        keep = depth * share <= self.bound * SLACK
        self.cost["dropped_edge"] += int((~keep).sum())
        return keep

    @property
    def bound(self) -> float:
        mine = self.best[self.k - 1][0] if len(self.best) >= self.k else np.inf
        return min(mine, self.seeded)

    def visit_order(self) -> list[int]:
        b = self.blocks
        sign = -1 if self.order == "dense" else 1
        return sorted(b.q.tolist(), key=lambda i: (sign * b.n_paths[i], b.side[i], b.ix[i], b.iy[i]))

    def offer(self, ids: np.ndarray, px: np.ndarray, py: np.ndarray, ad: np.ndarray) -> None:
        self.best = sorted([*self.best, *zip(ad.tolist(), ids.tolist(), px.tolist(), py.tolist())])
        del self.best[self.k:]

    def gaps(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        """s-blocks in ring order about block i, and their gaps to it."""
        b = self.blocks
        x0, y0, s = b.x0[i], b.y0[i], b.side[i]
        j = self.s
        gap = box_gap(x0, y0, x0 + s, y0 + s, b.x0[j], b.y0[j], b.x0[j] + b.side[j], b.y0[j] + b.side[j])
        rx, ry, rs = self.root
        outside = min(x0 - rx, rx + rs - x0 - s, y0 - ry, ry + rs - y0 - s)
        gap = np.where(np.isnan(gap), max(0.0, outside), gap)
        gap[j == i] = -1.0  # the block itself comes first
        order = np.argsort(gap, kind="stable")
        return j[order], np.maximum(gap[order], 0.0)

    @functools.cached_property
    def _ring_cache(self) -> dict[int, tuple]:
        return {}

    def _gaps_of(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        if i not in self._ring_cache:
            self._ring_cache[i] = self.gaps(i)
        return self._ring_cache[i]

    def point_gaps(self, px: float, py: float) -> tuple[np.ndarray, np.ndarray]:
        """s-blocks in ring order about one site, and their gaps to it."""
        b, j = self.blocks, self.s
        gap = box_gap(px, py, px, py, b.x0[j], b.y0[j], b.x0[j] + b.side[j], b.y0[j] + b.side[j])
        rx, ry, rs = self.root
        gap = np.where(np.isnan(gap), max(0.0, min(px - rx, rx + rs - px, py - ry, ry + rs - py)), gap)
        order = np.argsort(gap, kind="stable")
        return j[order], gap[order]

    def block(self, i: int, ids: np.ndarray, px: np.ndarray, py: np.ndarray) -> None:
        """All sites of q-block i (any part of them) against the query."""
        cost = self.cost
        cost["q_blocks"] += 1
        cost["sites"] += len(ids)
        if "block" in self.rules and np.isfinite(self.bound) and self.block_low(i) > self.bound * SLACK:
            cost["dropped_block"] += len(ids)
            return
        depth = self.depth(i, px, py)
        keep = self.edge_rule(i, depth)
        ids, px, py, depth = ids[keep], px[keep], py[keep], depth[keep]
        if not len(ids):
            return
        self._ringed(i, ids, px, py, depth)

    def block_low(self, i: int) -> float:
        """The sum over paths of block i's distance to them, kept for later sites of the block."""
        if i not in self._lows:
            q, b = self.query, self.blocks
            x0, y0, side = b.x0[i], b.y0[i], b.side[i]
            d = distances(np.array([x0 + side / 2]), np.array([y0 + side / 2]), q.seg)[0]
            near = np.minimum.reduceat(d, q.first)
            # a square holds the circle of half its side about its centre, and lies in that of half its diagonal
            most = near - side / 2
            outside = most > -1e-9 * side
            reach = np.where(outside, np.maximum(most, 0.0) + side * np.sqrt(0.5), -np.inf) * (1 + 1e-9)
            may = np.flatnonzero(d <= np.repeat(reach, np.diff(np.append(q.first, len(q.seg)))))
            gap = np.zeros(q.n_paths)
            if len(may):
                first = np.flatnonzero(np.diff(q.path[may], prepend=-1))
                gap[q.path[may[first]]] = np.minimum.reduceat(segment_box_gap(q.seg[may], x0, y0, side), first)
            self._lows[i] = float(total(gap, q.w, self.how))
        return self._lows[i]

    def _ringed(self, i: int, ids, px, py, depth, only=None) -> None:
        """Sites of block i through its rings, or through rings of their own."""
        if self.radius == "point":
            for p in range(len(ids)):
                part = slice(p, p + 1)
                self._rings(*self.point_gaps(float(px[p]), float(py[p])), ids[part], px[part], py[part], np.zeros(1), only)
            return
        ring, gap = self._gaps_of(i)
        # a few at a time, so early sums tighten the bound for the rest
        step = 64
        for lo in range(0, len(ids), step):
            part = slice(lo, lo + step)
            self._rings(ring, gap, ids[part], px[part], py[part], depth[part], only)

    def _nest(self, ids, px, py) -> None:
        """Cells of all these sites, best bound first; small cells that stay are searched at once, or go
        through the rings of their sites' blocks if they have too many segments."""
        q, cost = self.query, self.cost
        cost["sites"] += len(ids)
        heap: list[tuple] = []
        made = 0

        def push(parts: list[np.ndarray], seg_rows: np.ndarray, paths: np.ndarray, first: np.ndarray) -> None:
            """Parts of a cell, all against the cell's segments."""
            nonlocal made
            box = np.array([(px[r].min(), px[r].max(), py[r].min(), py[r].max()) for r in parts])
            half = np.hypot(box[:, 1] - box[:, 0], box[:, 3] - box[:, 2]) / 2
            cx, cy = (box[:, 0] + box[:, 1]) / 2, (box[:, 2] + box[:, 3]) / 2
            d = distances(cx, cy, q.seg[seg_rows])
            cost["segment_tests"] += d.size
            near = np.minimum.reduceat(d, first, axis=1)
            low = total(np.maximum(near - half[:, None], 0.0), q.w, self.how)
            size = np.diff(np.append(first, len(paths)))
            for k, rows in enumerate(parts):
                if low[k] > self.bound * SLACK:
                    cost["dropped_nest"] += len(rows)
                    continue
                keep = d[k] <= np.repeat(near[k] + 2 * half[k], size)
                made += 1
                heapq.heappush(heap, (float(low[k]), made, rows, seg_rows[keep], cx[k], cy[k]))

        push([np.arange(len(ids))], np.arange(len(q.seg)), q.path, q.first)
        while heap:
            low, _, rows, seg_rows, cx, cy = heapq.heappop(heap)
            if low > self.bound * SLACK:
                cost["dropped_nest"] += len(rows) + sum(len(h[2]) for h in heap)
                return
            paths = q.path[seg_rows]
            first = np.flatnonzero(np.concatenate([[True], paths[1:] != paths[:-1]]))
            if len(rows) > LEAF:
                quarter = (px[rows] >= cx) * 2 + (py[rows] >= cy)
                parts = [p for p in (rows[quarter == k] for k in range(4)) if len(p)]
                if len(parts) > 1:
                    push(parts, seg_rows, paths, first)
                    continue
            if len(rows) * len(seg_rows) <= DIRECT:
                # the cell's segments hold the nearest of every path, so this is all rings at once
                d = np.minimum.reduceat(distances(px[rows], py[rows], q.seg[seg_rows]), first, axis=1)
                cost["segment_tests"] += len(rows) * len(seg_rows)
                cost["full"] += len(rows)
                self.offer(ids[rows], px[rows], py[rows], total(d, q.w, self.how))
                continue
            only = np.zeros(len(q.seg), bool)
            only[seg_rows] = True
            home = locate(self.blocks, px[rows], py[rows])
            for i in np.unique(home).tolist():
                mine = rows[home == i]
                cost["q_blocks"] += i not in self._ring_cache
                depth = self.depth(i, px[mine], py[mine])
                keep = self.edge_rule(i, depth)
                mine, depth = mine[keep], depth[keep]
                if len(mine):
                    self._ringed(i, ids[mine], px[mine], py[mine], depth, only)

    def _rings(self, ring, gap, ids, px, py, depth, only=None) -> None:
        q, cost = self.query, self.cost
        seen = np.full((len(ids), q.n_paths), np.inf)
        at = 0
        while len(ids):
            if at < len(ring):
                self._read(int(ring[at]), px, py, seen, only)
                cost["block_reads"] += 1
                at += 1
            if at >= len(ring):
                r = np.full(len(ids), np.inf)
            else:
                r = depth + (gap[at] if self.radius == "next" else gap[at - 1])
            low = total(np.minimum(seen, r[:, None]), q.w, self.how)
            dead = low > self.bound * SLACK if "bound" in self.rules or at >= len(ring) else np.zeros(len(ids), bool)
            exact = (seen <= r[:, None]).all(1) & ~dead
            if exact.any():
                cost["full"] += int(exact.sum())
                self.offer(ids[exact], px[exact], py[exact], total(seen[exact], q.w, self.how))
            cost["dropped_bound"] += int(dead.sum())
            live = ~(dead | exact)
            if not live.all():
                ids, px, py, depth, seen = ids[live], px[live], py[live], depth[live], seen[live]

    def _read(self, j: int, px, py, seen, only=None) -> None:
        """Lower ``seen`` by the segments of s-block j; ``only`` marks those that can be nearest here."""
        q, rows = self.query, self.blocks.rows[j]
        if only is not None and self.tree in ("auto", "none"):
            rows = rows[only[rows]]
            if not len(rows):
                return
            first, which, size, big, seg = self._groups(rows)
        else:
            # the same for all sites that read the block
            if j not in self._reads:
                self._reads[j] = self._groups(rows)
            first, which, size, big, seg = self._reads[j]
        keep = np.ones(len(px), bool)
        if "path_box" in self.rules and len(first) > 1:
            if only is None:
                if j not in self.path_boxes:
                    self.path_boxes[j] = self._path_boxes(rows, first)
                lo_hi = self.path_boxes[j]
            else:
                lo_hi = self._path_boxes(rows, first)
            far = box_gap(*(lo_hi[:, k] for k in range(4)), px[:, None], py[:, None], px[:, None], py[:, None])
            near = far < seen[:, which]
            keep, wanted = near.any(1), near.any(0)
            if not wanted.any():
                return
            if not wanted.all():
                pick = np.repeat(wanted, size)
                rows, seg, which, size, big = rows[pick], seg[pick], which[wanted], size[wanted], big[wanted]
                groups = np.flatnonzero(wanted)
                first = np.concatenate([[0], np.cumsum(size)[:-1]])
            else:
                groups = np.arange(len(which))
        else:
            groups = np.arange(len(which))
        if "box" in self.rules and "path_box" not in self.rules:
            lo_hi = self.boxes[int(np.searchsorted(self.s, j))]
            far = box_gap(lo_hi[0], lo_hi[1], lo_hi[2], lo_hi[3], px, py, px, py)
            keep = far < seen[:, which].max(1)
        if not keep.any():
            return
        if not big.any():
            self._nearer(seen, keep, which, px, py, seg, first)
        elif not big.all():
            starts = np.concatenate([[0], np.cumsum(size[~big])[:-1]])
            self._nearer(seen, keep, which[~big], px, py, seg[np.repeat(~big, size)], starts)
        for g in np.flatnonzero(big).tolist():
            # under ``only`` the groups differ from cell to cell, so their trees aren't kept
            name = j, int(groups[g])
            tree = self.trees.get(name) if only is None or self.tree not in ("auto", "none") else None
            if tree is None:
                tree = self.trees[name] = LazyTree(q.seg[rows[first[g]: first[g] + size[g]]], self.beta, self.tree == "eager", self.eager_base)
            before = tree.tests, tree.nodes, tree.splits
            for p in np.flatnonzero(keep).tolist():
                seen[p, which[g]] = tree.nearest(float(px[p]), float(py[p]), float(seen[p, which[g]]))
            for name, was, now in zip(("segment_tests", "tree_nodes", "tree_splits"), before, (tree.tests, tree.nodes, tree.splits)):
                self.cost[name] += now - was

    def _groups(self, rows: np.ndarray) -> tuple:
        """Where the paths of these segments begin, which they are, their sizes, whether each is for a tree, and the segments."""
        paths = self.query.path[rows]
        first = np.flatnonzero(np.concatenate([[True], paths[1:] != paths[:-1]]))
        size = np.diff(np.append(first, len(rows)))
        big = size > self.beta if self.tree in ("lazy", "eager") else size > 2048 if self.tree == "auto" else np.zeros(len(size), bool)
        return first, paths[first], size, big, self.query.seg[rows]

    def _nearer(self, seen, keep, which, px, py, seg, first) -> None:
        """Lower ``seen`` of the kept sites by these paths' segments."""
        if not keep.all():
            at = np.ix_(np.flatnonzero(keep), which)
            px, py = px[keep], py[keep]
        else:
            at = slice(None), which
        d = distances(px, py, seg)
        self.cost["segment_tests"] += d.size
        seen[at] = np.minimum(seen[at], np.minimum.reduceat(d, first, axis=1))

    def _path_boxes(self, rows: np.ndarray, first: np.ndarray) -> np.ndarray:
        """Boxes of each path's segments in a block."""
        seg = self.query.seg[rows]
        low, high = np.minimum(seg[:, :2], seg[:, 2:]), np.maximum(seg[:, :2], seg[:, 2:])
        return np.column_stack([np.minimum.reduceat(low, first), np.maximum.reduceat(high, first)])

    def run(self, ids: np.ndarray, px: np.ndarray, py: np.ndarray) -> list[tuple[float, int, float, float]]:
        """Search these sites, block by block in visiting order; (ad, site, x, y), best first."""
        if not len(ids):
            return self.best
        if "nest" in self.rules:
            self._nest(ids, px, py)
            return self.best
        home = locate(self.blocks, px, py)
        order = np.argsort(home, kind="stable")
        edge = np.searchsorted(home[order], np.arange(len(self.blocks.side) + 1))
        for i in self.visit_order():
            mine = order[edge[i]: edge[i + 1]]
            if len(mine):
                self.block(i, ids[mine], px[mine], py[mine])
        return self.best


def locate(blocks: Blocks, px: np.ndarray, py: np.ndarray) -> np.ndarray:
    """The q-block of each site (half-open squares; the root's far sides belong to its last cells)."""
    out = np.full(len(px), -1, np.int64)
    best = np.full(len(px), np.inf)
    for i in blocks.q.tolist():
        x0, y0, s = blocks.x0[i], blocks.y0[i], blocks.side[i]
        inside = (px >= x0) & (px < x0 + s) & (py >= y0) & (py < y0 + s)
        out[inside] = i
        lost = np.flatnonzero(out < 0)
        if len(lost):
            gap = box_gap(x0, y0, x0 + s, y0 + s, px[lost], py[lost], px[lost], py[lost])
            near = gap < best[lost]
            best[lost[near]] = gap[near]
    for p in np.flatnonzero(out < 0).tolist():
        gap = box_gap(blocks.x0[blocks.q], blocks.y0[blocks.q], blocks.x0[blocks.q] + blocks.side[blocks.q], blocks.y0[blocks.q] + blocks.side[blocks.q], px[p], py[p], px[p], py[p])
        out[p] = blocks.q[int(gap.argmin())]
    return out


def scan(query: Query, ids: np.ndarray, px: np.ndarray, py: np.ndarray, k: int = 1, early_stop: bool = True, path_order: str = "id", bound: float = np.inf, how: str = "sum", chunk: int = 64):
    """The exhaustive baseline; with ``early_stop`` a site is left once its partial sum passes the bound."""
    order = np.arange(query.n_paths)
    size = np.diff(np.append(query.first, len(query.seg)))
    if path_order == "long_last":
        order = np.argsort(size, kind="stable")
    elif path_order == "far_first":
        mid = np.array([query.seg[a: a + n].reshape(-1, 2).mean(0) for a, n in zip(query.first, size)])
        order = np.argsort(-np.hypot(mid[:, 0] - px.mean(), mid[:, 1] - py.mean()), kind="stable")
    best: list[tuple[float, int, float, float]] = []
    tests = full = 0
    for lo in range(0, len(ids), chunk):
        live = np.arange(lo, min(lo + chunk, len(ids)))
        d = np.zeros((len(live), query.n_paths))
        limit = min(bound, best[k - 1][0] if len(best) >= k else np.inf)
        for t in order.tolist():
            part = query.seg[query.first[t]: query.first[t] + size[t]]
            d[:, t] = distances(px[live], py[live], part).min(1)
            tests += len(live) * len(part)
            if early_stop:
                keep = total(d, query.w, how) <= limit * SLACK
                live, d = live[keep], d[keep]
                if not len(live):
                    break
        full += len(live)
        best = sorted([*best, *zip(total(d, query.w, how).tolist(), ids[live].tolist(), px[live].tolist(), py[live].tolist())])[:k]
    return best, {"segment_tests": tests, "full": full, "sites": len(ids)}


def world(px: np.ndarray, py: np.ndarray) -> tuple[float, float, float]:
    """The smallest square about all sites, a little widened so none lies on its far sides."""
    x0, y0 = float(px.min()), float(py.min())
    side = max(float(px.max()) - x0, float(py.max()) - y0)
    return x0, y0, side * (1 + 1e-9) if side > 0 else 1.0


def solve(query: Query, ids: np.ndarray, px: np.ndarray, py: np.ndarray, alpha: float | None = None, rule: str = "at_least", root: str = "grow", max_level: int = 16, **options):
    """Divide and prune over arrays: (best, cost)."""
    square = world(px, py)
    levels = min(max_level, max(1, int(np.ceil(np.log2(max(2, len(ids))))) + 2))
    blocks = lambda: map_paths(query, Pyramid.of_sites(px, py, square, levels), alpha, rule, root)
    s = Search(query, blocks, square if root == "sites" else grown_root(square, query.seg)[0], **options)
    return s.run(ids, px, py), s.cost
