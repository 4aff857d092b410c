"""The same geometry over numpy arrays, for kernels."""

from __future__ import annotations

import threading

import numpy as np


def distance(px, py, x1, y1, x2, y2) -> np.ndarray:
    """Of points to segments, element by element or broadcast."""
    dx, dy = x2 - x1, y2 - y1
    norm = dx * dx + dy * dy
    t = np.clip(((px - x1) * dx + (py - y1) * dy) / np.where(norm > 0, norm, 1.0), 0.0, 1.0)
    ex, ey = px - (x1 + t * dx), py - (y1 + t * dy)
    return np.sqrt(ex * ex + ey * ey)


def distances(px: np.ndarray, py: np.ndarray, seg: np.ndarray) -> np.ndarray:
    """(points, segments) distances; seg has columns x1, y1, x2, y2."""
    x1, y1 = np.ascontiguousarray(seg[:, 0]), np.ascontiguousarray(seg[:, 1])
    dx, dy = seg[:, 2] - x1, seg[:, 3] - y1
    norm = dx * dx + dy * dy
    norm[~(norm > 0)] = 1.0
    ax, ay = px[:, None] - x1, py[:, None] - y1
    t, part = ax * dx, ay * dy
    t += part
    t /= norm
    np.minimum(np.maximum(t, 0.0, out=t), 1.0, out=t)
    ax -= np.multiply(t, dx, out=part)
    ay -= np.multiply(t, dy, out=part)
    ax *= ax
    ay *= ay
    ax += ay
    return np.sqrt(ax, out=ax)


def squares(px: np.ndarray, py: np.ndarray, seg: np.ndarray) -> np.ndarray:
    """(points, segments) squared distances for many points, by how far each lies beside and beyond a segment. They lie in memory that the
    next call takes again, as fresh memory costs more than the arithmetic."""
    x1, y1 = np.ascontiguousarray(seg[:, 0]), np.ascontiguousarray(seg[:, 1])
    ux, uy = seg[:, 2] - x1, seg[:, 3] - y1
    half = np.hypot(ux, uy)
    point = ~(half > 0)
    half[point] = 1.0
    ux /= half
    uy /= half
    ux[point], half[point] = 1.0, 0.0
    half /= 2
    shape = len(px), len(seg)
    beyond, beside = _scratch(0, shape), _scratch(1, shape)
    at = np.column_stack([px, py, np.ones(len(px))])
    np.matmul(at, np.stack([ux, uy, -(x1 * ux + y1 * uy) - half]), out=beyond)
    np.matmul(at, np.stack([-uy, ux, x1 * uy - y1 * ux]), out=beside)
    np.abs(beyond, out=beyond)
    beyond -= half
    np.maximum(beyond, 0.0, out=beyond)
    beyond *= beyond
    beside *= beside
    beyond += beside
    return beyond


_kept = threading.local()


def _scratch(k: int, shape: tuple[int, int]) -> np.ndarray:
    """Memory of this thread for an array of that shape; large ones aren't kept."""
    n = shape[0] * shape[1]
    if n > 1 << 18:
        return np.empty(shape)
    if k not in _kept.__dict__:
        _kept.__dict__[k] = np.empty(1 << 18)
    return _kept.__dict__[k][:n].reshape(shape)


def hits_box(seg: np.ndarray, x0, y0, side) -> np.ndarray:
    """Closed segments against closed squares (broadcast over both)."""
    lo, hi = np.zeros(len(seg)), np.ones(len(seg))
    out = np.zeros(len(seg), bool)
    for a, b, low in ((seg[:, 0], seg[:, 2], x0), (seg[:, 1], seg[:, 3], y0)):
        d = b - a
        flat = d == 0
        safe = np.where(flat, 1.0, d)
        t0, t1 = (low - a) / safe, (low + side - a) / safe
        lo = np.maximum(lo, np.where(flat, 0.0, np.minimum(t0, t1)))
        hi = np.minimum(hi, np.where(flat, 1.0, np.maximum(t0, t1)))
        out |= flat & ((a < low) | (a > low + side))
    return ~out & (lo <= hi)


def box_gap(ax0, ay0, ax1, ay1, bx0, by0, bx1, by1) -> np.ndarray:
    """Distance between axis-parallel boxes given by their corners."""
    gx = np.maximum(0.0, np.maximum(bx0 - ax1, ax0 - bx1))
    gy = np.maximum(0.0, np.maximum(by0 - ay1, ay0 - by1))
    return np.sqrt(gx * gx + gy * gy)


def segment_box_gap(seg: np.ndarray, x0: float, y0: float, side: float) -> np.ndarray:
    """Exact distance of each segment to a square."""
    x1, y1 = x0 + side, y0 + side
    ends = np.minimum(box_gap(x0, y0, x1, y1, seg[:, 0], seg[:, 1], seg[:, 0], seg[:, 1]), box_gap(x0, y0, x1, y1, seg[:, 2], seg[:, 3], seg[:, 2], seg[:, 3]))
    corners = distances(np.array([x0, x0, x1, x1]), np.array([y0, y1, y0, y1]), seg).min(0)
    return np.where(hits_box(seg, x0, y0, side), 0.0, np.minimum(ends, corners))
