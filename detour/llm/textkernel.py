"""Vectorised word and shingle hashing over Arrow string columns.

A word is a maximal run of bytes other than space and 0x09-0x0D, after A-Z is
lower-cased. Hashes are 64 bits wide; every step is one numpy pass over a
bounded chunk of bytes, so memory does not follow the size of a batch.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa

CHUNK = 1 << 20
SHINGLE = 5
_P = np.uint64(0x9E3779B97F4A7C15)
_PINV = np.uint64(pow(0x9E3779B97F4A7C15, -1, 1 << 64))
_MULT = np.array([0xD6E8FEB86659FD93, 0xA0761D6478BD642F, 0xE7037ED1A0B428DB, 0x8EBC6AF09C88C6E3, 0x589965CC75374CC3], np.uint64)
_LOWER = np.arange(256, dtype=np.uint8)
_LOWER[65:91] += 32
_BLANK = np.zeros(256, bool)
_BLANK[[32, 9, 10, 11, 12, 13]] = True
_powers: dict[str, np.ndarray] = {}


def mix64(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser (xor-shift and multiply)."""
    x = x ^ (x >> np.uint64(32))
    x = x * np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    x *= np.uint64(0xD6E8FEB86659FD93)
    x ^= x >> np.uint64(32)
    return x


def _power(name: str, base: np.uint64, n: int) -> np.ndarray:
    have = _powers.get(name)
    if have is None or len(have) < n:
        size = max(n, CHUNK + (CHUNK >> 2))
        have = np.full(size, base, np.uint64)
        have[0] = 1
        have = np.cumprod(have, dtype=np.uint64)
        if size <= 4 * CHUNK:
            _powers[name] = have
    return have[:n]


def string_buffers(col: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """Bytes and n+1 offsets of a string column; nulls have no bytes."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks() if col.num_chunks != 1 else col.chunk(0)
    if col.null_count:
        col = col.fill_null("")
    kind = np.int64 if pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type) else np.int32
    n = len(col)
    if not n:
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    _, offs, data = col.buffers()
    off = np.frombuffer(offs, kind, count=n + 1, offset=col.offset * kind().itemsize).astype(np.int64)
    raw = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return raw[off[0]: off[-1]], off - off[0]


def _cuts(data: np.ndarray, off: np.ndarray) -> list[int]:
    """Chunk borders: each is a document's start or a blank."""
    cuts, at, n = [0], 0, len(data)
    while n - at > CHUNK:
        to = at + CHUNK
        k = int(np.searchsorted(off, to, "left"))
        nearest = int(off[k]) if k < len(off) else n
        step = to
        while step < nearest:
            hit = np.flatnonzero(_BLANK[data[step: min(nearest, step + 65536)]])
            if len(hit):
                nearest = step + int(hit[0])
                break
            step += 65536
        at = min(nearest, n)
        cuts.append(at)
    if cuts[-1] < n:
        cuts.append(n)
    return cuts


def word_hashes(data: np.ndarray, off: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all words, and for each document the index of its first word (n+1 values)."""
    hashes, starts = [], []
    cuts = _cuts(data, off)
    for lo, hi in zip(cuts, cuts[1:]):
        part = _LOWER[data[lo:hi]]
        solid = ~_BLANK[part]
        inner = off[np.searchsorted(off, lo, "left"): np.searchsorted(off, hi, "right")] - lo
        first = solid.copy()
        first[1:] &= ~solid[:-1]
        last = solid.copy()
        last[:-1] &= ~solid[1:]
        at = inner[(inner >= 0) & (inner < hi - lo)]
        first[at] = solid[at]
        before = at[at > 0] - 1
        last[before] = solid[before]
        a, b = np.flatnonzero(first), np.flatnonzero(last) + 1
        if not len(a):
            continue
        sums = np.zeros(hi - lo + 1, np.uint64)
        np.cumsum((part.astype(np.uint64) + np.uint64(1)) * _power("up", _P, hi - lo), out=sums[1:])
        h = (sums[b] - sums[a]) * _power("down", _PINV, hi - lo)[a]
        hashes.append(mix64(h + (b - a).astype(np.uint64) * _MULT[0]))
        starts.append(a + lo)
    h = np.concatenate(hashes) if hashes else np.zeros(0, np.uint64)
    s = np.concatenate(starts) if starts else np.zeros(0, np.int64)
    return h, np.searchsorted(s, off, "left")


def _combine(words: np.ndarray, n: int) -> np.ndarray:
    m = len(words) - n + 1
    out = np.full(m, n, np.uint64) * _MULT[1]
    for k in range(n):
        out = mix64(out + words[k: k + m] * _MULT[k]) if k == n - 1 else out + words[k: k + m] * _MULT[k]
    return out


def shingle_sets(data: np.ndarray, off: np.ndarray) -> list[np.ndarray]:
    """For each document its sorted distinct shingle hashes; fewer than five words are one whole sequence."""
    words, first = word_hashes(data, off)
    all5 = _combine(words, SHINGLE) if len(words) >= SHINGLE else np.zeros(0, np.uint64)
    out = []
    for a, b in zip(first[:-1].tolist(), first[1:].tolist()):
        n = b - a
        if n >= SHINGLE:
            u = np.sort(all5[a: b - SHINGLE + 1])
            if len(u) > 1:
                keep = np.empty(len(u), bool)
                keep[0] = True
                np.not_equal(u[1:], u[:-1], out=keep[1:])
                u = u[keep]
            out.append(u)
        elif n:
            out.append(_combine(words[a:b], n))
        else:
            out.append(np.zeros(0, np.uint64))
    return out


def release_memory() -> None:
    """Give freed memory back to the system, as workers are used again by later stages."""
    import ctypes
    import gc

    gc.collect()
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL("libc.so.6").malloc_trim(0)
    except (OSError, AttributeError):  # another C library
        pass
