"""Embedding near-duplicates by lattice hashing.

Each of TABLES tables projects unit vectors to eight dimensions by a seeded random orthonormal
map, scales them and decodes the nearest point of the E8 lattice; that point is a vector's own
cell. A vector also visits the PROBES neighbouring cells whose centres are nearest. Two vectors
meet in a cell if it is the own cell of one and the own or a visited cell of the other. Cosines of
those that meet are taken in double precision, and only pairs at or above the threshold link.

Equal vectors are merged into classes with a multiplicity first. A pair is counted in the first
table and cell where it meets, so nothing has to be made distinct afterwards and no pair leaves
a task: tasks give counts per vector and a forest that spans their links. Crowded cells are cut
into salted blocks of about BLOCK vectors that meet block by block.

Vectors that are null, empty, zero, or hold null or non-finite components link with nothing, and
neither do vectors of different length. Repeated rows are vectors of their own. Empty tables give
empty results; extra columns are ignored.
"""

from __future__ import annotations

import functools
import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from detour.llm.graph import connected_components
from detour.llm.store import Scratch
from detour.llm.textkernel import mix64

THRESHOLD = 0.95
TABLES, PROBES, SCALE, BLOCK, SEED = 6, 8, 7.0, 1024, 20
_ODD = np.array([0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F, 0x165667B19E3779F9, 0x27D4EB2F165667C5, 0x85EBCA77C2B2AE63, 0xFF51AFD7ED558CCD, 0xC4CEB9FE1A85EC53, 0xD6E8FEB86659FD93], np.uint64)


def minimal_vectors() -> np.ndarray:
    """The 240 shortest vectors of E8."""
    out = []
    for i, j in itertools.combinations(range(8), 2):
        for s, t in itertools.product((1.0, -1.0), repeat=2):
            v = np.zeros(8)
            v[i], v[j] = s, t
            out.append(v)
    out += [np.array(s) for s in itertools.product((0.5, -0.5), repeat=8) if sum(x < 0 for x in s) % 2 == 0]
    return np.array(out)


_NEAR = minimal_vectors()


def _even_integers(y: np.ndarray) -> np.ndarray:
    """Nearest integer points with an even sum."""
    f = np.rint(y)
    odd = np.flatnonzero(f.sum(1) % 2 != 0)
    e = y - f
    k = np.abs(e[odd]).argmax(1)
    f[odd, k] += np.where(e[odd, k] >= 0, 1.0, -1.0)
    return f


def nearest_e8(y: np.ndarray) -> np.ndarray:
    a, b = _even_integers(y), _even_integers(y - 0.5) + 0.5
    closer = ((y - a) ** 2).sum(1) <= ((y - b) ** 2).sum(1)
    return np.where(closer[:, None], a, b)


def _keys(points: np.ndarray, table: int, dims: int) -> np.ndarray:
    h = ((2 * points).astype(np.int64).view(np.uint64) * _ODD).sum(-1, dtype=np.uint64)
    return mix64(h ^ np.uint64((table + 1) * 0x9E3779B1 + dims * 0x85EBCA6B)).view(np.int64)


@functools.cache
def _projection(table: int, dims: int) -> np.ndarray:
    raw = np.random.default_rng((SEED, table, dims)).normal(size=(max(dims, 8), 8))
    return np.linalg.qr(raw)[0][:dims] * SCALE


def cells(unit: np.ndarray, table: int, probes: int = PROBES) -> tuple[np.ndarray, np.ndarray]:
    """Own cell (n) and visited cells (n, probes) of unit vectors in one table."""
    dims = unit.shape[1]
    y = unit @ _projection(table, dims)
    own = nearest_e8(y)
    score = (y - own) @ _NEAR.T
    pick = np.argpartition(-score, probes, axis=1)[:, :probes]
    return _keys(own, table, dims), _keys(own[:, None, :] + _NEAR[pick], table, dims)


def _units(col: pa.Array):
    """Groups of rows of equal length: row numbers and unit vectors."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    size = np.array([-1 if v is None else v for v in pa.compute.list_value_length(col).to_pylist()], np.int64)
    for dims in sorted(set(size[size > 0].tolist())):
        rows = np.flatnonzero(size == dims)
        x = col.take(pa.array(rows)).flatten().cast(pa.float64()).to_numpy(zero_copy_only=False).reshape(-1, dims)
        yield rows, x / np.sqrt((x * x).sum(1))[:, None]


def _cell_rows(batches):
    for batch in batches:
        ids = batch.column(0).to_numpy()
        for rows, unit in _units(batch.column(1)):
            for t in range(TABLES):
                own, visited = cells(unit, t)
                n = len(rows)
                key = np.concatenate([own, visited.ravel()])
                who = np.concatenate([ids[rows], np.repeat(ids[rows], PROBES)])
                mine = np.concatenate([np.ones(n, bool), np.zeros(n * PROBES, bool)])
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(key), t, np.int32)), pa.array(key), pa.array(who), pa.array(mine)], names=["tab", "key", "id", "own"])


def _spanning(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest reachable node of each of n nodes."""
    label = np.arange(n)
    while True:
        before = label.copy()
        np.minimum.at(label, i, label[j])
        np.minimum.at(label, j, label[i])
        label = label[label]
        if (label == before).all():
            return label


def _meet(t: pa.Table):
    """One group's rows (a block against itself or another): counts and a spanning forest."""
    tab, key = t.column("tab")[0].as_py(), t.column("key")[0].as_py()
    ids, own, side, mult = (t.column(k).to_numpy() for k in ("id", "own", "side", "mult"))
    _, unit = next(_units(t.column("vec")))
    left, right = np.flatnonzero(side == 0), np.flatnonzero(side == 1)
    alone = not len(right)
    right = left if alone else right
    if not len(left) or not len(right):
        return
    ok = (unit[left] @ unit[right].T >= THRESHOLD) & (own[left][:, None] | own[right][None, :])
    i, j = np.nonzero(ok)
    i, j = left[i], right[j]
    if alone:
        i, j = i[ids[i] < ids[j]], j[ids[i] < ids[j]]
    if not len(i):
        return
    used, inv = np.unique(np.concatenate([i, j]), return_inverse=True)
    a, b = inv[: len(i)], inv[len(i):]
    fresh = np.ones(len(i), bool)
    for k in range(tab + 1):
        mine, seen = cells(unit[used], k)
        at_a = (mine[a] == mine[b]) | (seen[b] == mine[a][:, None]).any(1)
        at_b = (seen[a] == mine[b][:, None]).any(1)
        if k < tab:
            fresh &= ~(at_a | at_b)
        else:
            top = np.iinfo(np.int64).max
            fresh &= np.minimum(np.where(at_a, mine[a], top), np.where(at_b, mine[b], top)) == key
    i, j, a, b = i[fresh], j[fresh], a[fresh], b[fresh]
    if not len(i):
        return
    count = np.zeros(len(used), np.int64)
    np.add.at(count, a, mult[j])
    np.add.at(count, b, mult[i])
    root = _spanning(len(used), a, b)
    hit = count > 0
    yield ids[used[hit]], ids[used[root[hit]]], count[hit]


def _groups_met(batches):
    held = None
    for batch in itertools.chain(batches, [None]):
        if batch is not None:
            t = pa.Table.from_batches([batch])
            t = pa.concat_tables([held, t]).combine_chunks() if held is not None else t
            if not len(t):
                continue
            k = np.stack([t.column(c).to_numpy().astype(np.int64) for c in ("key", "lo", "hi")])
            edges = [0, *(np.flatnonzero((k[:, 1:] != k[:, :-1]).any(0)) + 1).tolist()]
            parts = [t.slice(x, y - x) for x, y in zip(edges, edges[1:])]
            held = t.slice(edges[-1])
        else:
            parts = [held] if held is not None else []
        for part in parts:
            for a, b, n in _meet(part):
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b), pa.array(n)], names=["a", "b", "n"])


def links(vectors: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding") -> DataFrame:
    """vec_id, n_links, component_id, kept for every vector."""
    spark = vectors.sparkSession
    scratch = Scratch(spark, "lattice")
    # floats travel as they are; anything else in double precision, which all sums are in
    kind = vectors.select(vec_col).schema[0].dataType.simpleString()
    v = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vec_col).cast(kind if kind == "array<float>" else "array<double>").alias("vec"))
    bad = F.exists("vec", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == F.lit(float("inf")))) | ~F.exists("vec", lambda x: x != 0)
    v = v.withColumn("good", F.col("vec").isNotNull() & F.col("vec_id").isNotNull() & ~F.coalesce(bad, F.lit(True)))
    v = v.withColumn("h1", F.xxhash64("vec")).withColumn("h2", F.xxhash64(F.lit(7), "vec"))
    reps = scratch.write(v.where("good").groupBy("h1", "h2").agg(F.min("vec_id").alias("id"), F.count("*").alias("mult"), F.first("vec").alias("vec")))
    spots = scratch.write(reps.select("id", "vec").mapInArrow(_cell_rows, "tab int, key long, id long, own boolean"))
    crowded = spots.groupBy("key").agg(F.count("*").alias("members"), F.max("own").alias("owned")).where("members > 1 and owned").select("key", F.ceil(F.col("members") / BLOCK).cast("int").alias("blocks"))
    cut = spots.join(crowded, "key").withColumn("block", F.pmod(F.xxhash64("id"), F.col("blocks")).cast("int"))
    cut = cut.select("tab", "key", "id", "own", "block", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)).alias("other"))
    cut = cut.select("tab", "key", "id", "own", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), F.when(F.col("block") <= F.col("other"), 0).otherwise(1).alias("side"))
    met = cut.join(reps.select("id", "mult", "vec"), "id").repartition("key", "lo", "hi").sortWithinPartitions("key", "lo", "hi")
    found = scratch.write(met.mapInArrow(_groups_met, "a long, b long, n long"))
    counts = found.groupBy(F.col("a").alias("id")).agg(F.sum("n").alias("n"))
    comps = scratch.write(connected_components(found.select("a", "b"), scratch))
    by_class = reps.select("h1", "h2", "id", "mult").join(counts, "id", "left").join(comps, "id", "left").select("h1", "h2", (F.coalesce("n", F.lit(0)) + F.col("mult") - 1).alias("n_links"), F.coalesce("component", "id").alias("comp"), F.lit(True).alias("good"))
    out = v.select("vec_id", "h1", "h2", "good").join(by_class, ["h1", "h2", "good"], "left")
    comp = F.coalesce("comp", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), comp.alias("component_id"), (F.col("vec_id") == comp).alias("kept"))
