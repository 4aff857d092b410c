"""Divide and prune with segments dealt by path, for queries whose segments no single process can hold.

Sites are broadcast; segments are written once in chunks of whole paths. A site's sum is the sum of what the
chunks give it, so the chunks search on their own once each knows what it may spend on a site:

* a few jobs bound cells of sites, coarse ones first: per chunk and cell, a path's distance to one of the cell's sites
  less the cell's radius bounds it for all of them. The full sums of those sites give the bound of the query;
* a cell goes if its chunks' low bounds sum to more than that. For each other one, a chunk may spend the bound less
  what the other chunks need at least: this is the bound its search of the cell's sites starts from;
* a site that a chunk drops is out, all others have a part from every chunk, and those parts are added in order.

Only low bounds and one sum a cell and chunk come to the driver. Sites at one place are searched once.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window, functions as F

from detour.functions.geom_np import hits_box, segment_box_gap, squares
from detour.operators import engine
from detour.plans.shared import Rounds

#: Segments of a chunk, as far as its paths allow, and of one of large files.
CHUNK, LARGE_CHUNK = 100_000, 300_000
#: Shares of the chunks after which an exhaustive scan leaves sites.
WAVES = (1 / 32, 1 / 16, 1 / 8, 3 / 16, 1 / 4, 5 / 16, 3 / 8, 7 / 16, 1 / 2, 5 / 8, 3 / 4, 1)
#: Places are broadcast up to this many sites (24 bytes each).
MAX_SITES = 4_000_000
#: Cells that a job bounds for a query, job by job.
CELLS = (64, 512)
#: Cell-segment distances taken at once.
AT_ONCE = 64_000
#: Bytes of files from which segments are dealt before they are counted, so that long derivations run once.
LARGE_FILES = 16_000_000
PACKED = "query_id long, chunk int, n long, seg binary, path binary, weight binary"
LOWS = "query_id long, chunk int, cell int, low double, ad double, tests long"
PARTS = "query_id long, chunk int, x double, y double, part double, counter string, value long"


def count_over(rows: DataFrame, limit: int) -> int:
    """The number of rows if it is over ``limit``, else 0. Plan-time sizes are those of compressed files, so rows are counted."""
    n = rows.count()
    return n if n > limit else 0


def queries_over(segments: DataFrame, limit: int) -> dict[int, int]:
    """Queries of over ``limit`` segments with their numbers of segments."""
    return {r.query_id: r.n for r in segments.groupBy("query_id").agg(F.count("*").alias("n")).where(F.col("n") > limit).collect()}


def _file_bytes(df: DataFrame) -> int:
    """Bytes of the files that a plan reads, as far as they are known."""
    leaves = df._jdf.queryExecution().optimizedPlan().collectLeaves()
    sizes = (int(str(leaves.apply(i).stats().sizeInBytes())) for i in range(leaves.size()))
    return sum(n for n in sizes if n < 1 << 50)


def dealt_over(segments: DataFrame, limit: int) -> tuple[int, DataFrame | None]:
    """The number of segments if it is over ``limit``, else 0, and their chunks, if they were dealt in order to be counted."""
    if _file_bytes(segments) < LARGE_FILES:
        return count_over(segments, limit), None
    packed = deal(Rounds(segments.sparkSession), segments)
    n = packed.agg(F.sum("n")).first()[0] or 0
    return (n, packed) if n > limit else (0, None)


def deal(rounds: Rounds, segments: DataFrame, n_segments: int | None = None) -> DataFrame:
    """Segments in chunks of whole paths, a row of arrays each. Without their number they stay in the partitions that hold whole paths, if
    they lie so, and a partition gives as many chunks as it takes."""
    cols = ["query_id", "path_id", *(F.col(c).cast("double").alias(c) for c in ("x1", "y1", "x2", "y2"))]
    if "weight" in segments.columns:
        cols.append(F.col("weight").cast("double").alias("weight"))
    rows = segments.select(*cols)
    if n_segments is None:
        # a window brings each path's rows together, with an exchange and a sort only where they aren't yet
        rows, most = rows.withColumn("of_path", F.count("*").over(Window.partitionBy("query_id", "path_id"))), LARGE_CHUNK
    else:
        keys = "query_id", "path_id"
        rows, most = rows.repartition(max(2, math.ceil(n_segments / CHUNK)), *keys).sortWithinPartitions(*keys).withColumn("of_path", F.lit(0)), math.inf

    def row(t: pa.Table, n: int) -> pa.RecordBatch:
        seg = np.column_stack([t.column(c).to_numpy() for c in ("x1", "y1", "x2", "y2")])
        _, path = np.unique(t.column("path_id").to_numpy(), return_inverse=True)
        weight = t.column("weight").to_numpy().tobytes() if "weight" in t.column_names else None
        one = [[t.column("query_id")[0].as_py()], [(TaskContext.get().partitionId() << 14) + n], [len(t)], [seg.tobytes()], [path.astype(np.int64).tobytes()], [weight]]
        kinds = (pa.int64(), pa.int32(), pa.int64(), pa.binary(), pa.binary(), pa.binary())
        return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(one, kinds)], names=["query_id", "chunk", "n", "seg", "path", "weight"])

    def pack(batches):
        held, n, made = [], 0, 0
        for b in batches:
            if not b.num_rows:
                continue
            q, path, of_path = (b.column(c).to_numpy() for c in ("query_id", "path_id", "of_path"))
            # where a path ends, chunks may
            new_query = np.append(True, q[1:] != q[:-1])
            new = np.flatnonzero(new_query | np.append(True, path[1:] != path[:-1]))
            if held:
                last, end = held[-1], held[-1].num_rows - 1
                new_query[0] = last.column("query_id")[end].as_py() != q[0]
                if not new_query[0] and last.column("path_id")[end].as_py() == path[0]:
                    new = new[1:]
            lo = 0
            for at in new.tolist():
                if n + at - lo and (new_query[at] or n + at - lo + of_path[at] > most):
                    yield row(pa.Table.from_batches([*held, b.slice(lo, at - lo)]), made)
                    held, n, lo, made = [], 0, at, 0 if new_query[at] else made + 1
            held.append(b.slice(lo))
            n += b.num_rows - lo
        if n:
            yield row(pa.Table.from_batches(held), made)

    return rounds.keep(rows.mapInArrow(pack, PACKED), maxRecordsPerFile=1)


def chunks_of(batches):
    """(query_id, chunk, query) of each row of arrays."""
    for b in batches:
        for i in range(b.num_rows):
            q, chunk, n, seg, path, weight = (b.column(c)[i].as_py() for c in range(6))
            w = None if weight is None else np.frombuffer(weight)
            yield q, chunk, engine.weighted_query(np.frombuffer(seg).reshape(n, 4), np.frombuffer(path, np.int64), w)


def near_paths(query: engine.Query, px: np.ndarray, py: np.ndarray) -> np.ndarray:
    """Path distances of points, in parts of points and paths whose arrays stay small."""
    out = np.empty((len(px), query.n_paths))
    ends = np.append(query.first, len(query.seg))
    a = 0
    while a < query.n_paths:
        b = max(a + 1, int(np.searchsorted(ends, ends[a] + AT_ONCE // 64, "right")) - 1)
        seg, first = query.seg[ends[a]: ends[b]], query.first[a:b] - ends[a]
        step = max(1, AT_ONCE // len(seg))
        for k in range(0, len(px), step):
            out[k: k + step, a:b] = np.sqrt(np.minimum.reduceat(squares(px[k: k + step], py[k: k + step], seg), first, axis=1))
        a = b
    return out


@dataclass
class Cells:
    """Places of one query that may still win, in cells; ``at`` is a place of each cell, all others within ``radius`` of it."""

    rows: np.ndarray  # places, cell after cell
    edge: np.ndarray  # where cells begin, and the end
    at: np.ndarray
    radius: np.ndarray

    @staticmethod
    def of(px: np.ndarray, py: np.ndarray, rows: np.ndarray, most: int) -> "Cells":
        """The finest squares of which there are at most ``most``."""
        x, y = px[rows], py[rows]
        x0, y0, side = engine.world(x, y)
        ix, iy = (np.clip((v - low) / side * (1 << 20), 0, (1 << 20) - 1).astype(np.int64) for v, low in ((x, x0), (y, y0)))
        for up in range(0, 21):
            key = ((ix >> up) << 32) | (iy >> up)
            order = np.argsort(key, kind="stable")
            edge = np.append(np.flatnonzero(np.append(True, np.diff(key[order]) != 0)), len(rows))
            if len(edge) - 1 <= most:
                break
        rows, x, y = rows[order], x[order], y[order]
        at, radius = [], []
        for a, b in zip(edge, edge[1:]):
            cx, cy = (x[a:b].min() + x[a:b].max()) / 2, (y[a:b].min() + y[a:b].max()) / 2
            c = a + int(np.argmin((x[a:b] - cx) ** 2 + (y[a:b] - cy) ** 2))
            at.append(rows[c])
            radius.append(float(np.hypot(x[a:b] - x[c], y[a:b] - y[c]).max()))
        return Cells(rows, edge, np.array(at), np.array(radius) * (1 + 1e-9))

    def keep(self, which: np.ndarray) -> np.ndarray:
        return np.concatenate([self.rows[:0], *(self.rows[self.edge[c]: self.edge[c + 1]] for c in np.flatnonzero(which))])


class _Part(engine.Search):
    """A search of one chunk's paths: its bound is what the chunk may spend on the cell at hand, and every site that keeps within it is given."""

    @property
    def bound(self) -> float:
        return self.seeded

    def offer(self, ids, px, py, ad) -> None:
        self.best.append((ids, px, py, ad))


def _lows(packed: DataFrame, shared, how: str) -> DataFrame:
    def run(batches):
        px, py, cells = shared.value
        for q, chunk, query in chunks_of(batches):
            c = cells[q]
            d = near_paths(query, px[c.at], py[c.at])
            low = engine.total(np.maximum(d - c.radius[:, None], 0.0), query.w, how)
            n = len(c.at)
            out = [np.full(n, q), np.full(n, chunk, np.int32), np.arange(n, dtype=np.int32), low, engine.total(d, query.w, how), np.full(n, len(query.seg))]
            yield pa.RecordBatch.from_arrays([pa.array(v) for v in out], names=["query_id", "chunk", "cell", "low", "ad", "tests"])

    return packed.select("query_id", "chunk", "n", "seg", "path", "weight").mapInArrow(run, LOWS)


def _limit(bound: float) -> float:
    """A bound with room for sums taken in other orders and for ties of rounded sums."""
    return bound * (1 + 1e-9) + 2e-6


def _arrays(sites: DataFrame):
    t = sites.select("site_id", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    if count_over(t, MAX_SITES):
        raise ValueError(f"over the limit of {MAX_SITES} sites for broadcasting")
    t = t.toArrow()
    return tuple(t.column(i).to_numpy() for i in range(3))


def _sums(packed: DataFrame, shared, how: str = "sum") -> DataFrame:
    """(query_id, site, ad): full sums of the query's sites (numbers of rows) over these chunks, added in the order of the chunks."""

    def run(batches):
        px, py, live = shared.value
        for q, chunk, query in chunks_of(batches):
            rows = live[q] if live is not None else np.arange(len(px))
            for lo in range(0, len(rows), 1024):
                some = rows[lo: lo + 1024]
                part = [engine.total(near_paths(query, px[some], py[some]), query.w, how)]
                out = [np.full(len(some), q), np.full(len(some), chunk, np.int32), some.astype(np.int64), np.concatenate(part)]
                yield pa.RecordBatch.from_arrays([pa.array(v) for v in out], names=["query_id", "chunk", "site", "part"])

    parts = packed.select("query_id", "chunk", "n", "seg", "path", "weight").mapInArrow(run, "query_id long, chunk int, site long, part double")
    in_order = F.sort_array(F.collect_list(F.struct("chunk", "part")))
    ad = F.aggregate(in_order, F.lit(0.0), (lambda a, p: a + p["part"]) if how == "sum" else (lambda a, p: F.greatest(a, p["part"])))
    return parts.groupBy("query_id", "site").agg(ad.alias("ad"))


def all_ads(sites: DataFrame, segments: DataFrame, how: str = "sum") -> DataFrame:
    """(query_id, site_id, ad) of all sites by exhaustion: sums a chunk leave the tasks, not distances a path."""
    ids, px, py = _arrays(sites)
    spark = sites.sparkSession
    packed = deal(Rounds(spark), segments, segments.count())
    shared = spark.sparkContext.broadcast((px, py, None))
    named = spark.createDataFrame(pa.table({"site": np.arange(len(ids)), "site_id": ids}))
    return _sums(packed, shared, how).join(F.broadcast(named), "site").select("query_id", "site_id", "ad")


def square_ads(squares: DataFrame, segments: DataFrame) -> DataFrame:
    """squares (ix, iy, cx, cy, cs), a few hundred, with the sum over paths of their exact distances."""
    spark = squares.sparkSession
    few = [tuple(r) for r in squares.select("ix", "iy", "cx", "cy", "cs").collect()]
    packed = deal(Rounds(spark), segments, segments.count())

    def run(batches):
        for q, chunk, query in chunks_of(batches):
            low = [float(np.minimum.reduceat(segment_box_gap(query.seg, *s[2:]), query.first).sum()) for s in few]
            out = [[chunk] * len(few), [s[0] for s in few], [s[1] for s in few], low]
            yield pa.RecordBatch.from_arrays([pa.array(v, k) for v, k in zip(out, (pa.int32(), pa.int64(), pa.int64(), pa.float64()))], names=["chunk", "ix", "iy", "part"])

    parts = packed.select("query_id", "chunk", "n", "seg", "path", "weight").mapInArrow(run, "chunk int, ix long, iy long, part double")
    in_order = F.sort_array(F.collect_list(F.struct("chunk", "part")))
    return parts.groupBy("ix", "iy").agg(F.aggregate(in_order, F.lit(0.0), lambda a, p: a + p["part"]).alias("low"))


def block_parts(placed: DataFrame, segments: DataFrame) -> DataFrame:
    """(site_id, part, seen) of sites placed in squares (site_id, x, y, bx, by, bs, depth): over the paths that cross a site's
    square, the sum of distances within it, none over the depth, and their number. Sums a site and chunk leave the tasks."""
    placed = placed.select("site_id", *(F.col(c).cast("double").alias(c) for c in ("x", "y", "bx", "by", "bs", "depth")))
    if count_over(placed, MAX_SITES):
        raise ValueError(f"over the limit of {MAX_SITES} sites for broadcasting")
    spark, t = placed.sparkSession, placed.toArrow()
    ids, px, py, bx, by, bs, depth = (t.column(i).to_numpy() for i in range(7))
    squares, of = np.unique(np.column_stack([bx, by, bs]), axis=0, return_inverse=True)
    rows_of = np.split(np.argsort(of, kind="stable"), np.cumsum(np.bincount(of, minlength=len(squares)))[:-1])
    packed = deal(Rounds(spark), segments, segments.count())
    shared = spark.sparkContext.broadcast((ids, px, py, depth, squares, rows_of))

    def run(batches):
        ids, px, py, depth, squares, rows_of = shared.value
        for _, chunk, query in chunks_of(batches):
            for square, rows in zip(squares, rows_of):
                inside = hits_box(query.seg, *square)
                if not inside.any():
                    continue
                here = engine.Query(query.seg[inside], query.path[inside])
                for lo in range(0, len(rows), 512):
                    some = rows[lo: lo + 512]
                    part = np.minimum(near_paths(here, px[some], py[some]), depth[some, None]).sum(1)
                    out = [ids[some], np.full(len(some), chunk, np.int32), part, np.full(len(some), here.n_paths)]
                    yield pa.RecordBatch.from_arrays([pa.array(v) for v in out], names=["site_id", "chunk", "part", "seen"])

    parts = packed.select("query_id", "chunk", "n", "seg", "path", "weight").mapInArrow(run, "site_id long, chunk int, part double, seen long")
    in_order = F.sort_array(F.collect_list(F.struct("chunk", "part")))
    return parts.groupBy("site_id").agg(F.aggregate(in_order, F.lit(0.0), lambda a, p: a + p["part"]).alias("part"), F.sum("seen").alias("seen"))


def scan_dealt(sites: DataFrame, segments: DataFrame, n_segments: int, k: int = 1, early_stop: bool = True, cost: bool = False, waves: tuple = WAVES, packed: DataFrame | None = None) -> DataFrame:
    """The exhaustive baseline over chunks of paths. With ``early_stop`` the chunks come in waves: after the first, the full
    sums of the sites that lead give the bound, and a site is left once its partial sum passes it. ``packed``: the segments, if already dealt."""
    ids, px, py = _arrays(sites)
    if not len(ids):
        raise ValueError("no sites")
    spark = sites.sparkSession
    packed = deal(Rounds(spark), segments, n_segments) if packed is None else packed
    of_chunk = packed.groupBy("query_id", "chunk").agg(F.sum("n").alias("n")).collect()
    chunks = sorted({r.chunk for r in of_chunk})
    queries = sorted({r.query_id for r in of_chunk})
    if not queries:
        raise ValueError("a query needs at least one path")
    # waves are runs of chunks, whose files a range of numbers finds
    ends = sorted({math.ceil(len(chunks) * w) for w in waves} | {len(chunks)}) if early_stop else [len(chunks)]
    runs = [(chunks[a], chunks[b - 1]) for a, b in zip([0, *ends], ends)]
    wave_of = {c: w for w, (a, b) in enumerate(zip([0, *ends], ends)) for c in chunks[a:b]}
    size: dict[tuple[int, int], int] = {}
    for r in of_chunk:
        size[r.query_id, wave_of[r.chunk]] = size.get((r.query_id, wave_of[r.chunk]), 0) + r.n
    live = {q: np.arange(len(ids)) for q in queries}
    part = {q: np.zeros(len(ids)) for q in queries}
    limit, tests = dict.fromkeys(queries, np.inf), dict.fromkeys(queries, 0)

    def add(which, chosen, into) -> None:
        got = _sums(which, spark.sparkContext.broadcast((px, py, chosen))).toArrow()
        q, n, ad = (got.column(i).to_numpy() for i in range(3))
        for v in queries:
            into[v][n[q == v]] += ad[q == v]

    for wave, run in enumerate(runs):
        now = F.col("chunk").between(*run)
        add(packed.where(now), live, part)
        for q in queries:
            tests[q] += len(live[q]) * size.get((q, wave), 0)
        if wave == 0 and len(runs) > 1:
            lead = {q: np.argsort(part[q], kind="stable")[: max(k, 16)] for q in queries}
            full = {q: part[q].copy() for q in queries}
            add(packed.where(F.col("chunk") > run[1]), lead, full)
            for q in queries:
                tests[q] += len(lead[q]) * sum(n for (v, w), n in size.items() if v == q and w)
                limit[q] = _limit(float(np.sort(full[q][lead[q]])[k - 1])) if len(lead[q]) >= k else np.inf
        for q in queries:
            live[q] = live[q][part[q][live[q]] <= limit[q]]
    if cost:
        rows = [(q, name, int(v)) for q in queries for name, v in (("segment_tests", tests[q]), ("full", len(live[q])), ("sites", len(ids)))]
        return spark.createDataFrame(rows, "query_id long, counter string, value long")
    best = []
    for q in queries:
        ad = part[q][live[q]]
        most = _limit(float(np.sort(ad)[min(k, len(ad)) - 1]))
        near = live[q][ad <= most]
        for n in near.tolist():
            best.append((q, int(ids[n]), float(px[n]), float(py[n]), float(part[q][n])))
    found = spark.createDataFrame(best, "query_id long, site_id long, x double, y double, ad double")
    w = Window.partitionBy("query_id").orderBy(F.round("ad", 6), "site_id")
    return found.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "site_id", "x", "y", "ad")


def plan_dealt(
    sites: DataFrame, segments: DataFrame, n_segments: int, alpha: float | None = None, beta: int = 16, k: int = 1, rule: str = "at_least",
    root: str = "grow", cost: bool = False, seed_wave: bool = True, how: str = "sum", rules=engine.ALL_RULES, packed: DataFrame | None = None, **options,
) -> DataFrame:
    """The k best sites of each query, or counters. ``seed_wave`` changes nothing here: no bound comes before the cells' own. ``packed``: the segments, if already dealt."""
    spark = sites.sparkSession
    t = sites.select(F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    if count_over(t, MAX_SITES):
        raise ValueError(f"over the limit of {MAX_SITES} sites for broadcasting; use the rounds plan")
    t = t.toArrow()
    if not t.num_rows:
        raise ValueError("no sites")
    place, here = np.unique(t.column("x").to_numpy() + 1j * t.column("y").to_numpy(), return_counts=True)
    px, py = np.ascontiguousarray(place.real), np.ascontiguousarray(place.imag)
    if not (np.isfinite(px).all() and np.isfinite(py).all()):
        raise ValueError("sites need finite coordinates")
    packed = deal(Rounds(spark), segments, n_segments) if packed is None else packed
    ids = [r.query_id for r in packed.select("query_id").distinct().collect()]
    if not ids:
        raise ValueError("a query needs at least one path")
    live = {q: np.arange(len(px)) for q in ids}
    bound, cells, low = dict.fromkeys(ids, np.inf), {}, {}
    extra: list[tuple] = []
    for most in CELLS:
        cells = {q: Cells.of(px, py, rows, most) for q, rows in live.items()}
        a = _lows(packed, spark.sparkContext.broadcast((px, py, cells)), how).toArrow()
        of, chunk, cell, part, ad, tests = (a.column(i).to_numpy() for i in range(6))
        for q in ids:
            mine, c = of == q, cells[q]
            names, nth = np.unique(chunk[mine], return_inverse=True)
            lows, sums = np.zeros((len(names), len(c.at))), np.zeros((len(names), len(c.at)))
            lows[nth, cell[mine]], sums[nth, cell[mine]] = part[mine], ad[mine]
            add = np.sum if how == "sum" else np.max
            full = add(sums, axis=0)
            best = np.argsort(full, kind="stable")
            enough = np.searchsorted(np.cumsum(here[c.at[best]]), k)
            if enough < len(best):
                bound[q] = min(bound[q], _limit(float(full[best[enough]])))
            whole = add(lows, axis=0)
            stay = whole <= bound[q] if {"block", "nest"} & set(rules) else np.ones(len(c.at), bool)
            live[q] = c.keep(stay)
            # what each chunk may spend on a cell's sites
            spare = bound[q] - (whole - lows) if how == "sum" else np.full(lows.shape, bound[q])
            low[q] = stay, {int(v): spare[i] for i, v in enumerate(names)}
            extra += [(q, "segment_tests", int(tests[mine].sum())), (q, "dropped_block", int(len(c.rows) - len(live[q])))]
    shared = spark.sparkContext.broadcast((px, py, cells, low))

    def run(batches):
        px, py, cells, low = shared.value
        square = engine.world(px, py)
        levels = min(16, max(1, math.ceil(math.log2(max(2, len(px)))) + 2))
        pyramid = None

        def blocks(query):
            nonlocal pyramid
            pyramid = pyramid or engine.Pyramid.of_sites(px, py, square, levels)
            return engine.map_paths(query, pyramid, alpha, rule, root)

        for q, chunk, query in chunks_of(batches):
            c, (stay, spare) = cells[q], low[q]
            s = _Part(query, lambda query=query: blocks(query), square if root == "sites" else engine.grown_root(square, query.seg)[0], rules=rules, beta=beta, how=how, **options)
            for n in np.flatnonzero(stay).tolist():
                rows = c.rows[c.edge[n]: c.edge[n + 1]]
                s.seeded = float(spare[chunk][n])
                s.run(rows, px[rows], py[rows])
            x, y, part = (np.concatenate([np.zeros(0), *(b[i] for b in s.best)]) for i in (1, 2, 3))
            names, values = list(s.cost), list(s.cost.values())
            n, m = len(x), len(names)
            out = [pa.array([q] * (n + m), pa.int64()), pa.array([chunk] * (n + m), pa.int32())]
            out += [pa.concat_arrays([pa.array(v, pa.float64()), pa.nulls(m, pa.float64())]) for v in (x, y, part)]
            out += [pa.concat_arrays([pa.nulls(n, pa.string()), pa.array(names)]), pa.concat_arrays([pa.nulls(n, pa.int64()), pa.array(values, pa.int64())])]
            yield pa.RecordBatch.from_arrays(out, names=["query_id", "chunk", "x", "y", "part", "counter", "value"])

    parts = packed.select("query_id", "chunk", "n", "seg", "path", "weight").mapInArrow(run, PARTS)
    if cost:
        more = spark.createDataFrame(extra, "query_id long, counter string, value long")
        return parts.where("counter is not null").select("query_id", "counter", "value").unionByName(more).groupBy("query_id", "counter").agg(F.sum("value").alias("value"))
    of_query = spark.createDataFrame([(q, len(low[q][1]), float(bound[q])) for q in ids], "query_id long, chunks long, bound double")
    ad = F.aggregate("parts", F.lit(0.0), (lambda a, p: a + p["part"]) if how == "sum" else (lambda a, p: F.greatest(a, p["part"])))
    sums = parts.where("counter is null").groupBy("query_id", "x", "y").agg(F.sort_array(F.collect_list(F.struct("chunk", "part"))).alias("parts"))
    sums = sums.join(F.broadcast(of_query), "query_id").where(F.size("parts") == F.col("chunks"))
    sums = sums.select("query_id", "x", "y", ad.alias("ad"), "bound").where("ad <= bound").drop("bound")
    named = sites.select("site_id", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))
    w = Window.partitionBy("query_id").orderBy(F.round("ad", 6), "site_id")
    best = named.join(F.broadcast(sums) if max(map(len, live.values())) * len(ids) <= 100_000 else sums, ["x", "y"])
    return best.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "site_id", "x", "y", "ad")
