"""Divide and prune over Spark, in three plans that give the same answers.

* broadcast: one query's segments and its blocks go to every task; sites stay where they are
  and only each task's best rows leave it. For queries whose segments pass the size check.
* rounds: everything relational, block keys make the pairings equi joins. For huge path sets.
  A query of more segments than a driver can gather is dealt by path instead, see ``dealt``.
* groups: one task per query, sites broadcast behind a size check, once for all queries. For many small
  queries, and for a single one over sites that are known beforehand.

Tasks hold bounds of their own, seeded with the full sums of a few sites of the densest block; any
bound that comes from real sites is valid, so plans differ in speed only. Segments may carry a column ``weight``,
the weight of their path (not negative); all plans count a path's distance times it.
"""

from __future__ import annotations

import functools
import math

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F

from detour.functions.geom import distance_to_boundary, point_segment_distance, segment_hits_box
from detour.operators import cells, engine
from detour.operators.cells import Root, SiteIndex
from detour.plans import dealt, mapping
from detour.plans.brute import MAX_GATHERED, MAX_SEGMENTS, PARTIAL, _emit, finish, gather_query
from detour.plans.shared import Rounds

#: Segments of one query that a task of a groups plan takes; a query of more is dealt by path.
MAX_TASK_SEGMENTS = 1_000_000
#: The pyramid of a broadcast plan stops at this level: 65,536 cells at most in it.
MAP_LEVEL = 8
#: Sites of a groups plan are broadcast up to this many (24 bytes each).
MAX_GROUP_SITES = 4_000_000
#: Blocks of a rounds plan are broadcast up to this many (about 100 bytes each).
MAX_BLOCKS = 1_000_000
#: Ranges of a scan filter.
MAX_BOXES = 24
SEEDS = 32
#: Options that the rounds plan has no use for; they change speed only, not answers.
_SPEED_ONLY = {"root", "rules", "tree", "radius", "order", "eager_base", "seed_wave"}


def as_index(sites: DataFrame | SiteIndex, max_level: int = MAP_LEVEL) -> SiteIndex:
    if isinstance(sites, SiteIndex):
        return sites
    root = cells.world_square(sites)
    return SiteIndex(cells.with_code(sites, root), root, cells.site_pyramid(sites, root, max_level), max_level)


def choose_plan(n_sites: int, n_segments: int, n_queries: int) -> str:
    if n_queries > 1 and n_segments / n_queries <= 1_000_000 and n_sites <= MAX_GROUP_SITES:
        return "groups"
    return "broadcast" if n_segments <= MAX_SEGMENTS else "rounds"


def least_detour(
    sites: DataFrame | SiteIndex, segments: DataFrame, alpha: float | None = None, beta: int = 16, k: int = 1,
    plan: str = "auto", cost: bool = False, **options,
) -> DataFrame:
    """The k best sites of each query (query_id, rank, site_id, x, y, ad), or its counters.

    options: rule, root, rules, tree, radius, order, how, eager_base; see the engine."""
    if plan == "auto":
        n_sites = count_sites(sites)
        n_segments, n_queries = segments.agg(F.count("*"), F.count_distinct("query_id")).first()
        plan = choose_plan(n_sites, n_segments, n_queries)
    run = {"broadcast": plan_broadcast, "rounds": plan_rounds, "groups": plan_groups}[plan]
    if plan == "rounds":
        if cost:
            raise ValueError("the rounds plan has no counters; use another plan")
        odd = set(options) - _SPEED_ONLY - {"rule", "how"}
        if odd:
            raise TypeError(f"unknown options {sorted(odd)}")
        refine = beta if options.get("tree") in ("lazy", "eager") else None
        return run(sites, segments, alpha=alpha, k=k, rule=options.get("rule", "at_least"), how=options.get("how", "sum"), beta=refine)
    return run(sites, segments, alpha=alpha, beta=beta, k=k, cost=cost, **options)


def count_sites(sites: DataFrame | SiteIndex) -> int:
    """Of an index without reading its sites."""
    if not isinstance(sites, SiteIndex):
        return sites.count()
    return int(sites.pyramid.where("level = 0").agg(F.sum("n_sites")).first()[0])


def _pyramid(index: SiteIndex) -> engine.Pyramid:
    """The pyramid as arrays; its levels bound its size. Kept with the index, as sites are known beforehand."""
    kept = getattr(index, "_arrays", None)
    if kept is None:
        kept = index._arrays = _pyramid_arrays(index)
    return kept


def _pyramid_arrays(index: SiteIndex) -> engine.Pyramid:
    t = index.pyramid.where(F.col("level") <= MAP_LEVEL).select("level", "cell", "n_sites").toArrow()
    level, cell, n = (t.column(c).to_numpy() for c in ("level", "cell", "n_sites"))
    ix, iy = np.zeros(len(cell), np.int64), np.zeros(len(cell), np.int64)
    for bit in range(26):
        ix |= ((cell >> (2 * bit)) & 1) << bit
        iy |= ((cell >> (2 * bit + 1)) & 1) << bit
    key = (ix << 32) | iy
    out = {}
    for v in np.unique(level):
        rows = np.flatnonzero(level == v)
        rows = rows[np.argsort(key[rows])]
        out[int(v)] = (key[rows], n[rows])
    return engine.Pyramid((index.root.x0, index.root.y0, index.root.side), out)


def _samples(index: SiteIndex) -> tuple[np.ndarray, np.ndarray]:
    """One site of every cell at MAP_LEVEL, which bounds their number. Kept with the index."""
    kept = getattr(index, "_some", None)
    if kept is None:
        fine = [F.floor((F.col(c) - low) / index.root.side * (1 << MAP_LEVEL)) for c, low in (("x", index.root.x0), ("y", index.root.y0))]
        one = index.sites.groupBy(fine[0].alias("ix"), fine[1].alias("iy")).agg(F.min(F.struct("site_id", "x", "y")).alias("s"))
        t = one.select(F.col("s.x").cast("double").alias("x"), F.col("s.y").cast("double").alias("y")).toArrow()
        kept = index._some = (t.column("x").to_numpy(), t.column("y").to_numpy())
    return kept


def prepare(index: SiteIndex, broadcast: bool = False) -> SiteIndex:
    """Read what queries need of an index beforehand: its pyramid and samples, and with ``broadcast`` the sites for groups plans."""
    _pyramid(index)
    _samples(index)
    if broadcast:
        _site_arrays(index)
    return index


def plan_broadcast(
    sites: DataFrame | SiteIndex, segments: DataFrame, alpha: float | None = None, beta: int = 16, k: int = 1,
    rule: str = "at_least", root: str = "grow", cost: bool = False, seed_wave: bool = True, **options,
) -> DataFrame:
    many, packed = dealt.dealt_over(segments, MAX_GATHERED)
    if many:
        places = sites.sites if isinstance(sites, SiteIndex) else sites
        return dealt.plan_dealt(places, segments, many, alpha, beta, k, rule, root, cost, seed_wave, packed=packed, **options)
    index = as_index(sites)
    spark = index.sites.sparkSession
    queries = gather_query(segments)
    pyramid = _pyramid(index)
    prepared = {}
    for q, query in queries.items():
        blocks = engine.map_paths(query, pyramid, alpha, rule, root)
        square = pyramid.root if root == "sites" else engine.grown_root(pyramid.root, query.seg)[0]
        prepared[q] = (query, blocks, square, _seed(index, query, blocks, k, options.get("how", "sum")) if seed_wave else np.inf)
    live = live_filter(prepared.values(), pyramid.root[2], options.get("rules", engine.ALL_RULES), options.get("how", "sum"))
    shared = spark.sparkContext.broadcast(prepared)

    def run(batches):
        searches = {q: engine.Search(query, blocks, square, k=k, beta=beta, bound=bound, **options) for q, (query, blocks, square, bound) in shared.value.items()}
        for b in batches:
            ids, px, py = (b.column(i).to_numpy() for i in range(3))
            for s in searches.values():
                s.run(ids, px, py)
        state = {q: s.best for q, s in searches.items()}
        yield from _emit(state, {(q, name): v for q, s in searches.items() for name, v in s.cost.items()})

    base = index.sites if live is None else index.sites.where(live)
    return finish(base.select("site_id", F.col("x").cast("double"), F.col("y").cast("double")).mapInArrow(run, PARTIAL), k, cost)


def _seed(index: SiteIndex, query: engine.Query, blocks: engine.Blocks, k: int, how: str) -> float:
    """The k-th best full sum of a few of the index's samples, from the first q-blocks; infinite if there are too few."""
    sx, sy = _samples(index)
    picked: list[int] = []
    for i in engine.Search(query, blocks, index_root(index), k=k).visit_order():
        x0, y0, side = float(blocks.x0[i]), float(blocks.y0[i]), float(blocks.side[i])
        picked += np.flatnonzero((sx >= x0) & (sx < x0 + side) & (sy >= y0) & (sy < y0 + side)).tolist()
        if len(picked) >= max(k, SEEDS):
            break
    picked = picked[: max(k, SEEDS)]
    if len(picked) < k:
        return np.inf
    return float(np.sort(engine.total(query.path_distances(sx[picked], sy[picked]), query.w, how))[k - 1])


def index_root(index: SiteIndex) -> tuple[float, float, float]:
    return index.root.x0, index.root.y0, index.root.side


def square_filter(x0: float, y0: float, x1: float, y1: float) -> Column:
    """A range per axis, which Parquet can skip row groups by."""
    return (F.col("x") >= x0) & (F.col("x") <= x1) & (F.col("y") >= y0) & (F.col("y") <= y1)


def inner_square_filter(x0: float, y0: float, side: float, limit: float) -> Column | None:
    """Edge rule as a predicate on stored sites: not in the square shrunk by ``limit``. Row groups that lie in the
    shrunk square as a whole are skipped. None if nothing is left of it."""
    if not limit * 2 < side:
        return None
    inside = x0 + limit, x0 + side - limit, y0 + limit, y0 + side - limit
    return (F.col("x") <= inside[0]) | (F.col("x") >= inside[1]) | (F.col("y") <= inside[2]) | (F.col("y") >= inside[3])


def live_filter(searches, side: float, rules=engine.ALL_RULES, how: str = "sum") -> Column | None:
    """A scan filter: the q-blocks that the block rule can't drop under the seeded bounds, less their inner squares.

    searches: (query, blocks, root, bound) each. At most MAX_BOXES ranges come out: beyond that the nearest in Morton order are joined."""
    if "block" not in rules and "edge" not in rules:
        return None
    margin = side * 1e-9
    parts: list[tuple] = []
    for query, blocks, _, bound in searches:
        if not np.isfinite(bound):
            return None
        for i in blocks.q.tolist():
            x0, y0, s = float(blocks.x0[i]), float(blocks.y0[i]), float(blocks.side[i])
            if "block" in rules and engine.square_low(query, x0, y0, s, how) > bound * engine.SLACK:
                continue
            away = np.ones(query.n_paths, bool)
            away[query.path[blocks.rows[i]]] = False
            share = query.w[away].sum() if how == "sum" else query.w[away].max(initial=0.0)
            limit = bound * engine.SLACK / share + margin if "edge" in rules and share > 0 else np.inf
            parts.append((x0 - margin, y0 - margin, x0 + s + margin, y0 + s + margin, limit))
    if not parts:
        return F.lit(False)
    while len(parts) > MAX_BOXES:
        # neighbours on a coarse grid become one range; what is joined has no inner square
        parts.sort(key=lambda b: (_z_order(b, side), b))
        parts = [_joined(*parts[k: k + 2]) if k + 1 < len(parts) else parts[k] for k in range(0, len(parts), 2)]
    found = []
    for x0, y0, x1, y1, limit in parts:
        inner = inner_square_filter(x0, y0, x1 - x0, limit)
        found.append(square_filter(x0, y0, x1, y1) if inner is None else square_filter(x0, y0, x1, y1) & inner)
    return functools.reduce(Column.__or__, found)


def _z_order(box: tuple, side: float) -> int:
    ix, iy = (int(max(0.0, min(1023.0, (box[k] + box[k + 2]) / 2 / side * 256 + 512))) for k in (0, 1))
    return sum(((ix >> b) & 1) << (2 * b) | ((iy >> b) & 1) << (2 * b + 1) for b in range(10))


def _joined(a: tuple, b: tuple) -> tuple:
    return min(a[0], b[0]), min(a[1], b[1]), max(a[2], b[2]), max(a[3], b[3]), np.inf


class SiteArrays:
    """All sites as arrays, and their pyramid once a task needs it."""

    def __init__(self, ids: np.ndarray, px: np.ndarray, py: np.ndarray):
        self.ids, self.px, self.py = ids, px, py

    @functools.cached_property
    def square(self) -> tuple[float, float, float]:
        return engine.world(self.px, self.py)

    @functools.cached_property
    def pyramid(self) -> engine.Pyramid:
        levels = min(16, max(1, math.ceil(math.log2(max(2, len(self.ids)))) + 2))
        return engine.Pyramid.of_sites(self.px, self.py, self.square, levels)

    def solve(self, query: engine.Query, alpha: float | None, rule: str, root: str, **options):
        blocks = lambda: engine.map_paths(query, self.pyramid, alpha, rule, root)
        square = self.square if root == "sites" else engine.grown_root(self.square, query.seg)[0]
        search = engine.Search(query, blocks, square, **options)
        return search.run(self.ids, self.px, self.py), search.cost


def _site_arrays(sites: DataFrame | SiteIndex):
    """The sites, broadcast; with an index once for all its queries."""
    kept = getattr(sites, "_shared", None) if isinstance(sites, SiteIndex) else None
    if kept is not None:
        return kept
    base = sites.sites if isinstance(sites, SiteIndex) else sites
    n = count_sites(sites)
    if n > MAX_GROUP_SITES:
        raise ValueError(f"{n} sites are over the limit of {MAX_GROUP_SITES} for broadcasting; use another plan")
    t = base.select("site_id", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y")).toArrow()
    shared = base.sparkSession.sparkContext.broadcast(SiteArrays(*(t.column(c).to_numpy() for c in ("site_id", "x", "y"))))
    if isinstance(sites, SiteIndex):
        sites._shared = shared
    return shared


def plan_groups(
    sites: DataFrame | SiteIndex, segments: DataFrame, alpha: float | None = None, beta: int = 16, k: int = 1, rule: str = "at_least",
    root: str = "grow", cost: bool = False, one_query: bool = False, seed_wave: bool = True, **options,
) -> DataFrame:
    """One task per query, but for queries of over MAX_TASK_SEGMENTS segments, which are dealt by path.

    With ``one_query`` all segments are one query's, and go to a single task without a shuffle."""
    large = {} if one_query else dealt.queries_over(segments, MAX_TASK_SEGMENTS)
    if large:
        places, named = sites.sites if isinstance(sites, SiteIndex) else sites, F.col("query_id").isin(list(large))
        out = dealt.plan_dealt(places, segments.where(named), sum(large.values()), alpha, beta, k, rule, root, cost, seed_wave, **options)
        rest = segments.where(~named)
        return out.unionByName(plan_groups(sites, rest, alpha, beta, k, rule, root, cost, seed_wave=seed_wave, **options)) if rest.take(1) else out
    shared = _site_arrays(sites)
    cols = ["query_id", "path_id", "x1", "y1", "x2", "y2", *(["weight"] if "weight" in segments.columns else [])]

    def solved(table: pa.Table):
        if table.num_rows > MAX_SEGMENTS:
            raise ValueError(f"a query of over {MAX_SEGMENTS} segments; use another plan")
        q = table.column("query_id")[0].as_py()
        seg = np.column_stack([table.column(c).to_numpy() for c in cols[2:6]]).astype(float)
        query = engine.weighted_query(seg, table.column("path_id").to_numpy(), table.column("weight").to_numpy() if "weight" in cols else None)
        best, c = shared.value.solve(query, alpha, rule, root, k=k, beta=beta, **options)
        return list(_emit({q: best}, {(q, name): v for name, v in c.items()}))

    if one_query:

        def run(batches):
            table = pa.Table.from_batches(list(batches))
            if table.num_rows:
                if table.column("query_id").combine_chunks().unique().__len__() > 1:
                    raise ValueError("segments of several queries")
                yield from solved(table)

        return finish(segments.select(*cols).coalesce(1).mapInArrow(run, PARTIAL), k, cost)
    return finish(segments.select(*cols).groupBy("query_id").applyInArrow(lambda key, table: pa.Table.from_batches(solved(table)), PARTIAL), k, cost)


least_detour_batch = plan_groups


def _few(df: DataFrame, n: int, limit: int = MAX_BLOCKS) -> DataFrame:
    return F.broadcast(df) if n <= limit else df


def place_sites(sites: DataFrame, root: Root, max_level: int, m: mapping.Mapped, blocks: DataFrame, n_blocks: int) -> DataFrame:
    """Sites beside the blocks (ql, qx, qy, bx, by, bs, ...) that hold them, by the cells above each, with their depth.

    Blocks come to the sites as long as they are few."""
    finest = max_level + m.ups
    levels = F.explode(F.sequence(F.lit(0), F.lit(finest)))
    at = sites.select("site_id", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"), levels.alias("ql"))
    # cells are named in the grown root by the stored root's own cells, so rounding can't move a site
    up = (F.lit(finest) - F.col("ql")).cast("int")
    away = [round((a - b) / root.side) * (1 << max_level) for a, b in ((root.x0, m.root.x0), (root.y0, m.root.y0))]
    fine = lambda c, low, d: F.call_function("shiftright", cells.grid(F.col(c), low, root.side, max_level) + d, up)
    at = at.withColumn("qx", fine("x", root.x0, away[0])).withColumn("qy", fine("y", root.y0, away[1]))
    depth = F.greatest(F.lit(0.0), distance_to_boundary("x", "y", "bx", "by", "bs"))
    return at.join(_few(blocks, n_blocks), ["ql", "qx", "qy"]).withColumn("depth", depth)


def plan_rounds(
    sites: DataFrame | SiteIndex, segments: DataFrame, alpha: float | None = None, k: int = 1, rule: str = "at_least",
    step: float | None = None, max_level: int = MAP_LEVEL, how: str = "sum", beta: int | None = None,
) -> DataFrame:
    """Relational rings: each round reads the s-blocks whose gap lies in the next, doubled range.

    how: a site counts by the sum of its distances, or by the largest ("max"). With ``beta``, an s-block that is
    about to be read and holds over ``beta`` segments of one path is cut into quarters first, a level a round."""
    if how not in ("sum", "max"):
        raise ValueError(f"unknown how {how!r}")
    agg = {"sum": F.sum, "max": F.max}[how]
    index = as_index(sites, max_level)
    rounds = Rounds(index.sites.sparkSession)
    m = mapping.map_paths(index.pyramid, index.root, segments, index.max_level, alpha, rule)
    weighted = "weight" in segments.columns
    of_path = segments.groupBy("query_id", "path_id").agg((F.max(F.col("weight").cast("double")) if weighted else F.lit(1.0)).alias("w"))
    of_path = rounds.keep(of_path) if weighted else of_path
    t_of = rounds.keep(of_path.groupBy("query_id").agg(F.count("*").alias("t"), F.min("w").alias("w_min"), F.sum("w").alias("w_all")))
    n_queries = t_of.count()
    named = lambda df, kind, a, b: df.where(kind).select(
        "query_id", (F.col("level") + m.ups).alias(f"{a}l"), F.col("ix").alias(f"{a}x"), F.col("iy").alias(f"{a}y"),
        F.col("x0").alias(f"{b}x"), F.col("y0").alias(f"{b}y"), F.col("side").alias(f"{b}s"), "n_paths", "n_sites")
    q = named(m.blocks, "is_q", "q", "b").withColumnRenamed("n_paths", "in_block")
    n_blocks = q.count()

    placed = lambda blocks, n: place_sites(index.sites, index.root, index.max_level, m, blocks, n)

    # the seed: full sums of a few sites of the densest block that has enough
    dense = Window.partitionBy("query_id").orderBy(F.col("in_block").desc(), F.col("ql").desc(), "qx", "qy")
    top = q.where(F.col("n_sites") >= k).withColumn("r", F.row_number().over(dense)).where("r = 1").drop("r")
    some = Window.partitionBy("query_id").orderBy("site_id")
    seeds = placed(top, n_queries).withColumn("r", F.row_number().over(some)).where(F.col("r") <= max(k, SEEDS)).select("query_id", "site_id", "x", "y")
    seg_d = F.min(point_segment_distance("x", "y", "x1", "y1", "x2", "y2")).alias("d")
    seed_d = segments.drop("weight").join(_few(seeds, n_queries * max(k, SEEDS)), "query_id").groupBy("query_id", "site_id", "path_id").agg(seg_d)
    seed_ads = seed_d.join(of_path, ["query_id", "path_id"]).groupBy("query_id", "site_id").agg(agg(F.col("d") * F.col("w")).alias("ad"))
    kth = Window.partitionBy("query_id").orderBy("ad", "site_id")
    bound = rounds.keep(seed_ads.withColumn("r", F.row_number().over(kth)).where(F.col("r") == k).select("query_id", F.col("ad").alias("bound")))
    # only sites that the edge rule leaves are ever written
    known = rounds.keep(q.join(_few(t_of, n_queries), "query_id").join(_few(bound, n_queries), "query_id", "left"))
    state_cols = ["query_id", "site_id", "x", "y", "ql", "qx", "qy", "bx", "by", "bs", "t", "w_min", "w_all", "depth"]
    live = rounds.keep(boundary_filter(placed(known, n_blocks), how).select(*state_cols))
    s = named(m.blocks, "is_s", "s", "a").drop("n_paths", "n_sites")
    seg = m.segments.select("query_id", (F.col("level") + m.ups).alias("sl"), F.col("ix").alias("sx"), F.col("iy").alias("sy"), "path_id", "x1", "y1", "x2", "y2")
    step = step or index.root.side / 64
    finest = index.max_level + m.ups
    seen, done = None, None
    last, reach = -1.0, 0.0
    while True:
        over = reach >= m.root.side * math.sqrt(2)
        blocks = rounds.keep(live.select("query_id", "ql", "qx", "qy", "bx", "by", "bs").distinct())
        ring = rounds.keep(ring_pairs(blocks, s, m.root.side, last, reach, finest))
        if beta is not None:
            s, seg, finer = refine(rounds, ring, s, seg, m.root, beta, finest)
            if finer:
                finest += 1
                ring = rounds.keep(ring_pairs(blocks, s, m.root.side, last, reach, finest))
        got = live.join(ring, ["query_id", "ql", "qx", "qy"]).join(seg, ["query_id", "sl", "sx", "sy"]).groupBy("query_id", "site_id", "path_id").agg(seg_d)
        if seen is not None:
            kept = seen.join(live.select("query_id", "site_id"), ["query_id", "site_id"], "left_semi")
            got = kept.unionByName(got).groupBy("query_id", "site_id", "path_id").agg(F.min("d").alias("d"))
        seen = rounds.keep(got)
        radius = F.lit(float("inf")) if over else F.col("depth") + reach
        with_w = seen.join(of_path, ["query_id", "path_id"]) if weighted else seen.withColumn("w", F.lit(1.0))
        state = live.join(with_w, ["query_id", "site_id"], "left").groupBy(*state_cols).agg(
            ad_lower_bound(F.col("d"), radius, F.col("t"), how, F.col("w"), F.col("w_all"), F.col("w_min")).alias("low"),
            agg(F.col("d") * F.col("w")).alias("ad"), (F.count("d") == F.col("t")).alias("all_seen"), F.max("d").alias("far"), F.first(radius).alias("r"))
        state = rounds.keep(state.withColumn("exact", F.col("all_seen") & (F.col("far") <= F.col("r"))))
        fresh = state.where("exact").select("query_id", "site_id", "x", "y", "ad")
        done = rounds.keep(fresh if done is None else done.unionByName(fresh))
        if over:
            break
        best = done.withColumn("r", F.row_number().over(kth)).where(F.col("r") == k).select("query_id", F.col("ad").alias("bound"))
        bound = rounds.keep(bound.unionByName(best).groupBy("query_id").agg(F.min("bound").alias("bound")))
        live = prune_by_bound(state.where("not exact").join(_few(bound, n_queries), "query_id", "left"))
        live = rounds.keep(live.select(*state_cols))
        if not live.take(1):
            break
        last, reach = reach, step if reach == 0 else reach * 2
    w = Window.partitionBy("query_id").orderBy(F.round("ad", 6), "site_id")
    return done.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "site_id", "x", "y", "ad")


def _up(c: str, levels: Column) -> Column:
    return F.call_function("shiftright", F.col(c), levels.cast("int"))


def cell_gap(side: float) -> Column:
    """Gap between cells (ql, qx, qy) and (sl, sx, sy) of a root of that side; scaled by powers of two only, so never more than the gap of a part."""
    level = F.greatest("ql", "sl")
    at = lambda c, of: F.call_function("shiftleft", c.cast("long"), (level - F.col(of)).cast("int"))

    def apart(a: str, b: str) -> Column:
        q, s = F.col(a), F.col(b)
        return F.greatest(F.lit(0), at(s, "sl") - at(q + 1, "ql"), at(q, "ql") - at(s + 1, "sl")).cast("double")

    gx, gy = apart("qx", "sx"), apart("qy", "sy")
    return F.sqrt(gx * gx + gy * gy) * (F.lit(side) / F.pow(F.lit(2.0), level))


def ring_pairs(q: DataFrame, s: DataFrame, side: float, last: float, reach: float, finest: int) -> DataFrame:
    """(q-block, s-block) pairs of a query whose gap is over ``last`` and at most ``reach``, by equi joins on cells.

    Take the coarser of the two blocks' levels, but none whose cells aren't larger than ``reach``: there the
    blocks' cells are the same or neighbours (with cells as large as ``reach``, a whole one may lie between). So the coarser
    block goes to the nine cells about its own, and meets the cell that holds the finer one. No block pair is made that isn't near.
    Gaps come from cell numbers, so a block's quarters are never nearer than it, and no pair slips between two rings."""
    deepest = next((d for d in range(finest, 0, -1) if side / (1 << d) > reach), 0)
    nine = F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (-1, 0, 1) for b in (-1, 0, 1)])).alias("n")
    own = lambda df, p: df.withColumn("m", F.least(F.col(f"{p}l"), F.lit(deepest)).cast("int"))

    def around(df: DataFrame, p: str) -> DataFrame:
        x = own(df, p).select(*df.columns, "m", nine)
        up = F.col(f"{p}l") - F.col("m")
        return x.select(*df.columns, "m", (_up(f"{p}x", up) + F.col("n.a")).alias("cx"), (_up(f"{p}y", up) + F.col("n.b")).alias("cy"))

    def above(df: DataFrame, p: str, with_own: bool) -> DataFrame:
        x = own(df, p).withColumnRenamed("m", "top")
        if not with_own:
            x = x.where("top > 0")
        x = x.select(*df.columns, F.explode(F.sequence(F.lit(0), F.col("top") - (0 if with_own else 1))).alias("m"))
        up = F.col(f"{p}l") - F.col("m")
        return x.select(*df.columns, "m", _up(f"{p}x", up).alias("cx"), _up(f"{p}y", up).alias("cy"))

    keys = ["query_id", "m", "cx", "cy"]
    pairs = around(q, "q").join(above(s, "s", True), keys).unionByName(above(q, "q", False).join(around(s, "s"), keys))
    gap = cell_gap(side)
    return pairs.where((gap > last) & (gap <= reach)).select("query_id", "ql", "qx", "qy", "sl", "sx", "sy")


def refine(rounds: Rounds, ring: DataFrame, s: DataFrame, seg: DataFrame, root: Root, beta: int, finest: int) -> tuple[DataFrame, DataFrame, bool]:
    """Probed s-blocks with over ``beta`` segments of one path cut into quarters: (s-blocks, segments, whether any was)."""
    key = ["query_id", "sl", "sx", "sy"]
    probed = ring.select(*key).distinct()
    big = seg.join(probed, key, "left_semi").groupBy(*key, "path_id").count().where((F.col("count") > beta) & (F.col("sl") < cells.MAX_DEPTH))
    big = rounds.keep(big.select(*key).distinct())
    if not big.take(1):
        return s, seg, False
    quarter = F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (0, 1) for b in (0, 1)])).alias("k")
    rest = ["path_id", "x1", "y1", "x2", "y2"]
    cut = seg.join(big, key, "left_semi").select("query_id", (F.col("sl") + 1).alias("sl"), "sx", "sy", *rest, quarter)
    cut = cut.select("query_id", "sl", (F.col("sx") * 2 + F.col("k.a")).alias("sx"), (F.col("sy") * 2 + F.col("k.b")).alias("sy"), *rest)
    side = F.lit(root.side) / F.pow(F.lit(2.0), F.col("sl"))
    x0, y0 = F.lit(root.x0) + F.col("sx") * side, F.lit(root.y0) + F.col("sy") * side
    # a little wider, so that no segment falls between two quarters whose common side is rounded twice
    more = max(abs(root.x0), abs(root.y0), root.side) * 1e-12
    cut = rounds.keep(cut.where(segment_hits_box("x1", "y1", "x2", "y2", x0 - more, y0 - more, side + 2 * more)))
    new = cut.select(*key).distinct().select(*key, x0.alias("ax"), y0.alias("ay"), side.alias("as"))
    s = rounds.keep(s.join(big, key, "left_anti").unionByName(new))
    return s, rounds.keep(seg.join(big, key, "left_anti").unionByName(cut)), True


def boundary_filter(cands: DataFrame, how: str = "sum") -> DataFrame:
    """Edge rule: rows (t, in_block, depth, bound; w_min, if paths have weights) whose depth a best site may have."""
    away = F.col("t") - F.col("in_block")
    # each path away from the block is as far as the depth; the largest distance counts only one of them
    share = (away if how == "sum" else F.lit(1)) * (F.col("w_min") if "w_min" in cands.columns else F.lit(1.0))
    limit = F.when((away > 0) & (share > 0), F.coalesce("bound", F.lit(float("inf"))) / share).otherwise(F.lit(float("inf")))
    return cands.where(F.col("depth") <= limit * engine.SLACK)


def ad_lower_bound(d, radius, t, how: str = "sum", w=None, w_all=None, w_min=None):
    """Aggregate: sum (or largest) of min(seen distance, radius), and the radius for every path not seen, by weights if given."""
    unseen = t - F.count(d)
    value = F.least(d, radius) if w is None else F.least(d, radius) * w
    if how == "max":
        rest = F.max(radius) if w is None else F.max(radius) * w_min
        # an infinite radius times no weight is no bound
        return F.greatest(F.coalesce(F.max(value), F.lit(0.0)), F.when((unseen > 0) & ~F.isnan(rest), rest).otherwise(F.lit(0.0)))
    rest = unseen * F.max(radius) if w is None else (w_all - F.coalesce(F.sum(w), F.lit(0.0))) * F.max(radius)
    return F.coalesce(F.sum(value), F.lit(0.0)) + F.when((unseen > 0) & ~F.isnan(rest), rest).otherwise(F.lit(0.0))


def prune_by_bound(cands: DataFrame) -> DataFrame:
    return cands.where(F.col("low") <= F.coalesce("bound", F.lit(float("inf"))) * engine.SLACK)
