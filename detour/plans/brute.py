"""The query by exhaustion: relational, with early stop in a kernel, and with early stop in rounds."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F

from detour.functions.geom import point_segment_distance
from detour.operators.engine import Query, scan, weighted_query
from detour.plans.shared import Rounds

#: Broadcast of one query's segments is allowed up to this many (40 bytes each).
MAX_SEGMENTS = 5_000_000
#: Segments are gathered by the driver up to this many (about 1.7 KB each, all copies); more are dealt by path.
MAX_GATHERED = 500_000
#: Rows that segments meet are broadcast up to this many (about 50 bytes each).
MAX_MET = 500_000
#: Segments of a partition there.
PART_SEGMENTS = 25_000
#: Sites of a pack and segments of a piece of a path there, at most or about.
PACK_SITES, PIECE_SEGMENTS = 128, 256
ANSWER = "query_id long, rank int, site_id long, x double, y double, ad double"


def detours(sites: DataFrame, segments: DataFrame) -> DataFrame:
    """(query_id, site_id, path_id, d): the least distance of every site to every path."""
    return all_pairs(sites, segments).groupBy("query_id", "site_id", "path_id").agg(F.min("d").alias("d"))


def beside(rows: DataFrame, segments: DataFrame | None = None) -> DataFrame:
    """rows (made of ``segments``, if not the segments themselves) with a broadcast hint, as long as the segments are few."""
    n = (rows if segments is None else segments).count()
    return F.broadcast(rows) if n <= MAX_SEGMENTS else rows


def dealt_to(segments: DataFrame) -> int:
    """Partitions that segments are dealt to by path: as many as the session shuffles to, more if there are many."""
    return max(int(segments.sparkSession.conf.get("spark.sql.shuffle.partitions")), segments.count() // PART_SEGMENTS)


def met(sites: DataFrame, segments: DataFrame) -> DataFrame:
    """(site_id[], px[], py[], path_id, x1[], y1[], x2[], y2[]): every pack of sites with every piece of a path, dealt by path, so that
    few sites in one file use every core and minima by path need no shuffle. All pairs are of a row's arrays; none is a row of its own."""
    n = sites.count()
    packs = sites.groupBy(F.pmod(F.xxhash64("site_id"), F.lit(max(1, n // PACK_SITES))).alias("pack")).agg(F.collect_list(F.struct("site_id", F.col("x").cast("double").alias("x"), F.col("y").cast("double").alias("y"))).alias("p"))
    packs = packs.select(*(F.col(f"p.{c}").alias(a) for c, a in (("site_id", "site_id"), ("x", "px"), ("y", "py"))))
    ends = [F.col(c).cast("double").alias(c) for c in ("x1", "y1", "x2", "y2")]
    pieces = segments.repartition(dealt_to(segments), "path_id").groupBy("path_id", F.floor(F.col("seg_no") / PIECE_SEGMENTS).alias("piece")).agg(F.collect_list(F.struct(*ends)).alias("s"))
    pieces = pieces.select("path_id", *(F.col(f"s.{c}").alias(c) for c in ("x1", "y1", "x2", "y2")))
    return packs.crossJoin(beside(pieces, segments)) if n > MAX_MET else pieces.crossJoin(F.broadcast(packs))


def all_pairs(sites: DataFrame, segments: DataFrame) -> DataFrame:
    return sites.select("site_id", "x", "y").crossJoin(beside(segments)).select("query_id", "site_id", "x", "y", "path_id", "seg_no", point_segment_distance("x", "y", "x1", "y1", "x2", "y2").alias("d"))


def aggregate_distance(d: DataFrame, how: str = "sum", weight: Column | None = None) -> DataFrame:
    value = F.col("d") if weight is None else F.col("d") * weight
    agg = {"sum": F.sum, "max": F.max, "min": F.min}[how](value)
    return d.groupBy("query_id", "site_id").agg(agg.alias("ad"))


def all_ads(sites: DataFrame, segments: DataFrame, how: str = "sum", weight: Column | None = None) -> DataFrame:
    return aggregate_distance(detours(sites, segments), how, weight)


def top_k(ads: DataFrame, k: int = 1) -> DataFrame:
    """(query_id, rank, site_id, ad); ties in the rounded sum go to the smaller site."""
    w = Window.partitionBy("query_id").orderBy(F.round("ad", 6), "site_id")
    return ads.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "site_id", "ad")


def least_detour_naive(sites: DataFrame, segments: DataFrame, k: int = 1, how: str = "sum", weight: Column | None = None) -> DataFrame:
    return top_k(all_ads(sites, segments, how, weight), k)


def group_nearest_site(sites: DataFrame, points: DataFrame, k: int = 1) -> DataFrame:
    """Paths that are single points: (query_id, path_id, x, y). Many are dealt by path, and only sums a site leave the tasks."""
    seg = points.select("query_id", "path_id", F.lit(1).cast("long").alias("seg_no"), F.col("x").alias("x1"), F.col("y").alias("y1"), F.col("x").alias("x2"), F.col("y").alias("y2"))
    from detour.plans import dealt

    return top_k(dealt.all_ads(sites, seg), k)


def _checked(rows: DataFrame, limit: int) -> pa.Table:
    """All rows, unless a count finds them too many; plan-time sizes of compressed files prove nothing."""
    if rows.count() > limit:
        raise ValueError(f"over the limit of {limit} segments for broadcasting; use the relational plan")
    return rows.toArrow()


def gather_query(segments: DataFrame, limit: int = MAX_SEGMENTS) -> dict[int, Query]:
    """Segments of queries as arrays, for broadcasting; refused beyond ``limit`` segments."""
    cols = ["query_id", "path_id", "x1", "y1", "x2", "y2", *(["weight"] if "weight" in segments.columns else [])]
    t = _checked(segments.select(*cols), limit)
    if not len(t):
        raise ValueError("a query needs at least one path")
    q = t.column("query_id").to_numpy()
    seg = np.column_stack([t.column(c).to_numpy() for c in cols[2:6]]).astype(float)
    path = t.column("path_id").to_numpy()
    weight = t.column("weight").to_numpy() if "weight" in cols else None
    return {int(v): weighted_query(seg[q == v], path[q == v], None if weight is None else weight[q == v]) for v in np.unique(q)}


def least_detour_early_stop(sites: DataFrame, segments: DataFrame, k: int = 1, path_order: str = "id", early_stop: bool = True, cost: bool = False) -> DataFrame:
    """Site partitions scanned on their own, each with its own running best; winners meet at the end.

    With ``cost`` the result is (query_id, counter, value) instead. Segments that are too many to gather are dealt by path."""
    from detour.plans import dealt

    many, packed = dealt.dealt_over(segments, MAX_GATHERED)
    if many:
        return dealt.scan_dealt(sites, segments, many, k, early_stop, cost, packed=packed)
    queries = sites.sparkSession.sparkContext.broadcast(gather_query(segments))

    def run(batches):
        state: dict[int, list] = {q: [] for q in queries.value}
        total: dict[tuple[int, str], int] = {}
        for b in batches:
            ids, px, py = (b.column(i).to_numpy() for i in range(3))
            for q, query in queries.value.items():
                bound = state[q][k - 1][0] if len(state[q]) >= k else np.inf
                best, c = scan(query, ids, px, py, k, early_stop, path_order, bound)
                state[q] = sorted([*state[q], *best])[:k]
                for name, v in c.items():
                    total[q, name] = total.get((q, name), 0) + v
        yield from _emit(state, total)

    return finish(sites.select("site_id", F.col("x").cast("double"), F.col("y").cast("double")).mapInArrow(run, PARTIAL), k, cost)


PARTIAL = "query_id long, site_id long, x double, y double, ad double, counter string, value long"


def _emit(state: dict[int, list], total: dict[tuple[int, str], int]):
    rows = [(q, s, x, y, ad, None, None) for q, best in state.items() for ad, s, x, y in best]
    rows += [(q, None, None, None, None, name, int(v)) for (q, name), v in total.items()]
    kinds = [pa.int64(), pa.int64(), pa.float64(), pa.float64(), pa.float64(), pa.string(), pa.int64()]
    names = ["query_id", "site_id", "x", "y", "ad", "counter", "value"]
    yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], names=names)


def finish(partial: DataFrame, k: int, cost: bool) -> DataFrame:
    """Tasks' best sites to the k best, or their counters to sums."""
    if cost:
        return partial.where("counter is not null").groupBy("query_id", "counter").agg(F.sum("value").alias("value"))
    w = Window.partitionBy("query_id").orderBy(F.round("ad", 6), "site_id")
    return partial.where("site_id is not null").withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "site_id", "x", "y", "ad")


def least_detour_early_stop_rounds(sites: DataFrame, segments: DataFrame, chunks: int = 4, k: int = 1) -> DataFrame:
    """Early stop as relational rounds: paths come in chunks, and between rounds sites go whose partial
    sum is over the bound, the full sum of the sites that were best after the first chunk."""
    spark = sites.sparkSession
    rounds = Rounds(spark)
    paths = segments.select("query_id", "path_id").distinct().withColumn("_chunk", F.pmod(F.xxhash64("query_id", "path_id"), F.lit(chunks)).cast("int"))
    seg = rounds.keep(segments.join(F.broadcast(paths), ["query_id", "path_id"]))
    live = sites.select("site_id", "x", "y").crossJoin(F.broadcast(segments.select("query_id").distinct())).withColumn("part", F.lit(0.0))
    bound = None
    for c in range(chunks):
        pairs = live.join(F.broadcast(seg.where(F.col("_chunk") == c)), "query_id")
        d = pairs.groupBy("query_id", "site_id", "path_id").agg(F.min(point_segment_distance("x", "y", "x1", "y1", "x2", "y2")).alias("d"))
        live = live.join(d.groupBy("query_id", "site_id").agg(F.sum("d").alias("more")), ["query_id", "site_id"], "left").select("query_id", "site_id", "x", "y", (F.col("part") + F.coalesce("more", F.lit(0.0))).alias("part"))
        live = rounds.keep(live)
        if bound is None:
            w = Window.partitionBy("query_id").orderBy("part", "site_id")
            seeds = live.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k)
            full = aggregate_distance(seeds.join(F.broadcast(segments), "query_id").groupBy("query_id", "site_id", "path_id").agg(F.min(point_segment_distance("x", "y", "x1", "y1", "x2", "y2")).alias("d")))
            bound = rounds.keep(full.groupBy("query_id").agg(F.max("ad").alias("bound")))
        live = live.join(F.broadcast(bound), "query_id").where(F.col("part") <= F.col("bound") * (1 + 1e-9)).drop("bound")
    w = Window.partitionBy("query_id").orderBy(F.round("part", 6), "site_id")
    return live.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k).select("query_id", "rank", "site_id", F.col("part").alias("ad"))
