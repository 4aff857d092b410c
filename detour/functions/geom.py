"""Planar geometry as Column expressions; everything stays inside generated code.

A segment is four columns x1, y1, x2, y2; a box is x0, y0 and its side. Distances are Euclidean
doubles. A segment of zero length is a point.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F


def _d(c) -> Column:
    return (F.col(c) if isinstance(c, str) else c).cast("double")


def _along(px: Column, py: Column, x1: Column, y1: Column, x2: Column, y2: Column) -> Column:
    """Where on the segment (0..1) its nearest point lies."""
    dx, dy = x2 - x1, y2 - y1
    norm = dx * dx + dy * dy
    t = ((px - x1) * dx + (py - y1) * dy) / F.when(norm > 0, norm)
    return F.greatest(F.lit(0.0), F.least(F.lit(1.0), F.coalesce(t, F.lit(0.0))))


def point_segment_distance(px, py, x1, y1, x2, y2) -> Column:
    px, py, x1, y1, x2, y2 = map(_d, (px, py, x1, y1, x2, y2))
    t = _along(px, py, x1, y1, x2, y2)
    ex, ey = px - (x1 + t * (x2 - x1)), py - (y1 + t * (y2 - y1))
    return F.sqrt(ex * ex + ey * ey)


def nearest_point_on_segment(px, py, x1, y1, x2, y2) -> Column:
    """struct(d, x, y): the distance and the point it is taken to."""
    px, py, x1, y1, x2, y2 = map(_d, (px, py, x1, y1, x2, y2))
    t = _along(px, py, x1, y1, x2, y2)
    return F.struct(point_segment_distance(px, py, x1, y1, x2, y2).alias("d"), (x1 + t * (x2 - x1)).alias("x"), (y1 + t * (y2 - y1)).alias("y"))


def path_distance_array(px, py, pts) -> Column:
    """Distance to a polyline given as array<struct<x, y>>; one vertex is a point, none gives null."""
    px, py = _d(px), _d(py)
    pts = F.col(pts) if isinstance(pts, str) else pts
    tail = F.when(F.size(pts) > 1, F.slice(pts, 2, F.size(pts))).otherwise(pts)
    head = F.slice(pts, 1, F.greatest(F.size(pts) - 1, F.lit(1)))
    return F.array_min(F.zip_with(head, tail, lambda a, b: point_segment_distance(px, py, a["x"], a["y"], b["x"], b["y"])))


def distance_to_boundary(px, py, x0, y0, side) -> Column:
    """Of a point inside a square to its nearest side."""
    px, py, x0, y0, side = map(_d, (px, py, x0, y0, side))
    return F.least(px - x0, x0 + side - px, py - y0, y0 + side - py)


def box_box_distance(ax, ay, aside, bx, by, bside) -> Column:
    """Gap between two squares; 0 where they touch."""
    ax, ay, aside, bx, by, bside = map(_d, (ax, ay, aside, bx, by, bside))
    gx = F.greatest(F.lit(0.0), bx - (ax + aside), ax - (bx + bside))
    gy = F.greatest(F.lit(0.0), by - (ay + aside), ay - (by + bside))
    return F.sqrt(gx * gx + gy * gy)


def point_box_distance(px, py, x0, y0, side) -> Column:
    return box_box_distance(px, py, F.lit(0.0), x0, y0, side)


def segment_hits_box(x1, y1, x2, y2, x0, y0, side) -> Column:
    """Closed segment against closed square, by clipping against both slabs."""
    x1, y1, x2, y2, x0, y0, side = map(_d, (x1, y1, x2, y2, x0, y0, side))
    lo, hi = F.lit(0.0), F.lit(1.0)
    outside = F.lit(False)
    for a, b, low in ((x1, x2, x0), (y1, y2, y0)):
        d = b - a
        safe = F.when(d != 0, d)
        t0, t1 = (low - a) / safe, (low + side - a) / safe
        lo = F.greatest(lo, F.coalesce(F.least(t0, t1), F.lit(0.0)))
        hi = F.least(hi, F.coalesce(F.greatest(t0, t1), F.lit(1.0)))
        outside = outside | ((d == 0) & ((a < low) | (a > low + side)))
    return ~outside & (lo <= hi)


def segment_box_distance(x1, y1, x2, y2, x0, y0, side) -> Column:
    """0 if they meet, else the least of the end points' and corners' distances."""
    x1, y1, x2, y2, x0, y0, side = map(_d, (x1, y1, x2, y2, x0, y0, side))
    corners = [(x0 + dx, y0 + dy) for dx in (F.lit(0.0), side) for dy in (F.lit(0.0), side)]
    far = F.least(point_box_distance(x1, y1, x0, y0, side), point_box_distance(x2, y2, x0, y0, side), *[point_segment_distance(cx, cy, x1, y1, x2, y2) for cx, cy in corners])
    return F.when(segment_hits_box(x1, y1, x2, y2, x0, y0, side), F.lit(0.0)).otherwise(far)


def vertices_to_segments(vertices: DataFrame) -> DataFrame:
    """(query_id, path_id, seq, x, y) to segments; a path of one vertex gives one of zero length."""
    w = Window.partitionBy("query_id", "path_id").orderBy("seq")
    nxt = vertices.select("query_id", "path_id", (F.row_number().over(w)).cast("long").alias("seg_no"), F.col("x").alias("x1"), F.col("y").alias("y1"), F.lead("x").over(w).alias("x2"), F.lead("y").over(w).alias("y2"))
    alone = (F.col("seg_no") == 1) & F.col("x2").isNull()
    return nxt.where(F.col("x2").isNotNull() | alone).select("query_id", "path_id", "seg_no", "x1", "y1", F.coalesce("x2", "x1").alias("x2"), F.coalesce("y2", "y1").alias("y2"))


def segments_to_paths(segments: DataFrame) -> DataFrame:
    """(query_id, path_id, pts): vertex arrays in order. One path is one row."""
    ordered = F.sort_array(F.collect_list(F.struct("seg_no", "x1", "y1", "x2", "y2")))
    g = segments.groupBy("query_id", "path_id").agg(ordered.alias("s"))
    point = lambda a, b: F.struct(a.alias("x"), b.alias("y"))
    pts = F.concat(F.transform("s", lambda s: point(s["x1"], s["y1"])), F.array(point(F.element_at("s", -1)["x2"], F.element_at("s", -1)["y2"])))
    return g.select("query_id", "path_id", pts.alias("pts"))


def explode_paths(paths: DataFrame) -> DataFrame:
    p = paths.select("query_id", "path_id", F.posexplode("pts").alias("pos", "p"))
    return p.select("query_id", "path_id", (F.col("pos") + 1).cast("long").alias("seq"), F.col("p.x").alias("x"), F.col("p.y").alias("y"))


def path_length(segments: DataFrame) -> DataFrame:
    dx, dy = F.col("x2") - F.col("x1"), F.col("y2") - F.col("y1")
    return segments.groupBy("query_id", "path_id").agg(F.count("*").alias("n_segments"), F.sum(F.sqrt(dx * dx + dy * dy)).alias("length"))


def clip_path(segments: DataFrame, first_n: int) -> DataFrame:
    return segments.where(F.col("seg_no") <= first_n)


def densify(segments: DataFrame, parts: int) -> DataFrame:
    """Every segment cut into ``parts`` equal ones; distances stay as they are."""
    k = segments.withColumn("_k", F.explode(F.sequence(F.lit(0), F.lit(parts - 1))))
    at = lambda a, b, t: F.col(a) + (F.col(b) - F.col(a)) * t / parts
    return k.select("query_id", "path_id", ((F.col("seg_no") - 1) * parts + F.col("_k") + 1).alias("seg_no"), at("x1", "x2", F.col("_k")).alias("x1"), at("y1", "y2", F.col("_k")).alias("y1"), at("x1", "x2", F.col("_k") + 1).alias("x2"), at("y1", "y2", F.col("_k") + 1).alias("y2"))


def resample(segments: DataFrame, step: float) -> DataFrame:
    """Every segment cut into equal parts no longer than ``step``; distances stay as they are."""
    dx, dy = F.col("x2") - F.col("x1"), F.col("y2") - F.col("y1")
    n = F.greatest(F.lit(1), F.ceil(F.sqrt(dx * dx + dy * dy) / step)).cast("int")
    k = segments.withColumn("_n", n).withColumn("_k", F.explode(F.sequence(F.lit(0), F.col("_n") - 1)))
    at = lambda a, b, t: F.col(a) + (F.col(b) - F.col(a)) * t / F.col("_n")
    w = Window.partitionBy("query_id", "path_id").orderBy("seg_no", "_k")
    ends = [at(f"{c}1", f"{c}2", F.col("_k") + more).alias(f"{c}{1 + more}") for more in (0, 1) for c in ("x", "y")]
    return k.select("query_id", "path_id", F.row_number().over(w).cast("long").alias("seg_no"), *ends)


def project_lonlat(lon, lat, lat0: float) -> tuple[Column, Column]:
    """Kilometres east and north, equirectangular about a reference latitude."""
    return _d(lon) * F.cos(F.radians(F.lit(lat0))) * 111.32, _d(lat) * 110.574
