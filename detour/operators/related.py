"""Related location queries over finite candidate tables.

Pairs are made by joins with one broadcast side behind a size check; minima and sums follow as
aggregations with map-side combining. Ties go to the smaller id.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from detour.plans.brute import detours

MAX_SMALL = 1_000_000


def _dist() -> F.Column:
    dx, dy = F.col("x") - F.col("cx"), F.col("y") - F.col("cy")
    return F.sqrt(dx * dx + dy * dy)


def _pairs(objects: DataFrame, cands: DataFrame) -> DataFrame:
    c = cands.select(F.col("site_id").alias("cand_id"), F.col("x").alias("cx"), F.col("y").alias("cy"))
    small = c.count()
    if small > MAX_SMALL:
        raise ValueError(f"{small} candidates are over the limit of {MAX_SMALL} for this join")
    return objects.crossJoin(F.broadcast(c)).withColumn("d", _dist())


def nearest(objects: DataFrame, cands: DataFrame) -> DataFrame:
    """objects with the nearest candidate (cand_id, d)."""
    keep = objects.columns
    best = F.min(F.struct("d", "cand_id")).alias("m")
    return _pairs(objects, cands).groupBy(*keep).agg(best).select(*keep, F.col("m.cand_id").alias("cand_id"), F.col("m.d").alias("d"))


def max_influence(cands: DataFrame, objects: DataFrame, k: int = 10) -> DataFrame:
    """Candidates by the weight of the objects they are nearest to."""
    near = nearest(objects.select("object_id", "x", "y", "weight"), cands)
    return near.groupBy(F.col("cand_id").alias("site_id")).agg(F.sum("weight").alias("influence")).orderBy(F.desc("influence"), "site_id").limit(k)


def nearest_circle_cover(sites: DataFrame, objects: DataFrame, cands: DataFrame, k: int = 10) -> DataFrame:
    """Candidates by the weight of the circles (object to its nearest site) they lie in."""
    circles = nearest(objects.select("object_id", "x", "y", "weight"), sites).select("object_id", "x", "y", "weight", F.col("d").alias("radius"))
    inside = _pairs(circles, cands).where("d <= radius")
    return inside.groupBy(F.col("cand_id").alias("site_id")).agg(F.sum("weight").alias("covered")).orderBy(F.desc("covered"), "site_id").limit(k)


def min_dist_site(sites: DataFrame, objects: DataFrame, cands: DataFrame, k: int = 10) -> DataFrame:
    """Candidates by the mean weighted distance of objects to their nearest site once it is added."""
    old = nearest(objects.select("object_id", "x", "y", "weight"), sites).select("object_id", "x", "y", "weight", F.col("d").alias("d_old"))
    both = _pairs(old, cands).groupBy(F.col("cand_id").alias("site_id"))
    cost = (F.sum(F.col("weight") * F.least("d_old", "d")) / F.sum("weight")).alias("mean_distance")
    return both.agg(cost).orderBy("mean_distance", "site_id").limit(k)


def amenity_access(sites: DataFrame, amenities: DataFrame, kind: str = "label", k: int = 10) -> DataFrame:
    """Sites by the summed distance to the nearest amenity of every kind."""
    a = amenities.select(F.col(kind).alias("kind"), F.col("x").alias("cx"), F.col("y").alias("cy"))
    per_kind = sites.select("site_id", "x", "y").crossJoin(F.broadcast(a)).groupBy("site_id", "kind").agg(F.min(_dist()).alias("d"))
    return per_kind.groupBy("site_id").agg(F.sum("d").alias("cost")).orderBy(F.round("cost", 6), "site_id").limit(k)


def nearest_site_per_path(sites: DataFrame, segments: DataFrame) -> DataFrame:
    m = detours(sites, segments).groupBy("query_id", "path_id").agg(F.min(F.struct("d", "site_id")).alias("m"))
    return m.select("query_id", "path_id", F.col("m.site_id").alias("site_id"), F.col("m.d").alias("d"))


def most_paths_nearest(sites: DataFrame, segments: DataFrame, k: int = 10) -> DataFrame:
    near = nearest_site_per_path(sites, segments)
    return near.groupBy("query_id", "site_id").agg(F.count("*").alias("n_paths")).orderBy(F.desc("n_paths"), "site_id").limit(k)
