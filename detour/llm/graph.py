"""Connected components of an edge table, without gathering edges anywhere.

Alternates two star rewrites until nothing changes: every vertex points its
larger neighbours at its smallest one, then its smaller neighbours too. Each
round is two aggregations with map-side combining and two equi joins (which
Spark can split where a hub is hot), and is written out to cut lineage.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, functions as F

from detour.llm.store import Scratch


def _least(edges: DataFrame) -> DataFrame:
    return edges.groupBy("u").agg(F.min("v").alias("m"))


def _large_star(edges: DataFrame) -> DataFrame:
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    low = _least(both).select("u", F.least("u", "m").alias("m"))
    return both.where("v > u").join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()


def _small_star(edges: DataFrame) -> DataFrame:
    down = edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v"))
    low = _least(down)
    moved = down.join(low, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
    return moved.union(low.select("u", F.col("m").alias("v"))).where("u <> v").distinct()


def connected_components(edges: DataFrame, scratch: Scratch, a: str = "a", b: str = "b", max_rounds: int = 60) -> DataFrame:
    """``(id, component)`` for every vertex with an edge, component = its smallest reachable id.

    Empty edge tables give an empty result; loops and repeated edges are ignored."""
    now = scratch.write(edges.select(F.col(a).cast("long").alias("u"), F.col(b).cast("long").alias("v")).where("u <> v").distinct())
    before = None
    for _ in range(max_rounds):
        new = scratch.write(_small_star(_large_star(now)))
        sign = new.agg(F.count("*"), F.bit_xor(F.xxhash64("u", "v"))).first()
        scratch.drop(now)
        now = new
        if tuple(sign) == before:
            break
        before = tuple(sign)
    else:
        raise RuntimeError("components did not settle")
    roots = now.select(F.col("v").alias("id")).distinct().select("id", F.col("id").alias("component"))
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).union(roots)
