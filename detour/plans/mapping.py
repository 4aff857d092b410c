"""Mapping paths onto the site tree as tables: blocks, their order, and their segments.

Goes down one level a round: cells of the frontier that enough paths cross and that hold more than
one site pass their segments on to the children they cross; all other cells become blocks.
Levels below zero are the doublings of the root that cover paths outside the sites' square.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, Window, functions as F

from detour.functions.geom import segment_hits_box
from detour.operators.cells import Root
from detour.plans.shared import Rounds


@dataclass
class Mapped:
    blocks: DataFrame  # query_id, level, ix, iy, x0, y0, side, n_sites, n_paths, is_q, is_s
    segments: DataFrame  # query_id, level, ix, iy, path_id, seg_no, x1, y1, x2, y2
    root: Root
    ups: int


def grow(root: Root, segments: DataFrame) -> tuple[Root, int, int, int]:
    """The root doubled until it covers all segments, how often, and the first root's cell in it."""
    a = segments.agg(F.min(F.least("x1", "x2")), F.min(F.least("y1", "y2")), F.max(F.greatest("x1", "x2")), F.max(F.greatest("y1", "y2"))).first()
    if a[0] is None:
        raise ValueError("a query needs at least one path")
    x0, y0, side, ups, cx, cy = root.x0, root.y0, root.side, 0, 0, 0
    while a[0] < x0 or a[1] < y0 or a[2] > x0 + side or a[3] > y0 + side:
        if a[0] < x0:
            x0, cx = x0 - side, cx + (1 << ups)
        if a[1] < y0:
            y0, cy = y0 - side, cy + (1 << ups)
        side, ups = side * 2, ups + 1
    return Root(x0, y0, side), ups, cx, cy


def map_paths(pyramid: DataFrame, root: Root, segments: DataFrame, max_level: int, alpha: float | None = None, rule: str = "at_least") -> Mapped:
    """pyramid: (level, cell, n_sites) for levels up to max_level. Deeper cells are not split."""
    from detour.operators.cells import cell_xy

    rounds = Rounds(segments.sparkSession)
    big, ups, cx, cy = grow(root, segments)
    ix, iy = cell_xy(F.col("cell"))
    counts = pyramid.select((F.col("level") + ups).alias("level"), (ix + F.call_function("shiftleft", F.lit(cx).cast("long"), F.col("level"))).alias("ix"), (iy + F.call_function("shiftleft", F.lit(cy).cast("long"), F.col("level"))).alias("iy"), "n_sites")
    n = pyramid.where("level = 0").select("n_sites")
    for u in range(1, ups + 1):
        counts = counts.unionByName(n.select(F.lit(ups - u).alias("level"), F.lit(cx >> u).cast("long").alias("ix"), F.lit(cy >> u).cast("long").alias("iy"), "n_sites"))
    counts = rounds.keep(counts)
    per_query = segments.groupBy("query_id").agg(F.count_distinct("path_id").alias("t"))
    given = F.lit(float(alpha)) if alpha is not None else F.col("t") / 2
    need = F.greatest(F.lit(2), F.ceil(given) if rule == "at_least" else F.floor(given) + 1)
    per_query = rounds.keep(per_query.select("query_id", need.cast("long").alias("need")))
    seg_cols = ["path_id", "seg_no", "x1", "y1", "x2", "y2"]
    now = segments.select("query_id", F.lit(0).cast("long").alias("ix"), F.lit(0).cast("long").alias("iy"), *seg_cols)
    frontier = segments.select("query_id").distinct().select("query_id", F.lit(0).cast("long").alias("ix"), F.lit(0).cast("long").alias("iy"))
    blocks, block_segs = None, None
    for level in range(max_level + ups + 1):
        crossed = now.select("query_id", "ix", "iy", "path_id").distinct().groupBy("query_id", "ix", "iy").agg(F.count("*").alias("n_paths"))
        state = frontier.join(crossed, ["query_id", "ix", "iy"], "left").join(counts.where(F.col("level") == level).drop("level"), ["ix", "iy"], "left").join(F.broadcast(per_query), "query_id")
        state = state.select("query_id", "ix", "iy", F.coalesce("n_paths", F.lit(0)).alias("n_paths"), F.coalesce("n_sites", F.lit(0)).alias("n_sites"), "need")
        go_on = (F.col("n_paths") >= F.col("need")) & (F.col("n_sites") > 1) & F.lit(level < max_level + ups)
        state = rounds.keep(state.withColumn("split", go_on))
        tag = lambda df: df.select("query_id", F.lit(level - ups).alias("level"), "ix", "iy", *[c for c in df.columns if c not in ("query_id", "ix", "iy")])
        done = tag(state.where("not split and (n_sites > 0 or n_paths > 0)").drop("split", "need"))
        kept = tag(now.join(state.where("not split").select("query_id", "ix", "iy"), ["query_id", "ix", "iy"], "left_semi"))
        blocks = done if blocks is None else blocks.unionByName(done)
        block_segs = kept if block_segs is None else block_segs.unionByName(kept)
        split = state.where("split").select("query_id", "ix", "iy")
        if not split.take(1):
            break
        quarter = F.explode(F.array(*[F.struct(F.lit(a).alias("a"), F.lit(b).alias("b")) for a in (0, 1) for b in (0, 1)])).alias("k")
        down = lambda df, rest: df.select("query_id", "ix", "iy", *rest, quarter).select("query_id", (F.col("ix") * 2 + F.col("k.a")).alias("ix"), (F.col("iy") * 2 + F.col("k.b")).alias("iy"), *rest)
        frontier = rounds.keep(down(split, []))
        side = big.side / (1 << (level + 1))
        moved = down(now.join(split, ["query_id", "ix", "iy"], "left_semi"), seg_cols)
        now = rounds.keep(moved.where(segment_hits_box("x1", "y1", "x2", "y2", F.lit(big.x0) + F.col("ix") * side, F.lit(big.y0) + F.col("iy") * side, F.lit(side))))
    size = F.lit(big.side) / F.pow(F.lit(2.0), F.col("level") + ups)
    out = blocks.select("query_id", "level", "ix", "iy", (F.lit(big.x0) + F.col("ix") * size).alias("x0"), (F.lit(big.y0) + F.col("iy") * size).alias("y0"), size.alias("side"), "n_sites", "n_paths", (F.col("n_sites") > 0).alias("is_q"), (F.col("n_paths") > 0).alias("is_s"))
    return Mapped(rounds.keep(out), rounds.keep(block_segs), big, ups)


def visit_order(blocks: DataFrame, order: str = "dense") -> DataFrame:
    """q-blocks with their visiting rank: most paths first, then smaller, then by position."""
    many = F.col("n_paths").desc() if order == "dense" else F.col("n_paths").asc()
    w = Window.partitionBy("query_id").orderBy(many, F.col("level").desc(), "ix", "iy")
    return blocks.where("is_q").select("query_id", "level", "ix", "iy", "n_sites", "n_paths", F.row_number().over(w).cast("long").alias("rank"))


def describe_blocks(blocks: DataFrame) -> DataFrame:
    one = lambda c: F.sum(c.cast("long"))
    return blocks.groupBy("query_id", "level").agg(F.count("*").alias("n_blocks"), one(F.col("is_q")).alias("n_q"), one(F.col("is_s")).alias("n_s"), one(F.col("is_q") & F.col("is_s")).alias("n_both"))
