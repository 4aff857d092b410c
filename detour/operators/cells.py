"""The site tree as tables: Morton codes, the count pyramid, leaf levels, nodes, and an index on disk.

A cell is (level, cell): cell is the Morton prefix of 2 * level bits of the sites in it. Its square
is derived from the root; nothing geometric is stored.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

MAX_DEPTH = 20


@dataclass(frozen=True)
class Root:
    x0: float
    y0: float
    side: float


def world_square(sites: DataFrame) -> Root:
    """Smallest square about all sites, widened a little so that none lies on its far sides."""
    a = sites.agg(F.min("x"), F.max("x"), F.min("y"), F.max("y"), F.sum((F.isnan("x") | F.isnan("y") | F.col("x").isNull() | F.col("y").isNull()).cast("int"))).first()
    if a[0] is None:
        raise ValueError("no sites")
    if a[4]:
        raise ValueError("sites need finite coordinates")
    side = max(a[1] - a[0], a[3] - a[2])
    return Root(a[0], a[2], side * (1 + 1e-9) if side > 0 else 1.0)


def _spread(v: Column) -> Column:
    """Bits of a 26-bit number moved to even places."""
    for shift, mask in ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)):
        v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask))
    return v


def grid(c: Column, low: float, side: float, depth: int) -> Column:
    n = 1 << depth
    return F.greatest(F.lit(0), F.least(F.lit(n - 1), F.floor((c - low) / side * n))).cast("long")


def morton(x: Column, y: Column, root: Root, depth: int = MAX_DEPTH) -> Column:
    if depth > 26:
        raise ValueError("depth is at most 26")
    return _spread(grid(x, root.x0, root.side, depth)).bitwiseOR(F.shiftleft(_spread(grid(y, root.y0, root.side, depth)), 1))


def _gather(v: Column) -> Column:
    v = v.bitwiseAND(F.lit(0x5555555555555555))
    for shift, mask in ((1, 0x3333333333333333), (2, 0x0F0F0F0F0F0F0F0F), (4, 0x00FF00FF00FF00FF), (8, 0x0000FFFF0000FFFF), (16, 0x00000000FFFFFFFF)):
        v = v.bitwiseOR(F.shiftright(v, shift)).bitwiseAND(F.lit(mask))
    return v


def cell_xy(cell: Column) -> tuple[Column, Column]:
    return _gather(cell), _gather(F.shiftright(cell, 1))


def cell_box(level: Column, cell: Column, root: Root) -> tuple[Column, Column, Column]:
    side = F.lit(root.side) / F.pow(F.lit(2.0), level)
    ix, iy = cell_xy(cell)
    return F.lit(root.x0) + ix * side, F.lit(root.y0) + iy * side, side


def parent(cell: Column) -> Column:
    return F.shiftright(cell, 2)


def children(cell: Column) -> Column:
    return F.transform(F.array(*[F.lit(k) for k in range(4)]), lambda k: F.shiftleft(cell, 2) + k)


def ancestors(cell: Column, level: Column) -> Column:
    """(level, cell) of the cell and all cells above it."""
    return F.transform(F.sequence(F.lit(0), level), lambda u: F.struct((level - u).alias("level"), F.call_function("shiftright", cell, (u * 2).cast("int")).alias("cell")))


def with_code(sites: DataFrame, root: Root, depth: int = MAX_DEPTH) -> DataFrame:
    return sites.withColumn("z", morton(F.col("x"), F.col("y"), root, depth))


def site_pyramid(sites: DataFrame, root: Root, max_level: int, depth: int = MAX_DEPTH) -> DataFrame:
    """(level, cell, n_sites) for levels 0 .. max_level; each level is summed from the one below."""
    now = with_code(sites, root, depth).groupBy(F.shiftright("z", 2 * (depth - max_level)).alias("cell")).agg(F.count("*").alias("n_sites"))
    out = now.select(F.lit(max_level).alias("level"), "cell", "n_sites")
    for level in range(max_level - 1, -1, -1):
        now = now.groupBy(F.shiftright("cell", 2).alias("cell")).agg(F.sum("n_sites").alias("n_sites"))
        out = out.unionByName(now.select(F.lit(level).alias("level"), "cell", "n_sites"))
    return out


def leaf_levels(sites: DataFrame, root: Root, depth: int = MAX_DEPTH, capacity: int = 1, part_levels: int = 4) -> DataFrame:
    """sites with the level at which each one's cell holds at most ``capacity`` sites (capped at depth).

    In Morton order a cell is a run, so a site's leaf level is one more than the longest prefix it shares
    with both ends of some window of capacity + 1 neighbours. Windows run inside the cells of level
    part_levels: a leaf below that level lies inside one of them, and the pyramid gives the others."""
    s = with_code(sites, root, depth).withColumn("part", F.shiftright(F.col("z"), 2 * (depth - part_levels)))
    # sites that share less than part_levels digits part at a coarser level, which the pyramid gives
    w = Window.partitionBy("part").orderBy("z", "site_id")
    level = F.lit(0)
    for back in range(capacity + 1):
        lo, hi = F.lag("z", back).over(w), F.lead("z", capacity - back).over(w)
        span = (lo if back else F.col("z")).bitwiseXOR(hi if back < capacity else F.col("z"))
        shared = F.when(span == 0, depth).otherwise(F.lit(depth) - F.ceil(F.length(F.bin(span)) / 2)).cast("int")
        level = F.greatest(level, F.when(span.isNull(), F.lit(0)).otherwise(F.least(shared + 1, F.lit(depth))))
    inner = s.withColumn("_inner", level)
    coarse = site_pyramid(sites, root, part_levels, depth).where(F.col("n_sites") <= capacity)
    first = coarse.select("level", "cell", F.explode(F.expr(f"sequence(shiftleft(cell, 2*({part_levels}-level)), shiftleft(cell + 1, 2*({part_levels}-level)) - 1)")).alias("part")).groupBy("part").agg(F.min("level").alias("_coarse"))
    return inner.join(F.broadcast(first), "part", "left").select(*sites.columns, "z", F.coalesce("_coarse", F.greatest("_inner", F.lit(part_levels + 1))).alias("leaf_level"))


def site_tree(sites: DataFrame, root: Root, max_level: int = 12, capacity: int = 1, empty_leaves: bool = False) -> DataFrame:
    """(level, cell, n_sites, kind): inner nodes hold more than ``capacity`` sites, leaves at most."""
    pyr = site_pyramid(sites, root, max_level)
    inner = pyr.where((F.col("n_sites") > capacity) & (F.col("level") < max_level)).select("level", "cell", "n_sites", F.lit("inner").alias("kind"))
    kids = inner.select((F.col("level") + 1).alias("level"), F.explode(children(F.col("cell"))).alias("cell"))
    top = pyr.where("level = 0").select("level", "cell")
    leaves = kids.unionByName(top).join(pyr, ["level", "cell"], "left").withColumn("n_sites", F.coalesce("n_sites", F.lit(0)))
    leaves = leaves.where((F.col("n_sites") <= capacity) | (F.col("level") == max_level))
    if not empty_leaves:
        leaves = leaves.where("n_sites > 0")
    return inner.unionByName(leaves.select("level", "cell", "n_sites", F.lit("leaf").alias("kind")))


@dataclass
class SiteIndex:
    """Sites in Morton order on disk, their root and their pyramid."""

    sites: DataFrame
    root: Root
    pyramid: DataFrame
    max_level: int


def save_site_index(sites: DataFrame, path: str, max_level: int = 8, files: int = 16) -> None:
    root = world_square(sites)
    coded = with_code(sites, root)
    coded.repartitionByRange(files, "z").sortWithinPartitions("z").write.mode("overwrite").parquet(f"{path}/sites")
    site_pyramid(sites, root, max_level).coalesce(1).write.mode("overwrite").parquet(f"{path}/pyramid")
    meta = sites.sparkSession.createDataFrame([(root.x0, root.y0, root.side, max_level)], "x0 double, y0 double, side double, max_level int")
    meta.coalesce(1).write.mode("overwrite").parquet(f"{path}/meta")


def load_site_index(spark: SparkSession, path: str) -> SiteIndex:
    m = spark.read.parquet(f"{path}/meta").first()
    return SiteIndex(spark.read.parquet(f"{path}/sites"), Root(m.x0, m.y0, m.side), spark.read.parquet(f"{path}/pyramid"), m.max_level)


def in_cell(level: int, cell: int, depth: int = MAX_DEPTH) -> Column:
    """A range of codes, which Parquet can skip files by."""
    shift = 2 * (depth - level)
    return (F.col("z") >= cell << shift) & (F.col("z") < (cell + 1) << shift)


def range_sites(sites: DataFrame, x0: float, y0: float, x1: float, y1: float) -> DataFrame:
    return sites.where((F.col("x") >= x0) & (F.col("x") <= x1) & (F.col("y") >= y0) & (F.col("y") <= y1))


def knn_sites(sites: DataFrame, x: float, y: float, k: int) -> DataFrame:
    d = F.sqrt((F.col("x") - x) * (F.col("x") - x) + (F.col("y") - y) * (F.col("y") - y))
    return sites.select("site_id", "x", "y", d.alias("d")).orderBy("d", "site_id").limit(k)


def locate(points: DataFrame, tree: DataFrame, root: Root, max_level: int) -> DataFrame:
    """points with the leaf of ``tree`` (level, cell, n_sites) each lies in, by one equi join on the cells above it.

    Points beyond the root count to its nearest cell; a point in an empty quadrant has a row only if the tree keeps ``empty_leaves``."""
    leaves = tree.where("kind = 'leaf'").select(F.col("level").alias("leaf_level"), F.col("cell").alias("leaf_cell"), "n_sites")
    at = with_code(points, root, max_level).withColumn("up", F.explode(ancestors(F.col("z"), F.lit(max_level))))
    met = at.join(leaves, (F.col("up.level") == F.col("leaf_level")) & (F.col("up.cell") == F.col("leaf_cell")))
    return met.select(*points.columns, F.col("leaf_level").alias("level"), F.col("leaf_cell").alias("cell"), "n_sites")
