"""Planar sites and paths derived from the given tables, equal to the last bit in every engine.

Running sums are taken over integers; one cast to double ends each derivation.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F

COPIES = 32


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _dim(i) -> Column:
    return F.element_at("embedding", F.lit(i) if isinstance(i, int) else i).cast("double")


def sites_base(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "embeddings").select((F.col("vec_id") * COPIES).alias("site_id"), (F.lit(5000.0) + _dim(1) * 12000.0).alias("x"), (F.lit(5000.0) + _dim(2) * 12000.0).alias("y"), F.col("label").alias("label"))


def sites_noisy(spark: SparkSession, sf_dir: str, q: int = 0) -> DataFrame:
    """32 copies of every place, displaced by other dimensions; q draws other displacements."""
    sx = -1.0 if (q // 31) % 2 else 1.0
    sy = -1.0 if (q // 62) % 2 else 1.0
    e = table(spark, sf_dir, "embeddings").select("vec_id", "embedding", F.explode(F.sequence(F.lit(0), F.lit(COPIES - 1))).alias("j"))
    nx = F.when(F.col("j") > 0, F.lit(sx) * 2400.0 * _dim(F.greatest(F.col("j"), F.lit(1)) * 2 + 1)).otherwise(0.0)
    ny = F.when(F.col("j") > 0, F.lit(sy) * 2400.0 * _dim((1 + F.pmod(F.col("j") - 1 + q, F.lit(31))) * 2 + 2)).otherwise(0.0)
    return e.select((F.col("vec_id") * COPIES + F.col("j")).alias("site_id"), (F.lit(5000.0) + _dim(1) * 12000.0 + nx).alias("x"), (F.lit(5000.0) + _dim(2) * 12000.0 + ny).alias("y"))


def sites_sample(sites: DataFrame, p: int, q: int, n: int) -> DataFrame:
    """Exactly p of the n sites with ids 0 .. n-1."""
    return sites.where(F.pmod(F.col("site_id") * 7919 + q * 104729, F.lit(n)) < p)


def sites_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "part").select(F.col("p_partkey").alias("site_id"), (F.col("p_size") * 2).cast("double").alias("x"), ((F.col("p_retailprice") - 900.0) * 5.0).alias("y"))


def _hashed(key: str) -> list[Column]:
    return [(F.lit(1000) + (F.col(key) * 7919) % 8000).cast("double").alias("x"), (F.lit(1000) + (F.col(key) * 104729) % 8000).cast("double").alias("y")]


def facilities(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "supplier").select(F.col("s_suppkey").alias("site_id"), *_hashed("s_suppkey"))


def objects(spark: SparkSession, sf_dir: str) -> DataFrame:
    return table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("object_id"), *_hashed("c_custkey"), F.greatest(F.col("c_acctbal"), F.lit(0.0)).alias("weight"))


def _walk(spark: SparkSession, sf_dir: str, rows: DataFrame, order: list[str], home: float) -> DataFrame:
    """rows (path_id, step_x, step_y2, order...) to vertices; step_y2 is twice the step."""
    w = Window.partitionBy("path_id").orderBy(*order)
    run = w.rowsBetween(Window.unboundedPreceding, 0)
    v = rows.select("path_id", F.row_number().over(w).cast("long").alias("seq"), F.sum("step_x").over(run).alias("sx"), F.sum("step_y2").over(run).alias("sy"))
    # 500 homes at most, so they may be broadcast
    e = table(spark, sf_dir, "embeddings").where("vec_id < 500").select(F.col("vec_id").alias("h"), (F.lit(5000.0) + _dim(1) * home).alias("hx"), (F.lit(5000.0) + _dim(2) * home).alias("hy"))
    j = v.join(F.broadcast(e), F.pmod(F.col("path_id"), F.lit(500)) == F.col("h"))
    return j.select(F.lit(0).cast("long").alias("query_id"), F.col("path_id").cast("long").alias("path_id"), "seq", (F.col("hx") + F.col("sx").cast("double")).alias("x"), (F.col("hy") + F.col("sy").cast("double") * 0.5).alias("y"))


def paths_roam(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = table(spark, sf_dir, "events")
    k = F.get_json_object("props", "$.k").cast("long")
    rows = e.select(F.col("user_id").alias("path_id"), "ts", "event_id", (k * 4 - 198).alias("step_x"), ((F.round(F.col("value") * 100).cast("long") % 400) * 2 - 399).alias("step_y2"))
    return _walk(spark, sf_dir, rows, ["ts", "event_id"], 12000.0)


def _freight(spark: SparkSession, sf_dir: str, key: Column) -> DataFrame:
    li = table(spark, sf_dir, "lineitem")
    rows = li.select(key.alias("path_id"), "l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_extendedprice", ((F.col("l_quantity").cast("long") * 2 - 51) * 4).alias("step_x"), ((F.floor("l_extendedprice").cast("long") % 400) * 2 - 399).alias("step_y2"))
    return _walk(spark, sf_dir, rows, ["l_shipdate", "l_orderkey", "l_linenumber", "l_partkey", "l_quantity", "l_extendedprice"], 4000.0)


def paths_freight(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _freight(spark, sf_dir, F.col("l_suppkey"))


def paths_freight_long(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _freight(spark, sf_dir, F.floor(F.col("l_suppkey") / 3))


def paths_freight_many(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _freight(spark, sf_dir, F.floor(F.col("l_partkey") / 8))


def paths_point(spark: SparkSession, sf_dir: str) -> DataFrame:
    return paths_roam(spark, sf_dir).where("seq = 1")


def paths_jump(spark: SparkSession, sf_dir: str) -> DataFrame:
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf_dir, "events").select(F.lit(0).cast("long").alias("query_id"), F.col("user_id").alias("path_id"), F.row_number().over(w).cast("long").alias("seq"), F.get_json_object("props", "$.k").cast("double").alias("x"), F.col("value").alias("y"))


def draw(rows: DataFrame, n_paths: int, t: int, q: int = 0, first_id: int = 0) -> DataFrame:
    """t of the n_paths paths, as query q."""
    return rows.where(F.pmod((F.col("path_id") - first_id) * 7919 + q * 104729, F.lit(n_paths)) < t).withColumn("query_id", F.lit(q).cast("long"))


# The same derivations as DuckDB CTEs over the registered views.
SQL = {
    "sites_base": "SELECT vec_id*32 AS site_id, 5000.0::DOUBLE + embedding[1]::DOUBLE*12000.0::DOUBLE AS x, 5000.0::DOUBLE + embedding[2]::DOUBLE*12000.0::DOUBLE AS y, label FROM embeddings",
    "sites_noisy": """SELECT vec_id*32+j AS site_id,
  5000.0::DOUBLE + embedding[1]::DOUBLE*12000.0::DOUBLE + CASE WHEN j>0 THEN 2400.0::DOUBLE*embedding[2*j+1]::DOUBLE ELSE 0::DOUBLE END AS x,
  5000.0::DOUBLE + embedding[2]::DOUBLE*12000.0::DOUBLE + CASE WHEN j>0 THEN 2400.0::DOUBLE*embedding[2*j+2]::DOUBLE ELSE 0::DOUBLE END AS y
  FROM embeddings, (SELECT unnest(range(32)) AS j)""",
    "sites_part": "SELECT p_partkey AS site_id, (p_size*2)::DOUBLE AS x, (p_retailprice-900.0::DOUBLE)*5.0::DOUBLE AS y FROM part",
    "facilities": "SELECT s_suppkey AS site_id, (1000+(s_suppkey*7919)%8000)::DOUBLE AS x, (1000+(s_suppkey*104729)%8000)::DOUBLE AS y FROM supplier",
    "objects": "SELECT c_custkey AS object_id, (1000+(c_custkey*7919)%8000)::DOUBLE AS x, (1000+(c_custkey*104729)%8000)::DOUBLE AS y, greatest(c_acctbal,0::DOUBLE) AS weight FROM customer",
    "roam_v": """SELECT user_id AS path_id, s.seq, 5000.0::DOUBLE+h.embedding[1]::DOUBLE*12000.0::DOUBLE+s.sx::DOUBLE AS x, 5000.0::DOUBLE+h.embedding[2]::DOUBLE*12000.0::DOUBLE+s.sy::DOUBLE*0.5::DOUBLE AS y FROM (
  SELECT user_id, row_number() OVER w AS seq, sum((props->>'$.k')::BIGINT*4-198) OVER w AS sx, sum((round(value*100)::BIGINT%400)*2-399) OVER w AS sy
  FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts,event_id ROWS UNBOUNDED PRECEDING)) s JOIN embeddings h ON h.vec_id = s.user_id%500""",
    "freight_v": """SELECT l_suppkey AS path_id, s.seq, 5000.0::DOUBLE+h.embedding[1]::DOUBLE*4000.0::DOUBLE+s.sx::DOUBLE AS x, 5000.0::DOUBLE+h.embedding[2]::DOUBLE*4000.0::DOUBLE+s.sy::DOUBLE*0.5::DOUBLE AS y FROM (
  SELECT l_suppkey, row_number() OVER w AS seq, sum((l_quantity::BIGINT*2-51)*4) OVER w AS sx, sum((floor(l_extendedprice)::BIGINT%400)*2-399) OVER w AS sy
  FROM lineitem WINDOW w AS (PARTITION BY l_suppkey ORDER BY l_shipdate,l_orderkey,l_linenumber,l_partkey,l_quantity,l_extendedprice ROWS UNBOUNDED PRECEDING)) s JOIN embeddings h ON h.vec_id = s.l_suppkey%500""",
    "jump_v": "SELECT user_id AS path_id, row_number() OVER (PARTITION BY user_id ORDER BY ts,event_id) AS seq, (props->>'$.k')::DOUBLE AS x, value AS y FROM events",
}
