"""Readers and writers of sites, paths and answers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from detour.functions.geom import project_lonlat

_NUM = r"[-+]?[0-9]*\.?[0-9]+(?:[eE][-+]?[0-9]+)?"


def require(df: DataFrame, columns: dict[str, str]) -> DataFrame:
    """df with these columns cast; missing ones are an error."""
    lost = [c for c in columns if c not in df.columns]
    if lost:
        raise ValueError(f"missing columns {lost}; found {df.columns}")
    return df.select(*[F.col(c).cast(t).alias(c) for c, t in columns.items()], *[c for c in df.columns if c not in columns])


def read_sites(spark: SparkSession, path: str, fmt: str = "parquet", **options) -> DataFrame:
    reader = spark.read.options(**options)
    if fmt in ("csv", "json"):
        reader = reader.schema("site_id long, x double, y double")
    return require(reader.format(fmt).load(path), {"site_id": "long", "x": "double", "y": "double"})


def read_gps_csv(spark: SparkSession, path: str, lat0: float) -> DataFrame:
    """Lines ``vehicle,time,lon,lat`` to vertices in kilometres; broken lines are left out."""
    raw = spark.read.schema("path_id long, ts timestamp, lon double, lat double").option("mode", "DROPMALFORMED").csv(path)
    x, y = project_lonlat("lon", "lat", lat0)
    from pyspark.sql import Window

    w = Window.partitionBy("path_id").orderBy("ts", "lon", "lat")
    return raw.where("lon is not null and lat is not null").select(F.lit(0).cast("long").alias("query_id"), "path_id", F.row_number().over(w).cast("long").alias("seq"), x.alias("x"), y.alias("y"))


def parse_wkt(text) -> F.Column:
    """POINT or LINESTRING text to array<struct<x, y>>; others give null."""
    text = F.col(text) if isinstance(text, str) else text
    nums = F.transform(F.regexp_extract_all(text, F.lit(_NUM), F.lit(0)), lambda s: s.cast("double"))
    pts = F.transform(F.sequence(F.lit(0), (F.size(nums) / 2).cast("int") - 1), lambda i: F.struct(F.get(nums, i * 2).alias("x"), F.get(nums, i * 2 + 1).alias("y")))
    return F.when(text.rlike(r"^\s*(?i:POINT|LINESTRING)\s*\(") & (F.size(nums) >= 2), pts)


def to_wkt(pts) -> F.Column:
    pts = F.col(pts) if isinstance(pts, str) else pts
    body = F.array_join(F.transform(pts, lambda p: F.concat_ws(" ", p["x"].cast("string"), p["y"].cast("string"))), ", ")
    return F.concat(F.when(F.size(pts) == 1, "POINT (").otherwise("LINESTRING ("), body, F.lit(")"))


def parse_geojson(line) -> F.Column:
    """A GeoJSON geometry (Point or LineString) to array<struct<x, y>>."""
    line = F.col(line) if isinstance(line, str) else line
    kind = F.get_json_object(line, "$.type")
    xy = F.from_json(F.get_json_object(line, "$.coordinates"), "array<array<double>>")
    one = F.from_json(F.get_json_object(line, "$.coordinates"), "array<double>")
    pair = lambda c: F.struct(F.get(c, F.lit(0)).alias("x"), F.get(c, F.lit(1)).alias("y"))
    return F.when(kind == "LineString", F.transform(xy, pair)).when(kind == "Point", F.array(pair(one)))


def write_answers(answers: DataFrame, path: str, fmt: str = "parquet") -> None:
    if fmt == "geojson":
        g = F.to_json(F.struct(F.lit("Feature").alias("type"), F.struct(F.lit("Point").alias("type"), F.array("x", "y").alias("coordinates")).alias("geometry"), F.struct("query_id", "rank", "site_id", "ad").alias("properties")))
        answers.select(g.alias("value")).write.mode("overwrite").text(path)
    else:
        answers.write.mode("overwrite").format(fmt).save(path)
