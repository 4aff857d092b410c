"""The distance as functions that SQL text can call."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql.functions import pandas_udf, udtf
from pyspark.sql.types import ArrayType, DoubleType

from detour.functions.geom_np import distance

_BODY = """
  sqrt(power(px - (x1 + t * (x2 - x1)), 2) + power(py - (y1 + t * (y2 - y1)), 2))
"""


def register(spark: SparkSession) -> None:
    """``segment_distance`` as a SQL function (inlined), ``segment_distance_arrow`` as an Arrow UDF,
    and ``nearest_segments`` as a table function."""
    along = "greatest(0D, least(1D, coalesce(((px - x1) * (x2 - x1) + (py - y1) * (y2 - y1)) / nullif(power(x2 - x1, 2) + power(y2 - y1, 2), 0D), 0D)))"
    body = _BODY.replace(" t *", f" {along} *")
    spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION segment_distance(px DOUBLE, py DOUBLE, x1 DOUBLE, y1 DOUBLE, x2 DOUBLE, y2 DOUBLE) RETURNS DOUBLE RETURN {body}")
    spark.udf.register("segment_distance_arrow", segment_distance_arrow)
    spark.udtf.register("nearest_segments", NearestSegments)


@pandas_udf(DoubleType())
def segment_distance_arrow(px: pd.Series, py: pd.Series, x1: pd.Series, y1: pd.Series, x2: pd.Series, y2: pd.Series) -> pd.Series:
    return pd.Series(distance(*(c.to_numpy(float) for c in (px, py, x1, y1, x2, y2))))


@pandas_udf(ArrayType(DoubleType()))
def segment_distances_arrow(px: pd.Series, py: pd.Series, x1: pd.Series, y1: pd.Series, x2: pd.Series, y2: pd.Series) -> pd.Series:
    """The same for a row's arrays of points and of segments: for each point, the least of its distances to all the segments."""
    return pd.Series([distance(a[:, None], b[:, None], *seg).min(1) for a, b, *seg in zip(px, py, x1, y1, x2, y2)], dtype=object)


@udtf(returnType="pos int, d double")
class NearestSegments:
    """nearest_segments(px, py, pts, k): the k nearest segments of a polyline."""

    def eval(self, px, py, pts, k):
        from detour.functions.geom_np import distances

        if not pts:
            return
        p = np.array([[v["x"], v["y"]] for v in pts], float)
        seg = np.hstack([p[:-1], p[1:]]) if len(p) > 1 else np.hstack([p, p])
        d = distances(np.array([px]), np.array([py]), seg)[0]
        for i in np.argsort(d, kind="stable")[:k]:
            yield int(i) + 1, float(d[i])
