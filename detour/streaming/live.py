"""Queries over paths that are still arriving.

Vertices (event_id, user, ts, x, y) come as a stream; a window's paths form one query, answered
when the watermark closes it. Late vertices are dropped by the watermark, repeated events by their id.
"""

from __future__ import annotations

import math

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from detour.plans.brute import ANSWER
from detour.plans.search import plan_groups
from detour.plans.shared import Rounds


def event_vertices(events: DataFrame) -> DataFrame:
    """Rows of ``events`` as vertices at (k, value)."""
    return events.select("event_id", F.col("user_id").alias("path_id"), F.col("ts").cast("timestamp").alias("ts"), F.get_json_object("props", "$.k").cast("double").alias("x"), F.col("value").alias("y"))


def read_events(spark: SparkSession, directory: str, schema, glob: str = "events*.parquet", files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("pathGlobFilter", glob).option("maxFilesPerTrigger", files_per_trigger).parquet(directory)


def _segments(pts: Column) -> Column:
    """array<struct<ts, x, y>> to segments; a single vertex is a point."""
    tail = F.when(F.size(pts) > 1, F.slice(pts, 2, F.size(pts))).otherwise(pts)
    head = F.slice(pts, 1, F.greatest(F.size(pts) - 1, F.lit(1)))
    return F.zip_with(head, tail, lambda a, b: F.struct(a["x"].alias("x1"), a["y"].alias("y1"), b["x"].alias("x2"), b["y"].alias("y2")))


def windowed_paths(vertices: DataFrame, length: str = "7 days", slide: str | None = None, late: str = "1 day", session_gap: str | None = None, distinct: bool = True) -> DataFrame:
    """(query_id, path_id, pts) per window: query_id is the window's first second.

    Works on streams and on tables alike; on streams events must carry an id to be made distinct by. Without ``distinct`` every row counts."""
    v = vertices.withWatermark("ts", late)
    if distinct:
        v = v.dropDuplicatesWithinWatermark(["event_id"]) if v.isStreaming else v.dropDuplicates(["event_id"])
    w = F.session_window("ts", session_gap) if session_gap else F.window("ts", length, slide) if slide else F.window("ts", length)
    g = v.groupBy(w.alias("w"), "path_id").agg(F.sort_array(F.collect_list(F.struct("ts", "event_id", "x", "y"))).alias("pts"))
    return g.select(F.col("w.start").cast("long").alias("query_id"), "path_id", "pts")


def session_queries(vertices: DataFrame, gap: str = "30 minutes", late: str = "1 day") -> DataFrame:
    """(query_id, path_id, pts) per session of all paths together: vertices less than ``gap`` apart form one query."""
    v = vertices.withWatermark("ts", late)
    v = v.dropDuplicatesWithinWatermark(["event_id"]) if v.isStreaming else v.dropDuplicates(["event_id"])
    g = v.groupBy(F.session_window("ts", gap).alias("w")).agg(F.collect_list(F.struct("path_id", "ts", "event_id", "x", "y")).alias("all"))
    one = g.select(F.col("w.start").cast("long").alias("query_id"), "all", F.explode(F.array_distinct(F.transform("all", lambda p: p["path_id"]))).alias("path_id"))
    mine = F.filter("all", lambda p: p["path_id"] == F.col("path_id"))
    pts = F.sort_array(F.transform(mine, lambda p: F.struct(p["ts"].alias("ts"), p["event_id"].alias("event_id"), p["x"].alias("x"), p["y"].alias("y"))))
    return one.select("query_id", "path_id", pts.alias("pts"))


def enrich(stream: DataFrame, static: DataFrame, key: str) -> DataFrame:
    """Stream rows with the columns a stored table has for their key; rows without any stay."""
    return stream.join(static, key, "left")


def interval_join(left: DataFrame, right: DataFrame, key: str, within: str = "1 hour", late: str = "1 day") -> DataFrame:
    """Rows of two streams (or tables) with equal keys, the right one at most ``within`` before the left one. Both hold ``ts``."""
    a, b = left.withWatermark("ts", late).alias("a"), right.withWatermark("ts", late).alias("b")
    near = (F.col(f"a.{key}") == F.col(f"b.{key}")) & (F.col("b.ts") <= F.col("a.ts")) & (F.col("b.ts") >= F.col("a.ts") - F.expr(f"INTERVAL {within}"))
    names = [*[F.col(f"a.{c}").alias(c) for c in left.columns], *[F.col(f"b.{c}").alias(f"before_{c}") for c in right.columns if c != key]]
    return a.join(b, near).select(*names)


def window_segments(paths: DataFrame) -> DataFrame:
    s = paths.select("query_id", "path_id", F.posexplode(_segments(F.col("pts"))).alias("pos", "s"))
    return s.select("query_id", "path_id", (F.col("pos") + 1).cast("long").alias("seg_no"), "s.x1", "s.y1", "s.x2", "s.y2")


def answer_windows(paths: DataFrame, sites: DataFrame, k: int = 1, **options) -> DataFrame:
    return plan_groups(sites, window_segments(paths), k=k, **options)


def start_answers(paths: DataFrame, sites: DataFrame, out: str, checkpoint: str, k: int = 1):
    """Answer every closed window into ``out``; a batch that runs again overwrites its own part."""

    def sink(batch: DataFrame, batch_id: int) -> None:
        if batch.isEmpty():
            return
        answer_windows(batch.persist(), sites, k).write.mode("overwrite").parquet(f"{out}/batch={batch_id}")
        batch.unpersist()

    return paths.writeStream.foreachBatch(sink).option("checkpointLocation", checkpoint).outputMode("append").trigger(availableNow=True).start()


def run_answers(spark: SparkSession, directory: str, sites: DataFrame, k: int = 1) -> DataFrame:
    """The stored events replayed as a stream: the answers of all windows that its watermark closes."""
    base = Rounds(spark).root
    schema = spark.read.parquet(f"{directory}/events.parquet").schema
    q = start_answers(windowed_paths(event_vertices(read_events(spark, directory, schema))), sites, f"{base}/answers", f"{base}/state", k)
    q.awaitTermination()
    return spark.read.schema(ANSWER).parquet(f"{base}/answers")


def follow_paths(vertices: DataFrame, gap: int = 1800, late: str = "1 day") -> DataFrame:
    """Segments of each path as its vertices arrive, and one closing row a trip (``closed``).

    A path's state is its last vertex, the trip so far (start, vertices, length) and the vertices the watermark
    has not passed yet, so vertices of one path in any order give the segments of their time order. A trip ends where more
    than ``gap`` seconds lie between vertices, or when a timer finds the watermark that far ahead; a closing row
    goes from the trip's first place to its last, seg_no being its number of vertices. Repeated events count once, late ones
    are dropped; vertices without id, time or place are left out. For streams only."""
    gap_us = gap * 1_000_000
    kind = vertices.schema["path_id"].dataType.simpleString()
    out = f"path_id {kind}, trip long, seg_no long, x1 double, y1 double, x2 double, y2 double, length double, closed boolean"
    kept = "trip long, last long, x0 double, y0 double, x double, y double, n long, length double, ts array<long>, ids array<long>, xs array<double>, ys array<double>"

    def follow(key, frames, state):
        trip, last, x0, y0, x, y, n, length, *waiting = state.get if state.exists else (0, 0, 0.0, 0.0, 0.0, 0.0, 0, 0.0, [], [], [], [])
        held = {(t, i): (a, b) for t, i, a, b in zip(*waiting)}
        if not state.hasTimedOut:
            for f in frames:
                held.update(((t, i), (a, b)) for t, i, a, b in zip(f.t.tolist(), f.event_id.tolist(), f.x.tolist(), f.y.tolist()))
        mark = state.getCurrentWatermarkMs()
        rows = []
        for t, i in sorted(v for v in held if v[0] <= mark * 1000):
            a, b = held.pop((t, i))
            if n and t - last > gap_us:
                rows.append((*key, trip, n, x0, y0, x, y, length, True))
                n = 0
            if n:
                length += math.hypot(a - x, b - y)
                rows.append((*key, trip, n, x, y, a, b, length, False))
            else:
                trip, x0, y0, length = t, a, b, 0.0
            last, x, y, n = t, a, b, n + 1
        if n and (last + gap_us) // 1000 < mark:
            rows.append((*key, trip, n, x0, y0, x, y, length, True))
            n = 0
        if n or held:
            ahead = [min(held)[0] // 1000 - 1] if held else []
            ahead += [(last + gap_us) // 1000] if n else []
            order = sorted(held)
            state.update((trip, last, x0, y0, x, y, n, length, [t for t, _ in order], [i for _, i in order], [held[v][0] for v in order], [held[v][1] for v in order]))
            state.setTimeoutTimestamp(max(min(ahead), mark + 1))
        elif state.exists:
            state.remove()
        if rows:
            yield pd.DataFrame(rows, columns=["path_id", "trip", "seg_no", "x1", "y1", "x2", "y2", "length", "closed"])

    v = vertices.withWatermark("ts", late).dropna(subset=["path_id", "event_id", "ts", "x", "y"])
    v = v.select("path_id", "event_id", "ts", F.unix_micros("ts").alias("t"), "x", "y")
    return v.groupBy("path_id").applyInPandasWithState(follow, out, kept, "append", GroupStateTimeout.EventTimeTimeout)


def run_follow(spark: SparkSession, directory: str, gap: int = 1800) -> DataFrame:
    """The stored events replayed as a stream: segments and closed trips up to its watermark."""
    base = Rounds(spark).root
    schema = spark.read.parquet(f"{directory}/events.parquet").schema
    rows = follow_paths(event_vertices(read_events(spark, directory, schema)), gap)
    q = rows.writeStream.format("parquet").option("path", f"{base}/rows").option("checkpointLocation", f"{base}/state").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    return spark.read.schema(rows.schema).parquet(f"{base}/rows")


def running_users(vertices: DataFrame):
    """Per user, as events arrive: vertices so far and last place (update mode)."""
    last = F.max_by(F.struct("x", "y"), F.struct("ts", "event_id")).alias("last")
    return vertices.groupBy("path_id").agg(F.count("*").alias("n_vertices"), last).select("path_id", "n_vertices", F.col("last.x").alias("x"), F.col("last.y").alias("y"))
