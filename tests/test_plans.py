"""Spark plans, tables of the site tree, streaming, sources; small data."""

import pytest
from pyspark.sql import functions as F

from detour import queries as Q
from detour.functions import geom
from detour.operators import cells
from detour.plans import brute, search
from detour.sources import files, fixtures as fx


def rows(df):
    return [(r.rank, r.site_id, round(r.ad, 4)) for r in df.orderBy("rank").collect()]


GOLD = [(1, 13344, 22511.3345), (2, 7584, 22538.9308), (3, 7552, 22570.9524)]


@pytest.mark.parametrize("plan", ["broadcast", "groups", "rounds"])
def test_plans_give_the_known_answer(spark, sf, plan):
    assert rows(search.least_detour(fx.sites_base(spark, sf), Q.roam(spark, sf), k=3, plan=plan)) == GOLD


def test_baselines_give_the_known_answer(spark, sf):
    sites, seg = fx.sites_base(spark, sf), Q.roam(spark, sf)
    for df in (brute.least_detour_naive(sites, seg, 3), brute.least_detour_early_stop(sites, seg, 3), brute.least_detour_early_stop_rounds(sites, seg, 3, 3)):
        assert rows(df) == GOLD


def test_entry(spark):
    import __spark_entry__ as e

    assert [r.site_id for r in e.entry(spark).orderBy("rank").collect()] == [13344, 7584, 7552]


def test_naive_plan_stays_in_the_jvm(spark, sf):
    df = brute.least_detour_naive(fx.sites_base(spark, sf), Q.roam(spark, sf))
    plan = df._jdf.queryExecution().executedPlan().toString()
    assert "Python" not in plan and "Arrow" not in plan and "BroadcastNestedLoopJoin" in plan


def test_range_filter_reaches_the_scan(spark, sf, tmp_path):
    cells.save_site_index(fx.sites_noisy(spark, sf), str(tmp_path / "ix"), files=4)
    ix = cells.load_site_index(spark, str(tmp_path / "ix"))
    plan = ix.sites.where(cells.in_cell(4, 100))._jdf.queryExecution().executedPlan().toString()
    assert "PushedFilters: [IsNotNull(z), GreaterThanOrEqual(z" in plan
    got = rows(search.least_detour(ix, Q.roam(spark, sf), k=1, plan="broadcast"))
    assert got == rows(brute.least_detour_early_stop(fx.sites_noisy(spark, sf), Q.roam(spark, sf)))


def test_empty_and_broken_inputs(spark, sf):
    none = Q.roam(spark, sf).where("false")
    with pytest.raises(ValueError):
        search.least_detour(fx.sites_base(spark, sf), none, plan="broadcast")
    nan = spark.createDataFrame([(1, float("nan"), 0.0)], "site_id long, x double, y double")
    with pytest.raises(ValueError):
        cells.world_square(nan)
    with pytest.raises(ValueError):
        files.require(nan, {"z": "long"})


def test_cost_counters(spark, sf):
    sites, seg = fx.sites_base(spark, sf), Q.freight(spark, sf)
    c = {r.counter: r.value for r in search.least_detour(sites, seg, plan="broadcast", cost=True).collect()}
    full = {r.counter: r.value for r in brute.least_detour_early_stop(sites, seg, early_stop=False, cost=True).collect()}
    assert full["segment_tests"] == sites.count() * seg.count()
    assert c["segment_tests"] < full["segment_tests"] and c["full"] < full["full"]


def test_conversions_round_trip(spark, sf):
    seg = Q.roam(spark, sf, 4)
    back = geom.vertices_to_segments(geom.explode_paths(geom.segments_to_paths(seg)))
    assert back.exceptAll(seg).count() == 0 and seg.exceptAll(back).count() == 0
    a = brute.all_ads(fx.sites_base(spark, sf), seg)
    b = brute.all_ads(fx.sites_base(spark, sf), geom.densify(seg, 3)).withColumnRenamed("ad", "ad2")
    assert a.join(b, ["query_id", "site_id"]).where(F.abs(F.col("ad") - F.col("ad2")) > 1e-6).count() == 0


def test_text_forms(spark):
    df = spark.createDataFrame([("LINESTRING (1 2, 3.5 -4)", '{"type":"Point","coordinates":[1,2]}'), ("POINT (5 6)", '{"type":"LineString","coordinates":[[0,0],[1,1]]}'), ("nothing", None)], "wkt string, js string")
    r = df.select(files.parse_wkt("wkt").alias("a"), files.parse_geojson("js").alias("b"), files.to_wkt(files.parse_wkt("wkt")).alias("w")).collect()
    assert [(p.x, p.y) for p in r[0].a] == [(1, 2), (3.5, -4)] and r[2].a is None and len(r[0].b) == 1 and len(r[1].b) == 2 and r[1].w == "POINT (5.0 6.0)"


def test_stream_equals_batch_on_closed_windows(spark, sf, tmp_path):
    from detour.streaming import live

    events = fx.table(spark, sf, "events")
    src = tmp_path / "src"
    events.orderBy("ts").coalesce(1).write.parquet(str(src / "a"))
    # a far later event closes every window before it; the first events come once more
    last = events.limit(1).withColumn("ts", F.expr("timestamp_ntz'2024-06-01 00:00:00'")).withColumn("event_id", F.lit(10**9).cast("long"))
    last.unionByName(events.limit(5)).coalesce(1).write.parquet(str(src / "b"))
    stream = spark.readStream.schema(events.schema).option("recursiveFileLookup", "true").parquet(str(src))
    sites = fx.sites_part(spark, sf)
    q = live.start_answers(live.windowed_paths(live.event_vertices(stream)), sites, str(tmp_path / "out"), str(tmp_path / "cp"))
    q.awaitTermination()
    got = {(r.query_id, r.site_id, round(r.ad, 4)) for r in spark.read.parquet(str(tmp_path / "out")).collect()}
    want = {(r.query_id, r.site_id, round(r.ad, 4)) for r in live.answer_windows(live.windowed_paths(live.event_vertices(events)), sites).collect()}
    assert got == want


def test_paths_followed_over_batches(spark, sf, tmp_path):
    from itertools import groupby

    from detour.streaming import live

    gap = 172800
    events = fx.table(spark, sf, "events").orderBy("ts", "event_id")
    n = events.count()
    numbered = events.toPandas()
    src = str(tmp_path / "src")
    for part in range(3):
        # each file repeats the last events of the one before, and is not in order
        rows = numbered.iloc[max(0, part * n // 3 - 5):(part + 1) * n // 3].sample(frac=1, random_state=part)
        spark.createDataFrame(rows, events.schema).coalesce(1).write.mode("append").parquet(src)
    stream = spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(src)
    followed = live.follow_paths(live.event_vertices(stream), gap)
    q = followed.writeStream.format("memory").queryName("followed").outputMode("append").trigger(availableNow=True).start()
    q.awaitTermination()
    got = [tuple(r) for r in spark.table("followed").collect()]
    v = sorted((r.path_id, r.t, r.event_id, r.x, r.y) for r in live.event_vertices(events).withColumn("t", F.unix_micros("ts")).collect())
    mark = max(r[1] for r in v) // 1000 - 86_400_000
    segments, closed = [], []
    for path, mine in groupby((r for r in v if r[1] <= mark * 1000), lambda r: r[0]):
        trips = []
        for r in mine:
            if trips and r[1] - trips[-1][-1][1] <= gap * 10**6:
                trips[-1].append(r)
            else:
                trips.append([r])
        for trip in trips:
            segments += [(path, trip[0][1], k + 1, *a[3:], *b[3:]) for k, (a, b) in enumerate(zip(trip, trip[1:]))]
            if (trip[-1][1] + gap * 10**6) // 1000 < mark:
                closed.append((path, trip[0][1], len(trip), *trip[0][3:], *trip[-1][3:]))
    assert sorted(r[:7] for r in got if not r[8]) == sorted(segments) and segments
    assert sorted(r[:7] for r in got if r[8]) == sorted(closed) and closed


def test_queries_cover_every_path_and_segment(spark, sf):
    import numpy as np

    run = lambda n: Q.QUERIES[n](spark, sf)
    for name, paths in (("path_lengths", fx.paths_roam), ("path_lengths_freight", fx.paths_freight)):
        want = {r.path_id: max(1, r.n - 1) for r in paths(spark, sf).groupBy("path_id").agg(F.count("*").alias("n")).collect()}
        assert {r.path_id: r.n_segments for r in run(name).collect()} == want
    sites = fx.sites_base(spark, sf).orderBy("site_id").toPandas()
    seg = run("vertices_to_segments").toPandas()
    a, b = seg[["x1", "y1"]].to_numpy(), seg[["x2", "y2"]].to_numpy()
    p = sites[["x", "y"]].to_numpy()[:, None]
    norm = ((b - a) ** 2).sum(1)
    t = np.clip(((p - a) * (b - a)).sum(-1) / np.where(norm > 0, norm, 1), 0, 1)[..., None]
    d = np.sqrt(((p - a - t * (b - a)) ** 2).sum(-1))
    ids = sorted(set(seg.path_id))
    least = np.column_stack([d[:, seg.path_id == i].min(1) for i in ids])
    assert run("point_segment_distance").count() == d.size
    for name in ("path_distance", "path_distance_array", "striking_points", "sql_function_distance", "arrow_udf_distance", "udtf_nearest"):
        got = run(name).toPandas().pivot(index="site_id", columns="path_id", values="d")
        assert list(got.columns) == ids and np.abs(got.to_numpy() - least).max() < 1e-3, name
    assert np.abs(run("all_ads").orderBy("site_id").toPandas().ad.to_numpy() - least.sum(1)).max() < 1e-2


def test_the_plan_chosen_by_size_keeps_its_options(spark, sf, monkeypatch):
    monkeypatch.setattr(search, "MAX_SEGMENTS", 0)
    sites, seg = fx.sites_base(spark, sf), Q.roam(spark, sf)
    assert search.choose_plan(sites.count(), seg.count(), 1) == "rounds"
    want = [(r.rank, r.site_id, round(r.ad, 4)) for r in brute.least_detour_naive(sites, seg, 3, how="max").orderBy("rank").collect()]
    assert rows(search.least_detour(sites, seg, k=3, how="max")) == want != GOLD
    with pytest.raises(ValueError):
        search.least_detour(sites, seg, cost=True)


def weighted(seg):
    return seg.withColumn("weight", (F.col("path_id") % 4).cast("double"))


@pytest.mark.parametrize("plan,how", [("broadcast", "sum"), ("broadcast", "max"), ("groups", "sum"), ("groups", "max"), ("rounds", "sum")])
def test_weights_and_how_in_every_plan(spark, sf, plan, how):
    sites, seg = fx.sites_base(spark, sf), Q.roam(spark, sf)
    want = rows(brute.least_detour_naive(sites, seg, 3, how=how, weight=F.col("path_id") % 4))
    got = rows(search.least_detour(sites, weighted(seg), k=3, plan=plan, how=how))
    assert [round(a, 3) for *_, a in got] == [round(a, 3) for *_, a in want]


def test_rounds_refine_blocks_that_are_read(spark, sf):
    sites, seg = fx.sites_base(spark, sf), Q.freight(spark, sf)
    want = rows(brute.least_detour_naive(sites, seg, 2))
    assert rows(search.least_detour(sites, seg, k=2, plan="rounds", alpha=2, rule="more_than", tree="lazy", beta=2)) == want


def test_rings_make_only_near_pairs(spark):
    import itertools
    import math
    import random

    rng = random.Random(0)
    side = 64.0
    cells_of = [(0, lv, rng.randrange(1 << lv), rng.randrange(1 << lv)) for lv in (rng.randrange(0, 6) for _ in range(60))]
    cells_of = sorted(set(cells_of))
    q = spark.createDataFrame([(*c, c[2] * side / 2**c[1], c[3] * side / 2**c[1], side / 2**c[1]) for c in cells_of], "query_id long, ql int, qx long, qy long, bx double, by double, bs double")
    s = q.toDF("query_id", "sl", "sx", "sy", "ax", "ay", "as")

    def gap(a, b):
        (_, la, xa, ya), (_, lb, xb, yb) = a, b
        sa, sb = side / 2**la, side / 2**lb
        g = [max(0.0, v * sb - (u + 1) * sa, u * sa - (v + 1) * sb) for u, v in ((xa, xb), (ya, yb))]
        return math.hypot(*g)

    for last, reach in ((-1.0, 0.0), (0.0, 1.0), (1.0, 7.0), (7.0, 30.0), (30.0, 91.0)):
        pairs = search.ring_pairs(q, s, side, last, reach, 6)
        got = sorted(tuple(r) for r in pairs.collect())
        want = sorted((0, *a[1:], *b[1:]) for a, b in itertools.product(cells_of, cells_of) if last < gap(a, b) <= reach)
        assert got == want
    plan = search.ring_pairs(q, s, side, 0.0, 1.0, 6)._jdf.queryExecution().optimizedPlan().toString()
    joins = [line for line in plan.splitlines() if "Join" in line]
    assert len(joins) == 2 and all("cx" in j and "cy" in j for j in joins) and "Cartesian" not in plan


def test_rings_lose_no_pair_and_no_quarter(spark):
    x0, y0, side = 123.456, -77.7, 9876.54321 * (1 + 1e-9)
    cell = lambda lv, x, y: (0, lv, x, y, x0 + x * (side / 2**lv), y0 + y * (side / 2**lv), side / 2**lv)
    types = "query_id long, {0}l int, {0}x long, {0}y long, {1}x double, {1}y double, {1}s double"
    q = spark.createDataFrame([cell(4, x, y) for x in range(0, 16, 5) for y in range(0, 16, 5)], types.format("q", "b"))
    s = spark.createDataFrame([cell(lv, x, y) for lv in (4, 5) for x in range(2**lv) for y in range(2**lv)], types.format("s", "a"))
    ring_of, last, reach, n = {}, -1.0, 0.0, 0
    while last < side * 1.5:
        for r in search.ring_pairs(q, s, side, last, reach, 5).collect():
            pair = tuple(r)[1:]
            assert pair not in ring_of
            ring_of[pair] = n
        last, reach, n = reach, side / 64 if reach == 0 else reach * 2, n + 1
    assert len(ring_of) == q.count() * s.count()
    # a block that is cut when its turn comes has quarters that are still to come
    assert all(ring_of[ql, qx, qy, 4, sx // 2, sy // 2] <= n for (ql, qx, qy, sl, sx, sy), n in ring_of.items() if sl == 5)


def test_scan_filter_keeps_every_site_that_can_win(spark, sf):
    sites = fx.sites_noisy(spark, sf)
    index = search.as_index(sites)
    seg = Q.freight(spark, sf)
    query = brute.gather_query(seg)[0]
    from detour.operators import engine

    pyramid = search._pyramid(index)
    blocks = engine.map_paths(query, pyramid)
    best = [r.ad for r in search.plan_groups(index, seg, k=5, one_query=True).orderBy("rank").collect()]
    bound = best[-1]
    for rules in (engine.ALL_RULES, engine.ALL_RULES - {"edge"}, engine.ALL_RULES - {"block"}):
        live = search.live_filter([(query, blocks, None, bound)], index.root.side, rules)
        kept = index.sites.where(live)
        assert kept.count() < sites.count() or "block" not in rules
        assert [round(r.ad, 6) for r in brute.least_detour_early_stop(kept, seg, 5).orderBy("rank").collect()] == [round(a, 6) for a in best]
    # the inner square drops what the edge rule drops, and nothing else
    inner = search.inner_square_filter(4000.0, 4000.0, 2000.0, 300.0)
    deep = F.least(F.col("x") - 4000, 6000 - F.col("x"), F.col("y") - 4000, 6000 - F.col("y")) > 300
    square = cells.range_sites(sites, 4000.0, 4000.0, 6000.0, 6000.0)
    assert 0 < square.where(inner).count() < square.count() and square.where(inner).exceptAll(square.where(~deep)).count() == 0 == square.where(~deep).exceptAll(square.where(inner)).count()


def test_one_query_needs_no_shuffle(spark, sf):
    index = search.prepare(search.as_index(fx.sites_base(spark, sf)), broadcast=True)
    seg = Q.roam(spark, sf).cache()
    df = search.plan_groups(index, seg, k=3, one_query=True)
    assert rows(df) == GOLD
    assert rows(search.least_detour(index, seg, k=3)) == GOLD and search.count_sites(index) == 500
    two = seg.unionByName(seg.withColumn("query_id", F.lit(1).cast("long")))
    with pytest.raises(Exception, match="several queries"):
        search.plan_groups(index, two, one_query=True).collect()
